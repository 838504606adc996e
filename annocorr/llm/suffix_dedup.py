"""Suffix-array dedup: bytes covered by a string of ``width`` bytes that starts anywhere else are removed.

Suffixes that can share ``width`` bytes are brought together by anchors: of the 32-byte strings in a window of
``width`` bytes the one of the smallest hash, leftmost of equals. Equal windows have equal anchors at equal distance, so
only windows of one anchor string need comparing. The windows around an anchor occurrence form a span; spans whose
anchor, place and whole content agree by hash (two times 64 bits) are one class, counted before anything is joined, so
that copies cost a count; a class with two members repeats in full. Where an
anchor string has several classes, one span of each is read and its suffixes are sorted: a comparison finds the common
extension by binary search over prefix polynomial hashes, and a merge sort orders the suffixes to the right of the anchor
and, mirrored, those to the left. Common extensions of neighbours, checked byte by byte against collisions, tell for
every window position which classes agree. Anchors with more than ``most_classes`` classes are sorted in pieces, and
their windows are matched across pieces by digest, so no task holds more than about 12 MB of one group.

Bytes tell little of how much a reader would call repeated: a passage of fifty words may have 250 bytes or 500. So the
same anchors are also taken over words (A-Z lower-cased, whatever stands between them), and ``n_passage_words`` tells
how many words of a document stand in passages of at least ``PASSAGE`` words that another document has too. It removes
nothing.

Defined cases: null is the empty text; matches never cross documents; rows that repeat are documents, so all their long
text is removed (as every copy is found "anywhere else"); for passages, rows equal in id and text are one document. Of
extra columns, those named n_bytes, n_removed, n_spans, kept or n_passage_words are replaced, others come back as given.
"""
from __future__ import annotations

import functools
import hashlib
from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .base import Words, durable, few, forget, give_back, mix, powers, prefix_hash

#: Units of an anchor string and of a window: bytes, and words of a passage.
GRAM, GRAM_WORDS, PASSAGE = 32, 8, 51
BYTES, WORDS = 0, 1
CLASS = ["k", "h", "s", "e", "g"]


def anchors(values: np.ndarray, width: int, gram_size: int = GRAM):
    """(x, s, e, gram hash, span hash) of each anchor in a sequence: its windows start at x+s .. x+e."""
    n, w = len(values), width - gram_size + 1
    c = prefix_hash(values)
    inv = powers(n + 1)[1]
    gram = mix((c[gram_size:] - c[:-gram_size]) * inv[: n - gram_size + 1])
    key = (gram & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(gram), dtype=np.uint64)
    padded = np.full(-(-len(key) // w) * w, np.iinfo(np.uint64).max, np.uint64)
    padded[: len(key)] = key
    blocks = padded.reshape(-1, w)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    starts = n - width + 1
    x = (np.minimum(back[:starts], ahead[w - 1 : w - 1 + starts]) & np.uint64(0xFFFFFFFF)).astype(np.int64)
    first = np.flatnonzero(np.concatenate(([True], x[1:] != x[:-1])))
    last = np.concatenate((first[1:], [starts])) - 1
    at = x[first]
    span = mix((c[last + width] - c[first]) * inv[first] + (last - first).astype(np.uint64))
    return at, first - at, last - at, gram[at].view(np.int64), span.view(np.int64)


def anchor_table(docs: DataFrame, width: int, passage: int) -> DataFrame:
    """(k, d, t, x, s, e, a, z, h, g): anchors over bytes and over words; a, z are the span's bytes."""

    def both(raw: np.ndarray):
        if len(raw) >= width:
            x, s, e, h, g = anchors(raw.astype(np.uint64) + np.uint64(1), width)
            yield BYTES, x, s, e, x + s, x + e + width, h, g
        if len(raw) >= 2 * passage - 1:
            words = Words(np.append(raw, np.uint8(32)), np.zeros(1, np.int64))
            if len(words.s) >= passage:
                x, s, e, h, g = anchors(words.hashes(), passage, GRAM_WORDS)
                yield WORDS, x, s, e, words.s[x + s], words.e[x + e + passage - 1], h, g

    def run(batches):
        for b in batches:
            parts, rows, kinds, size = [], [], [], 0
            d, t = np.asarray(b.column("d")), np.asarray(b.column("t"))

            def out():
                cols, n = [np.concatenate(z) for z in zip(*parts)], [len(p[0]) for p in parts]  # noqa: B023
                i = np.repeat(rows, n)  # noqa: B023
                arrays = [pa.array(np.repeat(kinds, n).astype(np.int8)), pa.array(d[i]), pa.array(t[i]), *(pa.array(z.astype(np.int32)) for z in cols[:5]), pa.array(cols[5]), pa.array(cols[6])]  # noqa: B023
                return pa.RecordBatch.from_arrays(arrays, ["k", "d", "t", "x", "s", "e", "a", "z", "h", "g"])

            for i, text in enumerate(b.column("b")):
                for kind, *cols in both(np.frombuffer(text.as_buffer(), np.uint8)):
                    parts.append(cols)
                    rows.append(i)
                    kinds.append(kind)
                    size += len(cols[0])
                if size > 50_000:
                    yield out()
                    parts, rows, kinds, size = [], [], [], 0
            if parts:
                yield out()
            give_back()

    long_enough = docs.where(F.length("b") >= min(width, 2 * passage - 1)).select("d", "t", "b")
    return long_enough.mapInArrow(run, "k byte, d long, t long, x int, s int, e int, a int, z int, h long, g long")


class Suffixes:
    """Spans of one anchor string in one buffer; suffixes start (right) or end (left) at the anchor."""

    def __init__(self, spans: list[bytes], s: list[int], e: list[int], width: int):
        self.raw = b"".join(spans)
        starts = np.concatenate(([0], np.cumsum([len(x) for x in spans])[:-1]))
        self.mid = (starts - np.array(s)).tolist()
        self.right, self.left = [width + x for x in e], [-x for x in s]
        data = np.frombuffer(self.raw, np.uint8)
        self.c = array("Q", prefix_hash(data.astype(np.uint64) + np.uint64(1)).tobytes())
        self.power = powers(len(data) + 1)[0]

    def _same(self, i: int, j: int, n: int, back: bool) -> bool:
        a, b = (self.mid[i] - n, self.mid[j] - n) if back else (self.mid[i], self.mid[j])
        if a > b:
            a, b = b, a
        # hash(a) * R**(b-a) == hash(b), both without their offsets
        m = (1 << 64) - 1
        return ((self.c[a + n] - self.c[a]) * int(self.power[b - a]) - (self.c[b + n] - self.c[b])) & m == 0

    def common(self, i: int, j: int, back: bool) -> int:
        """Length of the common extension."""
        side = self.left if back else self.right
        lo, hi = 0, min(side[i], side[j])
        while lo < hi:
            mid = (lo + hi + 1) // 2
            lo, hi = (mid, hi) if self._same(i, j, mid, back) else (lo, mid - 1)
        return lo

    def checked(self, i: int, j: int, back: bool) -> int:
        n = self.common(i, j, back)
        p, q = (self.mid[i] - n, self.mid[j] - n) if back else (self.mid[i], self.mid[j])
        if self.raw[p : p + n] != self.raw[q : q + n]:  # a collision: count bytes
            n = 0
            while self.raw[self.mid[i] - n - 1 if back else self.mid[i] + n] == self.raw[self.mid[j] - n - 1 if back else self.mid[j] + n]:
                n += 1
        return n

    def order(self, back: bool) -> tuple[list[int], list[int]]:
        """Sorted suffixes and the common extension of each with the one before (0 for the first)."""
        side = self.left if back else self.right

        def compare(i: int, j: int) -> int:
            n = self.common(i, j, back)
            if n == side[i] or n == side[j]:
                return side[i] - side[j]
            return self.raw[self.mid[i] - n - 1 if back else self.mid[i] + n] - self.raw[self.mid[j] - n - 1 if back else self.mid[j] + n]

        # list.sort is a merge sort
        o = sorted(range(len(self.mid)), key=functools.cmp_to_key(compare))
        return o, [0] + [self.checked(o[k - 1], o[k], back) for k in range(1, len(o))]


def repeated_offsets(spans: list[bytes], s: list[int], e: list[int], width: int) -> list[list[tuple[int, int]]]:
    """For each span the runs of window offsets whose window also occurs in another span."""
    m, suffixes = len(spans), Suffixes(spans, s, e, width)
    if m == 2:
        lo = max(*s, -suffixes.checked(0, 1, True))
        hi = min(*e, suffixes.checked(0, 1, False) - width)
        return [[(lo, hi)] if lo <= hi else []] * 2
    (ro, rl), (lo_, ll) = suffixes.order(False), suffixes.order(True)
    rl, ll, sa, ea = np.array(rl), np.array(ll), np.array(s), np.array(e)
    marks = np.unique(np.concatenate((sa, ea + 1, rl - width + 1, -ll)))
    marks = marks[(marks >= sa.min()) & (marks <= ea.max() + 1)]
    out: list[list[tuple[int, int]]] = [[] for _ in range(m)]
    rank_r, rank_l = np.empty(m, np.int64), np.empty(m, np.int64)
    for o, end in zip(marks[:-1].tolist(), (marks[1:] - 1).tolist()):
        active = (sa <= o) & (o <= ea)
        if active.sum() < 2:
            continue
        rank_r[ro], rank_l[lo_] = np.cumsum(rl < width + o), np.cumsum(ll < -o)
        _, where, count = np.unique((rank_r * (m + 1) + rank_l)[active], return_inverse=True, return_counts=True)
        for i in np.flatnonzero(active)[count[where] > 1].tolist():
            if out[i] and out[i][-1][1] == o - 1:
                out[i][-1] = (out[i][-1][0], end)
            else:
                out[i].append((o, end))
    return out


def window_hashes(span: bytes, passage: int) -> np.ndarray:
    """Hash of each window of ``passage`` words of a span."""
    h = Words(np.frombuffer(span + b" ", np.uint8), np.zeros(1, np.int64)).hashes()
    c, n = prefix_hash(h), len(h) - passage + 1
    return mix((c[passage:] - c[:-passage]) * powers(len(h) + 1)[1][:n])


def shared_passages(group: list[dict], passage: int) -> list[list[tuple[int, int]]]:
    """For each span the runs of word offsets whose window another document has, too."""
    hashes, owner = [window_hashes(r["span"], passage).tolist() for r in group], {}
    for r, own in zip(group, hashes):
        doc = True if r["multi"] else (r["d"], r["t"])
        for h in own:
            if owner.setdefault(h, doc) != doc:
                owner[h] = True
    out = []
    for r, own in zip(group, hashes):
        runs: list[tuple[int, int]] = []
        for o, h in enumerate(own, r["s"]):
            if owner[h] is True:
                runs[-1:] = [(runs[-1][0], o)] if runs and runs[-1][1] == o - 1 else [*runs[-1:], (o, o)]
        out.append(runs)
    return out


def class_repeats(spans: DataFrame, width: int, passage: int) -> DataFrame:
    """From spans with their class, sorted by (k, h, piece): repeated offsets, and digests of windows where pieces > 1.

    A class with ``multi`` repeats in full, so only its digests are told.
    """
    names = [*CLASS, "d", "t", "x", "n", "multi", "lo", "hi", "digest"]
    schema = pa.schema([("k", pa.int8()), ("h", pa.int64()), ("s", pa.int32()), ("e", pa.int32()), ("g", pa.int64()), ("d", pa.int64()), ("t", pa.int64()), ("x", pa.int32()), ("n", pa.int64()), ("multi", pa.bool_()), ("lo", pa.int32()), ("hi", pa.int32()), ("digest", pa.binary())])

    def rows(group: list[dict]):
        ids = [tuple(r[c] for c in names[:10]) for r in group]
        if len(group) > 1:
            words = group[0]["k"] == WORDS
            found = shared_passages(group, passage) if words else repeated_offsets([r["span"] for r in group], [r["s"] for r in group], [r["e"] for r in group], width)
            for r, k, runs in zip(group, ids, found):
                for lo, hi in () if r["multi"] else runs:
                    yield (*k, lo, hi, None)
        if group[0]["pieces"] > 1:
            for r, k in zip(group, ids):
                windows = window_hashes(r["span"], passage) if r["k"] == WORDS else None
                for o in range(r["s"], r["e"] + 1):
                    at = o - r["s"]
                    cut = r["span"][at : at + width] if windows is None else windows[at : at + 1].tobytes()
                    yield (*k, o, o, hashlib.blake2b(cut, digest_size=16).digest())

    def pack(out):
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), schema)], names)

    def run(batches):
        group, out = [], []
        for b in batches:
            for at in range(0, b.num_rows, 1000):
                for r in b.slice(at, 1000).to_pylist():
                    if group and any(group[0][c] != r[c] for c in ("k", "h", "piece")):
                        out += rows(group)
                        group = []
                    group.append(r)
                    if len(out) > 20_000:
                        yield pack(out)
                        out = []
            give_back()
        if group:
            for x in rows(group):
                out.append(x)
                if len(out) > 20_000:
                    yield pack(out)
                    out = []
        if out:
            yield pack(out)

    return spans.mapInArrow(run, "k byte, h long, s int, e int, g long, d long, t long, x int, n long, multi boolean, lo int, hi int, digest binary")


#: A key that holds one part in so many of all rows is broadcast; there are at most so many of them.
HEAVY = 1024


def joined(rows: DataFrame, keys: DataFrame, on: list[str]) -> DataFrame:
    """``rows`` joined with ``keys``, written steps both; ``keys.n`` counts the rows of a key. No task gets a hot key whole."""
    total = rows.count()
    heavy, light = keys.where(F.col("n") * HEAVY >= total).drop("n"), keys.where(F.col("n") * HEAVY < total).drop("n")
    others = rows.join(F.broadcast(heavy.select(*on)), on, "left_anti")
    return rows.join(F.broadcast(heavy), on).unionByName(others.join(light, on))


def covered(docs: DataFrame, width: int = 400, most_classes: int = 16_384, passage: int = PASSAGE) -> DataFrame:
    """(d, t, cuts, passages): byte intervals (a, z) that repeated windows cover, word intervals of shared passages."""
    found = durable(anchor_table(docs, width, passage), "anchors")
    in_bytes, doc = F.col("k") == BYTES, F.xxhash64("d", "t")
    count, unlike = F.count(F.lit(1)).alias("n"), F.min(doc) != F.max(doc)
    unit = F.when(in_bytes, F.lit(width)).otherwise(F.lit(passage))
    # Anchor strings that stand once, or as words in one document alone, can meet nothing.
    strings = found.groupBy("k", "h").agg(count, unlike.alias("unlike")).where(F.when(in_bytes, F.col("n") > 1).otherwise(F.col("unlike")))
    strings = durable(strings.drop("unlike"), "shared-strings")
    met = durable(joined(found, strings, ["k", "h"]), "shared-anchors")
    forget(found, strings)
    # Any member stands for its class; all firsts of a class are of one row, as they are merged side by side.
    rep = [F.first(c).alias(f"r{c}") for c in ("d", "t", "x", "a", "z")]
    classes = met.groupBy(*CLASS).agg(count, unlike.alias("unlike"), *rep)
    classes = durable(classes.withColumn("multi", F.when(in_bytes, F.col("n") > 1).otherwise(F.col("unlike"))).drop("unlike"), "span-classes")
    # Strings whose classes are all multiple need no comparison.
    several = classes.groupBy("k", "h").agg(F.count(F.lit(1)).alias("m"), F.count_if(~F.col("multi")).alias("open")).where("m > 1 AND open > 0")
    several = durable(several.select("k", "h", "m", F.col("m").alias("n")), "several-classes")
    asked = joined(classes.withColumnRenamed("n", "members"), several, ["k", "h"])
    asked = asked.withColumn("pieces", F.ceil(F.col("m") / most_classes).cast("int")).withColumn("piece", F.pmod(F.xxhash64("g", "s", "e"), "pieces").cast("int"))
    item = F.struct(*CLASS, "piece", "pieces", "multi", F.col("members").alias("n"), F.col("rx").alias("x"), F.col("ra").alias("a"), F.col("rz").alias("z"))
    wanted = durable(asked.groupBy(F.col("rd").alias("d"), F.col("rt").alias("t")).agg(F.collect_list(item).alias("w")), "wanted-spans")
    forget(several)
    # Repeated texts have one row each in docs; one of them gives the spans.
    cut = lambda w: F.struct(*[w[c].alias(c) for c in (*CLASS, "piece", "pieces", "multi", "n", "x")], F.substring("b", w["a"] + 1, w["z"] - w["a"]).alias("span"))
    spans = docs.join(wanted, ["d", "t"]).select("d", "t", F.transform("w", cut).alias("w")).dropDuplicates(["d", "t"])
    spans = spans.select("d", "t", F.explode("w").alias("w")).select("d", "t", "w.*")
    spans = spans.repartition("k", "h", "piece").sortWithinPartitions("k", "h", "piece", "d", "t", "s", "e", "g")
    hits = durable(class_repeats(spans, width, passage), "repeats")
    forget(wanted)
    twice = hits.where("digest IS NOT NULL").groupBy("k", "digest").agg(count, (F.max("multi") | unlike).alias("shared"))
    twice = twice.where(F.when(in_bytes, F.col("n") > 1).otherwise(F.col("shared"))).select("k", "digest")
    runs = hits.where("digest IS NULL").drop("digest").unionByName(hits.join(twice, ["k", "digest"]).drop("digest").where("NOT multi"))
    runs = durable(runs, "runs")
    # Back from a class to its members: all of a class with multi, and of others the one, or those of one document.
    full = joined(met, classes.where("multi").select(*CLASS, "n"), CLASS).select("k", "d", "t", (F.col("x") + F.col("s")).alias("a"), (F.col("x") + F.col("e") + unit).alias("z"))
    part = lambda r: r.select("k", "d", "t", (F.col("x") + F.col("lo")).alias("a"), (F.col("x") + F.col("hi") + unit).alias("z"))
    within = met.join(few(runs.where("n > 1").select(*CLASS, "lo", "hi"), F.lit(7)), CLASS)
    both = F.struct("a", "z")
    out = full.unionByName(part(runs.where("n = 1"))).unionByName(part(within))
    out = out.groupBy("d", "t").agg(F.collect_set(F.when(in_bytes, both)).alias("cuts"), F.collect_set(F.when(~in_bytes, both)).alias("passages"))
    out = durable(out, "cuts")
    forget(met, classes, hits, runs)
    return out


def keyed(docs: DataFrame) -> DataFrame:
    """Documents as bytes; id and text hash name a row (equal rows share their fate)."""
    b = F.coalesce("text", F.lit("")).cast("binary")
    return docs.withColumn("b", b).withColumn("d", F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63)))).withColumn("t", F.xxhash64(F.lit(6), "b"))


_RESULT = T.StructType([T.StructField("n_bytes", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("n_spans", T.LongType()), T.StructField("kept", T.BinaryType())])


@F.arrow_udf(_RESULT)
def _cut(data: pa.Array, starts: pa.Array, ends: pa.Array) -> pa.Array:
    n, removed, spans, kept = [], [], [], []
    for raw, a, z in zip(data, starts, ends):
        raw = raw.as_py()
        keep, at, gone, runs = [], 0, 0, 0
        for p, q in sorted(zip(a.as_py() or (), z.as_py() or ())):
            if p > at or not runs:
                keep.append(raw[at:p])
                runs += 1
                at = p
            if q > at:
                gone += q - at
                at = q
        keep.append(raw[at:])
        n.append(len(raw))
        removed.append(gone)
        spans.append(runs)
        kept.append(b"".join(keep))
    return pa.StructArray.from_arrays([pa.array(n, pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(kept, pa.binary())], ["n_bytes", "n_removed", "n_spans", "kept"])


def remove_repeats(docs: DataFrame, width: int = 400) -> DataFrame:
    """``docs`` plus n_bytes, n_removed, n_spans, ``kept`` (binary: what is left) and n_passage_words."""
    names = ["n_bytes", "n_removed", "n_spans", "kept", "n_passage_words"]
    given = [c for c in docs.columns if c.lower() not in names]
    rows = keyed(docs.select(F.struct(*given).alias("row"), "doc_id", "text"))
    cuts = covered(rows.select("d", "t", "b"), width)
    none = F.array().cast("array<int>")
    out = rows.join(cuts, ["d", "t"], "left")
    out = out.withColumn("o", _cut("b", F.coalesce(F.transform("cuts", lambda c: c["a"]), none), F.coalesce(F.transform("cuts", lambda c: c["z"]), none)))
    # Length of the union of the intervals, taken in order.
    step = lambda u, c: F.struct((u["n"] + F.greatest(c["z"] - F.greatest(c["a"], u["end"]), F.lit(0))).alias("n"), F.greatest(c["z"], u["end"]).alias("end"))
    words = F.aggregate(F.array_sort("passages"), F.struct(F.lit(0).alias("n"), F.lit(0).alias("end")), step, lambda u: u["n"].cast("long"))
    return out.select("row.*", "o.*", F.coalesce(words, F.lit(0).cast("long")).alias("n_passage_words"))


def digest(docs: DataFrame, width: int = 400) -> DataFrame:
    out = remove_repeats(docs.select("doc_id", "text"), width)
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"), "n_passage_words")
