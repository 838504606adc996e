"""N-gram Jaccard join: size-banded tiles, hashed bitmap signatures, exact sorted-array intersection.

A document's set holds the hashes of its distinct ``n``-word shingles (A-Z lower-cased; with fewer words the whole
sequence; none without words). Documents link when ``den * |A & B| >= num * |A | B|``. Sets are cut into size bands
(tiles) in such a way that the partners of a set lie in its own tile or the next. Within a tile linked sets differ in
at most k shingles, so when the hash range is cut into more than k parts, some part is equal: each set files one key
per part, and linked sets meet under a key. Parts hold several shingles, so a passage that many documents share
brings no meeting by itself. Where more of a set's parts are empty than must agree, it files keys under a second and
third cut, the last with its empty parts; hence no link is lost.

Equal sets are one node. Nodes that meet are compared in rounds, a round taking only those that are still in different
components: each with the smallest node it meets; with every smallest node under its keys; with a node drawn anew among
those of a hub (the smallest node of some key), as long as that lessens what is left; and last, all pairs of a hub. A pair goes to the exact intersection only if the bit counts of its maps, four to eight bits a shingle, allow the
link. So copies are never expanded into all pairs, and every link between components is tested. The exact test sorts
texts to their pairs: a pair's larger id in one row, the smaller once for up to ``GROUP_PAIRS`` pairs.

Defined cases: rows without words have ``n_shingles`` 0 and link with nothing; rows that share an id are one
node, whose links are those of all its texts; a null id takes no part (no row). Extra columns are not read.
"""
from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import Words, durable, few, forget, give_back, mix, runs_of
from .graph import components

CUTS, RUN_ROWS, FILED_ROWS, GROUP_PAIRS, PIECE_ROWS = 3, 2000, 50_000, 256, 4096
#: Pairs of one hub left for each of its rows from which another drawing is tried first.
OPEN_PAIRS = 64
#: 64-bit words of the map that every set has at the same size, for a first look in compiled code.
BRIEF = 8


def shingle_sets(texts: pa.Array, n: int):
    """Sorted distinct shingle hashes of each text."""
    for _, buf, start, sizes in runs_of(texts):
        w = Words(buf, start)
        h, bound = w.hashes(), np.searchsorted(w.doc, np.arange(len(sizes) + 1))
        roll = np.zeros(max(len(h) - n + 1, 0), np.uint64)
        for i in range(n):
            roll = roll * np.uint64(0x100000001B3) + h[i : i + len(roll)]
        roll = mix(roll)
        for lo, hi in zip(bound[:-1], bound[1:]):
            if hi - lo >= n:
                yield np.unique(roll[lo : hi - n + 1])
            elif hi > lo:
                x = np.array([hi - lo], np.uint64)
                for y in h[lo:hi]:
                    x = mix(x * np.uint64(0x100000001B3) + y)
                yield x
            else:
                yield np.zeros(0, np.uint64)


class Tiles:
    """Size bands for a threshold num/den, as far as sizes ask for them."""

    def __init__(self, num: int, den: int):
        self.num, self.den, self.low = num, den, [1]

    def of(self, size: int) -> list[int]:
        """Tiles of a set: the band of its size, and the band below if partners can stand there."""
        while self.low[-1] <= size:
            self.low.append(self.low[-1] * self.den // self.num + 1)
        band = int(np.searchsorted(self.low, size, side="right")) - 1
        below = band > 0 and size * self.num <= (self.low[band] - 1) * self.den
        return [band, band - 1] if below else [band]

    def differ(self, band: int) -> int:
        """Most shingles in which a linked pair differs whose smaller set is in this band."""
        while len(self.low) < band + 2:
            self.low.append(self.low[-1] * self.den // self.num + 1)
        return (self.low[band + 1] - 1) * (self.den - self.num) // self.num


def filing_keys(s: np.ndarray, tiles: Tiles) -> np.ndarray:
    out = []
    with np.errstate(over="ignore"):
        for tile in tiles.of(len(s)):
            k = tiles.differ(tile)
            if k == 0:
                continue  # only equal sets link; they are one class already
            # Room for empty parts: parts hold about num/(den-num) shingles, of which exp(-that) are empty.
            parts = k + 1 + int(np.ceil(1.6 * k * np.exp(-tiles.num / (tiles.den - tiles.num)) / (1 - np.exp(-1)) + 0.02 * k))
            for cut in range(CUTS):
                v = s if cut == 0 else np.sort(mix(s + np.uint64(cut)))
                edge = np.searchsorted(((v >> np.uint64(32)) * np.uint64(parts)) >> np.uint64(32), np.arange(parts + 1, dtype=np.uint64))
                total = np.concatenate((np.zeros(1, np.uint64), np.cumsum(mix(v), dtype=np.uint64)))
                full = edge[1:] > edge[:-1]
                enough = parts - int(full.sum()) < parts - k
                use = full if enough or cut < CUTS - 1 else np.ones(parts, bool)
                part = np.flatnonzero(use)
                content = total[edge[part + 1]] - total[edge[part]]
                out.append(mix(content + mix((part.astype(np.uint64) * np.uint64(1 << 20)) + np.uint64(tile * CUTS + cut))))
                if enough:
                    break
    return np.unique(np.concatenate(out)) if out else np.zeros(0, np.uint64)


def bitmap(s: np.ndarray, size: int | None = None) -> np.ndarray:
    """``size`` bits, else a power of two, four a shingle or more; halves laid over each other give the next smaller map."""
    size = size or max(64, 1 << (4 * len(s) - 1).bit_length())
    bits = np.zeros(size, np.uint8)
    bits[(mix(s + np.uint64(99)) & np.uint64(size - 1)).astype(np.int64)] = 1
    return np.packbits(bits, bitorder="little").view(np.int64)


def _lists(values: list[np.ndarray]) -> pa.ListArray:
    offsets = np.concatenate(([0], np.cumsum([len(v) for v in values]))).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([np.zeros(0, np.int64), *values])))


def names_of(s: np.ndarray, i: int) -> tuple[int, int]:
    """Two hashes that name a set; an empty one is named by its id."""
    return (0, i) if not len(s) else (int(mix(s).sum(dtype=np.uint64).view(np.int64)), int(mix(s ^ np.uint64(0x5555)).sum(dtype=np.uint64).view(np.int64)))


def given(docs: DataFrame) -> DataFrame:
    return docs.where("doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("doc_id"), "text")


def sketches(docs: DataFrame, n: int) -> DataFrame:
    """(id, n_shingles, k1, k2, m0.., map) of each row with an id; k1, k2 name the set."""
    brief = [f"m{i}" for i in range(BRIEF)]

    def run(batches):
        for b in batches:
            ids = np.asarray(b.column("doc_id")).tolist()
            sets = shingle_sets(b.column("text"), n)
            for at in range(0, len(ids), RUN_ROWS):
                rows, maps = [], []
                for i, s in zip(ids[at : at + RUN_ROWS], sets):
                    rows.append((i, len(s), *names_of(s, i), *bitmap(s, 64 * BRIEF).tolist()))
                    maps.append(bitmap(s))
                cols = [pa.array(c, pa.int64()) for c in zip(*rows)]
                yield pa.RecordBatch.from_arrays([*cols, _lists(maps)], ["id", "n_shingles", "k1", "k2", *brief, "map"])
            give_back()

    return given(docs).mapInArrow(run, "id long, n_shingles long, k1 long, k2 long, " + "".join(f"{c} long, " for c in brief) + "map array<long>")


def filings(docs: DataFrame, n: int, num: int, den: int) -> DataFrame:
    """(key, hub, id, met): the keys of each set.

    Keys are combined within a run of rows: of equal sets the smallest id files, and of the sets under one key the
    smallest id files it (its ``hub`` is null, and ``met`` says that there are others), while the others note it as the
    hub that they met there.
    """

    def run(batches):
        tiles = Tiles(num, den)
        for b in batches:
            ids = np.asarray(b.column("doc_id"))
            sets = shingle_sets(b.column("text"), n)
            for at in range(0, len(ids), RUN_ROWS):
                filer, keys = {}, {}
                own_ids = ids[at : at + RUN_ROWS]
                for k, i in enumerate(own_ids.tolist()):
                    s = next(sets)
                    own = (*names_of(s, i), len(s))
                    if len(s) and (own not in filer or i < own_ids[filer[own]]):
                        if own not in filer:
                            keys[own] = filing_keys(s, tiles).view(np.int64)
                        filer[own] = k
                # 48 bits of a key: what meets by chance is compared, too, and rows are shorter in the shuffle.
                owner = np.repeat(own_ids[list(filer.values())], [len(keys[o]) for o in filer]) if filer else own_ids[:0]
                key = np.concatenate([np.zeros(0, np.int64), *(keys[o] for o in filer)]) & ((1 << 48) - 1)
                order = np.lexsort((owner, key))
                owner, key = owner[order], key[order]
                first = np.concatenate(([True], key[1:] != key[:-1]))[: len(key)]
                several = np.concatenate((~first[1:], [False]))[: len(key)] | ~first
                hub = pa.array(owner[first][np.cumsum(first) - 1] if len(key) else owner, pa.int64(), mask=first)
                for lo in range(0, len(key), FILED_ROWS):
                    part = slice(lo, lo + FILED_ROWS)
                    yield pa.RecordBatch.from_arrays([pa.array(key[part]), hub[part], pa.array(owner[part], pa.int64()), pa.array(several[part])], ["key", "hub", "id", "met"])
            give_back()

    return given(docs).mapInArrow(run, "key long, hub long, id long, met boolean")


def meetings(filed: DataFrame) -> DataFrame:
    """(hub, id, key, near): every id that filed a key with the smallest that did, and (``near``) with the hub met in a run.

    One shuffle, in which those met in a run go by key and hub, so that a key of very many is not in one place; sorted and
    read as a stream that holds one row back. So keys are never written, but for those under which a run had several sets.
    """

    def run(batches):
        held = None
        for b in batches:
            met = b.column("hub").is_valid()
            here = b.filter(met)
            yield pa.RecordBatch.from_arrays([here.column("hub"), here.column("id"), here.column("key"), pa.array(np.ones(here.num_rows, bool))], ["hub", "id", "key", "near"])
            b = b.filter(pc.invert(met))
            key, i, several = np.asarray(b.column("key")), np.asarray(b.column("id")), b.column("met").to_numpy(zero_copy_only=False)
            if not len(key):
                continue
            if held is not None:
                key, i, several = np.concatenate(([held[0]], key)), np.concatenate(([held[1]], i)), np.concatenate(([False], several))
            new = np.concatenate(([True], key[1:] != key[:-1]))
            top = i[new][np.cumsum(new) - 1]
            held = key[-1], top[-1]
            other = top != i
            yield pa.RecordBatch.from_arrays([pa.array(top[other]), pa.array(i[other]), pa.array(key[other], mask=~several[other].astype(bool)), pa.array(np.zeros(int(other.sum()), bool))], ["hub", "id", "key", "near"])

    dealt = filed.repartition(F.when(F.col("hub").isNull(), F.col("key")).otherwise(F.xxhash64("key", "hub")))
    return dealt.sortWithinPartitions("key", "id").mapInArrow(run, "hub long, id long, key long, near boolean").distinct()


def under_keys(met: DataFrame) -> DataFrame:
    """Distinct (hub, id): each set with the smallest id under each of its keys.

    Those met in a run stand with the smallest id of the key that they met under, not with those of all keys of their
    run's hub: these would be as many as its sets times its keys.
    """
    tops = met.where("NOT near AND key IS NOT NULL").select("key", F.col("id").alias("hub"), F.col("hub").alias("top"))
    near = met.where("near").select("key", "hub", "id").join(tops, ["key", "hub"], "left").select(F.coalesce("top", "hub").alias("hub"), "id")
    return met.where("NOT near").select("hub", "id").unionByName(near).where("hub <> id").distinct()


def exact_links(pairs: DataFrame, texts: DataFrame, n: int, num: int, den: int) -> DataFrame:
    """Of distinct (a, b), the pairs whose sets link; ``texts`` has (id, text).

    Texts travel rather than sets, as they compress: those of all b, sorted behind that of their a.
    """

    def run(batches):
        at, own = None, []
        for b in batches:
            out = []
            keys = list(zip(b.column("a").to_pylist(), b.column("part").to_pylist()))
            for key, side, i, s in zip(keys, b.column("side").to_pylist(), b.column("id").to_pylist(), shingle_sets(b.column("text"), n)):
                if key != at:
                    at, own = key, []
                if side == 0:
                    own.append(s)
                    continue
                for x in own:
                    both = len(np.intersect1d(x, s, assume_unique=True)) if min(len(x), len(s)) * den >= max(len(x), len(s)) * num else 0
                    if len(s) and both * den >= (len(x) + len(s) - both) * num:
                        out.append((key[0], i))
                        break
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], pa.int64()) for k in (0, 1)], ["a", "b"])
            give_back()

    sizes = pairs.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / GROUP_PAIRS).cast("int").alias("parts"))
    dealt = pairs.join(sizes, "a").select("a", F.pmod(F.xxhash64("b"), "parts").cast("int").alias("part"), "b")
    sides = F.array(F.struct(F.lit(0).alias("side"), F.col("a").alias("id")), F.struct(F.lit(1).alias("side"), F.col("b").alias("id")))
    rows = dealt.select("a", "part", F.explode(sides).alias("x")).select("a", "part", "x.side", "x.id").distinct()
    rows = rows.join(texts.select("id", "text"), "id").select("a", "part", "side", "id", "text")
    return rows.repartition("a", "part").sortWithinPartitions("a", "part", "side").mapInArrow(run, "a long, b long").distinct()


def _may_link(x: str, y: str, num: int, den: int, brief: bool = False):
    """Size and bit counts allow the link: shingles apart are at least the bits apart."""

    def halved(m):
        half = (F.size(m) / 2).cast("int")
        return F.zip_with(F.slice(m, 1, half), F.slice(m, half + 1, half), lambda p, q: p.bitwiseOR(q))

    p, q = F.col(f"{x}.map"), F.col(f"{y}.map")
    apart = lambda u, v: F.aggregate(F.zip_with(u, v, lambda i, j: F.bit_count(i.bitwiseXOR(j))), F.lit(0), lambda s, c: s + c)
    first = sum((F.bit_count(F.col(f"{x}.m{i}").bitwiseXOR(F.col(f"{y}.m{i}"))) for i in range(BRIEF)), F.lit(0))
    bits = F.when(F.size(p) == F.size(q), apart(p, q)).when(F.size(p) == 2 * F.size(q), apart(halved(p), q)).when(F.size(q) == 2 * F.size(p), apart(p, halved(q))).otherwise(0)
    nx, ny = F.col(f"{x}.n_shingles"), F.col(f"{y}.n_shingles")
    fits = F.least(nx, ny) * den >= F.greatest(nx, ny) * num
    # Twice the most that the intersection can hold is nx + ny - bits.
    allow = lambda bits: (nx + ny - bits) * den >= (nx + ny + bits) * num
    return fits & allow(first) if brief else fits & allow(first) & allow(bits)


def halved(maps: np.ndarray, words: int) -> np.ndarray:
    """Maps (rows of words) laid over themselves until they have so many words."""
    while maps.shape[1] > words:
        half = maps.shape[1] // 2
        maps = maps[:, :half] | maps[:, half:]
    return maps


def across_components(rows: DataFrame, num: int, den: int) -> DataFrame:
    """Distinct (a, b) of one hub, in different components, whose sizes and maps allow a link.

    ``rows``: (hub, low, high, piece, id, c, n_shingles, m0.., map); pairs of the pieces ``low`` and ``high`` are compared
    in one place, on the maps as they are, so that no row is made of a pair that the maps exclude.
    """

    def allow(n, m, bits):
        return (n + m - bits) * den >= (n + m + bits) * num

    def run(t: pa.Table) -> pa.Table:
        ids, c, n, piece = (np.asarray(t.column(x)) for x in ("id", "c", "n_shingles", "piece"))
        one = t.column("low")[0].as_py() == t.column("high")[0].as_py()
        brief = np.stack([np.asarray(t.column(f"m{i}")) for i in range(BRIEF)], 1).view(np.uint64)
        lists = t.column("map").combine_chunks()
        flat, start = np.asarray(lists.flatten()).view(np.uint64), np.asarray(lists.offsets) - lists.offsets[0].as_py()
        words = np.diff(start)
        a, b = [], []
        for i in range(len(ids) - 1):
            j = i + 1 + np.flatnonzero((c[i + 1 :] != c[i]) & (np.minimum(n[i + 1 :], n[i]) * den >= np.maximum(n[i + 1 :], n[i]) * num) & (one | (piece[i + 1 :] != piece[i])))
            j = j[allow(n[i], n[j], np.bitwise_count(brief[j] ^ brief[i]).sum(1, dtype=np.int64))]
            for w in np.unique(words[j]).tolist():
                k = j[words[j] == w]
                least = min(w, int(words[i]))
                mine = halved(flat[None, start[i] : start[i + 1]], least)
                theirs = halved(flat[start[k][:, None] + np.arange(w)], least)
                k = k[allow(n[i], n[k], np.bitwise_count(theirs ^ mine).sum(1, dtype=np.int64))]
                a.append(np.minimum(ids[k], ids[i]))
                b.append(np.maximum(ids[k], ids[i]))
        none = np.zeros(0, np.int64)
        return pa.table({"a": np.concatenate([none, *a]), "b": np.concatenate([none, *b])})

    return rows.groupBy("hub", "low", "high").applyInArrow(run, "a long, b long").distinct()


def link_components(docs: DataFrame, n: int = 5, num: int = 8, den: int = 10) -> DataFrame:
    """(doc_id, n_shingles, component_id), one row per row of ``docs`` that has an id."""
    sketch = durable(sketches(docs, n), "sketches")
    # Equal sets are one node, named by the smallest id; empty sets each stand alone (k2 is their id).
    sets = ["k1", "k2", "n_shingles"]
    first = durable(sketch.groupBy(*sets).agg(F.min("id").alias("rep")), "equal-sets")
    known = durable(sketch.select("id", *sets).join(first, sets).select("id", "rep", "n_shingles"), "nodes")
    forget(first)
    # Read from the texts again: written keys would be the largest step, beside their shuffle.
    met = durable(meetings(filings(docs, n, num, den)), "meetings")
    hubs = under_keys(met)
    rep = known.select("id", "rep").distinct()
    # Most ids are their own node; those that are not, or not only, are the shorter list.
    moved = rep.join(rep.where("id <> rep").select("id").distinct(), "id", "left_semi")
    moved = durable(moved, "moved")
    as_nodes = lambda rows, c: rows.join(few(moved.select(F.col("id").alias(c), F.col("rep").alias("r")), F.lit(2)), c, "left").withColumn(c, F.coalesce("r", c)).drop("r")
    hubs = as_nodes(as_nodes(hubs, "id"), "hub")
    pairs = durable(hubs.select(F.least("hub", "id").alias("a"), F.greatest("hub", "id").alias("b")).where("a <> b").distinct(), "hub-pairs")
    forget(met, moved)
    nodes = durable(pairs.select(F.explode(F.array("a", "b")).alias("id")).distinct(), "met-nodes")
    asked = few(nodes)
    facts = durable(sketch.select("id", "n_shingles", *[f"m{i}" for i in range(BRIEF)], "map").join(asked, "id", "left_semi").distinct(), "facts")
    texts = durable(docs.select(F.col("doc_id").cast("long").alias("id"), "text").join(asked, "id", "left_semi"), "met-texts")
    forget(sketch)

    brief = facts.drop("map")

    def tested(asked: DataFrame) -> DataFrame:
        """Sizes and short maps first, which are short rows; whole maps travel for what they let through."""
        p, x, y = asked.alias("p"), brief.alias("x"), brief.alias("y")
        ok = p.join(x, F.col("p.a") == F.col("x.id")).join(y, F.col("p.b") == F.col("y.id")).where(_may_link("x", "y", num, den, brief=True))
        short = durable(ok.select("p.a", "p.b").distinct(), "short-pairs")
        p, x, y = short.alias("p"), facts.alias("x"), facts.alias("y")
        ok = p.join(x, F.col("p.a") == F.col("x.id")).join(y, F.col("p.b") == F.col("y.id")).where(_may_link("x", "y", num, den))
        bounded = durable(ok.select("p.a", "p.b").distinct(), "bounded-pairs")
        links = durable(exact_links(bounded, texts, n, num, den), "links")
        forget(short, bounded)
        return links

    def labelled(rows: DataFrame, column: str, name: str) -> DataFrame:
        return rows.join(label.select(F.col("id").alias(column), F.col("c").alias(name)), column)

    def joined(links: DataFrame) -> DataFrame:
        """Labels after more links: components of the labels that the links join."""
        between = durable(labelled(labelled(links, "a", "ca"), "b", "cb").where("ca <> cb").select(F.col("ca").alias("a"), F.col("cb").alias("b")).distinct(), "label-links")
        if between.isEmpty():
            forget(links, between)
            return label
        comp = components(between).select(F.col("node").alias("c"), "component")
        new = durable(label.join(comp, "c", "left").select("id", F.coalesce("component", "c").alias("c")), "labels")
        forget(label, links, between)
        return new

    # A node that is several texts of one id, or one of them under a smaller id, is joined to the others.
    twice = rep.groupBy("id").agg(F.min("rep").alias("a"), F.collect_set("rep").alias("all")).where(F.size("all") > 1)
    twice = durable(twice.select("a", F.explode("all").alias("b")).where("a <> b").distinct(), "same-ids")
    every = nodes.unionByName(twice.select(F.explode(F.array("a", "b")).alias("id"))).distinct()
    label = durable(every.withColumn("c", F.col("id")), "labels")
    label = joined(twice)
    label = joined(tested(pairs.groupBy("b").agg(F.min("a").alias("a")).select("a", "b")))
    label = joined(tested(labelled(labelled(pairs, "a", "ca"), "b", "cb").where("ca <> cb").select("a", "b")))

    # All nodes of a key stand with its hub, so what is left to compare are nodes of one hub in different components.
    hub_rows = durable(pairs.select(F.col("a").alias("hub"), F.col("b").alias("id")), "hub-rows")
    size, left, salt = hub_rows.count(), None, 0
    while True:
        own = durable(labelled(hub_rows, "id", "c"), "hub-labels")
        each = own.groupBy("hub", "c").agg(F.count(F.lit(1)).alias("m"), F.min(F.struct(F.xxhash64(F.lit(salt), "hub", "id").alias("h"), "id")).alias("x"))
        open_ = each.groupBy("hub").agg(F.sum("m").alias("m"), F.sum(F.col("m") * F.col("m")).alias("same"), F.min(F.struct("x.h", "x.id", "c")).alias("x"), F.count(F.lit(1)).alias("k")).where("k > 1")
        open_ = durable(open_.select("hub", F.col("x.id").alias("other"), F.col("x.c").alias("co"), "m", ((F.col("m") * F.col("m") - F.col("same")) / 2).alias("left")), "open-hubs")
        before, left = left, open_.agg(F.coalesce(F.sum("left"), F.lit(0.0))).first()[0]
        if left <= OPEN_PAIRS * size or before is not None and left > before / 2:
            break
        asked = own.join(open_.drop("m"), "hub").where("c <> co").select(F.least("id", "other").alias("a"), F.greatest("id", "other").alias("b")).distinct()
        label, salt = joined(tested(asked)), salt + 1
        forget(own, open_)
    if left:
        pieces = F.ceil(F.col("m") / PIECE_ROWS).cast("int")
        rows = own.join(open_.select("hub", pieces.alias("pieces")), "hub").withColumn("piece", F.pmod(F.xxhash64("id"), "pieces").cast("int"))
        rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("pieces") - 1)))
        rows = rows.select("hub", "id", "c", "piece", F.least("piece", "other").alias("low"), F.greatest("piece", "other").alias("high"))
        across = durable(across_components(rows.join(facts, "id"), num, den), "bounded-pairs")
        label = joined(durable(exact_links(across, texts, n, num, den), "links"))
        forget(across)
    forget(own, open_, facts, texts, hub_rows, pairs, nodes)
    out = known.join(label.select(F.col("id").alias("rep"), "c"), "rep", "left")
    return out.select(F.col("id").alias("doc_id"), "n_shingles", F.coalesce("c", "rep").alias("component_id"))


def digest(docs: DataFrame, n: int = 3, num: int = 90, den: int = 100) -> DataFrame:
    return link_components(docs.select("doc_id", "text"), n, num, den)
