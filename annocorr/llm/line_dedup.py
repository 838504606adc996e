"""Line dedup: lines that recur in many documents stay only in the document of the largest id.

A line's key is the line without ``[\\x20\\x09-\\x0D]`` at both ends, A-Z lower-cased. Keys of ``min_chars`` code
points or more in ``min_docs`` documents or more are dropped from every document but the largest id that holds them.
Only hashed keys (128 bits) move between tasks for counting, one per document and key, combined before the shuffle;
only lines of repeated keys are joined, so a line that half the corpus holds is a pre-summed count and one join key that
adaptive execution may split. The lists of keys and of lost positions are broadcast where they have been counted to be
short (``base.BROADCAST_LONGS``); beyond, lines and texts are shuffled once.

Defined cases: each row is one document, also when ids repeat (then every row of the largest id keeps the line); a
null id ranks below all others; null or empty text is one empty line, and comes back as it was; extra columns come back
as given, but for any named ``_lines`` or ``_dropped``, which the results replace.
"""
from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .base import ascii_lower, durable, few

_STRIP = "".join(map(chr, (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)))


def lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def key_of(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(_STRIP)))


def _hash(key: Column) -> Column:
    return F.struct(F.xxhash64(F.lit(1), key).alias("a"), F.xxhash64(F.lit(2), key).alias("b"))


def repeated_keys(docs: DataFrame, min_chars: int, min_docs: int) -> DataFrame:
    """(a, b, keeper): hash of each key over the threshold and the largest id that holds it."""
    keys = F.array_distinct(F.filter(F.transform(lines_of(F.col("text")), key_of), lambda k: F.char_length(k) >= min_chars))
    return (
        docs.select(F.coalesce("doc_id", F.lit(-(2**63))).alias("_d"), F.explode(F.transform(keys, _hash)).alias("h"))
        .groupBy(F.col("h.a").alias("a"), F.col("h.b").alias("b"))
        .agg(F.count(F.lit(1)).alias("_n"), F.max("_d").alias("keeper"))
        .where(F.col("_n") >= min_docs)
        .select("a", "b", "keeper")
    )


def drop_repeated_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """``docs`` with ``text`` cut, plus ``_lines`` (before) and ``_dropped``."""
    hot = durable(repeated_keys(docs, min_chars, min_docs), "line-keys")
    # Position and hash of long lines. The same id and text always get the same fate, so they identify a row here.
    doc = [F.coalesce("doc_id", F.lit(-(2**63))).alias("_d"), F.xxhash64(F.lit(3), "text").alias("_t")]
    long_lines = F.filter(
        F.transform(lines_of(F.col("text")), lambda x, i: F.struct(i.alias("i"), key_of(x).alias("k"))), lambda s: F.char_length(s["k"]) >= min_chars
    )
    at = docs.select(*doc, F.explode(F.transform(long_lines, lambda s: F.struct(s["i"].alias("i"), _hash(s["k"]).alias("h")))).alias("l"))
    lost = (
        at.select("_d", "_t", F.col("l.i").alias("i"), F.col("l.h.a").alias("a"), F.col("l.h.b").alias("b"))
        .join(few(hot, F.lit(3)), ["a", "b"])
        .where(F.col("_d") != F.col("keeper"))
        .groupBy("_d", "_t")
        .agg(F.collect_set("i").alias("_lost"))
    )
    lost = durable(lost, "line-losses")
    given = [c for c in docs.columns if c.lower() not in ("_lines", "_dropped")]
    marked = docs.select(F.struct(*given).alias("row"), *doc).join(few(lost, 2 + F.size("_lost")), ["_d", "_t"], "left")
    text, gone = F.col("row.text"), F.coalesce("_lost", F.array().cast("array<int>"))
    lines = lines_of(text)
    # Positions that stay, by one pass over each list.
    stay = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), gone)
    cut = F.when(F.size(gone) > 0, F.array_join(F.transform(stay, lambda i: F.get(lines, i)), "\n")).otherwise(text)
    return marked.select(
        *[cut.alias(c) if c.lower() == "text" else F.col("row").getField(c).alias(c) for c in given], F.size(lines).cast("long").alias("_lines"), F.size(gone).cast("long").alias("_dropped")
    )


def digest(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    cut = drop_repeated_lines(docs.select("doc_id", "text"), min_chars, min_docs)
    return cut.select(
        "doc_id", F.col("_lines").alias("n_lines"), F.col("_dropped").alias("n_dropped"),
        F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("kept_sha256"),
    )
