"""A training corpus from ``documents``: quality filter, line dedup, near-dedup, source mix, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written and read again as the next one's input;
all but the last keep the columns of ``documents``.
"""
from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from annocorr.llm import line_dedup, mixing, nbsvm, ngram_join, packing
from annocorr.llm.base import durable, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier scores 0.5 or more."""
    model = nbsvm.train(docs, table(spark, sf_dir, "labels"))
    return nbsvm.with_score(docs, model, "__quality").where(F.col("__quality") >= 0.5).select(*docs.columns)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that recur across documents stay once; ``n_chars`` follows the text."""
    cut = line_dedup.drop_repeated_lines(docs.select("doc_id", "text", F.struct(*docs.columns).alias("row")))
    n = F.when(F.col("_dropped") > 0, F.char_length("text").cast("long")).otherwise(F.col("row.n_chars"))
    new = {"text": F.col("text"), "n_chars": n}
    return cut.select(*[new.get(c, F.col("row").getField(c)).alias(c) for c in docs.columns])


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group that links by five-word shingles at 0.8 or more: that of the smallest id.

    Rows count for themselves: where an id is null or stands twice, row numbers (of a written step) take the ids' place.
    """
    ids = docs.agg(F.count(F.lit(1)).alias("rows"), F.count_distinct("doc_id").alias("ids")).first()
    if ids["rows"] == ids["ids"]:
        groups = durable(ngram_join.link_components(docs.select("doc_id", "text"), 5, 8, 10), "near-groups")
        # Ids are whole and single here, so what is not dropped stays; the dropped are the shorter list.
        return docs.join(ngram_join.few(groups.where("doc_id <> component_id").select("doc_id")), "doc_id", "left_anti").select(*docs.columns)
    rows = durable(docs.select(F.struct(*docs.columns).alias("row"), F.monotonically_increasing_id().alias("doc_id"), "text"), "near-rows")
    groups = durable(ngram_join.link_components(rows.select("doc_id", "text"), 5, 8, 10), "near-groups")
    return rows.join(ngram_join.few(groups.where("doc_id <> component_id").select("doc_id")), "doc_id", "left_anti").select("row.*")


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it."""
    taken = mixing.mix(docs.select("doc_id", "text", "source", F.struct(*docs.columns).alias("row"))).where("passes > 0")
    return taken.select(F.explode(F.array_repeat("row", F.col("passes"))).alias("row")).select("row.*")


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents with the bin that each goes to."""
    return packing.pack_documents(docs)


STAGES = [("quality", quality), ("line_dedup", lines), ("near_dedup", near_duplicates), ("mix", mix), ("pack", pack)]

#: SQL cannot say the fitted classifier nor the packing; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = durable(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
