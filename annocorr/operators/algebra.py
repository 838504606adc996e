"""Annotated storage and query operators that carry annotations along."""
from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

EMPTY = "array<struct<col:string,ann:string>>"


def add_annotation(on: DataFrame, value: str | None = None, link: str | None = None, columns: list[str] | None = None, key: str = "tid", kind: str = "comment") -> DataFrame:
    """Attachments (tid, col, ann, kind) of one annotation to the rows of a query.

    Exactly one of ``value`` and ``link``. ``columns`` attaches to cells; a null ``tid`` (see ``annotate_column``)
    to a whole column; else to rows.
    """
    if (value is None) == (link is None):
        raise ValueError("give either value or link")
    cols = F.explode(F.array(*map(F.lit, columns))) if columns else F.lit(None).cast("string")
    return on.select(F.col(key).alias("tid")).distinct().select("tid", cols.alias("col")).withColumn("ann", F.lit(value if link is None else f"link:{link}")).withColumn("kind", F.lit(kind if link is None else "document"))


def annotate_column(spark, column: str, value: str, kind: str = "comment") -> DataFrame:
    return spark.createDataFrame([(None, column, value, kind)], "tid long, col string, ann string, kind string")


def view_annotations(att: DataFrame, tids: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """(kind, ann, n): the three sections (comments, documents, images) for chosen rows or cells."""
    rows = att.where(F.col("tid").isNotNull()).join(tids.select("tid"), "tid", "left_semi").unionByName(att.where(F.col("tid").isNull()))
    if columns:
        rows = rows.where(F.col("col").isNull() | F.col("col").isin(columns))
    return rows.groupBy("kind", "ann").agg(F.count(F.lit(1)).alias("n"))


def _union(column: str) -> Column:
    """Union of a group's annotations, sorted, each once."""
    return F.array_sort(F.array_distinct(F.flatten(F.collect_set(column)))).alias("anns")


class AnnotatedFrame:
    """A frame whose last column ``anns`` holds (column or null, annotation) pairs; each operator propagates it."""

    def __init__(self, df: DataFrame):
        self.df = df

    @classmethod
    def of(cls, relation: DataFrame, att: DataFrame, key: str = "tid") -> AnnotatedFrame:
        """Join the attachments (tid, ann[, col]) of each row; column-wide ones go to every row."""
        att = att if "col" in att.columns else att.withColumn("col", F.lit(None).cast("string"))
        per = att.where(F.col("tid").isNotNull()).groupBy("tid").agg(F.array_sort(F.collect_set(F.struct("col", "ann"))).alias("anns")).withColumnRenamed("tid", key)
        out = relation.join(per, key, "left").withColumn("anns", F.coalesce("anns", F.array().cast(EMPTY)))
        return cls(out.select(*relation.columns, "anns"))

    @property
    def columns(self) -> list[str]:
        return [c for c in self.df.columns if c != "anns"]

    def filter(self, cond) -> AnnotatedFrame:
        return AnnotatedFrame(self.df.where(cond))

    def select(self, *columns: str) -> AnnotatedFrame:
        """Cell annotations of dropped columns go, row annotations stay."""
        keep = F.filter("anns", lambda a: a["col"].isNull() | a["col"].isin(*columns))
        return AnnotatedFrame(self.df.select(*columns, keep.alias("anns")))

    def join(self, other: AnnotatedFrame, on, how: str = "inner") -> AnnotatedFrame:
        j = self.df.join(other.df.withColumnRenamed("anns", "_other"), on, how)
        both = F.array_sort(F.array_union(F.coalesce("anns", F.array().cast(EMPTY)), F.coalesce("_other", F.array().cast(EMPTY))))
        return AnnotatedFrame(j.withColumn("anns", both).drop("_other"))

    def group_by(self, *keys: str, **aggs: Column) -> AnnotatedFrame:
        """Aggregates plus the union of the group's annotations."""
        return AnnotatedFrame(self.df.groupBy(*keys).agg(*[c.alias(n) for n, c in aggs.items()], _union("anns")))

    def distinct(self) -> AnnotatedFrame:
        return AnnotatedFrame(self.df.groupBy(*self.columns).agg(_union("anns")))

    def union(self, other: AnnotatedFrame) -> AnnotatedFrame:
        """Set union: equal rows fall together, their annotations unite."""
        return AnnotatedFrame(self.df.unionByName(other.df)).distinct()

    def intersect(self, other: AnnotatedFrame) -> AnnotatedFrame:
        a, b = self.distinct(), other.distinct()
        return a.join(b, a.columns)

    def except_(self, other: AnnotatedFrame) -> AnnotatedFrame:
        return AnnotatedFrame(self.distinct().df.join(other.df.select(*self.columns).distinct(), self.columns, "left_anti"))

    def flat(self) -> DataFrame:
        """Rows with their annotations as one sorted string."""
        return self.df.withColumn("anns", F.array_join(F.array_sort(F.array_distinct(F.transform("anns", lambda a: a["ann"]))), "|"))


def metadata_as_data(relation: DataFrame, att: DataFrame, keys: list[str]) -> DataFrame:
    """The baseline: annotations kept as plain rows, joined and united by hand in the query."""
    j = relation.join(att, "tid", "left")
    return j.groupBy(*keys).agg(F.countDistinct("tid").alias("n"), F.array_join(F.array_sort(F.collect_set("ann")), "|").alias("anns"))


def summarize(att: DataFrame, how: str = "class", k: int = 3) -> DataFrame:
    """Many annotations of a tuple in short: counts by class, clusters of similar texts, or an extract.

    ``att`` (tid, text). class: (tid, class, n). cluster: (cluster, n, example). extract: (tid, extract), the first
    sentence of the longest text.
    """
    from .generalize import keyword_class

    if how == "class":
        return att.groupBy("tid", keyword_class(F.col("text")).alias("class")).agg(F.count(F.lit(1)).alias("n"))
    if how == "extract":
        longest = att.groupBy("tid").agg(F.max(F.struct(F.length("text").alias("l"), "text")).alias("x"))
        return longest.select("tid", F.regexp_extract("x.text", r"^[^.!?]*[.!?]?", 0).alias("extract"))
    from pyspark.ml import Pipeline
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import IDF, HashingTF, RegexTokenizer

    texts = att.select("text").distinct()
    steps = [RegexTokenizer(inputCol="text", outputCol="w", pattern=r"[^\p{L}]+"), HashingTF(inputCol="w", outputCol="tf", numFeatures=1024), IDF(inputCol="tf", outputCol="features"), KMeans(k=k, seed=1)]
    out = Pipeline(stages=steps).fit(texts).transform(texts)
    return out.groupBy(F.col("prediction").alias("cluster")).agg(F.count(F.lit(1)).alias("n"), F.min("text").alias("example"))
