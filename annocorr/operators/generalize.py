"""Classes of annotations: hierarchy, classifier trained by verification rounds, generalized attachments and mining."""
from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.fixtures import CLASSES, OTHERS
from . import mining as m

ROOT = "Annotation"


def hierarchy(spark: SparkSession, classes: list[str] | None = None, groups: dict[str, str] | None = None, labels: DataFrame | None = None) -> DataFrame:
    """(node, parent). One level by default; ``groups`` puts classes under a middle level. Others is always there.
    ``labels`` (ann, class) puts the annotations themselves under their classes."""
    names = classes or [*CLASSES, OTHERS]
    groups = groups or {}
    rows = [(c, groups.get(c, ROOT)) for c in names] + [(g, ROOT) for g in sorted(set(groups.values()))] + [(ROOT, None)]
    tree = spark.createDataFrame(rows, "node string, parent string")
    return tree if labels is None else tree.unionByName(labels.select(F.col("ann").alias("node"), F.col("class").alias("parent")))


def closure(tree: DataFrame, depth: int = 16) -> DataFrame:
    """(node, ancestor, distance), by joining the tree with itself until no node has a further ancestor."""
    step = tree.where("parent IS NOT NULL").select("node", F.col("parent").alias("ancestor"), F.lit(1).alias("distance"))
    found, edge = step, tree.where("parent IS NOT NULL").select(F.col("node").alias("ancestor"), F.col("parent").alias("up"))
    for d in range(2, depth + 1):
        step = step.join(edge, "ancestor").select("node", F.col("up").alias("ancestor"), F.lit(d).alias("distance"))
        if step.isEmpty():
            return found
        found = found.unionByName(step)
    raise ValueError("the hierarchy is deeper than allowed or has a cycle")


def keyword_class(text: Column) -> Column:
    """Class of the first keyword group found; else Others. The deterministic baseline."""
    out = F.lit(OTHERS)
    for name, (_, _, words) in reversed(CLASSES.items()):
        out = F.when(F.lower(text).rlike("|".join(words)), name).otherwise(out)
    return out


def synthetic_training(spark: SparkSession, per_class: int = 5, records: DataFrame | None = None) -> DataFrame:
    """(text, label, origin): made-up texts around the keywords of each class, about records 1 to ``per_class`` or the given
    ``records`` (record)."""
    words = spark.createDataFrame([(c, w) for c, (_, _, ws) in CLASSES.items() for w in ws], "label string, word string")
    n = words.withColumn("record", F.explode(F.sequence(F.lit(1), F.lit(per_class)))) if records is None else records.select("record").crossJoin(F.broadcast(words))
    return n.select(F.concat(F.col("word"), F.lit(" record "), F.col("record").cast("string")).alias("text"), "label", F.lit("synthetic").alias("origin"))


def by_hash(df: DataFrame, seed: int, key: str = "text") -> Column:
    return F.xxhash64(F.lit(seed), key)


def seed_sample(anns: DataFrame, alpha: int, seed: int = 1) -> DataFrame:
    """``alpha`` annotations in hash order: the same ones whatever the layout."""
    return anns.orderBy(by_hash(anns, seed), "text").limit(alpha)


class Classifier:
    """Text classifier over hashed word counts: naive Bayes, logistic regression or the keyword rules."""

    def __init__(self, algo: str = "nb", features: int = 4096):
        self.algo, self.features, self.model = algo, features, None

    def fit(self, train: DataFrame) -> Classifier:
        if self.algo == "keyword":
            return self
        from pyspark.ml import Pipeline
        from pyspark.ml.classification import LogisticRegression, NaiveBayes
        from pyspark.ml.feature import IDF, HashingTF, IndexToString, RegexTokenizer, StringIndexer

        index = StringIndexer(inputCol="label", outputCol="y", stringOrderType="alphabetAsc").fit(train)
        est = NaiveBayes(labelCol="y", featuresCol="f") if self.algo == "nb" else LogisticRegression(labelCol="y", featuresCol="f", maxIter=40, regParam=0.01)
        stages = [RegexTokenizer(inputCol="text", outputCol="w", pattern=r"[^\p{L}?]+"), HashingTF(inputCol="w", outputCol="tf", numFeatures=self.features), IDF(inputCol="tf", outputCol="f"), index, est, IndexToString(inputCol="prediction", outputCol="predicted", labels=index.labels)]
        self.model = Pipeline(stages=stages).fit(train)
        return self

    def apply(self, anns: DataFrame) -> DataFrame:
        """``anns`` plus ``predicted``."""
        if self.algo == "keyword":
            return anns.withColumn("predicted", keyword_class(F.col("text")))
        # The indexer passes rows without a known label when applying.
        self.model.stages[3].setHandleInvalid("keep")
        out = self.model.transform(anns.withColumn("label", F.lit(None).cast("string")))
        return out.select(*anns.columns, "predicted")


def refine(anns: DataFrame, alpha: int = 50, beta: int = 5, target: float = 0.95, max_iter: int = 4, algo: str = "nb") -> tuple[Classifier, DataFrame]:
    """Label, classify a slice, verify, relabel the wrong ones, refit, until the target accuracy.

    ``anns`` (text, true_class): the second column plays the verifier. Returns the model and
    (iteration, n_verified, n_correct, accuracy).
    """
    spark = anns.sparkSession
    anns = anns.distinct().cache()
    manual = seed_sample(anns, alpha).select("text", F.col("true_class").alias("label"), F.lit("manual").alias("origin"))
    others = spark.createDataFrame([(f"note {i}", OTHERS, "synthetic") for i in range(5)], "text string, label string, origin string")
    train = manual.unionByName(synthetic_training(spark)).unionByName(others)
    trace, model = [], Classifier(algo).fit(train)
    for i in range(1, max_iter + 1):
        share = F.pmod(by_hash(anns, 2), F.lit(100))
        part = anns.where((share >= (i - 1) * beta) & (share < i * beta)).join(manual.select("text"), "text", "left_anti")
        checked = model.apply(part).select("text", "true_class", "predicted").cache()
        n, right = checked.count(), checked.where("predicted = true_class").count()
        trace.append((i, n, right, right / n if n else 1.0))
        wrong = checked.where("predicted <> true_class").select("text", F.col("true_class").alias("label"), F.lit("manual").alias("origin"))
        train = train.unionByName(wrong)
        model = Classifier(algo).fit(train)
        if trace[-1][3] >= target and i > 1:
            break
    return model, spark.createDataFrame(trace, "iteration int, n_verified long, n_correct long, accuracy double")


def generalized_attachments(att: DataFrame, labels: DataFrame) -> DataFrame:
    """Attachments plus class labels: (ann, class) without Others, at most one label of a class on a tuple."""
    lab = att.join(labels.where(F.col("class") != OTHERS), "ann").select("tid", F.concat(F.lit("class:"), "class").alias("ann"))
    return att.select("tid", "ann").unionByName(lab).distinct()


def related_pairs(labels: DataFrame, tree: DataFrame | None = None) -> DataFrame:
    """(x, y) in both orders: an annotation and its class, a class and its ancestors."""
    own = labels.where(F.col("class") != OTHERS).select(F.col("ann").alias("x"), F.concat(F.lit("class:"), "class").alias("y"))
    if tree is not None:
        up = closure(tree).select(F.col("node").alias("class"), "ancestor")
        far = labels.join(up, "class").select(F.col("ann").alias("x"), F.concat(F.lit("class:"), "ancestor").alias("y"))
        mid = up.select(F.concat(F.lit("class:"), "class").alias("x"), F.concat(F.lit("class:"), "ancestor").alias("y"))
        own = own.unionByName(far).unionByName(mid)
    return own.unionByName(own.select(F.col("y").alias("x"), F.col("x").alias("y"))).distinct()


def multilevel_attachments(att: DataFrame, labels: DataFrame, tree: DataFrame) -> DataFrame:
    """Attachments plus the labels of every level but the root and Others."""
    up = closure(tree).where((F.col("ancestor") != ROOT) & (F.col("node") != OTHERS)).select(F.col("node").alias("class"), F.col("ancestor").alias("up"))
    wide = labels.unionByName(labels.join(up, "class").select("ann", F.col("up").alias("class")))
    return generalized_attachments(att, wide)


def mine_generalized(txn: DataFrame, att: DataFrame, labels: DataFrame, tree: DataFrame | None = None, **limits) -> DataFrame:
    """Rules over raw annotations or classes; no rule holds an annotation together with its own class."""
    wide = generalized_attachments(att, labels) if tree is None else multilevel_attachments(att, labels, tree)
    return m.mine_rules(txn, wide, related=related_pairs(labels, tree), **limits)
