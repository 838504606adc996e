"""Tables in, rules and recommendations out; durable steps between."""
from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows up to which a table is broadcast; beyond, joins shuffle.
BROADCAST_ROWS = 200_000
#: Bytes of files up to which the planner may decide by itself to broadcast what is read from them.
JUDGED_BYTES = 256 * 1024


def large(df: DataFrame) -> DataFrame:
    """Joins with it are sorted and merged, unless the other side is broadcast. The planner takes a table's size from its
    compressed files and one column's from its share of the row, and so broadcasts keys of many million rows."""
    return df.hint("merge")


def judged(df: DataFrame) -> DataFrame:
    """A table just read from files, left to the planner only if these are short."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return df if size <= JUDGED_BYTES else large(df)


def small(df: DataFrame, rows: int | None = None) -> DataFrame:
    """Broadcast a table whose row count has been checked; a longer one is never broadcast."""
    return F.broadcast(df) if (df.count() if rows is None else rows) <= BROADCAST_ROWS else large(df)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return judged(spark.read.parquet(f"{sf_dir}/{name}.parquet"))


def shared_dir(spark: SparkSession) -> str:
    """Folder that all executors share: ``spark.checkpoint.dir``. Unset, a temporary one of a single machine's Spark."""
    given = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if given:
        return given.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    chosen = getattr(spark.sparkContext, "_own_state_dir", None)
    if chosen is None:
        chosen = spark.sparkContext._own_state_dir = "file://" + tempfile.mkdtemp(prefix="state-")
    return chosen


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def durable(df: DataFrame, name: str) -> DataFrame:
    """Write a step and read it again; cuts lineage and survives lost executors."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    written = judged(df.sparkSession.read.schema(df.schema).parquet(path))
    written._is_step = True
    return written


def step(df: DataFrame, name: str) -> DataFrame:
    """``df`` itself if it is a written step as it was read again, else written."""
    return df if df.__dict__.get("_is_step") else durable(df, name)


def roundtrip(df: DataFrame, kind: str, **options) -> DataFrame:
    """Write as CSV or JSON and read back under the same schema."""
    path = fresh_path(df.sparkSession, kind)
    df.write.format(kind).options(**options).save(path)
    return df.sparkSession.read.format(kind).schema(df.schema).options(**options).load(path)


def partitioned(df: DataFrame, by: str, name: str) -> DataFrame:
    """Sink partitioned by a column, so that a reader of one value opens one folder."""
    path = fresh_path(df.sparkSession, name)
    df.write.partitionBy(by).parquet(path)
    return df.sparkSession.read.parquet(path)


def bucketed_by_annotation(df: DataFrame, buckets: int = 8) -> DataFrame:
    """The annotation index: attachments bucketed and sorted by ``ann``, so a lookup reads one bucket."""
    name = f"attachments_by_ann_{uuid.uuid4().hex}"
    df.write.bucketBy(buckets, "ann").sortBy("ann").option("path", fresh_path(df.sparkSession, name)).saveAsTable(name)
    return df.sparkSession.table(name)
