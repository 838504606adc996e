"""What joins broadcast: counted tables, never one that its compressed files make look short."""
from pyspark.sql import functions as F

from annocorr.operators import maintenance as mt
from annocorr.sources import io


def broadcasts(df) -> bool:
    return "BroadcastExchange" in df._jdf.queryExecution().executedPlan().toString()


def test_keys_of_long_tables_are_not_broadcast(spark, tmp_path):
    rows = spark.range(io.BROADCAST_ROWS + 1).select(F.col("id").alias("tid"), F.lit("same").alias("a"), F.lit("same").alias("ann"))
    rows.write.parquet(str(tmp_path / "orders.parquet"))
    few = spark.range(10).withColumnRenamed("id", "tid")
    step = io.durable(rows, "long")
    state = mt.State(step, step, 0, few, few, few, few, step)
    grown = mt.appended(state, att=few.select("tid", F.lit("same").alias("a"), F.lit("new").alias("ann")))["att"]
    for long in (step, io.table(spark, str(tmp_path), "orders"), grown):
        assert not broadcasts(few.join(long.select("tid"), "tid", "left_semi"))
        assert not broadcasts(few.join(long.where("a = 'same'").groupBy("tid").count(), "tid", "left"))
    assert not broadcasts(few.join(io.small(rows.select("tid")), "tid", "left_semi"))
    assert broadcasts(step.join(io.small(few), "tid", "left_semi"))
    assert few.join(step.select("tid"), "tid", "left_semi").count() == 10
