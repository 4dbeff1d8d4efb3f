"""Joins over time: lifespans that overlap query intervals, and the state at an instant from a log of operations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def interval_overlap(spans: DataFrame, asked: DataFrame, bucket: int = 16) -> DataFrame:
    """spans(.., lo, hi) joined with asked(.., t_lo, t_hi) where the closed intervals meet.

    Both sides are dealt to stretches of time, so the join has an equal key; each meeting pair comes out once, at the
    stretch in which the later of both begins.
    """
    cut = lambda lo, hi: F.explode(F.sequence(F.expr(f"{lo} div {bucket}"), F.expr(f"{hi} div {bucket}")))
    left, right = spans.withColumn("_b", cut("lo", "hi")), asked.withColumn("_b", cut("t_lo", "t_hi"))
    return left.join(right, "_b").where(f"lo <= t_hi and hi >= t_lo and _b = greatest(lo, t_lo) div {bucket}").drop("_b")


def state_at(ops: DataFrame, asked: DataFrame, keys: list[str], op: str = "op") -> DataFrame:
    """asked(keys, at) with the last operation of ops(keys, t, op) at or before it, null where there is none.

    One pass over both, sorted by key and time; the last operation is carried forward.
    """
    log = ops.groupBy(*keys, "t").agg(F.max(op).alias("_op")).select(*keys, F.col("t").alias("_t"), "_op", F.lit(0).alias("_q"))
    want = asked.select(*keys, F.col("at").alias("_t"), F.lit(None).cast("string").alias("_op"), F.lit(1).alias("_q")).distinct()
    order = Window.partitionBy(*keys).orderBy("_t", "_q").rowsBetween(Window.unboundedPreceding, 0)
    return log.unionByName(want).withColumn("_op", F.last("_op", True).over(order)).where("_q = 1").select(*keys, F.col("_t").alias("at"), F.col("_op").alias("state"))
