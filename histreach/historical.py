"""Combining per-point results over time, for any relation of (keys, t)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions import lifespan


def lift(found: DataFrame, queries: DataFrame, combine: str = "any") -> DataFrame:
    """(qid, t) at which something held -> (qid, reachable): at all points, at any, or at least r of the interval."""
    n = found.groupBy("qid").agg(F.countDistinct("t").alias("n"))
    rows = queries.join(n, "qid", "left").withColumn("n", F.coalesce("n", F.lit(0)))
    holds = {"all": F.col("n") == F.col("t_hi") - F.col("t_lo") + 1, "any": F.col("n") > 0}
    if combine == "at_least":
        return rows.select("qid", (F.col("n") >= F.col("r")).alias("reachable"))
    return rows.select("qid", holds[combine].alias("reachable"))


def first(rows: DataFrame, keys: list[str]) -> DataFrame:
    return rows.groupBy(*keys).agg(F.min("t").alias("t"))


def longest_run(rows: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, lo, hi, len): the longest unbroken stretch, the earliest of equal ones; a run open at the end counts."""
    runs = lifespan.points_to_intervals(rows, keys).withColumn("len", (F.col("hi") - F.col("lo") + 1).cast("int"))
    best = runs.groupBy(*keys).agg(F.max_by(F.struct("lo", "hi", "len"), F.struct("len", -F.col("lo"))).alias("_best"))
    return best.select(*keys, "_best.lo", "_best.hi", "_best.len")


def total(rows: DataFrame, keys: list[str]) -> DataFrame:
    return rows.groupBy(*keys).agg(F.countDistinct("t").cast("int").alias("n_points"))


def topk(rows: DataFrame, keys: list[str], k: int, mode: str = "total", ties: str = "stable") -> DataFrame:
    """(rank, keys, value): the k keys that held longest, continuously or in total.

    ties: 'stable' by the keys' order, 'all' keeps every key as good as the k-th.
    """
    if mode == "continuous":
        value = longest_run(rows, keys).select(*keys, F.col("len").alias("value"))
    else:
        value = total(rows, keys).withColumnRenamed("n_points", "value")
    return ranked(value, keys, k, ties)


def ranked(value: DataFrame, keys: list[str], k: int, ties: str = "stable") -> DataFrame:
    """The k best rows with their rank; with ties='all' also those as good as the k-th, which share its rank.

    Rows that rank ahead are at most k - 1 and come from a bounded sort; nothing ranks all rows in one task.
    """
    best = value.orderBy(F.desc("value"), *keys).limit(k)
    if ties != "all":  # at most k rows reach the window
        return best.withColumn("rank", F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(F.desc("value"), *keys)).cast("int")).select("rank", *keys, "value")
    best = best.withColumn("rank", F.rank().over(Window.partitionBy(F.lit(0)).orderBy(F.desc("value"))).cast("int"))
    levels = best.groupBy("value").agg(F.min("rank").alias("rank"))  # at most k values
    return value.join(F.broadcast(levels), "value").select("rank", *keys, "value")
