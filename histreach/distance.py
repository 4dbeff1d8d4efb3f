"""Shortest-path lengths at each snapshot, and their combinations over time."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import historical, planner, traverse
from .iterate import cut
from .storage import Layout, prepared


def per_time(lay: Layout, queries: DataFrame, max_hops: int | None = None) -> DataFrame:
    """(qid, t, dist) where a path exists; the hop at which a traversal first meets the target."""
    lay = prepared(lay, *planner.span(queries))
    asked = planner.candidates(lay, queries)
    targets = queries.select("qid", F.col("dst").alias("node"))
    seen = traverse.typed(lay, asked.select("qid", "t", F.col("src").alias("node")), max_hops, targets)
    return cut(seen.join(targets, ["qid", "node"], "left_semi").groupBy("qid", "t").agg(F.min("hop").cast("int").alias("dist")))


def mean(lay: Layout, queries: DataFrame, skip_unreachable: bool = False) -> DataFrame:
    """(qid, dist): over all snapshots of the interval; null if some has no path, unless those are skipped."""
    d = per_time(lay, queries).groupBy("qid").agg(F.avg("dist").alias("a"), F.count("*").alias("n"))
    whole = F.col("n") == F.col("t_hi") - F.col("t_lo") + 1
    return queries.join(d, "qid", "left").select("qid", (F.col("a") if skip_unreachable else F.when(whole, F.col("a"))).alias("dist"))


def minimum(lay: Layout, queries: DataFrame) -> DataFrame:
    d = per_time(lay, queries).groupBy("qid").agg(F.min("dist").alias("dist"))
    return queries.select("qid").join(d, "qid", "left").select("qid", "dist")


def at_least(lay: Layout, queries: DataFrame) -> DataFrame:
    """The least distance that holds in r snapshots or more: the r-th smallest."""
    d = per_time(lay, queries).withColumn("k", F.row_number().over(Window.partitionBy("qid").orderBy("dist", "t")))
    return queries.select("qid", "r").join(d, "qid", "left").where("k is null or k = r").select("qid", "dist").union(queries.select("qid", F.lit(None).cast("int"))).groupBy("qid").agg(F.min("dist").alias("dist"))


def when(lay: Layout, queries: DataFrame, op: str, value: int, agg: str = "first") -> DataFrame:
    """When was the distance equal to, below or above a value: first, longest, or all points."""
    test = {"=": F.col("dist") == value, "<": F.col("dist") < value, "<=": F.col("dist") <= value, ">": F.col("dist") > value, ">=": F.col("dist") >= value}[op]
    rows = per_time(lay, queries).where(test).select("qid", "t")
    return {"first": lambda: historical.first(rows, ["qid"]), "longest": lambda: historical.longest_run(rows, ["qid"]), "total": lambda: rows}[agg]()
