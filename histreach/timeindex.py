"""Questions that the time index answers without a traversal."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions import lifespan
from .model import within
from .storage import Layout


def points(lay: Layout, lo: int, hi: int, of: DataFrame | None = None) -> DataFrame:
    """(node, t) within lo..hi, of all nodes or of those in of(node); with partitions by point only those are read."""
    index = lay["index"] if of is None else lay["index"].join(of, "node", "left_semi")
    if lay.kind == "words":
        words = index.where(F.col("w").between(lo // 64, hi // 64))
        return lifespan.from_words(words, ["node"]).where(F.col("t").between(lo, hi))
    return within(index, lo, hi).select("node", "t")


def active_nodes(lay: Layout, lo: int, hi: int, mode: str = "any") -> DataFrame:
    """Nodes alive at some point ('any') or at every point ('all')."""
    alive = points(lay, lo, hi)
    if mode == "any":
        return alive.select("node").distinct()
    return alive.groupBy("node").agg(F.count("*").alias("n")).where(F.col("n") == hi - lo + 1).select("node")


def lifetimes(lay: Layout, lo: int, hi: int) -> DataFrame:
    """node, n_points and longest_run within lo..hi."""
    runs = lifespan.points_to_intervals(points(lay, lo, hi), ["node"])
    size = (F.col("hi") - F.col("lo") + 1).cast("int")
    return runs.groupBy("node").agg(F.sum(size).cast("int").alias("n_points"), F.max(size).alias("longest_run"))


def present(lay: Layout, asked: DataFrame) -> DataFrame:
    """(node, t) -> whether the node was alive then."""
    alive = lifespan.from_words(lay["index"], ["node"]) if lay.kind == "words" else lay["index"].select("node", "t")
    return asked.join(alive.withColumn("alive", F.lit(True)), ["node", "t"], "left").withColumn("alive", F.coalesce("alive", F.lit(False)))
