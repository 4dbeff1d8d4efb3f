"""Small graph patterns over time: when each occurred, and which lasted longest."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import historical
from .model import within
from .storage import Layout


def bindings(lay: Layout, motif: str, lo: int, hi: int) -> tuple[DataFrame, list[str]]:
    """(t, nodes) of each occurrence, each once: edge, wedge, triangle, or star-k by its centre."""
    g = lay.graph
    g.check(lo, hi)
    e = within(g.edges, lo, hi).select("t", "src", "dst")
    one = within(g.one_way(), lo, hi)
    if motif == "edge":
        return one.select("t", F.col("src").alias("a"), F.col("dst").alias("b")), ["a", "b"]
    if motif == "wedge":
        x = e.toDF("t", "b", "a")
        y = e.toDF("t", "b", "c")
        return x.join(y, ["t", "b"]).where("a < c").select("t", "a", "b", "c"), ["a", "b", "c"]
    if motif == "triangle":
        if g.directed:
            x, y, z = (e.select("t", F.col("src").alias(p), F.col("dst").alias(q)) for p, q in ("ab", "bc", "ca"))
            return x.join(y, ["t", "b"]).join(z, ["t", "c", "a"]).where("a < b and a < c").select("t", "a", "b", "c"), ["a", "b", "c"]
        x, y, z = (one.select("t", F.col("src").alias(p), F.col("dst").alias(q)) for p, q in ("ab", "bc", "ac"))
        return x.join(y, ["t", "b"]).join(z, ["t", "a", "c"]).select("t", "a", "b", "c"), ["a", "b", "c"]
    if motif.startswith("star-"):
        k = int(motif.removeprefix("star-"))
        return e.groupBy("t", F.col("src").alias("a")).agg(F.count("*").alias("n")).where(F.col("n") >= k).select("t", "a"), ["a"]
    raise ValueError(f"no such pattern: {motif}")


def when(lay: Layout, motif: str, lo: int, hi: int, agg: str = "first") -> DataFrame:
    """Of each occurrence: its first point, its longest stretch, or the number of points."""
    rows, keys = bindings(lay, motif, lo, hi)
    return {"first": historical.first, "longest": historical.longest_run, "total": historical.total}[agg](rows, keys)


def topk(lay: Layout, motif: str, lo: int, hi: int, k: int, mode: str = "total") -> DataFrame:
    rows, keys = bindings(lay, motif, lo, hi)
    return historical.topk(rows, keys, k, mode)
