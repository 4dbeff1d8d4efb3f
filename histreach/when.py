"""When were two nodes connected: first, for the longest unbroken stretch, and at which points at all?"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import historical, planner, reach
from .iterate import cut
from .storage import Layout


def first(lay: Layout, queries: DataFrame, wave: str | int = "hop", **how) -> DataFrame:
    """(qid, t), null where never. No point is searched that is later than one already met."""
    found = reach.times(lay, queries, wave, "first", **how)
    return queries.select("qid").join(historical.first(found, ["qid"]), "qid", "left").select("qid", "t")


def longest_run(lay: Layout, queries: DataFrame, wave: str | int = "hop", **how) -> DataFrame:
    """(qid, lo, hi, len), nulls where never; the earliest of equal stretches.

    A query ends when the points that are open could neither lengthen its best run nor give an equal one earlier.
    """
    found = reach.times(lay, queries, wave, "longest_run", **how)
    return queries.select("qid").join(historical.longest_run(found, ["qid"]), "qid", "left").select("qid", "lo", "hi", "len")


def all_times(lay: Layout, queries: DataFrame, wave: str | int = "hop", **how) -> DataFrame:
    """(qid, t): every point; no row for a query that never holds."""
    return reach.times(lay, queries, wave, "all_times", **how)


def total(lay: Layout, queries: DataFrame, **how) -> DataFrame:
    """(qid, n_points), 0 where never."""
    n = historical.total(cut(all_times(lay, queries, **how)), ["qid"])
    return queries.select("qid").join(n, "qid", "left").select("qid", F.coalesce("n_points", F.lit(0)).alias("n_points"))
