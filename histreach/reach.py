"""Were two nodes connected at a point, at every, at some, or at least r points of an interval?

Each takes a layout and a batch of queries and gives (qid, reachable), one row a query. wave: 'hop' lets all points go
together; a number lets so many points go at a time, in order. Either way queries whose answer is settled are dropped,
after each hop or after each stretch; rules=False keeps them, to measure what the rules save. 'snapshot' makes all hops of a
point in one task: far fewer jobs, but no point knows of the others, so only the search that met its own end stops.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import planner
from .historical import lift
from .storage import Layout


def times(lay: Layout, queries: DataFrame, wave: str | int, kind: str, rules: bool = True, **how) -> DataFrame:
    """(qid, t) of points with a path, as many as the answer of this kind needs."""
    if wave in {"hop", "snapshot"}:
        return planner.reach_times(lay, queries, kind=kind if rules else None, by_snapshot=wave == "snapshot", **how)
    return planner.in_waves(lay, queries, int(wave), kind if rules else None, **how)


def at(lay: Layout, queries: DataFrame, **how) -> DataFrame:
    """At the one point t_lo."""
    return some(lay, queries.withColumn("t_hi", F.col("t_lo")), **how)


def every(lay: Layout, queries: DataFrame, wave: str | int = "hop", **how) -> DataFrame:
    """Stops at the first point without a path; none is searched if the index lacks an end at some point."""
    return lift(times(lay, queries, wave, "every", **how), queries, "all")


def some(lay: Layout, queries: DataFrame, wave: str | int = "hop", **how) -> DataFrame:
    """Stops at the first point with a path."""
    return lift(times(lay, queries, wave, "some", **how), queries, "any")


def at_least(lay: Layout, queries: DataFrame, wave: str | int = "hop", **how) -> DataFrame:
    """queries.r points or more; r of 0 or less holds always. Stops when r is met or out of reach."""
    open_ = queries.where((F.col("r") > 0) & (F.col("r") <= F.col("t_hi") - F.col("t_lo") + 1))
    return lift(times(lay, open_, wave, "at_least", **how), queries, "at_least")
