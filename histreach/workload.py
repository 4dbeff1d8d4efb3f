"""Query batches by arithmetic, the same in SQL, and batches with equally many true and false answers."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Per kind: graph, interval, and r as an expression over qid.
SETTINGS = {
    "at": ("copart_month", "24 + qid % 10", "24 + qid % 10", "1"),
    "every": ("cosupp_week", "100", "109", "1"),
    "some": ("copart_month", "24", "33", "1"),
    "at_least": ("cosupp_week", "100", "109", "2 + qid % 8"),
    "at_least_month": ("copart_month", "24", "33", "1 + qid % 4"),
    "first": ("copart_month", "24", "33", "1"),
    "longest_run": ("cosupp_week", "100", "139", "1"),
    "longest_run_month": ("copart_month", "20", "59", "1"),
    "longest_run_all": ("cosupp_week", "0", "343", "1"),
    "all_times": ("copart_month", "0", "79", "1"),
    "at_day": ("cosupp_day", "700 + qid % 10", "700 + qid % 10", "1"),
    "directed": ("trade_day", "700", "709", "1 + qid % 4"),
}


def queries(spark: SparkSession, nodes: int, kind: str, n: int = 500, shift: int = 0, base: int = 0) -> DataFrame:
    """n queries between nodes base .. base + nodes - 1; shift moves the interval."""
    _, lo, hi, r = SETTINGS[kind]
    q = spark.range(n).select(F.col("id").alias("qid"))
    q = q.select("qid", F.expr(f"{base}L + (qid * 7919 + 13) % {nodes}").alias("src"), F.expr(f"{base}L + (qid * 104729 + 7 + qid div {nodes}) % {nodes}").alias("dst"), F.expr(f"cast({lo} + {shift} as int)").alias("t_lo"), F.expr(f"cast({hi} + {shift} as int)").alias("t_hi"), F.expr(f"cast({r} as int)").alias("r"))
    return q.where("src <> dst")


def sql(nodes: str, kind: str, n: int = 500, base: int = 0) -> str:
    """The same batch for DuckDB; nodes is a number or a scalar query."""
    _, lo, hi, r = SETTINGS[kind]
    return f"q0 AS (SELECT i AS qid, {base} + (i * 7919 + 13) % {nodes} AS src, {base} + (i * 104729 + 7 + i // {nodes}) % {nodes} AS dst FROM range({n}) x(i)), q AS (SELECT qid, src, dst, {lo} AS t_lo, {hi} AS t_hi, {r} AS r FROM q0 WHERE src <> dst)"


def balanced(answers: DataFrame, per_class: int = 250) -> DataFrame:
    """Of (qid, reachable) the first per_class true and false ones by qid."""
    from pyspark.sql import Window

    place = F.row_number().over(Window.partitionBy("reachable").orderBy("qid"))
    return answers.withColumn("place", place).where(F.col("place") <= per_class).select("qid", "reachable")


def pool(spark: SparkSession, nodes: int, kind: str, shifts: Iterable[int], n: int = 500, base: int = 0) -> DataFrame:
    """Queries over several windows, numbered on; the pool from which balanced() picks."""
    out = None
    for k, s in enumerate(shifts):
        part = queries(spark, nodes, kind, n, s, base).withColumn("qid", F.col("qid") + k * n)
        out = part if out is None else out.union(part)
    return out


def pool_sql(nodes: str, kind: str, shifts: Iterable[int], n: int = 500, base: int = 0) -> str:
    """The same pool for DuckDB, as q."""
    _, lo, hi, r = SETTINGS[kind]
    moves = ", ".join(f"({k}, {s})" for k, s in enumerate(shifts))
    return f"q0 AS (SELECT i, k, s, {base} + (i * 7919 + 13) % {nodes} AS src, {base} + (i * 104729 + 7 + i // {nodes}) % {nodes} AS dst FROM range({n}) x(i), (VALUES {moves}) m(k, s)), q AS (SELECT qid + k * {n} AS qid, src, dst, CAST({lo} + s AS INTEGER) AS t_lo, CAST({hi} + s AS INTEGER) AS t_hi, {r} AS r FROM (SELECT i AS qid, k, s, src, dst FROM q0) WHERE src <> dst)"
