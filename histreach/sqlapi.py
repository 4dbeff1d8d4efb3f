"""Functions for SQL users."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


class _Points:
    def eval(self, label: str) -> Iterator[tuple[int]]:
        for x in (label or "").split(","):
            if x:
                yield (int(x),)


class _Intervals:
    def eval(self, label: str) -> Iterator[tuple[int, int]]:
        points = sorted({int(x) for x in (label or "").split(",") if x})
        lo = None
        for p, after in zip(points, [*points[1:], None]):
            lo = p if lo is None else lo
            if after != p + 1:
                yield lo, p
                lo = None


def register(spark: SparkSession) -> None:
    """Table functions lifespan_points and lifespan_intervals; scalar label_has, points_in and word_of."""
    spark.udtf.register("lifespan_points", udtf(_Points, returnType="t int"))
    spark.udtf.register("lifespan_intervals", udtf(_Intervals, returnType="lo int, hi int"))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION label_has(label STRING, t INT) RETURNS BOOLEAN RETURN array_contains(split(label, ','), cast(t AS STRING))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION word_of(t INT) RETURNS INT RETURN cast(floor(t / 64) AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION points_in(bits BIGINT, mask BIGINT) RETURNS INT RETURN bit_count(bits & mask)")
