"""Time axes: from instants, or from counts of operations, to consecutive integers."""

from __future__ import annotations

from dataclasses import dataclass
from datetime import date

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Days of the fixed-length units; a month and a year follow the calendar.
_DAYS = {"day": 1, "week": 7}


@dataclass(frozen=True)
class TimeAxis:
    kind: str
    unit: str = ""
    origin: date = date(1995, 1, 1)
    every: int = 0

    @staticmethod
    def calendar(unit: str, origin: date = date(1995, 1, 1)) -> "TimeAxis":
        if unit not in {"hour", "day", "week", "month", "year"}:
            raise ValueError(f"no such unit: {unit}")
        return TimeAxis("calendar", unit, origin)

    @staticmethod
    def operational(every: int) -> "TimeAxis":
        """A new point after so many operations."""
        return TimeAxis("operational", every=every)

    def point(self, ts: Column) -> Column:
        """The point of an instant."""
        start = F.lit(self.origin.isoformat()).cast("timestamp_ntz")
        if self.unit == "hour":
            return F.timestamp_diff("HOUR", start, ts.cast("timestamp_ntz")).cast("int")
        if self.unit in _DAYS:
            return F.floor(F.datediff(ts, start) / _DAYS[self.unit]).cast("int")
        months = (F.year(ts) - self.origin.year) * 12 + F.month(ts) - self.origin.month
        return (months if self.unit == "month" else F.year(ts) - self.origin.year).cast("int")

    def assign(self, df: DataFrame, ts: str, tie: str | None = None) -> DataFrame:
        """df with t. Operational points rank rows by (ts, tie) in two passes: counts of ranges, then ranks within."""
        if self.kind == "calendar":
            return df.withColumn("t", self.point(F.col(ts)))
        order = [F.col(ts), *([F.col(tie)] if tie else [])]
        slot = F.date_trunc("hour", ts)  # a range of time that one task can hold
        counts = df.groupBy(slot.alias("_slot")).agg(F.count("*").alias("_n"))
        # one row a slot, not a row an operation: the running total stays small
        ahead = counts.select("_slot", (F.sum("_n").over(Window.orderBy("_slot").rowsBetween(Window.unboundedPreceding, 0)) - F.col("_n")).alias("_ahead"))
        ranked = df.withColumn("_slot", slot).withColumn("_k", F.row_number().over(Window.partitionBy("_slot").orderBy(*order)))
        return ranked.join(ahead, "_slot").withColumn("t", F.floor((F.col("_ahead") + F.col("_k") - 1) / self.every).cast("int")).drop("_slot", "_k", "_ahead")

    def rollup(self, unit: str) -> "TimeAxis":
        return TimeAxis.calendar(unit, self.origin)

    def coarser(self, unit: str) -> Column:
        """The coarser unit's point of a day point, as a column over t."""
        if self.unit != "day":
            raise ValueError("only days are rolled up")
        return self.rollup(unit).point(F.date_add(F.lit(self.origin), F.col("t")).cast("timestamp_ntz"))

    def label(self, df: DataFrame) -> DataFrame:
        """df with the dates between which its point t lies."""
        if self.unit in _DAYS:
            n = _DAYS[self.unit]
            return df.withColumn("start_ts", F.date_add(F.lit(self.origin), F.col("t") * n)).withColumn("end_ts", F.date_add(F.lit(self.origin), (F.col("t") + 1) * n))
        step = 1 if self.unit == "month" else 12
        return df.withColumn("start_ts", F.add_months(F.lit(self.origin), F.col("t") * step)).withColumn("end_ts", F.add_months(F.lit(self.origin), (F.col("t") + 1) * step))
