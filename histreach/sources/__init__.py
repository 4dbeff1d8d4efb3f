"""Readers of the given tables and of users' histories, and the evolving graphs that the tables hold."""

from __future__ import annotations

from datetime import date

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import FOLDER, STRETCH, EvolvingGraph, both_ways
from ..timeaxis import TimeAxis

DAYS, WEEKS, MONTHS = 2404, 343, 79  # last points of the orders' history
ORIGIN, EVENTS_ORIGIN = date(1995, 1, 1), date(2024, 1, 1)


def load(spark: SparkSession, sf_dir: str, *tables: str) -> list[DataFrame]:
    return [spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in tables]


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", operations: bool = False, **options) -> DataFrame:
    """An edge list (t, src, dst) or a log of operations (t, op, src, dst), by a declared schema.

    A text format's unreadable rows come with the row in _corrupt and nulls elsewhere.
    """
    fields = [("t", T.IntegerType()), *([("op", T.StringType())] if operations else []), ("src", T.LongType()), ("dst", T.LongType())]
    schema = T.StructType([T.StructField(n, k) for n, k in fields])
    if fmt in {"csv", "json"}:
        schema = schema.add("_corrupt", T.StringType())
        options = {"mode": "PERMISSIVE", "columnNameOfCorruptRecord": "_corrupt", **options}
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def write_by_point(df: DataFrame, path: str, mode: str = "overwrite", stretch: bool = False, folders: int | None = None, once: bool = True, mirrored: bool = False) -> None:
    """One folder for each point; with dynamic overwrite a point's rows are replaced, others stay.

    stretch: one folder for some points in a row, sorted by point, where points are many and small. folders: how many there
    will be; if these are too few to occupy the session, several tasks share a folder, each with points of its own.
    once: no row is given twice; else repeated ones go where their point lies. mirrored: edges go both ways.
    """
    columns = df.columns
    if stretch:
        df = df.withColumn(FOLDER, F.expr(f"t div {STRETCH}").cast("int"))
    key = FOLDER if stretch else "t"
    tasks = 4 * df.sparkSession.sparkContext.defaultParallelism
    share = min(STRETCH, -(-tasks // folders)) if stretch and folders else 1
    df = df.withColumn("_share", F.pmod("t", F.lit(share)))
    dealt = df.repartition(key) if share == 1 else df.repartition(tasks, key, "_share")
    dealt = (dealt if once else dealt.distinct()).drop("_share")
    dealt = both_ways(dealt) if mirrored else dealt
    dealt.sortWithinPartitions("t", columns[0]).write.mode(mode).option("partitionOverwriteMode", "dynamic").partitionBy(key).parquet(path)


def write_bucketed(df: DataFrame, table: str, keys: list[str], buckets: int, partition: str | None = None) -> None:
    """A table whose rows of one key are together, so that a hop moves the frontier only."""
    w = df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys)
    (w.partitionBy(partition) if partition else w).saveAsTable(table)


def _orders(spark: SparkSession, sf_dir: str, unit: str, node: str) -> DataFrame:
    lines, orders = load(spark, sf_dir, "lineitem", "orders")
    when = orders.select(F.col("o_orderkey").alias("item"), TimeAxis.calendar(unit, ORIGIN).point(F.col("o_orderdate")).alias("t"))
    return lines.select(F.col("l_orderkey").alias("item"), F.col(node).alias("node")).join(when, "item").select("t", "item", "node")


def copart_month(spark: SparkSession, sf_dir: str) -> EvolvingGraph:
    """Parts of one order, by month."""
    return EvolvingGraph.from_interactions(_orders(spark, sf_dir, "month", "l_partkey"), 0, MONTHS)


def cosupp_week(spark: SparkSession, sf_dir: str) -> EvolvingGraph:
    """Suppliers of one order, by week."""
    return EvolvingGraph.from_interactions(_orders(spark, sf_dir, "week", "l_suppkey"), 0, WEEKS)


def cosupp_day(spark: SparkSession, sf_dir: str) -> EvolvingGraph:
    return EvolvingGraph.from_interactions(_orders(spark, sf_dir, "day", "l_suppkey"), 0, DAYS)


def trade_day(spark: SparkSession, sf_dir: str) -> EvolvingGraph:
    """From the customer's nation to the supplier's, by day; directed."""
    lines, orders, customer, supplier = load(spark, sf_dir, "lineitem", "orders", "customer", "supplier")
    o = orders.select("o_orderkey", "o_custkey", TimeAxis.calendar("day", ORIGIN).point(F.col("o_orderdate")).alias("t"))
    rows = lines.select("l_orderkey", "l_suppkey").join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    rows = rows.join(customer.select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).join(supplier.select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    return EvolvingGraph.from_edges(rows.select("t", F.col("c_nationkey").cast("long").alias("src"), F.col("s_nationkey").cast("long").alias("dst")), 0, DAYS, True)


def follow_ups(events: DataFrame) -> DataFrame:
    """Users who act one after another within one kind of event and hour: (t, src, dst, event_id, ts, value)."""
    t = TimeAxis.calendar("hour", EVENTS_ORIGIN).point(F.col("ts"))
    rows = events.select("event_id", "ts", "user_id", "event_type", "value", t.alias("t"))
    w = Window.partitionBy("event_type", "t").orderBy("ts", "event_id")
    return rows.select("t", F.lag("user_id").over(w).alias("src"), F.col("user_id").alias("dst"), "event_id", "ts", "value").where("src is not null and src <> dst")


def user_hour(spark: SparkSession, sf_dir: str) -> EvolvingGraph:
    (events,) = load(spark, sf_dir, "events")
    return EvolvingGraph.from_edges(follow_ups(events), 0, 24 * 30, False)


def ops_n(spark: SparkSession, sf_dir: str, every: int = 50, last: int = 400) -> EvolvingGraph:
    """Operational time: follow-ups with a value of 50 or more add an edge, the others remove it."""
    (events,) = load(spark, sf_dir, "events")
    ops = TimeAxis.operational(every).assign(follow_ups(events).drop("t"), "ts", "event_id")
    ops = ops.select("t", F.when(F.col("value") >= 50, "add").otherwise("remove").alias("op"), "src", "dst", "ts", "event_id")
    return EvolvingGraph.from_ops(ops, 0, last, False, ["ts", "event_id"])
