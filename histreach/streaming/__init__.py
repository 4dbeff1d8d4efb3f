"""History from streams: interactions by hour, lifespans of open edges, late rows."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..iterate import cut
from ..sources import EVENTS_ORIGIN
from ..timeaxis import TimeAxis

_HOUR = TimeAxis.calendar("hour", EVENTS_ORIGIN)


def source(spark: SparkSession, folder: str, name: str, files_per_trigger: int = 1) -> DataFrame:
    """The files of a folder whose name fits, in the order of their arrival."""
    schema = spark.read.option("pathGlobFilter", name).parquet(folder).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", name).parquet(folder)


def tumbling(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """A point for each closed hour; rows behind the watermark are dropped."""
    w = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).groupBy(F.window("ts", "1 hour"))
    return w.agg(F.count("*").alias("n_events"), F.approx_count_distinct("user_id", 0.01).alias("n_users"))


def late_rows(query) -> int:
    """Rows that a finished query dropped because they came behind its watermark."""
    return sum(int(op["numRowsDroppedByWatermark"]) for p in query.recentProgress for op in p["stateOperators"])


def sliding(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Users by two-hour windows that start each hour: the nodes of a sliding snapshot."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).groupBy(F.window("ts", "2 hours", "1 hour"), "user_id").agg(F.count("*").alias("n_events"))


def sessions(events: DataFrame, gap: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """A node's lifespan: from its first to its last event without a longer gap."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n_events"))


def once_each(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def open_lifespans(ops: DataFrame) -> DataFrame:
    """From a stream of (t, op, src, dst): a row (src, dst, lo, hi) when a 'remove' closes an edge's stretch."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        since = state.get[0] if state.exists else -1
        out = []
        for row in pd.concat(list(batches)).sort_values("t").itertuples():
            if row.op == "add" and since < 0:
                since = int(row.t)
            elif row.op == "remove" and since >= 0:
                if row.t > since:
                    out.append((key[0], key[1], since, int(row.t) - 1))
                since = -1
        state.update((since,))
        yield pd.DataFrame(out, columns=["src", "dst", "lo", "hi"])

    return ops.groupBy("src", "dst").applyInPandasWithState(update, "src long, dst long, lo int, hi int", "since int", "append", GroupStateTimeout.NoTimeout)


def ingest(stream: DataFrame, path: str, checkpoint: str):
    """Each batch's rows go to their points' folders; a folder is replaced whole, so a repeated batch does no harm."""

    def write(rows: DataFrame, batch: int) -> None:
        rows = rows.withColumn("t", _HOUR.point(F.col("ts").cast("timestamp_ntz"))).withColumn("batch", F.lit(batch))
        rows.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("t", "batch").parquet(path)

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def replayed_user_hour(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events read as a stream to its end and gathered by hour; equal to the batch result on the same rows."""
    from ..iterate import scratch

    path, checkpoint = scratch(spark, "hours"), scratch(spark, "hours-state")
    ingest(source(spark, sf_dir, "events.parquet"), path, checkpoint).awaitTermination()
    return cut(spark.read.parquet(path).groupBy("t").agg(F.count("*").alias("n_events"), F.countDistinct("user_id").alias("n_users")))
