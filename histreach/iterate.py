"""Driver loops over distributed frontiers: landing each round in shared storage, and counting what it did."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructField, StructType

#: Rows of a frontier, or of a list of settled points, up to which every executor gets a copy; beyond it the join shuffles.
NEAR_ROWS = 200_000


def shared(spark: SparkSession) -> str:
    """The folder that all executors share; one of this machine only for a local session that names none."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        root = f"file://{tempfile.gettempdir()}/checkpoints"
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder, removed when the driver ends."""
    path = f"{shared(spark)}/{name}-{uuid.uuid4().hex[:12]}"
    atexit.register(_remove, spark, path)
    return path


def _remove(spark: SparkSession, path: str) -> None:
    try:
        target = spark._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)
    except Exception:  # noqa: BLE001 - the session may be gone; the folder's owner cleans it then
        return


def cut(df: DataFrame, path: str | None = None) -> DataFrame:
    """df written once and read again: the lineage ends in shared storage, there after an executor is lost."""
    path = path or scratch(df.sparkSession, "cut")
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


class Rounds:
    """The rounds of one loop, each a folder of its own: the last ones, and all of them as one table with their number."""

    def __init__(self, spark: SparkSession, name: str):
        self.folder, self.spark, self.schema, self.sizes, self.weights, self.frames = scratch(spark, name), spark, None, [], [], []

    def land(self, df: DataFrame, weight: Column | None = None) -> int:
        """Writes a round; the job that writes it counts its rows, and adds up what they stand for."""
        self.schema = self.schema or df.schema
        path, seen = f"{self.folder}/hop={len(self.sizes)}", Observation()
        count = F.count(F.lit(1))
        df.observe(seen, count.alias("n"), (count if weight is None else weight).alias("weight")).write.parquet(path)
        self.frames.append(self.spark.read.schema(self.schema).parquet(path))
        self.sizes.append(seen.get["n"])
        self.weights.append(seen.get["weight"] or 0)
        return self.sizes[-1]

    def last(self, back: int = 0) -> DataFrame:
        return self.frames[-1 - back]

    def all(self) -> DataFrame:
        return self.spark.read.schema(StructType([*self.schema.fields, StructField("hop", IntegerType())])).parquet(self.folder)

    def recent(self) -> tuple[DataFrame, int]:
        """The last two rounds: where edges go both ways no earlier one can be met again."""
        if len(self.sizes) == 1:
            return self.last(), self.sizes[-1]
        return self.last().unionByName(self.last(1)), self.sizes[-1] + self.sizes[-2]


def near(df: DataFrame, rows: int) -> DataFrame:
    """df with a copy for each executor if it is known to be small."""
    return F.broadcast(df) if rows <= NEAR_ROWS else df


@dataclass
class Counters:
    """What traversals did: the paper of record argues by such counts, so runs can report them.

    With edges set, the edges that each hop touches are counted too, by a job of their own.
    """

    hops: int = 0
    frontier_rows: int = 0
    waves: int = 0
    points_visited: int = 0
    pruned: int = 0
    resolved: int = 0
    closed: int = 0
    edges_touched: int = 0
    seeds_expanded: int = 0
    rounds: int = 0
    edges: bool = False
    by_hop: list[int] = field(default_factory=list)

    def hop(self, rows: int) -> None:
        self.hops += 1
        self.frontier_rows += rows
        self.by_hop.append(rows)
