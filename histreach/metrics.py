"""Running the experiments: layouts, kernels, the index and truth, with times and counters."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import planner, reach, storage, topk, when, workload
from .iterate import Counters, cut

#: Baselines and our own ways: layout, kernel, index.
WAYS = [
    ("single", "labelled", False), ("single", "labelled", True), ("multi", "typed", False), ("multi", "typed", True), ("words", "words", False), ("words", "words", True), ("multi", "components", True),
]
FORMS = {"at": reach.at, "every": reach.every, "some": reach.some, "at_least": reach.at_least, "first": when.first, "longest_run": when.longest_run, "all_times": when.all_times}
#: Of each type: the workload, by how much its interval is moved for each window, and the queries a window adds to the pool.
GRID = {
    "at": ("at", range(-20, 50, 10), 2000),
    "every": ("every", range(-100, 240, 10), 500),
    "some": ("some", range(-20, 50, 10), 500),
    "at_least": ("at_least", range(-100, 240, 10), 500),
    "first": ("first", range(-20, 50, 10), 500),
    "longest_run": ("longest_run_month", (-20, 0, 20), 500),
    "all_times": ("all_times", (0,), 2000),
}
_ROW = "kind string, layout string, kernel string, use_index boolean, truth string, n_queries long, n_right long, ms_per_query double, hops int, frontier_rows long, points_visited long, pruned long, resolved long"
#: Columns that are the same in every run.
ANSWERS = ["kind", "layout", "kernel", "use_index", "truth", "n_queries", "n_right"]


def timed(f, *args, **how) -> tuple[float, DataFrame]:
    began = time.perf_counter()
    out = cut(f(*args, **how))
    return (time.perf_counter() - began) * 1000, out


def _holds(kind: str, answers: DataFrame, batch: DataFrame) -> DataFrame:
    """(qid, reachable) of any form's answers; time questions hold where the pair meets at all."""
    if kind == "first":
        return answers.select("qid", F.col("t").isNotNull().alias("reachable"))
    if kind == "longest_run":
        return answers.select("qid", F.col("len").isNotNull().alias("reachable"))
    if kind == "all_times":
        met = answers.select("qid").distinct().withColumn("met", F.lit(True))
        return batch.select("qid").join(met, "qid", "left").select("qid", F.coalesce("met", F.lit(False)).alias("reachable"))
    return answers


def grid(spark: SparkSession, sf_dir: str, kinds: tuple[str, ...] = tuple(GRID), per_class: int = 250, ways: list = WAYS) -> DataFrame:
    """Per type, way and truth: the mean time of a query in its batch, and what the traversals touched.

    The batch of each truth value is picked from a pool over several windows, as many of each as the pool has. n_right
    counts the answers that are the same as those of the pool, which components gave.
    """
    from .harness import _NODES, lay

    rows = []
    for kind in kinds:
        name, shifts, n = GRID[kind]
        setting = workload.SETTINGS[name][0]
        layouts = {k: lay(spark, sf_dir, setting, k) for k in {w[0] for w in ways} | {"multi"}}
        nodes = spark.read.parquet(f"{sf_dir}/{_NODES[setting]}.parquet").count()
        pool = cut(workload.pool(spark, nodes, name, shifts, n))
        truth = cut(workload.balanced(_holds(kind, FORMS[kind](layouts["multi"], pool), pool), per_class))
        for value in (True, False):
            batch = cut(pool.join(truth.where(F.col("reachable") == value), "qid", "left_semi"))
            n_queries = batch.count()
            for layout, kernel, index in ways:
                if not n_queries:
                    continue
                c = Counters()
                ms, out = timed(FORMS[kind], layouts[layout], batch, kernel=kernel, use_index=index, counters=c, wave="snapshot")
                right = _holds(kind, out, batch).where(F.col("reachable") == value).count()
                rows.append((kind, layout, kernel, index, str(value).lower(), n_queries, right, ms / n_queries, c.hops, c.frontier_rows, c.points_visited, c.pruned, c.resolved))
    return spark.createDataFrame(rows, _ROW)


def point_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The point query on every layout, the interaction layout among them; truth holds the number of true answers."""
    from .harness import batch as asked
    from .harness import lay

    batch = cut(asked(spark, sf_dir, "at"))
    n, rows = batch.count(), []
    for layout, kernel, index in [*WAYS, ("items", "items", True)]:
        c = Counters()
        ms, out = timed(reach.at, lay(spark, sf_dir, "copart_month", layout), batch, kernel=kernel, use_index=index, counters=c)
        true = out.where("reachable").count()
        rows.append(("at", layout, kernel, index, f"{true} true", n, n, ms / n, c.hops, c.frontier_rows, c.points_visited, c.pruned, c.resolved))
    return spark.createDataFrame(rows, _ROW)


#: Lengths of the interval and numbers of queries of the sweep.
SWEEP = ((1, 500), (10, 500), (40, 500), (80, 500), (10, 1), (10, 50))


def sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How time moves with the length of the interval and the size of the batch."""
    from .harness import _NODES, lay

    nodes = spark.read.parquet(f"{sf_dir}/{_NODES['copart_month']}.parquet").count()
    rows = []
    for length, n in SWEEP:
        batch = cut(workload.queries(spark, nodes, "all_times", n).withColumn("t_hi", F.col("t_lo") + length - 1))
        ms, out = timed(planner.reach_times, lay(spark, sf_dir, "copart_month"), batch, kernel="typed")
        rows.append((length, n, ms, out.count()))
    return spark.createDataFrame(rows, "n_points int, n_queries int, ms double, n_met long")


def scales(spark: SparkSession, sf_dirs: list[str]) -> DataFrame:
    """The sweep over tables of several sizes, a column naming each."""
    out = None
    for sf_dir in sf_dirs:
        rows = sweep(spark, sf_dir).withColumn("sf_dir", F.lit(sf_dir))
        out = rows if out is None else out.unionByName(rows)
    return out


def topk_runs(spark: SparkSession, sf_dir: str, k: int = 10) -> DataFrame:
    """Both top-k questions on the typed layout with the index: time, seeds expanded, and the k values' range."""
    from .harness import TOPK, lay

    rows = []
    for name, lo, hi in TOPK:
        for mode, f in (("longest", topk.longest), ("most", topk.most)):
            c = Counters()
            ms, out = timed(f, lay(spark, sf_dir, name), lo, hi, k, counters=c)
            n, best, least = out.agg(F.count("*"), F.max("value"), F.min("value")).first()
            rows.append((name, mode, n, best, least, c.seeds_expanded, ms))
    return spark.createDataFrame(rows, "graph string, mode string, n_pairs long, best int, least int, seeds_expanded int, ms double")


def work(spark: SparkSession, sf_dir: str, kind: str = "some", rules: tuple[bool, ...] = (False,), form: str | None = None) -> DataFrame:
    """What typed traversals of a batch touch with and without the index, and with or without targets and stop rules.

    form: the type of question whose rules hold, where the batch goes by another name.
    """
    from .harness import batch as asked
    from .harness import lay

    rows = []
    for rule in rules:
        for index in (False, True):
            c = Counters(edges=True)
            batch = asked(spark, sf_dir, kind)
            cut(planner.reach_times(lay(spark, sf_dir, workload.SETTINGS[kind][0]), batch, index, "typed", rule, c, (form or kind) if rule else None))
            rows.append((rule, index, c.points_visited, c.pruned, c.resolved, c.frontier_rows, c.edges_touched, c.hops))
    return spark.createDataFrame(rows, "rules boolean, use_index boolean, points_visited long, pruned long, resolved long, frontier_rows long, edges_touched long, hops int")


def summary(rows: DataFrame) -> DataFrame:
    """Means by layout, index and truth, with subtotals."""
    return rows.rollup("layout", "use_index", "truth").agg(F.avg("ms_per_query").alias("ms_per_query"), F.sum("n_queries").alias("n_queries"))
