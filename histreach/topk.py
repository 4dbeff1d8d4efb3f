"""The pairs that stayed connected longest, continuously or at most points.

Nodes are expanded as seeds in order of their activity, in growing batches. A pair is worth at most the activity of
either end, so nodes below the k-th best value so far are no partners any more, and the loop ends when it is out of reach
of the seeds that are left. Only that one value and a row for each value of activity come to the driver.

Where components hold, nodes that share their component at all points are alike: they meet one another, and all others,
at the same points. Of such a class only the k + 1 least nodes are expanded, as the k least pairs of any two classes lie
among them; so a giant component costs no more than its classes.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import historical, timeindex, traverse
from .iterate import Counters, cut
from .model import within
from .storage import Layout, prepared


def _pairs(lay: Layout, comp: DataFrame | None, seeds: DataFrame, partners: DataFrame, lo: int, hi: int, max_hops: int | None) -> DataFrame:
    """(u, v, t): who reaches whom at which point, from these seeds, among partners(node, place); without pairs that
    earlier seeds gave."""
    mine = seeds.select(F.col("node").alias("u"), F.col("place").alias("u_place"))
    others = partners.select(F.col("node").alias("v"), F.col("place").alias("v_place"))
    if comp is not None:
        a = comp.withColumnRenamed("node", "u").join(mine, "u")
        b = comp.withColumnRenamed("node", "v").join(others, "v")
        pairs = a.join(b, ["t", "comp"])
    else:
        alive = timeindex.points(lay, lo, hi).join(mine.withColumnRenamed("u", "node"), "node")
        seen = traverse.typed(lay, alive.select(F.col("node").alias("qid"), "t", "node"), max_hops)
        pairs = seen.where("hop > 0").select(F.col("qid").alias("u"), F.col("node").alias("v"), "t").join(mine, "u").join(others, "v")
    if lay.graph.directed:
        return pairs.where("u <> v").select("u", "v", "t")
    # a pair comes from the end that is expanded first, from both in one batch
    pairs = pairs.where("u <> v and (u_place < v_place or u_place = v_place and u < v)")
    return pairs.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), "t")


def _alike(comp: DataFrame, k: int) -> DataFrame:
    """comp without nodes that have k + 1 lesser ones in the same components at the same points."""
    path = F.xxhash64(F.to_json(F.array_sort(F.collect_list(F.struct("t", "comp")))))
    classes = comp.groupBy("node").agg(path.alias("path"))
    place = F.row_number().over(Window.partitionBy("path").orderBy("node"))  # each task keeps k + 1 a class before the shuffle
    return comp.join(classes.withColumn("k", place).where(F.col("k") <= k + 1).select("node"), "node", "left_semi")


def _batches(nodes: DataFrame, batch: int) -> tuple[DataFrame, list[tuple[int, int]]]:
    """nodes(node, bound) with place, the batch they are expanded in, and each batch's (place, greatest bound).

    A batch is some whole levels of bound, or a share of one level by a hash of the node; only the levels come here.
    """
    levels = [(r.bound, r.n) for r in nodes.groupBy("bound").agg(F.count("*").alias("n")).orderBy(F.desc("bound")).collect()]
    plan, room, table = [], 0, []
    for bound, n in levels:
        if n <= room:
            room -= n
            table.append((bound, len(plan) - 1, 1))
            continue
        shares, left = 0, n
        begin = len(plan)
        while left > 0:
            plan.append((len(plan), bound))
            left -= batch
            shares += 1
            batch *= 2
        room = -left
        table.append((bound, begin, shares))
    levels = nodes.sparkSession.createDataFrame(table or [(0, 0, 1)], "bound int, begin int, shares int")
    share = F.pmod(F.xxhash64("node"), F.col("shares")).cast("int")
    return nodes.join(F.broadcast(levels), "bound").select("node", "bound", (F.col("begin") + share).alias("place")), plan


def _search(lay: Layout, lo: int, hi: int, k: int, mode: str, ties: str, seeds: str, batch: int, max_hops: int | None, tight: bool, counters: Counters | None) -> DataFrame:
    lay.graph.check(lo, hi)
    lay = prepared(lay, lo, hi)
    bound = "longest_run" if tight and mode == "continuous" else "n_points"
    nodes = cut(timeindex.lifetimes(lay, lo, hi).select("node", F.col(bound).alias("bound")))
    comp = None
    if not lay.graph.directed and max_hops is None:
        comp = traverse.components(lay, lo, hi, counters)
        if seeds != "k" and ties != "all":
            comp = cut(_alike(comp, k))
            nodes = cut(nodes.join(comp.select("node").distinct(), "node", "left_semi"))
    if seeds == "k":
        first = nodes.orderBy(F.desc("bound"), "node").limit(k).select("node", "bound", F.lit(0).alias("place"))
        nodes = cut(first.unionByName(nodes.join(first, "node", "left_anti").select("node", "bound", F.lit(1).alias("place"))))
        plan = [(0, 0)]
    else:
        nodes, plan = _batches(nodes, batch)
        nodes = cut(nodes)
    best, least = None, None
    for place, most in plan:
        partners = nodes if least is None else nodes.where(F.col("bound") >= least)
        rows = _pairs(lay, comp, partners.where(F.col("place") == place), partners, lo, hi, max_hops)
        value = historical.longest_run(rows, ["u", "v"]).select("u", "v", F.col("len").alias("value")) if mode == "continuous" else historical.total(rows, ["u", "v"]).withColumnRenamed("n_points", "value")
        kept = value if best is None else best.unionByName(value)
        best = cut(kept.orderBy(F.desc("value"), "u", "v").limit(k) if ties != "all" else historical.ranked(kept, ["u", "v"], k, "all").drop("rank"))
        have, worst = best.agg(F.count("*"), F.min("value")).first()
        if counters is not None:
            counters.seeds_expanded += partners.where(F.col("place") == place).count()
        least = worst if have >= k else None
        upcoming = plan[place + 1][1] if place + 1 < len(plan) else None
        if upcoming is not None and least is not None and (least > upcoming or ties == "first" and least == upcoming):
            break
    if best is None:
        best = within(lay.graph.edges, lo, hi).select(F.col("src").alias("u"), F.col("dst").alias("v"), F.col("t").alias("value")).limit(0)
    return historical.ranked(best, ["u", "v"], k, "all" if ties == "all" else "stable")


def longest(lay: Layout, lo: int, hi: int, k: int, ties: str = "stable", seeds: str = "all", batch: int = 256, tight: bool = True, counters: Counters | None = None) -> DataFrame:
    """(rank, u, v, value) by the longest unbroken stretch. seeds='k' takes the k most active nodes only: not exact."""
    return _search(lay, lo, hi, k, "continuous", ties, seeds, batch, None, tight, counters)


def most(lay: Layout, lo: int, hi: int, k: int, ties: str = "stable", seeds: str = "all", batch: int = 256, counters: Counters | None = None) -> DataFrame:
    """(rank, u, v, value) by the number of points."""
    return _search(lay, lo, hi, k, "total", ties, seeds, batch, None, False, counters)


def within_distance(lay: Layout, lo: int, hi: int, k: int, d: int, mode: str = "total", batch: int = 256) -> DataFrame:
    """Pairs whose distance is at most d for longest."""
    return _search(lay, lo, hi, k, mode, "stable", "all", batch, d, False, None)


def overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """Shared pairs of two answers, and of how many."""
    both = a.select("u", "v").join(b.select("u", "v"), ["u", "v"]).agg(F.count("*").alias("shared"))
    return both.crossJoin(a.agg(F.count("*").alias("k")))  # one row by one row


def recall(found: DataFrame, best: DataFrame) -> DataFrame:
    """k, hits and recall of an inexact answer: how many of its pairs are worth the exact answer's k-th value or more.

    Ties at that value are all as good, so they count.
    """
    least = best.agg(F.min("value").alias("least"), F.count("*").alias("k"))
    hits = found.crossJoin(F.broadcast(least)).agg(F.coalesce(F.sum((F.col("value") >= F.col("least")).cast("long")), F.lit(0).cast("long")).alias("hits"))  # against one row
    return least.crossJoin(hits).select("k", "hits", (F.col("hits") / F.col("k")).alias("recall"))  # one row by one row
