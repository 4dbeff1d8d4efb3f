"""From a batch of queries to seeds: points that need a traversal, answers that the index gives, and the kernel.

queries: qid, src, dst, t_lo, t_hi and, where asked for, r.
"""

from __future__ import annotations

from functools import partial

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import historical, timeindex, traverse
from .functions import lifespan
from .iterate import Counters, cut, near
from .storage import Layout, narrowed, prepared

KERNELS = ("typed", "labelled", "label_sets", "words", "both_ends", "items", "items_dated", "components")
#: Kinds of questions, each with its own rules of what the index settles and of when a search may stop.
KINDS = ("some", "every", "at_least", "first", "longest_run", "all_times")


def choose(lay: Layout) -> str:
    """Components where they hold (undirected, nodes and edges at hand); else the traversal of the layout."""
    if lay.kind == "multi":
        return "typed" if lay.graph.directed else "components"
    return {"single": "labelled", "words": "words", "items": "items"}[lay.kind]


def expand(queries: DataFrame) -> DataFrame:
    """A row for each point of each query's interval."""
    return queries.select("qid", "src", "dst", F.explode(F.sequence(F.col("t_lo").cast("int"), F.col("t_hi").cast("int"))).alias("t"))


def span(queries: DataFrame) -> tuple[int, int]:
    lo, hi = queries.agg(F.min("t_lo"), F.max("t_hi")).first()
    return (0, -1) if lo is None else (int(lo), int(hi))


def _size() -> Column:
    return F.col("t_hi") - F.col("t_lo") + 1


def candidates(lay: Layout, queries: DataFrame) -> DataFrame:
    """(qid, src, dst, t): points at which both ends are alive. No path can exist elsewhere."""
    lo, hi, n = queries.agg(F.min("t_lo"), F.max("t_hi"), F.count(F.lit(1))).first()
    ends = queries.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    # few queries are copied to where the index lies, so only their ends' points travel
    alive = timeindex.points(lay, 0 if lo is None else lo, -1 if hi is None else hi, near(ends, 2 * n))
    rows = expand(queries).join(alive.withColumnRenamed("node", "src"), ["src", "t"], "left_semi")
    return rows.join(alive.withColumnRenamed("node", "dst"), ["dst", "t"], "left_semi").select("qid", "src", "dst", "t")


def prune(queries: DataFrame, lay: Layout, kind: str = "some", asked: DataFrame | None = None) -> DataFrame:
    """qid, its candidate points c, bound (the longest run among them), and resolved: the answer where the index alone
    gives it, else null.

    kind: at, some, every, at_least, first, longest_run, all_times. A run of connected points is no longer than bound.
    """
    asked = candidates(lay, queries) if asked is None else asked
    runs = historical.longest_run(asked.select("qid", "t"), ["qid"]).select("qid", F.col("len").alias("bound"))
    c = asked.groupBy("qid").agg(F.collect_set("t").alias("c")).join(runs, "qid")
    out = queries.join(c, "qid", "left").withColumn("c", F.array_sort(F.coalesce("c", F.array().cast("array<int>"))))
    none = F.when(F.size("c") == 0, F.lit(False))
    if kind == "every":
        none = F.when(F.size("c") < _size(), F.lit(False))
    if kind == "at_least":
        none = F.when(F.col("r") <= 0, F.lit(True)).when((F.size("c") < F.col("r")) | (F.col("r") > _size()), F.lit(False))
    return out.select("qid", "c", F.coalesce("bound", F.lit(0)).alias("bound"), none.alias("resolved"))


#: Kinds whose rule needs the points met since it was last applied, not all of them.
BY_LAST_MET = ("some", "first")


def settled(kind: str | None, queries: DataFrame, got: DataFrame, live: DataFrame) -> DataFrame:
    """What of live(qid, t) can change no answer, when paths exist at got and live is still open: rows (qid, t), or
    whole queries (qid).

    some: once one is got. every: once a point is in neither. at_least: once r are got, or got and live are fewer than r.
    first: what is later than the earliest got. longest_run: once all that is open could neither lengthen the best run
    that is got nor bring an equal one earlier. all_times: none.
    """
    if kind == "some":
        return got.select("qid").distinct()
    if kind == "first":
        return live.join(historical.first(got, ["qid"]).withColumnRenamed("t", "met"), "qid").where("t > met").select("qid", "t")
    if kind == "longest_run":
        best = historical.longest_run(got, ["qid"])
        most = historical.longest_run(got.unionByName(live), ["qid"])
        return best.join(most, ["qid", "lo", "len"], "left_semi").select("qid")
    if kind in {"every", "at_least"}:
        both = got.withColumn("met", F.lit(1)).unionByName(live.withColumn("met", F.lit(0)))
        n = both.groupBy("qid").agg(F.sum("met").alias("got"), F.count("*").alias("both")).join(queries, "qid")
        rule = F.col("both") < _size() if kind == "every" else (F.col("got") >= F.col("r")) | (F.col("both") < F.col("r"))
        return n.where(rule).select("qid")
    return live.where("false")


def _seeds(lay: Layout, queries: DataFrame, use_index: bool, kind: str | None, counters: Counters | None) -> DataFrame:
    """(qid, src, dst, t) that need a traversal: all points, or with the index only those it leaves open."""
    if not use_index:
        rows = expand(queries)
        return rows if counters is None else cut(rows)
    rows = cut(candidates(lay, queries))
    if kind in {"every", "at_least"}:
        known = prune(queries, lay, kind, rows).where("resolved is not null").select("qid")
        rows = rows.join(known, "qid", "left_anti")
    if counters is not None:
        rows = cut(rows)
        counters.pruned += expand(queries).count() - rows.count()
        counters.resolved += queries.join(rows, "qid", "left_anti").count()
    return rows


def reach_times(lay: Layout, queries: DataFrame, use_index: bool | None = None, kernel: str | None = None, targets_stop: bool = True, counters: Counters | None = None, kind: str | None = None, asked: DataFrame | None = None, by_snapshot: bool = False) -> DataFrame:
    """(qid, t): the points at which src reaches dst within that snapshot; the relation all answers derive from.

    A node reaches itself where it is alive. Without the index every point of the interval is traversed. With a kind,
    queries that the index resolves are left out and searches stop by that kind's rule, so only points that matter to its
    answer are sure to be there. asked: the points to search, if they are known. by_snapshot: typed edges, labels, words and
    items make all hops of a snapshot in a task, without the kind's rule, which needs to see other points between hops; all but
    items do so anyway where the kind has none.
    """
    if kind is not None and kind not in KINDS:
        raise ValueError(f"no such kind of question: {kind}")
    kernel = kernel or choose(lay)
    use_index = lay.index if use_index is None else use_index
    lo, hi = span(queries)
    if hi < lo:
        return queries.select("qid", F.col("t_lo").cast("int").alias("t")).limit(0)
    lay.graph.check(lo, hi)
    lay = prepared(lay, lo, hi)
    asked = _seeds(lay, queries, use_index, kind, counters) if asked is None else asked
    if counters is not None:
        counters.points_visited += asked.count()
    if kernel == "components":
        comp = traverse.components(lay, lo, hi, counters)
        a, b = (comp.select("t", F.col("node").alias(end), F.col("comp").alias(f"c_{end}")) for end in ("src", "dst"))
        n = asked.count()  # what is asked goes to the components, which may pass for a small table, not the other way round
        return near(near(asked, n).join(a, ["t", "src"]), n).join(b, ["t", "dst"]).where("c_src = c_dst").select("qid", "t")
    own = asked.where("src = dst")
    # only what the index says of these nodes: all its points can pass for a small table, and be sent to the driver
    alive = timeindex.points(lay, lo, hi, own.select(F.col("src").alias("node")).distinct())
    own = own.join(alive.withColumnRenamed("node", "src"), ["t", "src"], "left_semi").select("qid", "t")
    asked = asked.where("src <> dst")
    seeds, targets = asked.select("qid", "t", F.col("src").alias("node")), queries.select("qid", F.col("dst").alias("node"))
    ruled = targets_stop and kind in KINDS[:-1]
    sets = kernel == "label_sets"  # it knows no rule and searches on beyond its end
    if sets or kernel in {"typed", "labelled", "words"} and (by_snapshot or not ruled) or kernel == "items" and by_snapshot:
        found, large = traverse.by_snapshot(lay, asked, targets_stop and not sets, counters, sets)
        own = found.select("qid", "t").union(own)
        if not large:
            return own.distinct()
        seeds = seeds.where(F.col("t").isin(large))
    lay = narrowed(lay, lo, hi)
    how = {"targets": targets if targets_stop else None, "counters": counters}
    if ruled:
        how["settled"] = (partial(settled, kind, queries), kind in BY_LAST_MET)
    if kernel == "both_ends":
        found = lifespan.from_words(traverse.words(lay, seeds, True, targets=targets, counters=counters), ["qid"])
    elif kernel == "words":
        found = lifespan.from_words(traverse.words(lay, seeds, **how).join(targets, ["qid", "node"], "left_semi"), ["qid"])
    elif kernel == "label_sets":
        found = traverse.labelled(lay, seeds, "time_set", counters=counters).join(targets, ["qid", "node"], "left_semi").select("qid", "t")
    else:
        found = traverse.meetings(lay, seeds, targets, kernel, targets_stop, counters, how.get("settled"))
    return found.select("qid", "t").union(own).distinct()


def in_waves(lay: Layout, queries: DataFrame, width: int, kind: str | None, use_index: bool | None = None, counters: Counters | None = None, **how) -> DataFrame:
    """reach_times in chronological stretches of width points; after each, points that the kind's rule settles are dropped.

    With the index a query's points are only those at which both ends live, so the rule for runs knows how long a run
    the points ahead can still give.
    """
    use_index = lay.index if use_index is None else use_index
    lo, hi = span(queries)
    if hi < lo:
        return reach_times(lay, queries)
    lay.graph.check(lo, hi)
    live = cut(_seeds(prepared(lay, lo, hi), queries, use_index, kind, counters))
    found = cut(live.select("qid", "t").limit(0))
    for a in range(lo, hi + 1, width):
        now = live.where(F.col("t").between(a, a + width - 1))
        if now.isEmpty():
            continue
        if counters is not None:
            counters.waves += 1
        part = queries.withColumn("t_lo", F.greatest("t_lo", F.lit(a))).withColumn("t_hi", F.least("t_hi", F.lit(a + width - 1))).where("t_lo <= t_hi")
        found = cut(found.unionByName(reach_times(lay, part, use_index=use_index, asked=now, counters=counters, **how)))
        ahead = live.where(F.col("t") >= a + width)
        drop = settled(kind, queries, found, ahead.select("qid", "t"))
        live = cut(ahead.join(drop, drop.columns, "left_anti"))
    return found
