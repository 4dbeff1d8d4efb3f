"""Registered queries over the given tables, named by the inventory's numbers, and their SQL twins for DuckDB."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import distance, historical, metrics, pattern, planner, reach, sources, sqlapi, storage, streaming, timeindex, topk, traverse, when, workload
from .functions import lifespan
from .iterate import cut, scratch
from .model import EvolvingGraph
from .operators import joins
from .storage import Layout

GRAPHS = {"copart_month": sources.copart_month, "cosupp_week": sources.cosupp_week, "cosupp_day": sources.cosupp_day, "trade_day": sources.trade_day, "user_hour": sources.user_hour}
_NODES = {"copart_month": "part", "cosupp_week": "supplier", "cosupp_day": "supplier", "trade_day": "nation"}
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def graph(spark: SparkSession, sf_dir: str, name: str) -> EvolvingGraph:
    return GRAPHS[name](spark, sf_dir)


_STORED: dict[tuple, Layout] = {}
_MET: dict[tuple, EvolvingGraph] = {}


def _met(spark: SparkSession, sf_dir: str, name: str) -> EvolvingGraph:
    """The graph over stored interactions, so the join that makes them runs once a session."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _MET:
        g = graph(spark, sf_dir, name)
        if g.interaction is not None:
            kept = cut(g.interaction)
            g = replace(EvolvingGraph.from_interactions(kept, g.lo, g.hi, once=True), interaction=kept)
        _MET[key] = g
    return _MET[key]


def lay(spark: SparkSession, sf_dir: str, name: str, kind: str = "multi") -> Layout:
    """The layout as stored tables in the shared folder: written once a session, and read by every query after that.

    Interactions need no snapshots; layouts of edges are built from the stored ones.
    """
    key = (spark.sparkContext.applicationId, sf_dir, name, kind)
    if key not in _STORED:
        g = _met(spark, sf_dir, name) if kind in {"multi", "items"} else lay(spark, sf_dir, name).graph
        _STORED[key] = storage.layout(g, kind, path=scratch(spark, f"{name}-{kind}"), stretch=True)
    return _STORED[key]


def batch(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    name = workload.SETTINGS[kind][0]
    nodes = spark.read.parquet(f"{sf_dir}/{_NODES[name]}.parquet").count()
    return workload.queries(spark, nodes, kind)


# ---- SQL ---------------------------------------------------------------------------------------------------------
_DAY = "date_diff('day', TIMESTAMP '1995-01-01', o_orderdate)"
_POINT = {"copart_month": "(year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1", "cosupp_week": f"{_DAY} // 7", "cosupp_day": _DAY}
_NODE = {"copart_month": "l_partkey", "cosupp_week": "l_suppkey", "cosupp_day": "l_suppkey"}
_PAIRS = "e AS (SELECT DISTINCT a.t, a.node AS src, b.node AS dst FROM inter a JOIN inter b ON a.item = b.item AND a.t = b.t AND a.node <> b.node), alive AS (SELECT DISTINCT t, node FROM inter)"


def tables_sql(name: str) -> str:
    if name == "trade_day":
        return f"e AS (SELECT DISTINCT CAST({_DAY} AS INTEGER) AS t, CAST(c_nationkey AS BIGINT) AS src, CAST(s_nationkey AS BIGINT) AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey), alive AS (SELECT t, src AS node FROM e UNION SELECT t, dst FROM e)"
    return f"inter AS (SELECT DISTINCT CAST({_POINT[name]} AS INTEGER) AS t, l_orderkey AS item, {_NODE[name]} AS node FROM lineitem JOIN orders ON l_orderkey = o_orderkey), {_PAIRS}"


def _times_sql(kind: str) -> str:
    """q and times(qid, t): a search from each source at each point of its interval."""
    name = workload.SETTINGS[kind][0]
    nodes = f"(SELECT count(*) FROM {_NODES[name]})"
    return (
        f"WITH RECURSIVE {tables_sql(name)}, {workload.sql(nodes, kind)}, "
        "walk(qid, t, node) AS (SELECT qid, t, node FROM q JOIN alive ON node = src AND t BETWEEN t_lo AND t_hi UNION SELECT w.qid, w.t, e.dst FROM walk w JOIN e ON e.t = w.t AND e.src = w.node), "
        "times AS (SELECT w.qid, w.t FROM walk w JOIN q ON q.qid = w.qid AND q.dst = w.node), "
        "n AS (SELECT q.qid, t_lo, t_hi, r, count(times.t) AS c FROM q LEFT JOIN times USING (qid) GROUP BY ALL) "
    )


_RUNS = "runs AS (SELECT qid, min(t) AS lo, max(t) AS hi, CAST(max(t) - min(t) + 1 AS INTEGER) AS len FROM (SELECT qid, t, t - row_number() OVER (PARTITION BY qid ORDER BY t) AS g FROM times) GROUP BY qid, g), best AS (SELECT * FROM runs QUALIFY row_number() OVER (PARTITION BY qid ORDER BY len DESC, lo) = 1)"
_ANSWER = {
    "at": "SELECT qid, c > 0 AS reachable FROM n",
    "some": "SELECT qid, c > 0 AS reachable FROM n",
    "every": "SELECT qid, c = t_hi - t_lo + 1 AS reachable FROM n",
    "at_least": "SELECT qid, c >= r AS reachable FROM n",
    "first": "SELECT q.qid, min(times.t) AS t FROM q LEFT JOIN times USING (qid) GROUP BY 1",
    "all_times": "SELECT qid, t FROM times",
    "total": "SELECT qid, CAST(c AS INTEGER) AS n_points FROM n",
}


def answer_sql(kind: str, form: str) -> str:
    if form == "longest_run":
        return _times_sql(kind).rstrip() + f", {_RUNS} SELECT q.qid, lo, hi, len FROM q LEFT JOIN best USING (qid)"
    return _times_sql(kind) + _ANSWER[form]


FORMS = {"at": reach.at, "some": reach.some, "every": reach.every, "at_least": reach.at_least, "first": when.first, "longest_run": when.longest_run, "all_times": when.all_times, "total": when.total}


def _ask(spark: SparkSession, sf_dir: str, kind: str, form: str, layout: str = "multi", **how) -> DataFrame:
    return FORMS[form](lay(spark, sf_dir, workload.SETTINGS[kind][0], layout), batch(spark, sf_dir, kind), **how)


def add(name: str, f: Callable, sql: str | None = None) -> None:
    QUERIES[name] = f
    if sql:
        ORACLE_SQL[name] = sql


# Q1-Q7: every query type, with the planner's own kernel.
for _name, _kind, _form in [
    ("q1_at_copart_month", "at", "at"), ("q1_at_cosupp_day", "at_day", "at"), ("q2_every_cosupp_week", "every", "every"), ("q3_some_copart_month", "some", "some"), ("q4_at_least_cosupp_week", "at_least", "at_least"), ("q4_at_least_copart_month", "at_least_month", "at_least"),
    ("q5_first_copart_month", "first", "first"), ("q6_longest_run_cosupp_week", "longest_run", "longest_run"), ("q6_longest_run_history", "longest_run_all", "longest_run"), ("q7_all_times_copart_month", "all_times", "all_times"), ("q7_total_copart_month", "all_times", "total"),
    ("w15_every_directed", "directed", "every"), ("w15_some_directed", "directed", "some"), ("w15_at_least_directed", "directed", "at_least"), ("w15_first_directed", "directed", "first"),
]:
    add(_name, partial(_ask, kind=_kind, form=_form), answer_sql(_kind, _form))

# B1-B5, K1-K6: layouts, kernels and the index, on one workload each.
for _name, _layout, _kernel, _index in [
    ("b1_single_no_index", "single", "labelled", False), ("b2_single_index", "single", "labelled", True), ("b3_multi_no_index", "multi", "typed", False), ("b4_multi_index", "multi", "typed", True), ("b5_items", "items", "items", True),
    ("k2_label_sets", "single", "label_sets", True), ("k4_items_dated", "items", "items_dated", True), ("k3_words", "words", "words", True), ("k3_words_no_index", "words", "words", False), ("k5_components", "multi", "components", True), ("k6_both_ends", "words", "both_ends", True),
]:
    # items are looked up at the asked points for all hops of a snapshot at once
    _how = {"wave": "snapshot"} if _name == "b5_items" else {}
    add(f"{_name}_some", partial(_ask, kind="some", form="some", layout=_layout, kernel=_kernel, use_index=_index, **_how), answer_sql("some", "some"))
for _name, _kind, _form, _layout, _kernel in [
    ("b5_items_at", "at", "at", "items", "items"), ("b1_single_at", "at", "at", "single", "labelled"), ("b4_multi_at", "at", "at", "multi", "typed"), ("k3_words_every", "every", "every", "words", "words"), ("k3_words_at_least", "at_least", "at_least", "words", "words"), ("k3_words_longest_run", "longest_run", "longest_run", "words", "words"), ("k3_words_all_times", "all_times", "all_times", "words", "words"), ("b4_multi_first", "first", "first", "multi", "typed"), ("k1_typed_directed", "directed", "some", "multi", "typed"), ("k3_words_directed", "directed", "some", "words", "words"),
]:
    # one task makes all hops of up to 64 points of a longest run; rules after each hop are what E3 asks
    _how = {"wave": "snapshot"} if _name == "k3_words_longest_run" else {}
    add(_name, partial(_ask, kind=_kind, form=_form, layout=_layout, kernel=_kernel, **_how), answer_sql(_kind, _form))

# E1: one point at a time on typed edges; E2: stretches; E3: all points together, with the rules after each hop.
for _name, _kind, _form, _wave, _kernel in [
    ("e1_point_by_point_some", "some", "some", 1, "typed"), ("e1_point_by_point_every", "every", "every", 1, "typed"), ("e1_point_by_point_components", "first", "first", 1, "components"),
    ("e2_wave_some", "some", "some", 5, "typed"), ("e2_wave_every", "every", "every", 2, "components"), ("e2_wave_at_least", "at_least", "at_least", 5, "components"), ("e2_wave_first", "first", "first", 5, "components"), ("e2_wave_longest_run", "longest_run", "longest_run", 20, "components"),
    ("e3_hop_some", "some", "some", "hop", "typed"), ("e3_hop_every", "every", "every", "hop", "typed"), ("e3_hop_at_least", "at_least", "at_least", "hop", "typed"), ("e3_hop_first", "first", "first", "hop", "typed"), ("e3_hop_longest_run", "longest_run_month", "longest_run", "hop", "typed"),
]:
    add(_name, partial(_ask, kind=_kind, form=_form, wave=_wave, kernel=_kernel), answer_sql(_kind, _form))


# S: layouts, snapshots, lifespans, index.
def _s(name: str, graph_name: str, f: Callable[[EvolvingGraph], DataFrame], body: str, extra: str = "") -> None:
    add(name, lambda spark, sf_dir: f(graph(spark, sf_dir, graph_name)), f"WITH {tables_sql(graph_name)}{extra} {body}")


_s("s1_single_edges", "copart_month", storage.build_single, "SELECT src, dst, string_agg(CAST(t AS VARCHAR), ',' ORDER BY t) AS label FROM e GROUP BY 1, 2")
_s("s2_snapshot_single", "copart_month", lambda g: storage.layout(g, "single").snapshot(30)[1], "SELECT src, dst FROM e WHERE t = 30")
_s("s4_snapshot_multi", "copart_month", lambda g: storage.layout(g, "multi").snapshot(30)[1], "SELECT src, dst FROM e WHERE t = 30")
_s("s4_snapshot_words", "copart_month", lambda g: storage.layout(g, "words").snapshot(63)[1], "SELECT src, dst FROM e WHERE t = 63")
_s("s9_snapshot_items", "copart_month", lambda g: storage.layout(g, "items").snapshot(30)[1], "SELECT src, dst FROM e WHERE t = 30")
_s("s5_node_life_from_edges", "copart_month", lambda g: storage.node_life_from_edges(g, False), "SELECT DISTINCT src AS node, t FROM e")
_s("s5_node_life_with_isolated", "copart_month", storage.node_life_from_edges, "SELECT DISTINCT node, t FROM alive")
_s("s6_node_life", "cosupp_week", lambda g: storage.build_node_life(g).drop("life"), "SELECT node, string_agg(CAST(t AS VARCHAR), ',' ORDER BY t) AS label, CAST(count(*) AS INTEGER) AS n_points, max(m) AS longest_run FROM (SELECT node, t, CAST(count(*) OVER (PARTITION BY node, g) AS INTEGER) AS m FROM (SELECT node, t, t - row_number() OVER (PARTITION BY node ORDER BY t) AS g FROM alive)) GROUP BY node")
_s("s8_active_any", "copart_month", lambda g: timeindex.active_nodes(storage.layout(g), 24, 33, "any"), "SELECT DISTINCT node FROM alive WHERE t BETWEEN 24 AND 33")
_s("s8_active_all", "cosupp_week", lambda g: timeindex.active_nodes(storage.layout(g), 100, 109, "all"), "SELECT node FROM alive WHERE t BETWEEN 100 AND 109 GROUP BY 1 HAVING count(*) = 10")
_s("s12_words", "copart_month", storage.build_words, "SELECT src, dst, CAST(t // 64 AS INTEGER) AS w, CAST(sum(CASE WHEN t % 64 = 63 THEN -9223372036854775808 ELSE CAST(1 AS HUGEINT) << (t % 64) END) AS BIGINT) AS bits FROM e GROUP BY 1, 2, 3")
_s("s13_edge_intervals", "cosupp_week", lambda g: lifespan.points_to_intervals(g.one_way(), ["src", "dst"]), "SELECT src, dst, min(t) AS lo, max(t) AS hi FROM (SELECT src, dst, t, t - row_number() OVER (PARTITION BY src, dst ORDER BY t) AS g FROM e WHERE src < dst) GROUP BY src, dst, g")
_s("s13_round_trip", "cosupp_week", lambda g: lifespan.intervals_to_points(g.edge_lifespans(), ["src", "dst"]), "SELECT src, dst, t FROM e WHERE src < dst")
_s("s13_words_round_trip", "copart_month", lambda g: lifespan.from_words(storage.build_words(g), ["src", "dst"]), "SELECT src, dst, t FROM e")
_s("s18_present", "copart_month", lambda g: timeindex.present(storage.layout(g), g.nodes.select("node").distinct().select("node", F.explode(F.sequence(F.lit(24), F.lit(33))).alias("t"))), "SELECT a.node, x.t, b.node IS NOT NULL AS alive FROM (SELECT DISTINCT node FROM alive) a CROSS JOIN (SELECT CAST(i AS INTEGER) AS t FROM range(24, 34) r(i)) x LEFT JOIN alive b ON b.node = a.node AND b.t = x.t")
_s("s19_rollup_day_to_month", "cosupp_day", lambda g: g.rolled(sources.TimeAxis.calendar("day", sources.ORIGIN).coarser("month"), 0, sources.MONTHS).one_way().select("t", "src", "dst"), "SELECT DISTINCT CAST((year(DATE '1995-01-01' + t) - 1995) * 12 + month(DATE '1995-01-01' + t) - 1 AS INTEGER) AS t, src, dst FROM e WHERE src < dst")
_s("g12_window_union", "cosupp_week", lambda g: g.window(100, 109, "union"), "SELECT DISTINCT src, dst FROM e WHERE t BETWEEN 100 AND 109")
_s("g12_window_intersection", "cosupp_week", lambda g: g.window(100, 101, "intersection"), "SELECT src, dst FROM e WHERE t BETWEEN 100 AND 101 GROUP BY 1, 2 HAVING count(*) = 2")
_s("g12_current", "copart_month", lambda g: g.current()[1], "SELECT src, dst FROM e WHERE t = 79")
_s("t1_lifetimes", "cosupp_week", lambda g: timeindex.lifetimes(storage.layout(g), 100, 139), "SELECT node, CAST(count(*) AS INTEGER) AS n_points, max(m) AS longest_run FROM (SELECT node, CAST(count(*) OVER (PARTITION BY node, g) AS INTEGER) AS m FROM (SELECT node, t - row_number() OVER (PARTITION BY node ORDER BY t) AS g FROM alive WHERE t BETWEEN 100 AND 139)) GROUP BY node")


def _algebra(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of every pair that ever has an edge: for how many points both ends lived, and for how many either did."""
    g = lay(spark, sf_dir, "cosupp_week").graph
    life = cut(lifespan.word_arrays(g.nodes, ["node"], g.lo, g.hi))
    # small rows with long work: dealt by an explicit number, which adaptive execution does not lower
    pairs = g.one_way().select("src", "dst").distinct().repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "src", "dst")
    rows = pairs.join(life.toDF("src", "la"), "src").join(life.toDF("dst", "lb"), "dst")
    return rows.select("src", "dst", lifespan.duration_words(lifespan.intersect_words(F.col("la"), F.col("lb"))).alias("shared"), lifespan.duration_words(lifespan.union_words(F.col("la"), F.col("lb"))).alias("either"))


add("s14_lifespan_algebra", _algebra, f"WITH {tables_sql('cosupp_week')}, p AS (SELECT DISTINCT src, dst FROM e WHERE src < dst), l AS (SELECT node, count(*) AS n FROM alive GROUP BY node), b AS (SELECT p.src, p.dst, count(*) AS n FROM p JOIN alive x ON x.node = p.src JOIN alive y ON y.node = p.dst AND y.t = x.t GROUP BY 1, 2) SELECT b.src, b.dst, CAST(b.n AS INTEGER) AS shared, CAST(x.n + y.n - b.n AS INTEGER) AS either FROM b JOIN l x ON x.node = b.src JOIN l y ON y.node = b.dst")


def _report(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    kinds = [k for k in storage.KINDS if k != "items" or name != "trade_day"]
    return storage.report([lay(spark, sf_dir, name, k) for k in kinds])


for _g in ("copart_month", "cosupp_week", "trade_day"):
    _one = "true" if _g == "trade_day" else "src < dst"
    _rows = [("single", f"(SELECT count(*) FROM (SELECT DISTINCT src, dst FROM e WHERE {_one}))", "CAST(2 AS BIGINT)"), ("multi", f"(SELECT count(*) FROM e WHERE {_one})", "time_nodes + 1"), ("words", f"(SELECT count(*) FROM (SELECT DISTINCT src, dst, t // 64 FROM e WHERE {_one}))", "CAST(2 AS BIGINT)")]
    if _g != "trade_day":
        _rows.append(("items", "(SELECT count(*) FROM (SELECT DISTINCT item, node FROM inter))", "CAST(3 AS BIGINT)"))
    _each = " UNION ALL ".join(f"SELECT '{k}' AS layout, entity_nodes, {n} AS relation_edges, time_nodes, time_links, {types} AS n_types FROM a" for k, n, types in _rows)
    add(f"w10_report_{_g}", lambda spark, sf_dir, name=_g: _report(spark, sf_dir, name).drop("size_mb"), f"WITH {tables_sql(_g)}, a AS (SELECT count(DISTINCT node) AS entity_nodes, count(DISTINCT t) AS time_nodes, count(*) AS time_links FROM alive) {_each}")
add("c4_sizes_copart_month", partial(_report, name="copart_month"))
add("c4_sizes_cosupp_week", partial(_report, name="cosupp_week"))


# P: what the index settles.
def _pruned(spark: SparkSession, sf_dir: str, kind: str, form: str) -> DataFrame:
    name = workload.SETTINGS[kind][0]
    return planner.prune(batch(spark, sf_dir, kind), lay(spark, sf_dir, name), form).select("qid", F.size("c").alias("n_candidates"), "resolved")


def _bounded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """P5: no run of connected points is longer than the longest run of points at which both ends live."""
    q = batch(spark, sf_dir, "longest_run_month")
    return planner.prune(q, lay(spark, sf_dir, "copart_month"), "longest_run").select("qid", "bound", "resolved")


add("p5_run_bound", _bounded, f"WITH {tables_sql('copart_month')}, {workload.sql('(SELECT count(*) FROM part)', 'longest_run_month')}, c AS (SELECT q.qid, a.t FROM q JOIN alive a ON a.node = q.src AND a.t BETWEEN t_lo AND t_hi JOIN alive b ON b.node = q.dst AND b.t = a.t), runs AS (SELECT qid, count(*) AS n FROM (SELECT qid, t - row_number() OVER (PARTITION BY qid ORDER BY t) AS g FROM c) GROUP BY qid, g) SELECT q.qid, CAST(coalesce(max(n), 0) AS INTEGER) AS bound, CASE WHEN max(n) IS NULL THEN false END AS resolved FROM q LEFT JOIN runs USING (qid) GROUP BY q.qid")
_CAND = "c AS (SELECT q.qid, q.t_lo, q.t_hi, q.r, count(b.node) AS n FROM q LEFT JOIN alive a ON a.node = q.src AND a.t BETWEEN t_lo AND t_hi LEFT JOIN alive b ON b.node = q.dst AND b.t = a.t GROUP BY ALL) SELECT qid, CAST(n AS INTEGER) AS n_candidates, "
for _kind, _form, _case in [("some", "some", "CASE WHEN n = 0 THEN false END"), ("every", "every", "CASE WHEN n < t_hi - t_lo + 1 THEN false END"), ("at_least_month", "at_least", "CASE WHEN r <= 0 THEN true WHEN n < r OR r > t_hi - t_lo + 1 THEN false END")]:
    _g = workload.SETTINGS[_kind][0]
    add(f"p_prune_{_form}", partial(_pruned, kind=_kind, form=_form), f"WITH {tables_sql(_g)}, {workload.sql(f'(SELECT count(*) FROM {_NODES[_g]})', _kind)}, {_CAND} {_case} AS resolved FROM c")


# Q8, Q9, T: pairs connected longest.
def _all_pairs_sql(name: str, lo: int, hi: int) -> str:
    return f"WITH RECURSIVE {tables_sql(name)}, walk(u, t, node) AS (SELECT node, t, node FROM alive WHERE t BETWEEN {lo} AND {hi} UNION SELECT w.u, w.t, e.dst FROM walk w JOIN e ON e.t = w.t AND e.src = w.node), pt AS (SELECT u, node AS v, t FROM walk WHERE u < node)"


def _top_sql(name: str, lo: int, hi: int, k: int, mode: str) -> str:
    value = "SELECT u, v, CAST(count(*) AS INTEGER) AS value FROM pt GROUP BY 1, 2" if mode == "total" else "SELECT u, v, max(m) AS value FROM (SELECT u, v, CAST(count(*) AS INTEGER) AS m FROM (SELECT u, v, t - row_number() OVER (PARTITION BY u, v ORDER BY t) AS g FROM pt) GROUP BY u, v, g) GROUP BY 1, 2"
    return f"{_all_pairs_sql(name, lo, hi)}, val AS ({value}) SELECT CAST(row_number() OVER (ORDER BY value DESC, u, v) AS INTEGER) AS rank, u, v, value FROM val ORDER BY value DESC, u, v LIMIT {k}"


TOPK = (("cosupp_week", 100, 109), ("copart_month", 24, 33))


def _value_sql(mode: str) -> str:
    if mode == "total":
        return "SELECT u, v, CAST(count(*) AS INTEGER) AS value FROM pt GROUP BY 1, 2"
    return "SELECT u, v, max(m) AS value FROM (SELECT u, v, CAST(count(*) AS INTEGER) AS m FROM (SELECT u, v, t - row_number() OVER (PARTITION BY u, v ORDER BY t) AS g FROM pt) GROUP BY u, v, g) GROUP BY 1, 2"


def _k_seeds_sql(name: str, lo: int, hi: int, k: int) -> str:
    """val, and near: the values of pairs with an end among the k nodes that live longest without a break."""
    return f"{_all_pairs_sql(name, lo, hi)}, val AS ({_value_sql('continuous')}), life AS (SELECT node, max(m) AS b FROM (SELECT node, count(*) AS m FROM (SELECT node, t - row_number() OVER (PARTITION BY node ORDER BY t) AS g FROM alive WHERE t BETWEEN {lo} AND {hi}) GROUP BY node, g) GROUP BY node), seeds AS (SELECT node FROM life ORDER BY b DESC, node LIMIT {k}), near AS (SELECT * FROM val WHERE u IN (SELECT node FROM seeds) OR v IN (SELECT node FROM seeds) ORDER BY value DESC, u, v LIMIT {k})"


for _g, _lo, _hi in TOPK:
    add(f"q8_topk_longest_{_g}", lambda spark, sf_dir, g=_g, lo=_lo, hi=_hi: topk.longest(lay(spark, sf_dir, g), lo, hi, 10), _top_sql(_g, _lo, _hi, 10, "continuous"))
    add(f"q9_topk_most_{_g}", lambda spark, sf_dir, g=_g, lo=_lo, hi=_hi: topk.most(lay(spark, sf_dir, g), lo, hi, 10), _top_sql(_g, _lo, _hi, 10, "total"))
    add(f"t2_topk_k_seeds_{_g}", lambda spark, sf_dir, g=_g, lo=_lo, hi=_hi: topk.longest(lay(spark, sf_dir, g), lo, hi, 10, seeds="k"), f"{_k_seeds_sql(_g, _lo, _hi, 10)} SELECT CAST(row_number() OVER (ORDER BY value DESC, u, v) AS INTEGER) AS rank, u, v, value FROM near")
    add(
        f"c8_recall_k_seeds_{_g}",
        lambda spark, sf_dir, g=_g, lo=_lo, hi=_hi: topk.recall(topk.longest(lay(spark, sf_dir, g), lo, hi, 10, seeds="k"), topk.longest(lay(spark, sf_dir, g), lo, hi, 10)),
        f"{_k_seeds_sql(_g, _lo, _hi, 10)}, top AS (SELECT value FROM val ORDER BY value DESC, u, v LIMIT 10), m AS (SELECT min(value) AS least, count(*) AS k FROM top) SELECT k, (SELECT count(*) FROM near, m WHERE value >= least) AS hits, (SELECT count(*) FROM near, m WHERE value >= least) / k AS recall FROM m",
    )
    add(
        f"w13_topk_agreement_{_g}",
        lambda spark, sf_dir, g=_g, lo=_lo, hi=_hi: topk.overlap(topk.longest(lay(spark, sf_dir, g), lo, hi, 10), topk.most(lay(spark, sf_dir, g), lo, hi, 10)),
        f"{_all_pairs_sql(_g, _lo, _hi)}, a AS (SELECT u, v FROM ({_value_sql('continuous')}) ORDER BY value DESC, u, v LIMIT 10), b AS (SELECT u, v FROM ({_value_sql('total')}) ORDER BY value DESC, u, v LIMIT 10) SELECT (SELECT count(*) FROM a JOIN b USING (u, v)) AS shared, (SELECT count(*) FROM a) AS k",
    )
add("c3_topk_runs", lambda spark, sf_dir: metrics.topk_runs(spark, sf_dir).select("graph", "mode", "n_pairs", "best", "least"), " UNION ALL ".join(f"SELECT '{g}' AS graph, '{mode}' AS mode, count(*) AS n_pairs, max(value) AS best, min(value) AS least FROM ({_top_sql(g, lo, hi, 10, how)})" for g, lo, hi in TOPK for mode, how in (("longest", "continuous"), ("most", "total"))))

# G1-G11: other questions about the past.
_DIST = "walk(qid, t, node, hop) AS (SELECT qid, t, node, 0 FROM q JOIN alive ON node = src AND t BETWEEN t_lo AND t_hi UNION SELECT w.qid, w.t, e.dst, w.hop + 1 FROM walk w JOIN e ON e.t = w.t AND e.src = w.node WHERE w.hop < 18), d AS (SELECT w.qid, w.t, CAST(min(hop) AS INTEGER) AS dist FROM walk w JOIN q ON q.qid = w.qid AND q.dst = w.node GROUP BY 1, 2)"


def _distance_sql(kind: str, body: str) -> str:
    name = workload.SETTINGS[kind][0]
    return f"WITH RECURSIVE {tables_sql(name)}, {workload.sql(f'(SELECT count(*) FROM {_NODES[name]})', kind)}, {_DIST} {body}"


def _dist(spark: SparkSession, sf_dir: str, f: Callable, kind: str = "at_day") -> DataFrame:
    return f(lay(spark, sf_dir, workload.SETTINGS[kind][0]), batch(spark, sf_dir, kind))


workload.SETTINGS["distance"] = ("cosupp_day", "700", "709", "1 + qid % 3")
_D = "distance"
add("g2_distance_per_time", partial(_dist, f=distance.per_time, kind=_D), _distance_sql(_D, "SELECT qid, t, dist FROM d"))
add("g3_distance_mean", partial(_dist, f=distance.mean, kind=_D), _distance_sql(_D, "SELECT q.qid, CASE WHEN count(d.t) = any_value(t_hi) - any_value(t_lo) + 1 THEN avg(dist) END AS dist FROM q LEFT JOIN d USING (qid) GROUP BY 1"))
add("g3_distance_mean_skipping", partial(_dist, f=lambda a, b: distance.mean(a, b, True), kind=_D), _distance_sql(_D, "SELECT q.qid, avg(dist) AS dist FROM q LEFT JOIN d USING (qid) GROUP BY 1"))
add("g4_distance_minimum", partial(_dist, f=distance.minimum, kind=_D), _distance_sql(_D, "SELECT q.qid, min(dist) AS dist FROM q LEFT JOIN d USING (qid) GROUP BY 1"))
add("g5_distance_at_least", partial(_dist, f=distance.at_least, kind=_D), _distance_sql(_D, ", k AS (SELECT qid, dist, row_number() OVER (PARTITION BY qid ORDER BY dist, t) AS k FROM d) SELECT q.qid, k.dist FROM q LEFT JOIN k ON k.qid = q.qid AND k.k = q.r".lstrip()))
add("g6_distance_when_first", partial(_dist, f=lambda a, b: distance.when(a, b, "=", 2, "first"), kind=_D), _distance_sql(_D, "SELECT qid, min(t) AS t FROM d WHERE dist = 2 GROUP BY 1"))
add("g6_distance_when_longest", partial(_dist, f=lambda a, b: distance.when(a, b, "<=", 2, "longest"), kind=_D), _distance_sql(_D, ", times AS (SELECT qid, t FROM d WHERE dist <= 2), ".lstrip() + _RUNS + " SELECT * FROM best"))
add("g6_distance_when_total", partial(_dist, f=lambda a, b: distance.when(a, b, "<=", 2, "total"), kind=_D), _distance_sql(_D, "SELECT qid, t FROM d WHERE dist <= 2"))
add("g7_topk_within_distance", lambda spark, sf_dir: topk.within_distance(lay(spark, sf_dir, "cosupp_day"), 700, 709, 10, 2), f"WITH {tables_sql('cosupp_day')}, w AS (SELECT * FROM e WHERE t BETWEEN 700 AND 709), pt AS (SELECT src AS u, dst AS v, t FROM w WHERE src < dst UNION SELECT a.src, b.dst, a.t FROM w a JOIN w b ON a.t = b.t AND a.dst = b.src AND a.src < b.dst), val AS (SELECT u, v, CAST(count(*) AS INTEGER) AS value FROM pt GROUP BY 1, 2) SELECT CAST(row_number() OVER (ORDER BY value DESC, u, v) AS INTEGER) AS rank, u, v, value FROM val ORDER BY value DESC, u, v LIMIT 10")
_TRI = f"WITH {tables_sql('cosupp_day')}, w AS (SELECT * FROM e WHERE t BETWEEN 700 AND 709 AND src < dst), tri AS (SELECT x.t, x.src AS a, x.dst AS b, y.dst AS c FROM w x JOIN w y ON x.t = y.t AND x.dst = y.src JOIN w z ON z.t = x.t AND z.src = x.src AND z.dst = y.dst)"
add("g8_triangle_first", lambda spark, sf_dir: pattern.when(lay(spark, sf_dir, "cosupp_day"), "triangle", 700, 709), f"{_TRI} SELECT a, b, c, min(t) AS t FROM tri GROUP BY 1, 2, 3")
add("g9_triangle_topk", lambda spark, sf_dir: pattern.topk(lay(spark, sf_dir, "cosupp_day"), "triangle", 700, 709, 10), f"{_TRI}, val AS (SELECT a, b, c, CAST(count(*) AS INTEGER) AS value FROM tri GROUP BY 1, 2, 3) SELECT CAST(row_number() OVER (ORDER BY value DESC, a, b, c) AS INTEGER) AS rank, a, b, c, value FROM val ORDER BY value DESC, a, b, c LIMIT 10")
add("g8_star_total", lambda spark, sf_dir: pattern.when(lay(spark, sf_dir, "cosupp_day"), "star-4", 700, 709, "total"), f"WITH {tables_sql('cosupp_day')} SELECT src AS a, CAST(count(*) AS INTEGER) AS n_points FROM (SELECT t, src FROM e WHERE t BETWEEN 700 AND 709 GROUP BY 1, 2 HAVING count(*) >= 4) GROUP BY 1")
add("g8_wedge_longest", lambda spark, sf_dir: pattern.when(lay(spark, sf_dir, "cosupp_day"), "wedge", 700, 709, "longest"), f"WITH {tables_sql('cosupp_day')}, w AS (SELECT * FROM e WHERE t BETWEEN 700 AND 709), wd AS (SELECT x.t, x.dst AS a, x.src AS b, y.dst AS c FROM w x JOIN w y ON x.t = y.t AND x.src = y.src AND x.dst < y.dst), runs AS (SELECT a, b, c, min(t) AS lo, max(t) AS hi, CAST(max(t) - min(t) + 1 AS INTEGER) AS len FROM (SELECT *, t - row_number() OVER (PARTITION BY a, b, c ORDER BY t) AS g FROM wd) GROUP BY a, b, c, g) SELECT * FROM runs QUALIFY row_number() OVER (PARTITION BY a, b, c ORDER BY len DESC, lo) = 1")
add("g10_edge_longest", lambda spark, sf_dir: historical.longest_run(graph(spark, sf_dir, "cosupp_week").one_way(), ["src", "dst"]), f"WITH {tables_sql('cosupp_week')}, runs AS (SELECT src, dst, min(t) AS lo, max(t) AS hi, CAST(max(t) - min(t) + 1 AS INTEGER) AS len FROM (SELECT *, t - row_number() OVER (PARTITION BY src, dst ORDER BY t) AS g FROM e WHERE src < dst) GROUP BY src, dst, g) SELECT * FROM runs QUALIFY row_number() OVER (PARTITION BY src, dst ORDER BY len DESC, lo) = 1")
add("g11_edge_topk", lambda spark, sf_dir: historical.topk(graph(spark, sf_dir, "cosupp_week").one_way(), ["src", "dst"], 20, "continuous"), f"WITH {tables_sql('cosupp_week')}, val AS (SELECT src, dst, max(m) AS value FROM (SELECT src, dst, CAST(count(*) AS INTEGER) AS m FROM (SELECT *, t - row_number() OVER (PARTITION BY src, dst ORDER BY t) AS g FROM e WHERE src < dst) GROUP BY src, dst, g) GROUP BY 1, 2) SELECT CAST(row_number() OVER (ORDER BY value DESC, src, dst) AS INTEGER) AS rank, src, dst, value FROM val ORDER BY value DESC, src, dst LIMIT 20")

# K5 itself, operational time, events.
add("k5_component_labels", lambda spark, sf_dir: traverse.components(lay(spark, sf_dir, "copart_month"), 24, 33), f"{_all_pairs_sql('copart_month', 24, 33)} SELECT t, u AS node, min(node) AS comp FROM walk GROUP BY 1, 2")
_FOLLOW = "f AS (SELECT *, CAST(date_diff('hour', TIMESTAMP '2024-01-01', ts) AS INTEGER) AS t, lag(user_id) OVER (PARTITION BY event_type, date_diff('hour', TIMESTAMP '2024-01-01', ts) ORDER BY ts, event_id) AS prev FROM events), o AS (SELECT * FROM f WHERE prev IS NOT NULL AND prev <> user_id)"
add("s15_user_hour_edges", lambda spark, sf_dir: graph(spark, sf_dir, "user_hour").one_way().select("t", "src", "dst"), f"WITH {_FOLLOW} SELECT DISTINCT t, least(prev, user_id) AS src, greatest(prev, user_id) AS dst FROM o")
add("s16_operational_edges", lambda spark, sf_dir: sources.ops_n(spark, sf_dir, 50, 2400).one_way().select("t", "src", "dst"), f"WITH {_FOLLOW}, r AS (SELECT CAST((row_number() OVER (ORDER BY ts, event_id) - 1) // 50 AS INTEGER) AS t, value >= 50 AS is_add, least(prev, user_id) AS src, greatest(prev, user_id) AS dst, ts, event_id FROM o), l AS (SELECT src, dst, t, arg_max(is_add, (ts, event_id)) AS is_add FROM r GROUP BY 1, 2, 3), s AS (SELECT *, lead(t, 1, 2401) OVER (PARTITION BY src, dst ORDER BY t) AS until FROM l) SELECT CAST(unnest(range(t, until)) AS INTEGER) AS t, src, dst FROM s WHERE is_add AND until > t")
add("x_stream_user_hour", streaming.replayed_user_hour, "SELECT CAST(date_diff('hour', TIMESTAMP '2024-01-01', ts) AS INTEGER) AS t, count(*) AS n_events, count(DISTINCT user_id) AS n_users FROM events GROUP BY 1")

# Joins over time, and the SQL surface.
def _overlaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    runs = lifespan.points_to_intervals(graph(spark, sf_dir, "cosupp_week").one_way(), ["src", "dst"])
    asked = spark.range(20).selectExpr("id qid", "cast(id * 17 as int) t_lo", "cast(id * 17 + id % 5 as int) t_hi")
    return joins.interval_overlap(runs, asked).groupBy("qid").agg(F.count("*").alias("n_spans"), F.countDistinct("src", "dst").alias("n_edges"))


add("x_interval_join", _overlaps, f"WITH {tables_sql('cosupp_week')}, runs AS (SELECT src, dst, min(t) AS lo, max(t) AS hi FROM (SELECT *, t - row_number() OVER (PARTITION BY src, dst ORDER BY t) AS g FROM e WHERE src < dst) GROUP BY src, dst, g) SELECT qid, count(*) AS n_spans, count(DISTINCT (src, dst)) AS n_edges FROM runs JOIN (SELECT i AS qid, i * 17 AS t_lo, i * 17 + i % 5 AS t_hi FROM range(20) x(i)) ON lo <= t_hi AND hi >= t_lo GROUP BY 1")


def _state(spark: SparkSession, sf_dir: str) -> DataFrame:
    (events,) = sources.load(spark, sf_dir, "events")
    hour = sources.TimeAxis.calendar("hour", sources.EVENTS_ORIGIN).point(F.col("ts"))
    ops = events.select("user_id", hour.alias("t"), F.col("event_type").alias("op"))
    asked = events.select("user_id").distinct().select("user_id", F.explode(F.sequence(F.lit(0), F.lit(700), F.lit(100))).alias("at"))
    return joins.state_at(ops, asked, ["user_id"])


add("x_state_at", _state, "WITH o AS (SELECT user_id, CAST(date_diff('hour', TIMESTAMP '2024-01-01', ts) AS INTEGER) AS t, max(event_type) AS op FROM events GROUP BY 1, 2), a AS (SELECT DISTINCT user_id, CAST(i AS INTEGER) AS at FROM events, range(0, 701, 100) r(i)) SELECT a.user_id, a.at, o.op AS state FROM a ASOF LEFT JOIN o ON a.user_id = o.user_id AND a.at >= o.t")


def _sql_lifespans(spark: SparkSession, sf_dir: str) -> DataFrame:
    sqlapi.register(spark)
    storage.layout(graph(spark, sf_dir, "cosupp_week"), "single").register()
    return spark.sql("SELECT src, dst, lo, hi FROM hr_edges, LATERAL lifespan_intervals(label) WHERE src < dst AND label_has(label, 100)")


add("x_sql_lifespan_intervals", _sql_lifespans, f"WITH {tables_sql('cosupp_week')}, runs AS (SELECT src, dst, min(t) AS lo, max(t) AS hi FROM (SELECT *, t - row_number() OVER (PARTITION BY src, dst ORDER BY t) AS g FROM e WHERE src < dst) GROUP BY src, dst, g) SELECT * FROM runs WHERE (src, dst) IN (SELECT (src, dst) FROM e WHERE t = 100)")

# W11: the grid of layouts, index and truth, a query for each type and layout; the SQL works the truth of the pool out by itself.
def _grid_sql(kind: str, chosen: list, per_class: int = 250) -> str:
    name, shifts, n = metrics.GRID[kind]
    g = workload.SETTINGS[name][0]
    holds = {"every": "c = t_hi - t_lo + 1", "at_least": "c >= r"}.get(kind, "c > 0")
    ways = ", ".join(f"('{layout}', '{kernel}', {str(index).lower()})" for layout, kernel, index in chosen)
    return (
        f"WITH RECURSIVE {tables_sql(g)}, {workload.pool_sql(f'(SELECT count(*) FROM {_NODES[g]})', name, shifts, n)}, "
        "walk(t, u, node) AS (SELECT t, node, node FROM alive UNION SELECT w.t, w.u, e.dst FROM walk w JOIN e ON e.t = w.t AND e.src = w.node), comp AS (SELECT t, u AS node, min(node) AS comp FROM walk GROUP BY 1, 2), "
        "n AS (SELECT q.qid, t_lo, t_hi, r, count(b.node) AS c FROM q LEFT JOIN comp a ON a.node = q.src AND a.t BETWEEN t_lo AND t_hi LEFT JOIN comp b ON b.node = q.dst AND b.t = a.t AND b.comp = a.comp GROUP BY ALL), "
        f"truth AS (SELECT {holds} AS truth, least(count(*), {per_class}) AS n_queries FROM n GROUP BY 1) "
        f"SELECT '{kind}' AS kind, layout, kernel, use_index, CAST(truth AS VARCHAR) AS truth, n_queries, n_queries AS n_right FROM truth, (VALUES {ways}) v(layout, kernel, use_index)"
    )


for _kind in metrics.GRID:
    for _layout in ("multi", "words", "single"):
        _chosen = [w for w in metrics.WAYS if w[0] == _layout]
        add(f"w11_grid_{_kind}_{_layout}", lambda spark, sf_dir, kind=_kind, ways=_chosen: metrics.grid(spark, sf_dir, (kind,), ways=ways).select(*metrics.ANSWERS), _grid_sql(_kind, _chosen))

# W12: the point query on all layouts; W14: lengths of the interval and sizes of the batch; C7: what traversals touch.
_W12 = ", ".join(f"('{layout}', '{kernel}', {str(index).lower()})" for layout, kernel, index in [*metrics.WAYS, ("items", "items", True)])
add("w12_point_query_layouts", lambda spark, sf_dir: metrics.point_query(spark, sf_dir).select(*metrics.ANSWERS), _times_sql("at") + f", s AS (SELECT count(*) AS n_queries, count(*) FILTER (c > 0) AS n_true FROM n) SELECT 'at' AS kind, layout, kernel, use_index, n_true || ' true' AS truth, n_queries, n_queries AS n_right FROM s, (VALUES {_W12}) v(layout, kernel, use_index)".lstrip())
_SWEPT = " UNION ALL ".join(f"SELECT {length} AS n_points, {n} AS n_queries, count(*) AS n_met FROM times WHERE t < {length} AND qid < {n}" for length, n in metrics.SWEEP)
add("w14_sweep", lambda spark, sf_dir: metrics.sweep(spark, sf_dir).drop("ms"), _times_sql("all_times") + _SWEPT)
_TOUCHED = "SELECT false AS rules, {index} AS use_index, count(*) AS points_visited, (SELECT CAST(sum(t_hi - t_lo + 1) AS BIGINT) FROM q) - count(*) AS pruned, {resolved} AS resolved, (SELECT count(*) FROM {w}) - count(*) AS frontier_rows, (SELECT count(*) FROM {w} w JOIN e ON e.t = w.t AND e.src = w.node) AS edges_touched FROM {seeds}"
_some = workload.SETTINGS["some"][0]
add(
    "c7_work_counters",
    lambda spark, sf_dir: metrics.work(spark, sf_dir).drop("hops"),
    f"WITH RECURSIVE {tables_sql(_some)}, {workload.sql(f'(SELECT count(*) FROM {_NODES[_some]})', 'some')}, points AS (SELECT qid, src AS node, dst, CAST(unnest(range(t_lo, t_hi + 1)) AS INTEGER) AS t FROM q), c AS (SELECT p.* FROM points p SEMI JOIN alive a ON a.node = p.node AND a.t = p.t), c2 AS (SELECT c.* FROM c SEMI JOIN alive b ON b.node = c.dst AND b.t = c.t), "
    "w0(qid, t, node) AS (SELECT qid, t, node FROM points UNION SELECT w.qid, w.t, e.dst FROM w0 w JOIN e ON e.t = w.t AND e.src = w.node), w1(qid, t, node) AS (SELECT qid, t, node FROM c2 UNION SELECT w.qid, w.t, e.dst FROM w1 w JOIN e ON e.t = w.t AND e.src = w.node) "
    + _TOUCHED.format(index="false", resolved="CAST(0 AS BIGINT)", w="w0", seeds="points")
    + " UNION ALL "
    + _TOUCHED.format(index="true", resolved="(SELECT count(*) FROM q ANTI JOIN c2 USING (qid))", w="w1", seeds="c2"),
)
add("c7_rules_saved", lambda spark, sf_dir: metrics.work(spark, sf_dir, "at_least_month", (False, True), "at_least"))
