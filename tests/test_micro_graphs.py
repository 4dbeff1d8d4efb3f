"""Hand-made graphs whose answers can be checked by eye."""

import itertools

import pytest
from pyspark.sql import functions as F

from histreach import harness, historical, planner, reach, storage, topk, traverse, when
from histreach.iterate import Counters
from histreach.model import EvolvingGraph

KERNELS = [("multi", "components"), ("multi", "typed"), ("single", "labelled"), ("single", "label_sets"), ("words", "words"), ("words", "both_ends")]
U, V, A, B, W, Z = 1, 2, 3, 4, 5, 6


def graph(spark, edges, lo, hi, directed=False, alone=()):
    nodes = spark.createDataFrame(list(alone), "t int, node long") if alone else None
    return EvolvingGraph.from_edges(spark.createDataFrame(edges, "t int, src long, dst long"), lo, hi, directed, nodes)


def ask(spark, *rows):
    return spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "qid long, src long, dst long, t_lo int, t_hi int, r int")


def said(df, column="reachable"):
    return {r.qid: r[column] for r in df.collect()}


@pytest.mark.parametrize("layout,kernel", KERNELS)
def test_paths_may_change_but_never_mix_points(spark, layout, kernel):
    g = graph(spark, [(1, U, A), (1, A, V), (2, U, B), (2, B, V), (3, U, W), (4, W, V)], 1, 4)
    lay = storage.layout(g, layout)
    q = ask(spark, (U, V, 1, 2, 1), (U, V, 3, 4, 1), (U, V, 1, 4, 1))
    assert said(reach.every(lay, q, kernel=kernel)) == {0: True, 1: False, 2: False}
    assert said(reach.some(lay, q, kernel=kernel)) == {0: True, 1: False, 2: True}
    for index in (True, False):
        assert {(r.qid, r.t) for r in planner.reach_times(lay, q, index, kernel).collect()} == {(0, 1), (0, 2), (2, 1), (2, 2)}


@pytest.mark.parametrize("layout,kernel", KERNELS)
def test_word_border_open_run_and_ties(spark, layout, kernel):
    edges = [(t, U, V) for t in (62, 63, 64, 65, 66)] + [(t, A, B) for t in (1, 2, 4, 5)] + [(t, W, Z) for t in (1, 3, 4, 5)]
    lay = storage.layout(graph(spark, edges, 0, 80), layout)
    q = ask(spark, (U, V, 0, 80, 1), (A, B, 0, 80, 1), (W, Z, 1, 5, 1), (U, B, 0, 80, 1))
    got = {r.qid: (r.lo, r.hi, r.len) for r in when.longest_run(lay, q, kernel=kernel).collect()}
    assert got == {0: (62, 66, 5), 1: (1, 2, 2), 2: (3, 5, 3), 3: (None, None, None)}
    assert said(when.first(lay, q, kernel=kernel), "t") == {0: 62, 1: 1, 2: 1, 3: None}
    assert said(when.total(lay, q, kernel=kernel), "n_points") == {0: 5, 1: 4, 2: 4, 3: 0}


def test_label_token_is_no_substring(spark):
    lay = storage.layout(graph(spark, [(1, U, V), (11, U, W)], 0, 20), "single")
    assert lay.snapshot(1)[1].count() == 2
    assert {tuple(r) for r in lay.snapshot(11)[1].collect()} == {(U, W), (W, U)}


def test_empty_snapshot_alone_and_arguments(spark):
    g = graph(spark, [(1, U, V), (3, U, V)], 1, 3, alone=[(1, Z)])
    lay = storage.layout(g)
    q = ask(spark, (U, V, 1, 3, 0), (U, V, 1, 3, 2), (U, V, 1, 3, 9), (Z, Z, 1, 1, 1), (Z, Z, 2, 2, 1), (Z, U, 1, 1, 1))
    for kernel in ("components", "typed"):
        assert said(reach.at_least(lay, q, kernel=kernel)) == {0: True, 1: True, 2: False, 3: True, 4: False, 5: False}
        assert not said(reach.every(lay, q.where("qid = 0"), kernel=kernel))[0]
    with pytest.raises(ValueError):
        reach.some(lay, ask(spark, (U, V, 0, 3, 1)))


def test_direction(spark):
    g = graph(spark, [(1, U, V)], 1, 1, True)
    for layout, kernel in [("multi", "typed"), ("words", "words"), ("single", "labelled"), ("words", "both_ends")]:
        assert said(reach.at(storage.layout(g, layout), ask(spark, (U, V, 1, 1, 1), (V, U, 1, 1, 1)), kernel=kernel)) == {0: True, 1: False}


@pytest.mark.parametrize("wave", [1, 2, 5])
def test_waves_change_no_answer(spark, wave):
    edges = [(t, U, V) for t in (1, 2, 5, 6, 7)] + [(t, A, B) for t in (1, 3, 5)]
    lay = storage.layout(graph(spark, edges, 0, 9), "multi")
    q = ask(spark, (U, V, 0, 9, 3), (A, B, 0, 9, 3), (U, A, 0, 9, 1), (U, V, 5, 7, 3))
    for f in (reach.some, reach.every, reach.at_least, when.first, when.longest_run):
        assert sorted(map(tuple, f(lay, q).collect())) == sorted(map(tuple, f(lay, q, wave=wave).collect())), f.__name__


def test_invariants(spark):
    edges = [(t, a, b) for t in range(6) for a, b in itertools.combinations(range(1, 7), 2) if (a * 7 + b * 3 + t * 5) % 11 < 3]
    lay = storage.layout(graph(spark, edges, 0, 5))
    pairs = list(itertools.combinations(range(1, 7), 2))
    q = lambda r: ask(spark, *[(a, b, 0, 5, r) for a, b in pairs])
    every, some = said(reach.every(lay, q(1))), said(reach.some(lay, q(1)))
    assert said(reach.at_least(lay, q(1))) == some and said(reach.at_least(lay, q(6))) == every
    assert all(some[k] for k, v in every.items() if v)
    back = ask(spark, *[(b, a, 0, 5, 1) for a, b in pairs])
    assert said(reach.some(lay, back)) == some


def test_topk_seeds(spark):
    hub = [(t, 10, 20 + t) for t in range(6)] + [(t, 30 + t, 10) for t in range(6)]
    quiet = [(t, U, V) for t in range(4)]
    busy = [(t, 40 + t % 2, 50 + t) for t in range(6)]
    lay = storage.layout(graph(spark, hub + quiet + busy, 0, 5))
    best = topk.longest(lay, 0, 5, 1, batch=2).collect()
    assert [(r.u, r.v, r.value) for r in best] == [(U, V, 4)]
    assert topk.longest(lay, 0, 5, 1, seeds="k").collect()[0].value < 4
    everything = topk.most(lay, 0, 5, 1000)
    assert everything.count() == everything.select("u", "v").distinct().count() < 1000


def test_ties_all(spark):
    rows = spark.createDataFrame([(1, t) for t in (0, 1)] + [(2, t) for t in (3, 4)] + [(3, 9)], "k long, t int")
    assert historical.topk(rows, ["k"], 1, "total", "all").count() == 2
    assert historical.topk(rows, ["k"], 1, "continuous").collect()[0].k == 1


@pytest.mark.parametrize("piece", [1_000_000, 40])
def test_components_of_a_long_chain(spark, piece):
    """Whole in one task, or dealt to many: rounds grow with the logarithm of the chain."""
    lay = storage.layout(graph(spark, [(1, i, i + 1) for i in range(1, 1000)] + [(1, 2001, 2002), (2, 5, 6), (2, 9, 6)], 1, 3, alone=[(2, 77), (3, 78)]))
    counters = Counters()
    got = {(r.t, r.node): r.comp for r in traverse.components(lay, 1, 3, counters, piece).collect()}
    assert got == {**{(1, i): 1 for i in range(1, 1001)}, (1, 2001): 2001, (1, 2002): 2001, (2, 5): 5, (2, 6): 5, (2, 9): 5, (2, 77): 77, (3, 78): 78}
    assert counters.rounds <= 15 and (counters.rounds > 0) == (piece < 1000)


def test_nodes_named_by_strings(spark):
    rows = spark.createDataFrame([(1, "u", "ö"), (1, "ö", "v"), (2, "u", "a")], "t int, src string, dst string")
    lay = storage.layout(EvolvingGraph.from_edges(rows, 1, 2, False))
    for piece in (1_000_000, 1):
        got = {(r.t, r.node): r.comp for r in traverse.components(lay, 1, 2, piece=piece).collect()}
        assert got == {(1, "u"): "u", (1, "v"): "u", (1, "ö"): "u", (2, "a"): "a", (2, "u"): "a"}
    q = spark.createDataFrame([(0, "u", "v", 1, 2, 1), (1, "u", "a", 1, 2, 2)], "qid long, src string, dst string, t_lo int, t_hi int, r int")
    for kernel in ("components", "typed"):
        assert said(reach.at_least(lay, q, kernel=kernel)) == {0: True, 1: False}


def test_stored_components_are_worked_out_once(spark, tmp_path):
    edges = [(t, U, V) for t in range(9)] + [(t, V, A) for t in range(0, 9, 2)]
    lay = storage.layout(graph(spark, edges, 0, 8), path=f"file://{tmp_path}/g")
    q = ask(spark, (U, A, 3, 5, 1))
    assert said(when.total(lay, q), "n_points") == {0: 1} and [x[:2] for x in lay.closed] == [(3, 5)]
    assert said(when.total(lay, q.withColumn("t_hi", F.lit(4))), "n_points") == {0: 1} and len(lay.closed) == 1
    assert said(when.total(lay, ask(spark, (U, A, 0, 8, 1))), "n_points") == {0: 5}


@pytest.mark.parametrize("kernel,layout", [("typed", "multi"), ("words", "words")])
def test_rules_stop_searches_and_change_no_answer(spark, tmp_path, kernel, layout):
    """A chain whose far end is met late at some points: with the rules fewer rows enter frontiers."""
    edges = [(t, i, i + 1) for t in range(6) for i in range(1, 3 if t == 2 else 7)] + [(3, 1, 7), (4, 1, 7)]
    lay = storage.layout(graph(spark, edges, 0, 5, alone=[(2, 7)]), layout, path=f"file://{tmp_path}/g", stretch=True)
    q = ask(spark, (1, 7, 0, 5, 2))
    for f in (reach.some, reach.every, when.longest_run) if kernel == "typed" else (reach.at_least, when.first):
        with_rules, without = Counters(), Counters()
        a = f(lay, q, kernel=kernel, counters=with_rules).collect()
        assert a == f(lay, q, kernel=kernel, rules=False, counters=without).collect(), f.__name__
        assert with_rules.frontier_rows <= without.frontier_rows, f.__name__
        if f in (reach.some, reach.every, reach.at_least):
            assert with_rules.hops < without.hops, f.__name__


def test_rules_saved_are_those_of_the_question(spark, monkeypatch):
    """Batches may go by names of their own; the rules are those of at_least, and a kind that has none is refused."""
    edges = [(t, i, i + 1) for t in range(4) for i in range(1, 7)] + [(3, 1, 7)]
    lay = storage.layout(graph(spark, edges, 0, 5, alone=[(4, 9)]))
    q = ask(spark, (1, 7, 0, 3, 1), (1, 9, 0, 4, 1), (1, 7, 0, 5, 5))
    monkeypatch.setattr(harness, "lay", lambda *how: lay)
    monkeypatch.setattr(harness, "batch", lambda *how: q)
    rows = {(r.rules, r.use_index): r for r in harness.QUERIES["c7_rules_saved"](spark, "").collect()}
    # the first meets its end at point 3 after a hop, the others cannot be met often enough
    assert (rows[True, True].points_visited, rows[True, True].resolved, rows[True, True].hops) == (4, 2, 2)
    assert (rows[True, True].frontier_rows, rows[True, True].edges_touched) == (5, 5)
    assert rows[False, True].points_visited == 8 and rows[True, True].frontier_rows < rows[False, True].frontier_rows
    assert rows[True, False].points_visited == 15 and rows[True, False].frontier_rows < rows[False, False].frontier_rows
    with pytest.raises(ValueError):
        planner.reach_times(lay, q, kind="at_least_month")


def test_the_index_resolves_queries(spark):
    lay = storage.layout(graph(spark, [(0, U, V), (1, U, A), (2, U, V), (5, U, V)], 0, 5))
    q = ask(spark, (U, V, 0, 5, 4), (U, V, 0, 5, 2), (U, Z, 0, 5, 1))
    for f, left in ((reach.every, 0), (reach.at_least, 3), (reach.some, 6)):
        counters = Counters()
        f(lay, q, counters=counters).collect()
        assert counters.points_visited == left, f.__name__
    bounds = {r.qid: r.bound for r in planner.prune(q, lay, "longest_run").collect()}
    assert bounds == {0: 1, 1: 1, 2: 0}


def test_topk_of_alike_nodes_and_ties(spark):
    """One giant component: the least pairs win, whatever batches and classes are taken."""
    edges = [(t, i, i + 1) for t in range(4) for i in range(1, 40)] + [(t, 50, 51) for t in range(3)] + [(4, 3, 60)]
    lay = storage.layout(graph(spark, edges, 0, 4))
    want = [(1, 1, v, 4) for v in range(2, 9)]
    for batch in (2, 256):
        for f in (topk.longest, topk.most):
            got = [(1, r.u, r.v, r.value) for r in f(lay, 0, 4, 7, batch=batch).orderBy("rank").collect()]
            assert got == want, (f.__name__, batch)
    assert topk.most(lay, 0, 4, 5, ties="all").count() == 40 * 39 // 2


@pytest.mark.parametrize("hops", [1, 2, 3, 4])
def test_both_ends_with_a_bound(spark, hops):
    lay = storage.layout(graph(spark, [(1, i, i + 1) for i in range(1, 6)], 1, 1), "words")
    seeds = spark.createDataFrame([(0, 1, 1), (1, 1, 1), (2, 1, 1)], "qid long, t int, node long")
    targets = spark.createDataFrame([(0, 2), (1, 4), (2, 5)], "qid long, node long")
    met = {r.qid for r in traverse.words(lay, seeds, True, hops, targets).collect()}
    assert met == {k for k, d in ((0, 1), (1, 3), (2, 4)) if d <= hops}


@pytest.mark.parametrize("layout,kernel", [("multi", "typed"), ("single", "labelled")])
def test_queries_at_one_node_share_a_row(spark, monkeypatch, layout, kernel):
    """130 searches along one chain: few rows are written a hop, while counters still count each query."""
    landed, land = [], traverse.Rounds.land
    monkeypatch.setattr(traverse.Rounds, "land", lambda self, *how: landed.append(land(self, *how)) or landed[-1])
    lay = storage.layout(graph(spark, [(1, i, i + 1) for i in range(1, 4)], 1, 1, alone=[(1, 9)]), layout)
    q = ask(spark, *[(1, 4 if i % 2 else 9, 1, 1, 1) for i in range(130)])
    counters = Counters(edges=True)
    assert {r.qid for r in planner.reach_times(lay, q, kernel=kernel, targets_stop=False, counters=counters).collect()} == set(range(1, 130, 2))
    assert counters.frontier_rows == 3 * 130 and counters.edges_touched == 6 * 130
    assert sum(landed) <= 4 * 3
