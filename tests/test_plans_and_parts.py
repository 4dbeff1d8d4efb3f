"""Codecs, axes, operations, plans, streams."""

import os
import random

import pytest
from pyspark.sql import functions as F

from histreach import planner, reach, storage, streaming, timeindex, traverse
from histreach.functions import lifespan
from histreach.iterate import Counters
from histreach.model import EvolvingGraph
from histreach.sources import ORIGIN, copart_month, read_edges
from histreach.timeaxis import TimeAxis

SF = "/root/testdata/sf0.001"


def test_codecs_round_trip(spark):
    points = [(k, t) for k, ts in ((1, (0, 1, 2, 63, 64, 65)), (2, (5,)), (3, (127, 128))) for t in ts]
    rows = spark.createDataFrame(points + points[:2], "k long, t int")
    back = lambda df: sorted(map(tuple, df.select("k", "t").collect()))
    assert back(lifespan.intervals_to_points(lifespan.canonical(rows, ["k"]), ["k"])) == sorted(points)
    assert back(lifespan.from_words(lifespan.to_words(rows, ["k"]), ["k"])) == sorted(points)
    label = rows.groupBy("k").agg(lifespan.to_label(F.collect_list("t")).alias("l"))
    assert {r.k: r.l for r in label.collect()}[1] == "0,1,2,63,64,65"
    assert back(label.select("k", F.explode(lifespan.from_label(F.col("l"))).alias("t"))) == sorted(points)
    life = lifespan.canonical(rows, ["k"]).where("k = 1")
    assert life.select(lifespan.duration(F.col("life")), lifespan.longest_run(F.col("life")), lifespan.contains(F.col("life"), F.lit(64)), lifespan.contains(F.col("life"), F.lit(3))).first()[:] == (6, 3, True, False)


def test_algebra_of_lifespans_by_interval_and_by_word(spark):
    """Both forms agree, and neither works an array out again inside a lambda over its own elements."""
    points = {1: {0, 1, 2, 63, 64, 90}, 2: {1, 2, 3, 64, 65, 200}, 3: {5}, 4: set(range(0, 256, 3))}
    rows = spark.createDataFrame([(k, t) for k, ts in points.items() for t in ts], "k long, t int")
    spans, words = lifespan.canonical(rows, ["k"]), lifespan.word_arrays(rows, ["k"], 0, 255)
    a, b = F.col("a"), F.col("b")
    both = lambda df: df.toDF("x", "a").crossJoin(df.toDF("y", "b"))
    got = {(r.x, r.y): r[2:] for r in both(spans).select("x", "y", lifespan.intersect(a, b), lifespan.union(a, b)).collect()}
    counts = {(r.x, r.y): r[2:] for r in both(words).select("x", "y", lifespan.duration_words(lifespan.intersect_words(a, b)), lifespan.duration_words(lifespan.union_words(a, b))).collect()}
    for (x, y), lives in got.items():
        for life, want in zip(lives, (points[x] & points[y], points[x] | points[y])):
            assert [p for i in life for p in range(i.lo, i.hi + 1)] == sorted(want)
            assert all(i.hi + 1 < j.lo for i, j in zip(life, life[1:]))
        assert counts[x, y] == (len(points[x] & points[y]), len(points[x] | points[y]))
    plan = spans.select(lifespan.union(F.col("life"), F.col("life")))._jdf.queryExecution().optimizedPlan().toString()
    assert "array_contains" not in plan and plan.split(" AS ")[0].count("array_union") == 1


def test_word_masks(spark):
    rows = spark.createDataFrame([(0, 63, 0), (3, 5, 0), (60, 70, 0), (60, 70, 1), (0, 1, 1)], "lo int, hi int, w int")
    got = [bin(r[0] & (1 << 64) - 1).count("1") for r in rows.select(lifespan.word_mask(F.col("lo"), F.col("hi"), F.col("w"))).collect()]
    assert got == [64, 3, 4, 7, 0]


def test_operations_give_the_same_history(spark):
    ops = spark.createDataFrame([(1, "add", 1, 2), (4, "remove", 1, 2), (2, "add", 2, 3), (6, "add", 2, 1)], "t int, op string, src long, dst long")
    g = EvolvingGraph.from_ops(ops, 0, 7)
    assert {tuple(r) for r in g.one_way().select("t", "src", "dst").collect()} == {(t, 1, 2) for t in (1, 2, 3, 6, 7)} | {(t, 2, 3) for t in range(2, 8)}


def test_operations_beyond_the_last_point_are_kept(spark):
    """Closed stretches are whole wherever they lie; an open one lasts to the last point, so none opens after it."""
    ops = spark.createDataFrame([(2, "add", 1, 2), (6, "remove", 1, 2), (7, "add", 2, 3), (9, "remove", 2, 3), (8, "add", 3, 4), (1, "add", 4, 5)], "t int, op string, src long, dst long")
    g = EvolvingGraph.from_ops(ops, 0, 4)
    assert {tuple(r) for r in g.one_way().select("t", "src", "dst").collect()} == {(t, 1, 2) for t in range(2, 6)} | {(7, 2, 3), (8, 2, 3)} | {(t, 4, 5) for t in range(1, 5)}


def test_operational_axis_counts_operations(spark):
    rows = spark.range(25).selectExpr("timestamp_ntz'2024-01-01 00:00:00' + make_interval(0,0,0,0,0,cast(id * 17 as int)) ts", "id")
    got = {r.id: r.t for r in TimeAxis.operational(10).assign(rows, "ts", "id").collect()}
    assert got == {i: i // 10 for i in range(25)}


def test_report_and_stored_layouts_agree(spark, tmp_path):
    g = copart_month(spark, SF)
    lazy, stored = storage.layout(g, "multi"), storage.layout(g, "multi", path=f"file://{tmp_path}/multi")
    assert lazy.snapshot(30)[1].count() == stored.snapshot(30)[1].count()
    row = storage.report([stored]).first()
    assert (row.entity_nodes, row.time_nodes, row.n_types, row.relation_edges, row.time_links) == (200, 80, 81, 11679, 4950) and row.size_mb > 0


def test_plans_prune_partitions_and_stay_native(spark, tmp_path):
    g = copart_month(spark, SF)
    multi = storage.layout(g, "multi", path=f"file://{tmp_path}/m")
    plan = multi.snapshot(30)[1]._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(t" in plan and "= 30)]" in plan
    single = storage.layout(g, "single", path=f"file://{tmp_path}/s")
    assert "PartitionFilters: []" in single.snapshot(30)[1]._jdf.queryExecution().toString()
    assert "Python" not in storage.build_words(g)._jdf.queryExecution().toString()


def test_edge_lists_from_text(spark, tmp_path):
    (tmp_path / "e.csv").write_text("1,1,2\n2,x,3\n")
    rows = read_edges(spark, f"file://{tmp_path}/e.csv", "csv").collect()
    assert (rows[0].t, rows[0].src, rows[0].dst) == (1, 1, 2) and rows[1]._corrupt == "2,x,3"


def test_axis_units(spark):
    row = spark.sql("select timestamp_ntz'1997-03-05 10:00:00' ts")
    got = [row.select(TimeAxis.calendar(u, ORIGIN).point(F.col("ts"))).first()[0] for u in ("year", "month", "week", "day", "hour")]
    assert got == [2, 26, 113, 794, 794 * 24 + 10]


@pytest.mark.skipif(not os.path.exists(SF), reason="needs the given tables")
def test_stream_equals_batch(spark):
    from histreach.sources import EVENTS_ORIGIN

    events = spark.read.parquet(f"{SF}/events.parquet")
    t = TimeAxis.calendar("hour", EVENTS_ORIGIN).point(F.col("ts")).alias("t")
    batch = events.groupBy(t).agg(F.count("*").alias("n_events"), F.countDistinct("user_id").alias("n_users"))
    stream = streaming.replayed_user_hour(spark, SF)
    assert sorted(map(tuple, stream.collect())) == sorted(map(tuple, batch.collect()))


def test_open_lifespans_stream(spark, tmp_path):
    ops = spark.createDataFrame([(1, "add", 1, 2), (4, "remove", 1, 2), (5, "add", 1, 2), (2, "add", 3, 4)], "t int, op string, src long, dst long")
    ops.coalesce(1).write.parquet(f"{tmp_path}/ops")
    stream = streaming.open_lifespans(spark.readStream.schema(ops.schema).parquet(f"{tmp_path}/ops"))
    q = stream.writeStream.format("memory").queryName("spans").trigger(availableNow=True).start()
    q.awaitTermination()
    assert [tuple(r) for r in spark.table("spans").collect()] == [(1, 2, 1, 3)]


def _drained(stream, spark, name, mode="append"):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name).collect(), q


def test_windows_sessions_and_late_rows(spark, tmp_path):
    at = lambda h, m: f"2024-01-01 {h:02d}:{m:02d}:00"
    early = [(1, at(0, 5), 7), (2, at(0, 10), 7), (3, at(0, 50), 8), (2, at(0, 10), 7)]
    later = [(4, at(9, 0), 7), (5, at(0, 1), 9)]
    for k, rows in enumerate((early, later, [(6, at(20, 0), 1)])):
        spark.createDataFrame(rows, "event_id long, ts string, user_id long").selectExpr("event_id", "cast(ts as timestamp_ntz) ts", "user_id").coalesce(1).write.parquet(f"{tmp_path}/in{k}")
        import shutil

        (tmp_path / "all").mkdir(exist_ok=True)
        part = next((tmp_path / f"in{k}").glob("*.parquet"))
        shutil.copy(part, tmp_path / "all" / f"{k}.parquet")
        os.utime(tmp_path / "all" / f"{k}.parquet", (1_700_000_000 + k, 1_700_000_000 + k))
    events = lambda: streaming.source(spark, f"{tmp_path}/all", "*.parquet")
    rows, q = _drained(streaming.tumbling(events()), spark, "tumbling")
    assert {(r.window.start.hour, r.n_events, r.n_users) for r in rows} == {(0, 4, 2), (9, 1, 1)}
    assert streaming.late_rows(q) == 1
    rows, _ = _drained(streaming.sessions(events()), spark, "sessions")
    assert {(r.user_id, r.session_window.start.hour, r.n_events) for r in rows} == {(7, 0, 3), (8, 0, 1), (7, 9, 1)}
    rows, _ = _drained(streaming.sliding(events()), spark, "sliding")
    assert {(r.window.start.day, r.window.start.hour, r.user_id, r.n_events) for r in rows} >= {(1, 0, 7, 3), (1, 0, 8, 1), (1, 8, 7, 1), (1, 9, 7, 1)}
    rows, _ = _drained(streaming.once_each(events()), spark, "once")
    assert sorted(r.event_id for r in rows)[:4] == [1, 2, 3, 4]


def test_buckets_summary_and_stretches(spark, tmp_path):
    from histreach import metrics, sources

    g = copart_month(spark, SF)
    sources.write_bucketed(g.edges, "bucketed_edges", ["src"], 4)
    stored = spark.table("bucketed_edges")
    assert stored.count() == g.edges.count()
    plan = stored.groupBy("src").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    spark.sql("DROP TABLE bucketed_edges")
    rows = spark.createDataFrame([("multi", True, "true", 2.0, 10), ("multi", True, "false", 4.0, 10), ("single", False, "true", 9.0, 10)], "layout string, use_index boolean, truth string, ms_per_query double, n_queries long")
    got = {(r.layout, r.use_index, r.truth): (r.ms_per_query, r.n_queries) for r in metrics.summary(rows).collect()}
    assert got["multi", True, None] == (3.0, 20) and got[None, None, None] == (5.0, 30)
    stretched = storage.layout(g, "multi", path=f"file://{tmp_path}/s", stretch=True)
    assert stretched.snapshot(30)[1].count() == storage.layout(g).snapshot(30)[1].count()
    assert "PartitionFilters: [isnotnull(stretch" in stretched.snapshot(30)[1]._jdf.queryExecution().toString()


def test_hops_read_one_table_each(spark):
    """A hop's plan joins the frontier without shuffling the edges."""
    from histreach import traverse
    from histreach.iterate import near

    g = copart_month(spark, SF)
    edges = g.edges.select("t", F.col("src").alias("node"), "dst")
    frontier = spark.createDataFrame([(0, 30, 1)], "qid long, t int, node long")
    plan = edges.join(near(frontier, 1), ["t", "node"])._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and traverse.PIECE > 0
    assert "Broadcast" not in near(frontier, 10**9)._jdf.queryExecution().toString()


def test_edges_are_narrowed_to_the_asked_points(spark, tmp_path):
    r = random.Random(3)
    rows = [(t, r.randrange(9), r.randrange(9)) for t in range(140) for _ in range(5)]
    g = EvolvingGraph.from_edges(spark.createDataFrame(rows, "t int, src long, dst long"), 0, 139, False)
    asked = spark.createDataFrame([(i, i % 9, (i * 5 + 1) % 9, 60, 69, 3) for i in range(30) if i % 9 != (i * 5 + 1) % 9], "qid long, src long, dst long, t_lo int, t_hi int, r int")
    want = sorted(map(tuple, planner.reach_times(storage.layout(g), asked).collect()))
    for kind, kernels in (("words", ("words", "both_ends")), ("single", ("labelled", "label_sets"))):
        lay = storage.layout(g, kind, path=f"file://{tmp_path}/{kind}")
        few = storage.narrowed(lay, 60, 69)["edges"]
        points = lifespan.from_words(few, ["src", "dst"]) if kind == "words" else few.select("src", "dst", F.explode(lifespan.from_label(F.col("label"))).alias("t"))
        inside = {tuple(x) for x in points.where("t between 60 and 69").select("src", "dst", "t").collect()}
        assert inside == {tuple(x) for x in g.edges.where("t between 60 and 69").select("src", "dst", "t").collect()}
        assert kind == "single" or points.where("t not between 60 and 69").isEmpty()
        assert storage.narrowed(lay, 0, 139)["edges"] is lay["edges"]
        for kernel in kernels:
            assert sorted(map(tuple, planner.reach_times(lay, asked, kernel=kernel, targets_stop=False).collect())) == want, kernel
    assert want


@pytest.mark.parametrize("kind,kernel,directed", [("multi", "typed", False), ("single", "labelled", True), ("words", "words", False)])
def test_snapshots_searched_in_tasks(spark, monkeypatch, kind, kernel, directed):
    """All hops of a point in one task: answers and counts of the search hop by hop, which takes what is too large."""
    r = random.Random(7)
    rows = [(t, f"n{r.randrange(12)}", f"n{r.randrange(12)}") for t in range(60, 70) for _ in range(4 + t % 7)] + [(t, f"c{i}", f"c{i + 1}") for t in (61, 69) for i in range(3)]
    g = EvolvingGraph.from_edges(spark.createDataFrame(rows, "t int, src string, dst string"), 60, 69, directed)
    pairs = [(f"n{i % 12}", f"n{(i * 5 + 1) % 12}") for i in range(80)] + [("c0", "c3"), ("c0", "nowhere"), ("n1", "n1")]
    q = spark.createDataFrame([(i, a, b, 60, 69, 2) for i, (a, b) in enumerate(pairs)], "qid long, src string, dst string, t_lo int, t_hi int, r int")
    landed, land = [], traverse.Rounds.land
    monkeypatch.setattr(traverse.Rounds, "land", lambda self, *how: landed.append(land(self, *how)) or landed[-1])

    def run(largest, stop):
        monkeypatch.setattr(traverse, "LARGEST", largest)
        landed.clear()
        c = Counters(edges=True)
        found = planner.reach_times(storage.layout(g, kind), q, use_index=False, kernel=kernel, targets_stop=stop, counters=c).collect()
        assert len(found) == len(set(found))
        return sorted(map(tuple, found)), (c.frontier_rows, c.edges_touched, c.hops), len(landed)

    want, counts, rounds = run(0, True)
    assert run(10**6, True) == (want, counts, 0) and rounds > 2 and (80, 69) in want
    assert run(10**6, False)[0] == want
    assert kind != "words" or run(14, True)[0] == want


def test_items_searched_in_tasks(spark, tmp_path, monkeypatch):
    """People and items may have the same ids; a stored layout reads no edges, and no hop lands a round of its own."""
    r = random.Random(9)
    rows = [(t, 10 * t + r.randrange(7), r.randrange(14)) for t in range(5) for _ in range(12)] + [(2, 90 + i // 2, 30 + (i + 1) // 2) for i in range(6)]
    g = EvolvingGraph.from_interactions(spark.createDataFrame(rows, "t int, item long, node long"), 0, 4)
    ask = [(i, i % 14, (i * 5 + 1) % 14) for i in range(60)] + [(60, 30, 33), (61, 30, 99), (62, 4, 4)]
    q = spark.createDataFrame([(i, a, b, 0, 4, 1) for i, a, b in ask], "qid long, src long, dst long, t_lo int, t_hi int, r int")
    want = sorted(map(tuple, planner.reach_times(storage.layout(g), q).collect()))
    some = {i: any(k == i for k, _ in want) for i, _, _ in ask}
    lay = storage.layout(g, "items", path=f"file://{tmp_path}/items", stretch=True)
    landed, land = [], traverse.Rounds.land
    monkeypatch.setattr(traverse.Rounds, "land", lambda self, *how: landed.append(land(self, *how)) or landed[-1])
    for index in (True, False):
        found = planner.reach_times(lay, q, index, "items", kind="some", by_snapshot=True).collect()
        assert sorted(map(tuple, found)) == want and (60, 2) in want and not landed
    assert {x.qid: x.reachable for x in reach.some(lay, q, kernel="items", wave="snapshot").collect()} == some and not landed
    monkeypatch.setattr(traverse, "LARGEST", 8)  # larger snapshots go hop by hop
    lay.counted.clear()
    assert {x.qid: x.reachable for x in reach.some(lay, q, kernel="items", wave="snapshot").collect()} == some and landed


def test_snapshots_of_one_folder_are_written_by_several_tasks(spark, tmp_path):
    g = EvolvingGraph.from_edges(spark.range(960).selectExpr("cast(id % 32 as int) t", "id src", "id + 1 dst"), 0, 31, False)
    lay = storage.layout(g, path=f"file://{tmp_path}/g", stretch=True)
    assert len(lay["edges"].inputFiles()) > 2
    seen = lay["edges"].select("t", F.input_file_name().alias("f")).distinct()
    assert seen.count() == 32  # a point's edges lie together
    assert sorted(map(tuple, lay["edges"].select("t", "src", "dst").collect())) == sorted(map(tuple, g.edges.select("t", "src", "dst").collect()))


@pytest.mark.parametrize("kind,kernel", [("multi", "typed"), ("words", "words"), ("single", "labelled")])
def test_the_index_is_asked_for_few_nodes(spark, monkeypatch, kind, kernel):
    """No search takes the whole index, whose points can pass for a small table and be copied through the driver."""
    taken, points = [], timeindex.points
    monkeypatch.setattr(timeindex, "points", lambda *how: taken.append(points(*how)) or taken[-1])
    g = EvolvingGraph.from_edges(spark.range(900).selectExpr("cast(id % 9 as int) t", "id div 9 src", "id div 9 + 1 dst"), 0, 8, False)
    q = spark.createDataFrame([(0, 1, 1, 0, 8, 1), (1, 3, 5, 0, 8, 1), (2, 500, 500, 0, 8, 1)], "qid long, src long, dst long, t_lo int, t_hi int, r int")
    for index in (False, True):
        taken.clear()
        found = planner.reach_times(storage.layout(g, kind), q, index, kernel).collect()
        assert sorted(map(tuple, found)) == [(i, t) for i in (0, 1) for t in range(9)]
        assert taken and all(df.select("node").distinct().count() <= 3 for df in taken)


@pytest.mark.parametrize("directed", [False, True])
def test_sets_of_instants_are_searched_in_tasks(spark, monkeypatch, directed):
    r = random.Random(11)
    rows = [(t, r.randrange(12), r.randrange(12)) for t in range(60, 70) for _ in range(7)]
    g = EvolvingGraph.from_edges(spark.createDataFrame(rows, "t int, src long, dst long"), 60, 69, directed)
    q = spark.createDataFrame([(i, i % 12, (i * 5 + 1) % 12, 60, 69, 2) for i in range(40)], "qid long, src long, dst long, t_lo int, t_hi int, r int")
    landed, land = [], traverse.Rounds.land
    monkeypatch.setattr(traverse.Rounds, "land", lambda self, *how: landed.append(land(self, *how)) or landed[-1])
    lay, found = storage.layout(g, "single"), {}
    for largest in (10**6, 6 if directed else 13):
        monkeypatch.setattr(traverse, "LARGEST", largest)
        landed.clear()
        found[largest] = sorted(map(tuple, planner.reach_times(lay, q, kernel="label_sets", kind="some").collect()))
        assert (largest < 10**6) == bool(landed)
    assert found[10**6] == found[largest] == sorted(map(tuple, planner.reach_times(lay, q, kernel="labelled").collect())) and found[largest]


def test_edges_of_interactions_go_both_ways_once(spark, tmp_path):
    """Pairs that meet in several items are one edge, which a stored layout writes without dealing both orientations."""
    r = random.Random(5)
    rows = [(t, i, r.randrange(9)) for t in range(3) for i in range(8) for _ in range(4)]
    g = EvolvingGraph.from_interactions(spark.createDataFrame(rows, "t int, item long, node long"), 0, 2)
    want = sorted({(t, a, b) for t, i, a in rows for u, j, b in rows if (t, i) == (u, j) and a != b})
    for stretch in (False, True):
        lay = storage.layout(g, path=f"file://{tmp_path}/{stretch}", stretch=stretch)
        for edges in (g.edges, lay["edges"]):
            assert sorted(map(tuple, edges.select("t", "src", "dst").collect())) == want
        for nodes in (g.nodes, lay["index"]):
            assert sorted(map(tuple, nodes.select("t", "node").collect())) == sorted({(t, a) for t, _, a in rows})
    links = g.links
    assert links.count() < len(want) and links.where("src >= dst").isEmpty()
    assert sorted(map(tuple, lifespan.from_words(storage.build_words(g), ["src", "dst"]).select("t", "src", "dst").collect())) == want
    assert sorted((int(t), x.src, x.dst) for x in storage.build_single(g).collect() for t in x.label.split(",")) == want
