"""Traversals of many queries at many points at once.

Each takes seeds(qid, t, node) and gives visited(qid, t, node, hop). A path lies within one snapshot. With targets
(qid, node), a query's point is done as soon as its target is met there; with settled, after each hop the points that
can no longer change an answer are done too.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from .functions import lifespan
from .iterate import Counters, Rounds, cut, near
from .model import within
from .storage import Layout, prepared

Step = Callable[[DataFrame], DataFrame]
#: (points met, points still open), both (qid, t), to the points or whole queries to close; whether the points met in the
#: last round are enough for it.
Settled = tuple[Callable[[DataFrame, DataFrame], DataFrame], bool]
#: Edges of a snapshot that one task joins up; a larger snapshot is dealt to several and joined by rounds.
PIECE = 1_000_000


def _none() -> Column:
    return F.lit(0).cast("long")


def _aimed(seeds: DataFrame, targets: DataFrame | None, keys: list[str]) -> DataFrame:
    """Seeds with the node that ends their search, carried along so that no hop has to join for it; null without one."""
    if targets is None:
        return seeds.select(*keys, F.lit(None).cast(seeds.schema["node"].dataType).alias("goal"))
    return seeds.select(*keys).join(targets.select("qid", F.col("node").alias("goal")), "qid", "left").select(*keys, "goal")


def _spread(lay: Layout, seeds: DataFrame, step: Step, max_hops: int | None, targets: DataFrame | None, counters: Counters | None, settled: Settled | None = None) -> DataFrame:
    """Hop by hop: neighbours of the frontier, without what was seen before.

    Both come together in one aggregation. Where edges go both ways, a neighbour was seen in the last two rounds or never.
    """
    walk = Rounds(seeds.sparkSession, "walk")
    rows = walk.land(_aimed(seeds, targets, ["qid", "t", "node"]).distinct())
    while rows and (max_hops is None or len(walk.sizes) <= max_hops):
        open_ = walk.last()
        if targets is not None:
            met = open_.where("node = goal").select("qid", "t")  # a round has each (qid, t, node) once
            open_ = open_.join(near(met, rows), ["qid", "t"], "left_anti")
            if settled is not None:
                rule, last_is_enough = settled
                got = met if last_is_enough else walk.all().where("node = goal").select("qid", "t").distinct()
                gone = rule(got, open_.select("qid", "t").distinct())
                open_ = open_.join(near(gone, rows), gone.columns, "left_anti")
        reached = step(near(open_, rows)).withColumn("new", F.lit(1))
        if counters is not None and counters.edges:
            counters.edges_touched += reached.count()
        seen = walk.all().drop("hop") if lay.graph.directed else walk.recent()[0]
        both = reached.unionByName(seen.withColumn("new", F.lit(0)))
        fresh = both.groupBy("qid", "t", "node").agg(F.min("new").alias("new"), F.min("goal").alias("goal")).where("new = 1")
        rows = walk.land(fresh.select("qid", "t", "node", "goal"))
        if counters is not None:
            counters.hop(rows)
    return walk.all().select("qid", "t", "node", "hop")


def _typed_step(lay: Layout, carry: list[str]) -> Step:
    edges = lay["edges"].select("t", F.col("src").alias("node"), "dst")
    return lambda f: edges.join(f, ["t", "node"]).select("t", F.col("dst").alias("node"), *carry)


def _labelled_step(lay: Layout, carry: list[str]) -> Step:
    edges = lay["edges"].select(F.col("src").alias("node"), "dst", "label")
    return lambda f: edges.join(f, "node").where(lifespan.label_has(F.col("label"), F.col("t"))).select("t", F.col("dst").alias("node"), *carry)


def _items_step(lay: Layout, check: str, carry: list[str]) -> Step:
    part, index = lay["interaction"].select("item", "node"), lay["item_index"].select("item", "t")

    def step(f: DataFrame) -> DataFrame:
        if check == "before":
            items = part.join(index, "item").join(f, ["node", "t"]).select("t", "item", *carry)
        else:
            items = part.join(f, "node").select("t", "item", *carry).distinct().join(index, ["item", "t"], "left_semi")
        return items.join(part, "item").select("t", "node", *carry)

    return step


#: Queries that share a number in packed searches.
PACK = 64


def _pack(df: DataFrame, keys: list[str], name: str = "bits") -> DataFrame:
    """Rows (qid, keys) -> (g, keys, bits): query qid at bit qid % 64 of the group qid div 64, rounded down."""
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod("qid", F.lit(PACK)).cast("int"))
    return df.select(F.floor(F.col("qid") / PACK).cast("long").alias("g"), *keys, bit.alias(name)).groupBy("g", *keys).agg(F.bit_or(name).alias(name))


def _unpack(df: DataFrame, kind: str, keys: list[str]) -> DataFrame:
    rows = df.select("g", *keys, "bits", F.explode(F.sequence(F.lit(0), F.lit(PACK - 1))).alias("b")).where("getbit(bits, b) = 1")
    return rows.select((F.col("g") * PACK + F.col("b")).cast(kind).alias("qid"), *keys)


def meetings(lay: Layout, seeds: DataFrame, ends: DataFrame, how: str = "typed", stop: bool = True, counters: Counters | None = None, settled: Settled | None = None) -> DataFrame:
    """(qid, t): the points at which the search from seeds(qid, t, node) meets its query's end in ends(qid, node).

    The same hops as typed, labelled and via_items, with 64 queries a number: searches that are at one node at one point
    are one row. qid must be whole. stop: a query's point is done once its end is met. Counters count queries, not rows.
    """
    carry = ["g", "bits"]
    step = {"typed": lambda: _typed_step(lay, carry), "labelled": lambda: _labelled_step(lay, carry), "items": lambda: _items_step(lay, "after", carry), "items_dated": lambda: _items_step(lay, "before", carry)}[how]()
    kind = seeds.schema["qid"].dataType.simpleString()
    goals = cut(_pack(ends, ["node"], "goal"))
    goals = near(goals, goals.count())
    each = F.sum(F.bit_count("bits"))

    def met_in(rows: DataFrame) -> DataFrame:
        at = rows.join(goals, ["g", "node"]).select("g", "t", F.col("bits").bitwiseAND(F.col("goal")).alias("bits")).where("bits <> 0")
        return at.groupBy("g", "t").agg(F.bit_or("bits").alias("bits"))

    def less(rows: DataFrame, gone: DataFrame, on: list[str], n: int) -> DataFrame:
        rest = F.col("bits").bitwiseAND(F.bitwise_not(F.coalesce("gone", _none())))
        return rows.join(near(gone, n), on, "left").withColumn("bits", rest).where("bits <> 0").drop("gone")

    walk = Rounds(seeds.sparkSession, "walk")
    rows = walk.land(_pack(seeds, ["t", "node"]))
    while rows:
        open_ = walk.last()
        if stop:
            met = met_in(open_)
            open_ = less(open_, met.withColumnRenamed("bits", "gone"), ["g", "t"], rows)
            if settled is not None:
                rule, last_is_enough = settled
                got = _unpack(met if last_is_enough else met_in(walk.all()), kind, ["t"])
                gone = rule(got, _unpack(open_.groupBy("g", "t").agg(F.bit_or("bits").alias("bits")), kind, ["t"]))
                side = [c for c in gone.columns if c == "t"]
                open_ = less(open_, _pack(gone, side, "gone"), ["g", *side], rows * PACK)
        reached = step(near(open_, rows)).withColumn("old", _none())
        seen = walk.all().drop("hop") if lay.graph.directed else walk.recent()[0]
        both = reached.unionByName(seen.select("g", "t", "node", _none().alias("bits"), F.col("bits").alias("old")))
        new = both.groupBy("g", "t", "node").agg(F.bit_or("bits").bitwiseAND(F.bitwise_not(F.bit_or("old"))).alias("bits"), each.alias("touched"))
        touched = Observation()
        if counters is not None and counters.edges:
            new = new.observe(touched, F.sum("touched").alias("n"))
        rows = walk.land(new.where("bits <> 0").select("g", "t", "node", "bits"), each)
        if counters is not None:
            counters.hop(walk.weights[-1])
            counters.edges_touched += (touched.get["n"] or 0) if counters.edges else 0
    return _unpack(met_in(walk.all()), kind, ["t"])


def typed(lay: Layout, seeds: DataFrame, max_hops: int | None = None, targets: DataFrame | None = None, counters: Counters | None = None, settled: Settled | None = None) -> DataFrame:
    """Over the edges of each point's own type: the join's key holds the point, so only its partitions are read."""
    return _spread(lay, seeds, _typed_step(lay, ["qid", "goal"]), max_hops, targets, counters, settled)


def labelled(lay: Layout, seeds: DataFrame, mode: str = "per_instant", max_hops: int | None = None, targets: DataFrame | None = None, counters: Counters | None = None, settled: Settled | None = None) -> DataFrame:
    """Over single edges whose label is read at every touch; per instant, or with the set of instants a node has left."""
    if mode == "per_instant":
        return _spread(lay, seeds, _labelled_step(lay, ["qid", "goal"]), max_hops, targets, counters, settled)
    edges = lay["edges"].select(F.col("src").alias("node"), "dst", "label")
    walk = Rounds(seeds.sparkSession, "walk")
    rows = walk.land(seeds.groupBy("qid", "node").agg(F.collect_set("t").alias("times")))
    while rows and (max_hops is None or len(walk.sizes) <= max_hops):
        shared = F.array_intersect("times", lifespan.from_label(F.col("label")))
        reached = edges.join(near(walk.last(), rows), "node").select("qid", F.col("dst").alias("node"), shared.alias("times")).where(F.size("times") > 0)
        seen = walk.all().drop("hop") if lay.graph.directed else walk.recent()[0]
        none = F.array().cast("array<int>")
        both = reached.select("qid", "node", "times", none.alias("old")).unionByName(seen.select("qid", "node", none.alias("times"), F.col("times").alias("old")))
        flat = lambda c: F.flatten(F.collect_set(c))
        fresh = both.groupBy("qid", "node").agg(F.array_except(flat("times"), flat("old")).alias("times")).where(F.size("times") > 0)
        rows = walk.land(fresh)
        if counters is not None:
            counters.hop(rows)
    return walk.all().select("qid", F.explode("times").alias("t"), "node", "hop")


def via_items(lay: Layout, seeds: DataFrame, check: str = "after", max_hops: int | None = None, targets: DataFrame | None = None, counters: Counters | None = None, settled: Settled | None = None) -> DataFrame:
    """From people to all items they took part in, each looked up in the index at the point, then to the items' people.

    check='before' joins the index to the interactions first, an ablation that the layout's owners did not have.
    """
    return _spread(lay, seeds, _items_step(lay, check, ["qid", "goal"]), max_hops, targets, counters, settled)


def _expand(frontier: DataFrame, seen: DataFrame, edges: DataFrame, keys: tuple[str, ...] = ("qid", "w", "node")) -> DataFrame:
    """One hop over words: the bits that are new at each node, by one aggregation of what is reached and what was seen."""
    side = [c for c in keys if c not in {"qid", "w", "node"}]
    on = edges.join(frontier, ["w", "node", *side]).select("qid", "w", F.col("dst").alias("node"), *side, "goal", F.col("bits").bitwiseAND(F.col("ebits")).alias("bits")).where("bits <> 0")
    both = on.withColumn("old", _none()).unionByName(seen.select(*keys, "goal", _none().alias("bits"), F.col("bits").alias("old")))
    new = both.groupBy(*keys).agg(F.bit_or("bits").bitwiseAND(F.bitwise_not(F.bit_or("old"))).alias("bits"), F.min("goal").alias("goal"))
    return new.where("bits <> 0").select(*keys, "goal", "bits")


def _less(frontier: DataFrame, gone: DataFrame, rows: int) -> DataFrame:
    """The frontier without the points gone(qid, w, gone)."""
    rest = F.col("bits").bitwiseAND(F.bitwise_not(F.coalesce("gone", _none())))
    return frontier.join(near(gone, rows), ["qid", "w"], "left").withColumn("bits", rest).where("bits <> 0").drop("gone")


def words(lay: Layout, seeds: DataFrame, both_ends: bool = False, max_hops: int | None = None, targets: DataFrame | None = None, counters: Counters | None = None, settled: Settled | None = None) -> DataFrame:
    """All queries and 64 points a number: a hop is one join and one bit_or. Gives (qid, w, node, hop, bits).

    both_ends needs targets and gives (qid, w, bits): the points at which the two frontiers meet; half the rounds.
    """
    edges = lay["edges"].select("w", F.col("src").alias("node"), "dst", F.col("bits").alias("ebits"))
    first = _aimed(lifespan.to_words(seeds, ["qid", "node"]), targets, ["qid", "w", "node", "bits"])
    if both_ends:
        return _meet(lay, first, edges, max_hops, counters)
    walk = Rounds(seeds.sparkSession, "walk")
    rows = walk.land(first)
    while rows and (max_hops is None or len(walk.sizes) <= max_hops):
        open_ = walk.last()
        if targets is not None:
            met = open_.where("node = goal")
            open_ = _less(open_, met.groupBy("qid", "w").agg(F.bit_or("bits").alias("gone")), rows)
            if settled is not None:
                rule, last_is_enough = settled
                points = lambda df: lifespan.from_words(df.groupBy("qid", "w").agg(F.bit_or("bits").alias("bits")), ["qid"])
                gone = rule(points(met if last_is_enough else walk.all().where("node = goal")), points(open_))
                if "t" in gone.columns:
                    open_ = _less(open_, lifespan.to_words(gone, ["qid"]).withColumnRenamed("bits", "gone"), rows)
                else:
                    open_ = open_.join(near(gone, rows), "qid", "left_anti")
        seen = walk.all() if lay.graph.directed else walk.recent()[0]
        rows = walk.land(_expand(near(open_, rows), seen, edges))
        if counters is not None:
            counters.hop(rows)
    return walk.all().select("qid", "w", "node", "hop", "bits")


def _meet(lay: Layout, first: DataFrame, edges: DataFrame, max_hops: int | None, counters: Counters | None) -> DataFrame:
    """Frontiers from source and target, both a hop further in each round; a point is done where they share a node.

    Balls that did not share a node before a round can do so only in its new nodes or in those of the round before, so
    nothing older is read. A point at which one side has nowhere left to go is done too. max_hops bounds the path.
    """
    both_ways = F.explode(F.array(F.lit(0), F.lit(1)))
    if lay.graph.directed:
        back = edges.select("w", F.col("dst").alias("node"), F.col("node").alias("dst"), "ebits")
        edges = edges.withColumn("side", F.lit(0)).unionByName(back.withColumn("side", F.lit(1)))
    else:
        edges = edges.withColumn("side", both_ways)
    far = first.groupBy("qid", "w", F.col("goal").alias("node")).agg(F.bit_or("bits").alias("bits"), F.min("node").alias("goal"))
    keys = ("qid", "w", "node", "side")
    walk = Rounds(first.sparkSession, "walk")
    ends = first.withColumn("side", F.lit(0)).unionByName(far.withColumn("side", F.lit(1)))
    rows = walk.land(ends.select(*keys, "goal", "bits"))
    of = lambda n: F.bit_or(F.when(F.col("side") == n, F.col("bits")).otherwise(_none()))

    def meeting(rounds: DataFrame) -> DataFrame:
        """(qid, w, bits) at which both sides have a node."""
        shared = rounds.groupBy("qid", "w", "node").agg(of(0).bitwiseAND(of(1)).alias("bits")).where("bits <> 0")
        return shared.groupBy("qid", "w").agg(F.bit_or("bits").alias("bits"))

    while rows and (max_hops is None or 2 * len(walk.sizes) <= max_hops + 1):
        recent, n = walk.recent()
        live = walk.last().groupBy("qid", "w").agg(of(0).bitwiseAND(of(1)).alias("live")).where("live <> 0")
        gone = meeting(recent).withColumnRenamed("bits", "gone")
        mask = live.join(near(gone, n), ["qid", "w"], "left").select("qid", "w", F.col("live").bitwiseAND(F.bitwise_not(F.coalesce("gone", _none()))).alias("mask"))
        open_ = walk.last().join(near(mask, rows), ["qid", "w"]).withColumn("bits", F.col("bits").bitwiseAND(F.col("mask"))).where("bits <> 0").drop("mask")
        seen = walk.all() if lay.graph.directed else recent
        rows = walk.land(_expand(near(open_, rows), seen, edges, keys))
        if counters is not None:
            counters.hop(rows)
    if max_hops is None or not walk.sizes[1:]:
        return meeting(walk.all())
    # an odd bound lets the last round be used by one side only
    reach = walk.all() if max_hops % 2 == 0 else walk.all().where(f"side = 0 or hop < {len(walk.sizes) - 1}")
    return meeting(reach)


# ---- whole snapshots in a task -----------------------------------------------------------------------------------

#: Edges, each way counted, of the points that one task searches; a larger snapshot is searched hop by hop.
LARGEST = 4_000_000
#: Edges of words up to which points stay together, though tasks may be idle.
LEAST = 100_000


def _csr(src: np.ndarray, dst: np.ndarray, bits: np.ndarray | None, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
    """Where each node's edges begin, their far ends, and the points that they hold."""
    order = np.argsort(src, kind="stable")
    return np.concatenate(([0], np.cumsum(np.bincount(src, minlength=n)))), dst[order], None if bits is None else bits[order]


def _search(graph: tuple, node: np.ndarray, bits: np.ndarray, goal: np.ndarray, at_goal: np.ndarray, directed: bool, stop: bool) -> tuple[np.uint64, list]:
    """Searches of one number, hop by hop: the bits met at their goals, and each hop's new nodes, bits of these, and edges touched.

    Few edges are followed from the frontier; where it has a quarter of them and they go both ways, every node looks back.
    """
    ptr, far, holds = graph
    seen = np.zeros(len(ptr) - 1, np.uint64)
    np.bitwise_or.at(seen, node, bits)
    at, hops = np.unique(node), []
    front = seen[at]
    while len(at):
        if stop:
            front = front & ~np.bitwise_or.reduce(seen[goal] & at_goal)
            at, front = at[front != 0], front[front != 0]
        n = ptr[at + 1] - ptr[at]
        if directed or 4 * n.sum() < len(far):
            edge = np.repeat(ptr[at] - np.cumsum(n) + n, n) + np.arange(n.sum())
            came, to = np.repeat(front, n), far[edge]
            came = came if holds is None else came & holds[edge]
            order = np.argsort(to, kind="stable")
            to, came = to[order], came[order]
            first = np.flatnonzero(np.concatenate(([True], to[1:] != to[:-1]))) if len(to) else to
            to = to[first]
        else:
            whole = np.zeros(len(seen), np.uint64)
            whole[at] = front
            came = whole[far] if holds is None else whole[far] & holds
            to = np.flatnonzero(ptr[1:] > ptr[:-1])
            first = ptr[to]
        touched = int(np.bitwise_count(came).sum())
        new = (np.bitwise_or.reduceat(came, first) if len(to) else came) & ~seen[to]
        at, front = to[new != 0], new[new != 0]
        seen[at] |= front
        hops.append((len(at), int(np.bitwise_count(front).sum()), touched))
    return np.bitwise_or.reduce(seen[goal] & at_goal), hops


def _searched(edges: pa.Table, asks: pa.Table, directed: bool, stop: bool) -> pa.Table:
    """All searches of some points: rows (qid, at, bits) of those that meet, and a row a hop of what they touched."""
    m, k = edges.num_rows, asks.num_rows
    ends = pa.chunked_array([c for t in (edges, asks) for name in ("src", "dst") for c in t.column(name).chunks], edges.schema.field("src").type)
    ends = ends.combine_chunks().dictionary_encode()
    ends = ends.combine_chunks() if isinstance(ends, pa.ChunkedArray) else ends
    code = ends.indices.to_numpy().astype(np.int64)
    words = "holds" in edges.column_names
    number = lambda t, name: t.column(name).to_numpy().astype(np.int64).view(np.uint64)
    src, dst, holds = code[:m], code[m : 2 * m], number(edges, "holds") if words else None
    if not directed:  # edges come one way
        src, dst, holds = code[: 2 * m], np.concatenate((dst, src)), np.tile(holds, 2) if words else None
    graph = _csr(src, dst, holds, len(ends.dictionary))
    src, dst = code[2 * m : 2 * m + k], code[2 * m + k :]
    got, hops = np.zeros(k, np.uint64), []
    if words:  # a search a number, its bits are points
        asked, full = number(asks, "bits"), np.array([~np.uint64(0)])
        parts = ((slice(i, i + 1), asked[i : i + 1], full) for i in range(k))
    else:  # a bit a search
        lane = np.uint64(1) << np.arange(PACK, dtype=np.uint64)
        parts = ((slice(i, i + PACK), lane[: min(PACK, k - i)], lane[: min(PACK, k - i)]) for i in range(0, k, PACK))
    for some, bits, at_goal in parts:
        met, did = _search(graph, src[some], bits, dst[some], at_goal, directed, stop)
        got[some] = met & bits
        hops += [(0, 0, 0)] * (len(did) - len(hops))
        hops = [tuple(a + b for a, b in zip(x, y)) for x, y in zip(hops, did)] + hops[len(did) :]
    rows = pa.array(np.flatnonzero(got))
    found = asks.select(["qid", "at"]).take(rows).append_column("bits", pa.array(got.view(np.int64)).take(rows))
    none = lambda n, kind: pa.nulls(n, kind)
    kinds = {"hop": pa.int32(), "nodes": pa.int64(), "rows": pa.int64(), "touched": pa.int64()}
    for name, kind in kinds.items():
        found = found.append_column(name, none(len(rows), kind))
    n = len(hops)
    counts = [none(n, asks.schema.field("qid").type), none(n, pa.int32()), none(n, pa.int64()), pa.array(range(n), pa.int32()), *(pa.array([h[i] for h in hops], pa.int64()) for i in range(3))]
    return pa.concat_tables([found, pa.table(counts, names=found.column_names)])


def by_snapshot(lay: Layout, asked: DataFrame, stop: bool = True, counters: Counters | None = None, sets: bool = False) -> tuple[DataFrame, list[int]]:
    """(qid, t) of asked(qid, src, dst, t) that meet, and the points that are left to a search hop by hop.

    Paths lie within one snapshot, so the points are dealt to tasks, each with its edges, and a task makes all hops of its
    searches: one job instead of one a hop. Typed and single edges go to their point, 64 searches a number; words to as many
    points in a row as have LARGEST edges at most and occupy all tasks, up to 64 points a number, a search at a time. sets: single
    edges go so too, and a node's set of instants is such a number. A search ends when its end is met (stop). Snapshots above
    LARGEST are not searched here. Items are nodes between people there, looked up in the index for the asked points; a hop to them counts as one. Counters count what searches hop by hop do. Where edges go both ways only one is sent.
    """
    spark = asked.sparkSession
    wanted = sorted(r.t for r in asked.select("t").distinct().collect())
    sizes = lay.edge_counts(wanted)
    small, large = [t for t in wanted if sizes[t] <= LARGEST], [t for t in wanted if sizes[t] > LARGEST]
    here = F.col("t").isin(small)
    if lay.kind == "items":  # people and items are the two sides of one graph, whatever their ids
        links = lay.linked(wanted[0], wanted[-1]) if wanted else lay.linked(0, -1)
        kind, side = "string", lambda c, mark: F.concat(F.lit(mark), F.col(c).cast("string"))
        edges = links.select("t", side("node", "n").alias("src"), side("item", "i").alias("dst"))
    else:
        edges, side = lay["edges"], lambda c, mark: F.col(c).cast(kind)
        kind = edges.schema["src"].dataType.simpleString()
        edges = edges if lay.graph.directed else edges.where("src < dst")
    asks = asked.where(here).select("qid", "t", *(side(c, "n").alias(c) for c in ("src", "dst")))
    bitwise = lay.kind == "words" or sets
    if bitwise:
        tasks = 2 * spark.sparkContext.defaultParallelism
        most = min(LARGEST, max(LEAST, sum(sizes[t] for t in small) // tasks))
        parts, held = [], 0  # (first point, its word, the bits of its points)
        for t in small:
            if not parts or parts[-1][1] != t // lifespan.WORD or held + sizes[t] > most:
                parts.append([t, t // lifespan.WORD, 0])
                held = 0
            held += sizes[t]
            parts[-1][2] |= 1 << t % lifespan.WORD
        signed = [(p, w, bits - (1 << 64) if bits >> 63 else bits) for p, w, bits in parts]
        of = F.broadcast(spark.createDataFrame(signed, "part int, w int, mask long"))
        both = F.col("bits").bitwiseAND(F.col("mask"))
        if sets:
            points = edges.select("src", "dst", F.explode(lifespan.from_label(F.col("label"))).alias("t")).where(here)
            edges = points.select("src", "dst", lifespan.word_of(F.col("t")).alias("w"), lifespan.bit_of(F.col("t")).alias("bits"))
        edges = edges.join(of, "w").select("part", "src", "dst", both.alias("holds")).where("holds <> 0")
        asks = lifespan.to_words(asks, ["qid", "src", "dst"]).join(of, "w").select(F.col("part").alias("share"), "qid", F.col("w").alias("at"), "src", "dst", both.alias("bits")).where("bits <> 0")
    else:
        parts = small
        if lay.kind == "single":
            edges = edges.select("src", "dst", F.explode(lifespan.from_label(F.col("label"))).alias("t"))
        edges = edges.where(here).select(F.col("t").alias("part"), "src", "dst")
        asks = asks.select(F.col("t").alias("share"), "qid", F.col("t").alias("at"), "src", "dst")
    # few rows with long work: dealt by an explicit number, which adaptive execution does not lower
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), min(2 * len(parts), 4 * spark.sparkContext.defaultParallelism))
    directed = lay.graph.directed
    one, two = edges.repartition(n, "part").groupBy("part"), asks.repartition(n, "share").groupBy("share")
    out = f"qid {asked.schema['qid'].dataType.simpleString()}, at int, bits long, hop int, nodes long, rows long, touched long"
    rows = cut(one.cogroup(two).applyInArrow(lambda a, b: _searched(a, b, directed, stop), out))
    if counters is not None:
        hops = rows.where("hop is not null").groupBy("hop").agg(F.sum("nodes").alias("nodes"), F.sum("rows").alias("rows"), F.sum("touched").alias("touched")).orderBy("hop").collect()
        for h in hops:
            counters.hop(h["nodes"] if bitwise else h["rows"])
            counters.edges_touched += h["touched"] if counters.edges and not bitwise else 0
    met = rows.where("hop is null")
    if bitwise:
        return lifespan.from_words(met.select("qid", F.col("at").alias("w"), "bits"), ["qid"]), large
    return met.select("qid", F.col("at").alias("t")), large


# ---- components ------------------------------------------------------------------------------------------------


def _joined_up(u: np.ndarray, v: np.ndarray, n: int) -> np.ndarray:
    """Of nodes 0 .. n - 1 with edges (u, v) each one's least reachable node: roots hook on lower roots, paths are halved."""
    parent = np.arange(n)
    while len(u):
        u, v = parent[u], parent[v]
        apart = u != v
        u, v = u[apart], v[apart]
        np.minimum.at(parent, np.maximum(u, v), np.minimum(u, v))
        while True:
            up = parent[parent]
            if (up == parent).all():
                break
            parent = up
    return parent


def _piece(table: pa.Table) -> pa.Table:
    """A piece of a snapshot: every node with the least one that it reaches by the piece's own edges."""
    ends = pa.chunked_array([*table.column("src").chunks, *table.column("dst").chunks]).combine_chunks().dictionary_encode()
    ends = ends.combine_chunks() if isinstance(ends, pa.ChunkedArray) else ends
    order = pc.array_sort_indices(ends.dictionary).to_numpy()
    rank = np.empty(len(order), dtype=np.int64)
    rank[order] = np.arange(len(order))
    code = rank[ends.indices.to_numpy()]
    root = _joined_up(code[: table.num_rows], code[table.num_rows :], len(order))
    nodes = ends.dictionary.take(pa.array(order))
    one = lambda name: pa.array([table.column(name)[0].as_py()] * len(order), table.schema.field(name).type)
    return pa.table([one("t"), nodes, nodes.take(pa.array(root)), one("pieces")], names=["t", "node", "comp", "pieces"])


def components(lay: Layout, lo: int, hi: int, counters: Counters | None = None, piece: int = PIECE) -> DataFrame:
    """(t, node, comp) of undirected snapshots, all points at once; comp is the least node that is reachable.

    A snapshot's edges are dealt to tasks in pieces of bounded size, and each is joined up where it lies. Snapshots of one
    piece, nearly all, are done then; the others have at most a row a node and piece left, which stars of roots join in
    rounds that grow with the logarithm of the longest chain. A node alone is its own component; ids may be strings.
    History does not change: a stored layout keeps the components of the points that were asked, and works out new ones only.
    """
    if lay.graph.directed:
        raise ValueError("components need an undirected graph")
    if not lay.path:
        return cut(_components(lay, lo, hi, counters, piece))
    have = lay.closed
    missing = [t for t in range(lo, hi + 1) if not any(a <= t <= b for a, b, _ in have)]
    if missing:
        a, b = missing[0], missing[-1]
        have.append((a, b, cut(_components(lay, a, b, counters, piece), f"{lay.path}/components/{a}-{b}")))
    out = None
    for a, b, rows in have:  # stretches may overlap; a point is read from the last that has it
        if a <= hi and b >= lo:
            rows = rows.where(F.col("t").between(max(a, lo), min(b, hi)))
            out = rows if out is None else out.where(~F.col("t").between(a, b)).unionByName(rows)
    return out


def _components(lay: Layout, lo: int, hi: int, counters: Counters | None, piece: int) -> DataFrame:
    edges = within(lay.graph.edges, lo, hi).where("src < dst").select("t", "src", "dst")
    nodes = within(lay.graph.nodes, lo, hi).select("t", "node")
    sizes = edges.groupBy("t").agg(F.ceil(F.count("*") / piece).cast("int").alias("pieces"))  # one row a point
    dealt = edges.join(sizes, "t").withColumn("piece", F.pmod(F.xxhash64("src", "dst"), F.col("pieces")).cast("int"))
    kind = edges.schema["src"].dataType.simpleString()
    forest = cut(dealt.groupBy("t", "piece").applyInArrow(_piece, f"t int, node {kind}, comp {kind}, pieces int"))
    done = forest.where("pieces = 1").select("t", "node", "comp")
    rest = forest.where("pieces > 1 and node <> comp").select("t", F.col("node").alias("u"), F.col("comp").alias("v"))
    if not rest.isEmpty():
        done = done.unionByName(_stars(rest, counters))
    return nodes.join(done, ["t", "node"], "left").select("t", "node", F.coalesce("comp", "node").alias("comp"))


def _stars(edges: DataFrame, counters: Counters | None) -> DataFrame:
    """(t, node, comp) of edges (t, u, v): nodes hang their larger neighbours on their least one, then the smaller ones."""
    edges = cut(edges.select("t", F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    state = None
    while True:
        both = edges.unionByName(edges.select("t", F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("t", "u").agg(F.least(F.col("u"), F.min("v")).alias("m"))
        large = both.join(least, ["t", "u"]).where("v > u").select("t", F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("t", "u").agg(F.min("v").alias("m"))
        pair = lambda a, b: F.struct(F.col(a).alias("u"), F.col(b).alias("v"))
        small = large.join(least, ["t", "u"]).select("t", F.explode(F.array(pair("v", "m"), pair("u", "m"))).alias("e"))
        edges = cut(small.select("t", "e.u", "e.v").where("u <> v").distinct())
        if counters is not None:
            counters.rounds += 1
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("t", "u", "v").cast("decimal(38,0)"))).first()
        if now == state:
            break
        state = now
    return edges.select("t", F.col("u").alias("node"), F.col("v").alias("comp")).unionByName(edges.select("t", F.col("v").alias("node"), F.col("v").alias("comp")).distinct())
