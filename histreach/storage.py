"""Storage layouts of an evolving graph, the time index, and a report of their size.

single: one row an edge, its lifespan as a label; multi: one row for each point of an edge's life, partitioned by
point; words: 64 points of an edge's life in one number; items: who took part in what. An index says who is alive when.
"""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field, replace

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions import lifespan
from .iterate import cut
from .model import FOLDER, STRETCH, EvolvingGraph, both_ways, within
from .sources import write_by_point

KINDS = ("single", "multi", "words", "items")


@dataclass(frozen=True)
class Layout:
    kind: str
    graph: EvolvingGraph
    tables: dict[str, DataFrame] = field(repr=False)
    index: bool = True
    path: str | None = None
    closed: list = field(default_factory=list, repr=False)  # stretches whose components are stored
    counted: dict = field(default_factory=dict, repr=False)  # edges of the points that were counted

    def __getitem__(self, name: str) -> DataFrame:
        return self.tables[name]

    def snapshot(self, t: int) -> tuple[DataFrame, DataFrame]:
        """Nodes and edges at t, read the way this layout allows."""
        at = F.lit(t)
        if self.kind == "single":
            has = lifespan.label_has(F.col("label"), at)
            return self["node_life"].where(has).select("node"), self["edges"].where(has).select("src", "dst")
        if self.kind == "words":
            bit = f"w = {t // 64} and getbit(bits, {t % 64}) = 1"
            return self["index"].where(bit).select("node"), self["edges"].where(bit).select("src", "dst")
        if self.kind == "items":
            items = within(self["item_index"], t, t).select("item")
            part = self["interaction"].join(items, "item", "left_semi")
            edges = part.join(part.select("item", F.col("node").alias("dst")), "item").where("node <> dst")
            return within(self["index"], t, t).select("node"), edges.select(F.col("node").alias("src"), "dst").distinct()
        return within(self["index"], t, t).select("node"), within(self["edges"], t, t).select("src", "dst")

    def linked(self, lo: int, hi: int) -> DataFrame:
        """(t, node, item): who took part in the items that the index has at points lo..hi."""
        return within(self["item_index"], lo, hi).select("item", "t").join(self["interaction"].select("item", "node"), "item").select("t", "node", "item")

    def edge_counts(self, points: list[int]) -> dict[int, int]:
        """How many edges, or of items how many links, each of the points has; history does not change, so a point is counted once."""
        missing = [t for t in points if t not in self.counted]
        if missing:
            links = self.linked(missing[0], missing[-1]) if self.kind == "items" else within(self.graph.edges, missing[0], missing[-1])
            rows = links.groupBy("t").count().collect()  # a row a point
            self.counted.update(dict.fromkeys(range(missing[0], missing[-1] + 1), 0) | {r["t"]: r["count"] for r in rows})
        return {t: self.counted[t] for t in points}

    def register(self) -> None:
        """Temporary views for SQL users."""
        self["edges" if self.kind != "items" else "interaction"].createOrReplaceTempView("hr_edges")
        self["index"].createOrReplaceTempView("hr_index")
        self.graph.nodes.createOrReplaceTempView("hr_nodes")


def _one_way(g: EvolvingGraph, build: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """What build makes of edges, whose two orientations have the same life: made of one, and given for both."""
    return build(g.edges) if g.directed else both_ways(build(g.one_way()))


def build_single(g: EvolvingGraph) -> DataFrame:
    return _one_way(g, lambda edges: edges.groupBy("src", "dst").agg(lifespan.to_label(F.collect_list("t")).alias("label")))


def build_words(g: EvolvingGraph) -> DataFrame:
    return _one_way(g, lambda edges: lifespan.to_words(edges, ["src", "dst"]))


def build_node_life(g: EvolvingGraph) -> DataFrame:
    labels = g.nodes.groupBy("node").agg(lifespan.to_label(F.collect_set("t")).alias("label"))
    life = g.node_lifespans()
    return labels.join(life, "node").select("node", "label", lifespan.duration(F.col("life")).alias("n_points"), lifespan.longest_run(F.col("life")).alias("longest_run"), "life")


def node_life_from_edges(g: EvolvingGraph, include_isolated: bool = True) -> DataFrame:
    """(node, t) as the typed edges show it; nodes alone at a point are seen only in the nodes' own table."""
    seen = g.edges.select(F.col("src").alias("node"), "t").union(g.edges.select(F.col("dst").alias("node"), "t"))
    return (seen.union(g.nodes.select("node", "t")) if include_isolated else seen).distinct()


#: Points from which on a stored layout has a folder for a stretch of points, not for each.
MANY_POINTS = 400


def layout(g: EvolvingGraph, kind: str = "multi", index: bool = True, path: str | None = None, stretch: bool | None = None) -> Layout:
    """Lazy tables, or with a path Parquet there: partitioned by point where rows have one.

    stretch: a folder for some points in a row, as snapshots are small; by default where points are many.
    """
    stretch = g.hi - g.lo >= MANY_POINTS if stretch is None else stretch
    if kind not in KINDS:
        raise ValueError(f"no such layout: {kind}")
    tables = {"index": lifespan.to_words(g.nodes, ["node"]) if kind == "words" else g.nodes}
    if kind == "single":
        tables |= {"edges": build_single(g), "node_life": build_node_life(g)}
    elif kind == "multi":
        tables |= {"edges": g.edges}
    elif kind == "words":
        tables |= {"edges": build_words(g)}
    else:
        if g.interaction is None:
            raise ValueError("this graph has no interactions")
        tables |= {"interaction": g.interaction.select("item", "node").distinct(), "item_index": g.interaction.select("item", "t").distinct()}
    if path:
        spark = g.edges.sparkSession


        def put(name: str) -> None:
            df, to = tables[name], f"{path}/{name}"
            how = {"stretch": stretch, "folders": g.hi // STRETCH - g.lo // STRETCH + 1}
            if name == "edges" and kind == "multi" and g.links is not None:
                write_by_point(g.links, to, once=False, mirrored=True, **how)
            elif name == "index" and kind in {"multi", "items"} and g.links is not None:
                write_by_point(g.interaction.select("t", "node"), to, once=False, **how)
            elif name == "item_index" and g.links is not None:
                write_by_point(g.interaction.select("item", "t"), to, once=False, **how)
            elif "t" in df.columns:
                write_by_point(df.drop(FOLDER), to, **how)
            else:
                df.write.mode("overwrite").parquet(to)

        with ThreadPoolExecutor(len(tables)) as pool:
            list(pool.map(inheritable_thread_target(spark)(put), tables))  # small tables fill the gaps of large ones
        tables = {name: spark.read.parquet(f"{path}/{name}") for name in tables}
        if kind == "multi":
            g = replace(g, edges=tables["edges"], nodes=tables["index"], links=None)
        elif kind == "items":
            g = replace(g, nodes=tables["index"])
    return Layout(kind, g, tables, index, path)


def prepared(lay: Layout, lo: int, hi: int) -> Layout:
    """The layout's tables for lo..hi, worked out once if they are not stored, as every hop reads them again."""
    words = F.col("w").between(lo // lifespan.WORD, hi // lifespan.WORD)
    keep = (lambda df: df) if lay.path else cut
    part = lambda df: df.where(words) if "w" in df.columns else within(df, lo, hi) if "t" in df.columns else df
    # a label says all points of an edge's life, so single edges cannot be narrowed to an interval
    tables = {name: keep(part(df)) for name, df in lay.tables.items() if name != "node_life"}
    graph = replace(lay.graph, nodes=tables["index"], edges=tables["edges"]) if lay.kind == "multi" else lay.graph
    return replace(lay, tables=tables, graph=graph)


def narrowed(lay: Layout, lo: int, hi: int) -> Layout:
    """A stored layout whose edges hold several points each, with only those that exist in lo..hi, if few do.

    Every hop reads all edges of such a layout, so they are read whole once and what is left of them is landed: words
    without the bits of other points, single edges with their label as it is.
    """
    a, b = (lo // lifespan.WORD * lifespan.WORD, hi // lifespan.WORD * lifespan.WORD + lifespan.WORD - 1) if lay.kind == "words" else (lay.graph.lo, lay.graph.hi)
    if not lay.path or lay.kind not in {"words", "single"} or 2 * (hi - lo + 1) > min(b, lay.graph.hi) - max(a, lay.graph.lo) + 1:
        return lay
    if lay.kind == "single":
        edges = lay["edges"].where(F.exists(lifespan.from_label(F.col("label")), lambda t: t.between(lo, hi)))
    else:
        asked = lay["edges"].sparkSession.range(lo, hi + 1).select(F.col("id").cast("int").alias("t"))
        masks = {r.w: r.bits for r in lifespan.to_words(asked, []).collect()}  # a number for each 64 points
        mask = F.coalesce(*(F.when(F.col("w") == w, F.lit(m).cast("long")) for w, m in masks.items()))
        edges = lay["edges"].withColumn("bits", F.col("bits").bitwiseAND(mask)).where("bits <> 0")
    return replace(lay, tables=lay.tables | {"edges": cut(edges)})


def report(layouts: list[Layout]) -> DataFrame:
    """One row a layout: entity nodes, relation edges, time points and links of the index, types, MB on disk."""
    out = None
    for lay in layouts:
        g = lay.graph
        spark = g.edges.sparkSession
        once = "src < dst" if not g.directed else "true"
        relation = {"single": lambda: lay["edges"].where(once), "multi": lambda: lay["edges"].where(once), "words": lambda: lay["edges"].where(once), "items": lambda: lay["interaction"]}[lay.kind]()
        row = g.nodes.agg(F.countDistinct("node").alias("entity_nodes"), F.countDistinct("t").alias("time_nodes"), F.count("*").alias("time_links"))
        row = row.crossJoin(relation.agg(F.count("*").alias("relation_edges")))  # one row by one row
        row = row.withColumn("n_types", F.col("time_nodes") + 1 if lay.kind == "multi" else F.lit(3 if lay.kind == "items" else 2).cast("long"))
        row = row.withColumn("layout", F.lit(lay.kind)).withColumn("size_mb", F.lit(_megabytes(spark, lay.path)).cast("double"))
        row = row.select("layout", "entity_nodes", "relation_edges", "time_nodes", "time_links", "n_types", "size_mb")
        out = row if out is None else out.unionByName(row)
    return out


def _megabytes(spark, path: str | None) -> float | None:
    if not path:
        return None
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(target).getLength() / 1e6
