"""The data graph: vertices and edges as DataFrames, and what is derived from them once."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.pattern import AWAY, HERE
from .scratch import scratch_path

NO_LABEL = "-"
#: Arcs of graphs up to this many are shipped whole to the tasks, in a few bytes each; larger ones stay tables.
MOST_SHIPPED_ARCS = 32_000_000


@dataclass
class LabeledGraph:
    """``vertices(vid, label)`` and ``edges(a, b, elabel)``; undirected edges have a < b."""

    vertices: DataFrame
    edges: DataFrame
    directed: bool = False
    #: Vertices among which those with an edge are found, so that labels are looked up without making the edges again.
    named: DataFrame | None = None
    #: Rows (key, at, vid) of which the edges are made, if they are: two vertices of ``named`` have an edge where they have rows of one
    #: key whose times are no further apart than ``span``. Such a graph is undirected and without edge labels.
    meetings: DataFrame | None = None
    span: int = 0
    _held: dict = field(default_factory=dict, repr=False)

    @property
    def arcs(self) -> DataFrame:
        """``arcs(src, slabel, elabel, dst, dlabel)``: both directions, or one if directed, with the labels of the ends."""
        if "arcs" not in self._held:
            way = self.edges.select(F.col("a").alias("src"), "elabel", F.col("b").alias("dst"))
            if not self.directed:  # edges are made once and turned round where they are
                way = self.edges.select(F.explode(F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.col("a").alias("dst")))).alias("way"), "elabel").select("way.src", "elabel", "way.dst")
            vertices = self.vertices if self.named is None else self.named
            tail = vertices.select(F.col("vid").alias("src"), F.col("label").alias("slabel"))
            head = vertices.select(F.col("vid").alias("dst"), F.col("label").alias("dlabel"))
            self._held["arcs"] = way.join(tail, "src").join(head, "dst").select("src", "slabel", "elabel", "dst", "dlabel")
        return self._held["arcs"]

    @property
    def sights(self) -> DataFrame:
        """What each vertex sees: the arcs in both directions. Those of a directed graph carry the mark of their direction
        in front of the edge label, so the same edge looks different from its two ends."""
        if not self.directed:
            return self.arcs
        if "sights" not in self._held:
            away = self.arcs.withColumn("elabel", F.concat(F.lit(AWAY), "elabel"))
            here = self.arcs.select(F.col("dst").alias("src"), F.col("dlabel").alias("slabel"), F.concat(F.lit(HERE), "elabel").alias("elabel"), F.col("src").alias("dst"), F.col("slabel").alias("dlabel"))
            self._held["sights"] = away.unionByName(here)
        return self._held["sights"]

    @property
    def prepared(self) -> bool:
        return "persisted" in self._held

    def prepare(self) -> LabeledGraph:
        """Keeps the arcs for the many passes of a mining run: made once, then read from memory or disk."""
        if not self.prepared:
            self._held["arcs"] = self._held["persisted"] = self.arcs.persist()
            self._held.pop("sights", None)
        return self

    def keep_edges(self) -> LabeledGraph:
        """Keeps the edges alone, for searches that are sent a graph in arrays and need no table of arcs."""
        if "edges" not in self._held:
            self._held["edges"] = self.edges.persist()
        return self

    def weight(self) -> int:
        """What is shipped of a graph: its arcs, or the rows of its meetings."""
        return self.meetings.count() if self.meetings is not None else 2 * self.keep_edges().edges.count()

    def release(self) -> None:
        for kept in ("persisted", "edges"):
            if kept in self._held:
                self._held.pop(kept).unpersist()
        self._held.pop("shipped", None)

    @property
    def ends(self) -> DataFrame:
        """(vid, label) of the ends of edges; in a graph of meetings, of all that have a row."""
        if self.meetings is not None:
            return self.named.join(self.meetings.select("vid").distinct(), "vid", "left_semi").where("label is not null").select("vid", "label")
        return connected(self.vertices if self.named is None else self.named, self.edges).select("vid", "label")

    @classmethod
    def from_collection(cls, graphs: DataFrame) -> LabeledGraph:
        """One graph of a collection: rows (gid, a, alabel, elabel, b, blabel), whose vertices are numbered inside their own
        graph. The union's vertices are pairs (gid, number), numbered without gaps in that order."""
        ends = graphs.select("gid", F.col("a").alias("v"), F.col("alabel").alias("label")).union(graphs.select("gid", "b", "blabel")).distinct()
        ids = numbered(ends.withColumn("key", F.struct("gid", "v")), "key").select("gid", "v", "label", F.col("n").alias("vid"))
        x, y = (ids.select("gid", F.col("v").alias(c), F.col("vid").alias(f"v{c}")) for c in "ab")
        edges = graphs.select("gid", "a", "b", "elabel").join(x, ["gid", "a"]).join(y, ["gid", "b"])
        return cls(ids.select("vid", "label"), edges.select(F.least("va", "vb").alias("a"), F.greatest("va", "vb").alias("b"), "elabel").where("a < b").dropDuplicates(["a", "b"]))

    @property
    def nlf(self) -> DataFrame:
        """``nlf(vid, elabel, nlabel, n)``: neighbours of each vertex by label."""
        return self.sights.groupBy(F.col("src").alias("vid"), "elabel", F.col("dlabel").alias("nlabel")).agg(F.count(F.lit(1)).alias("n"))

    def profile(self) -> DataFrame:
        """Vertices with an edge, edges, labels of both kinds, average degree in hundredths, largest degree."""
        degree = self.arcs.groupBy("src", "slabel").agg(F.count(F.lit(1)).alias("d"))
        by_vertex = degree.agg(F.count(F.lit(1)).alias("n_vertices"), F.count_distinct("slabel").alias("n_labels"), F.sum("d").alias("n_arcs"), F.max("d").alias("max_degree"))
        kinds = self.edges.agg(F.count(F.lit(1)).alias("n_edges"), F.count_distinct("elabel").alias("n_elabels"))
        return by_vertex.join(kinds).select("n_vertices", "n_edges", "n_labels", "n_elabels", F.floor(F.lit(100) * F.col("n_arcs") / F.col("n_vertices")).cast("long").alias("avg_degree_x100"), "max_degree")

    def problems(self) -> DataFrame:
        """Numbers of loops, of repeated or misordered pairs, and of ends without a vertex: zeros for a valid graph."""
        e, v = self.edges, self.vertices.select("vid").distinct()
        loops = e.where("a = b").agg(F.count(F.lit(1)).alias("n")).select(F.lit("loops").alias("problem"), "n")
        repeats = e.groupBy(F.least("a", "b"), F.greatest("a", "b")).agg(F.count(F.lit(1)).alias("c")).where("c > 1").agg(F.count(F.lit(1)).alias("n")).select(F.lit("repeats").alias("problem"), "n")
        ends = e.select(F.col("a").alias("vid")).union(e.select("b")).distinct()
        dangling = ends.join(v, "vid", "left_anti").agg(F.count(F.lit(1)).alias("n")).select(F.lit("dangling").alias("problem"), "n")
        unlabelled = self.vertices.where("label is null or vid is null").agg(F.count(F.lit(1)).alias("n")).select(F.lit("unlabelled").alias("problem"), "n")
        return loops.union(repeats).union(dangling).union(unlabelled)

    def validate(self) -> LabeledGraph:
        bad = [f"{r['n']} {r['problem']}" for r in self.problems().collect() if r["n"]]
        if bad:
            raise ValueError("not a simple labelled graph: " + ", ".join(bad))
        return self


def numbered(rows: DataFrame, key: str) -> DataFrame:
    """The rows with ``n``, 1 for the least key and so on, without a task that sees all of them: rows are sorted in ranges,
    numbered inside each, and a range starts where the ranges before it end."""
    placed = rows.repartitionByRange(key).sortWithinPartitions(key).withColumn("__at", F.monotonically_increasing_id())
    uri = scratch_path(rows.sparkSession, "numbered")
    placed.write.parquet(uri)
    placed = rows.sparkSession.read.schema(placed.schema).parquet(uri)
    part, inside = F.shiftright("__at", 33), F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = placed.groupBy(part.alias("__part")).agg(F.count(F.lit(1)).alias("__size"))
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # a row a range
    starts = sizes.select("__part", F.coalesce(F.sum("__size").over(before), F.lit(0)).alias("__start"))
    return placed.withColumn("__part", part).join(F.broadcast(starts), "__part").withColumn("n", F.col("__start") + inside + 1).drop("__part", "__start", "__at")


def connected(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """The vertices that have an edge."""
    ends = edges.select(F.explode(F.array("a", "b")).alias("vid")).distinct()
    return vertices.join(ends, "vid", "left_semi")
