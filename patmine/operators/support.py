"""Support by joins: embeddings as chains of equi-joins over the arcs, and enumeration of small shapes for all labels at
once."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.pattern import Pattern, flip
from ..sources.graph import LabeledGraph


def matching_order(p: Pattern, start: int = 0) -> list[int]:
    order = [start]
    while len(order) < p.n:
        rest = [w for w in range(p.n) if w not in order]
        order.append(max(rest, key=lambda w: (sum(x in order for x, _ in p.near(w)), -w)))
    return order


def embeddings_table(g: LabeledGraph, p: Pattern, lists: DataFrame | None = None) -> DataFrame:
    """v0..vn-1: every embedding. Each step adds one vertex by a join with the arcs of one label pair and closes further
    edges by semi-joins; vertices with different labels need no test for being different. ``lists`` (u, v) narrows."""
    order = matching_order(p)
    arcs = lambda a, e, b: g.sights.where((F.col("slabel") == a) & (F.col("elabel") == e) & (F.col("dlabel") == b)).select("src", "dst")
    own = lambda u: lists.where(F.col("u") == u).select(F.col("v").alias(f"v{u}"))
    first = order[0]
    out = own(first) if lists is not None else g.vertices.where(F.col("label") == p.vlabels[first]).select(F.col("vid").alias(f"v{first}"))
    for k, w in enumerate(order[1:], 1):
        done = [(x, flip(e)) for x, e in p.near(w) if x in order[:k]]
        x, e = done[0]
        step = arcs(p.vlabels[x], e, p.vlabels[w]).toDF(f"v{x}", f"v{w}")
        out = out.join(step, f"v{x}")
        same = [y for y in order[:k] if p.vlabels[y] == p.vlabels[w] and y != x]
        if same:
            out = out.where(reduce(lambda a, b: a & b, [F.col(f"v{y}") != F.col(f"v{w}") for y in same]))
        if lists is not None:
            out = out.join(own(w), f"v{w}", "left_semi")
        for y, e2 in done[1:]:
            out = out.join(arcs(p.vlabels[y], e2, p.vlabels[w]).toDF(f"v{y}", f"v{w}"), [f"v{y}", f"v{w}"], "left_semi")
    return out.select(*[f"v{u}" for u in range(p.n)])


def support_exhaustive(g: LabeledGraph, p: Pattern, lists: DataFrame | None = None) -> DataFrame:
    """(n_embeddings, isup, image_sizes) by definition."""
    e = embeddings_table(g, p, lists)
    sizes = [F.count_distinct(f"v{u}").alias(f"s{u}") for u in range(p.n)]
    one = e.agg(F.count(F.lit(1)).alias("n_embeddings"), *sizes)
    cols = [F.col(f"s{u}") for u in range(p.n)]
    return one.select("n_embeddings", F.least(*cols).alias("isup") if len(cols) > 1 else cols[0].alias("isup"), F.array(*cols).alias("image_sizes"))


def star_support(g: LabeledGraph, p: Pattern) -> DataFrame:
    """(isup) of an edge or star from neighbour counts: no embedding is ever built."""
    degree = [len(p.near(u)) for u in range(p.n)]
    c = degree.index(p.m)
    need = p.demand(c)
    kinds = [((F.col("elabel") == e) & (F.col("nlabel") == l) & (F.col("n") >= n)) for (e, l), n in need.items()]
    centres = g.nlf.join(g.vertices.where(F.col("label") == p.vlabels[c]).select("vid"), "vid", "left_semi").where(reduce(lambda a, b: a | b, kinds)).groupBy("vid").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") == len(need)).select("vid")
    leaves = g.sights.join(centres.withColumnRenamed("vid", "src"), "src", "left_semi")
    sizes = [F.count_distinct(F.when((F.col("elabel") == e) & (F.col("dlabel") == l), F.col("dst"))).alias(f"l{i}") for i, (e, l) in enumerate(need)]
    one = leaves.agg(F.count_distinct("src").alias("c"), *sizes)
    return one.select(F.least("c", *[f"l{i}" for i in range(len(need))]).alias("isup"))


def tree_support(g: LabeledGraph, p: Pattern) -> DataFrame:
    """(isup) of a tree of different labels: semi-joins towards the root and back leave each vertex its images, since
    different labels never collide."""
    order, parent = [0], {0: None}
    for u in order:
        for w, _ in p.near(u):
            if w not in parent:
                parent[w] = u
                order.append(w)
    live = {u: g.vertices.where(F.col("label") == p.vlabels[u]).select("vid") for u in range(p.n)}

    def keep_next_to(u: int, w: int) -> None:
        e = next(e for x, e in p.near(u) if x == w)
        next_to = g.sights.where((F.col("slabel") == p.vlabels[u]) & (F.col("elabel") == e) & (F.col("dlabel") == p.vlabels[w])).join(live[w].withColumnRenamed("vid", "dst"), "dst", "left_semi")
        live[u] = live[u].join(next_to.select(F.col("src").alias("vid")), "vid", "left_semi")

    for u in reversed(order[1:]):
        keep_next_to(parent[u], u)
    for u in order[1:]:
        keep_next_to(u, parent[u])
    sizes = reduce(DataFrame.unionByName, [live[u].agg(F.count(F.lit(1)).alias("n")) for u in range(p.n)])
    return sizes.agg(F.min("n").alias("isup"))


def closed_form(g: LabeledGraph, p: Pattern) -> DataFrame | None:
    """(isup) of an edge, a star or a tree of different labels, without embeddings; None for other shapes."""
    if p.m != p.n - 1:
        return None
    if max(len(p.near(u)) for u in range(p.n)) == p.m:
        return star_support(g, p)
    return tree_support(g, p) if len(set(p.vlabels)) == p.n else None


SHAPES = {"edge": 1, "wedge": 2, "tri": 3, "star": 3, "path": 3}


def _least(*counts: str) -> Column:
    return F.least(*[F.count_distinct(c) for c in counts]) if len(counts) > 1 else F.count_distinct(counts[0])


def _name(kind: str, *parts: str | Column) -> Column:
    return F.concat(F.lit(f"{kind}("), *[F.lit(p) if p in (",", ":") else F.col(p) if isinstance(p, str) else p for p in parts], F.lit(")"))


def enumerate_shape(g: LabeledGraph, shape: str) -> DataFrame:
    """(name, n_edges, isup, n_embeddings) of every labelled pattern of a shape, by one join plan and one aggregate.
    Embeddings count label-preserving maps in the reading direction of the name."""
    if shape == "wedge":
        return _wedges(g)
    a = g.arcs
    side = lambda i, src, dst, sl, dl: a.select(F.col("src").alias(src), F.col("slabel").alias(sl), F.col("dst").alias(dst), F.col("dlabel").alias(dl))
    if shape == "edge":
        rows, labels, ids, name = a.where("slabel <= dlabel"), ["slabel", "dlabel"], ["src", "dst"], _name("edge", "slabel", ",", "dlabel")
    elif shape == "tri":
        xy, yz = side(0, "x", "y", "lx", "ly"), side(1, "y", "z", "ly2", "lz").drop("ly2")
        close = a.select(F.col("src").alias("x"), F.col("dst").alias("z"))
        rows = xy.where("lx <= ly").join(yz, "y").where("ly <= lz AND x <> z").join(close, ["x", "z"], "left_semi")
        labels, ids, name = ["lx", "ly", "lz"], ["x", "y", "z"], _name("tri", "lx", ",", "ly", ",", "lz")
    elif shape == "star":
        x, y, z = side(0, "c", "x", "lc", "lx"), side(1, "c", "y", "lc2", "ly").drop("lc2"), side(2, "c", "z", "lc3", "lz").drop("lc3")
        rows = x.join(y, "c").where("x <> y AND lx <= ly").join(z, "c").where("z <> x AND z <> y AND ly <= lz")
        labels, ids, name = ["lc", "lx", "ly", "lz"], ["c", "x", "y", "z"], _name("star", "lc", ":", "lx", ",", "ly", ",", "lz")
    else:
        wx, xy, yz = side(0, "w", "x", "lw", "lx"), side(1, "x", "y", "lx2", "ly").drop("lx2"), side(2, "y", "z", "ly2", "lz").drop("ly2")
        rows = wx.join(xy, "x").where("w <> y").join(yz, "y").where("z <> x AND z <> w").where("lw < lz OR (lw = lz AND lx <= ly)")
        labels, ids, name = ["lw", "lx", "ly", "lz"], ["w", "x", "y", "z"], _name("path", "lw", ",", "lx", ",", "ly", ",", "lz")
    out = rows.groupBy(*labels).agg(_least(*ids).alias("isup"), F.count(F.lit(1)).alias("n_embeddings"))
    return out.select(name.alias("name"), F.lit(SHAPES[shape]).cast("long").alias("n_edges"), "isup", "n_embeddings")


def _wedges(g: LabeledGraph) -> DataFrame:
    """All wedges from the numbers of each vertex's neighbours by label: a centre has an end of a label wherever a neighbour other
    than the first end is left, so no pair of neighbours is ever built. Arcs are dealt once, by their source."""
    a = g.arcs.select("src", "slabel", "dst", "dlabel").repartition("src")
    kinds = a.groupBy("src", "slabel", "dlabel").agg(F.count(F.lit(1)).alias("n"))
    x, y = kinds.toDF("c", "lc", "lx", "nx"), kinds.select(F.col("src").alias("c"), F.col("dlabel").alias("ly"), F.col("n").alias("ny"))
    centres = x.join(y, "c").where("lx < ly OR (lx = ly AND nx > 1)").groupBy("lx", "lc", "ly")
    whole = centres.agg(F.count(F.lit(1)).alias("n_c"), F.sum(F.when(F.col("lx") == F.col("ly"), F.col("nx") * (F.col("nx") - 1)).otherwise(F.col("nx") * F.col("ny"))).alias("n_embeddings"))
    ends = a.toDF("c", "lc", "x", "lx").join(y.toDF("c", "other", "n"), "c").where("lx <> other OR n > 1").select("x", "lx", "lc", "other").distinct()
    images = ends.groupBy("lx", "lc", "other").agg(F.count(F.lit(1)).alias("n_x"))  # by labels, as the rest is
    out = whole.join(images.toDF("lx", "lc", "ly", "n_x"), ["lx", "lc", "ly"]).join(images.toDF("ly", "lc", "lx", "n_y"), ["lx", "lc", "ly"])
    return out.select(_name("wedge", "lx", ",", "lc", ",", "ly").alias("name"), F.lit(2).cast("long").alias("n_edges"), F.least("n_c", "n_x", "n_y").alias("isup"), "n_embeddings")


def enumerate_small(g: LabeledGraph, max_edges: int = 3) -> DataFrame:
    """(name, n_edges, isup) of every pattern of at most three edges."""
    tables = [enumerate_shape(g, s).drop("n_embeddings") for s, m in SHAPES.items() if m <= max_edges]
    return reduce(DataFrame.unionByName, tables)


SHAPE_SQL = {
    "edge": "SELECT 'edge(' || slabel || ',' || dlabel || ')' AS name, 1::BIGINT AS n_edges, least(count(DISTINCT src), count(DISTINCT dst)) AS isup, count(*) AS n_embeddings FROM arcs WHERE slabel <= dlabel GROUP BY slabel, dlabel",
    "wedge": "SELECT 'wedge(' || x.dlabel || ',' || x.slabel || ',' || y.dlabel || ')' AS name, 2::BIGINT AS n_edges, least(count(DISTINCT x.dst), count(DISTINCT x.src), count(DISTINCT y.dst)) AS isup, count(*) AS n_embeddings FROM arcs x JOIN arcs y ON x.src = y.src AND x.dst <> y.dst AND x.dlabel <= y.dlabel GROUP BY x.dlabel, x.slabel, y.dlabel",
    "tri": "SELECT 'tri(' || x.slabel || ',' || x.dlabel || ',' || y.dlabel || ')' AS name, 3::BIGINT AS n_edges, least(count(DISTINCT x.src), count(DISTINCT x.dst), count(DISTINCT y.dst)) AS isup, count(*) AS n_embeddings FROM arcs x JOIN arcs y ON x.dst = y.src AND x.slabel <= x.dlabel AND y.slabel <= y.dlabel JOIN arcs z ON z.src = y.dst AND z.dst = x.src GROUP BY x.slabel, x.dlabel, y.dlabel",
    "star": "SELECT 'star(' || x.slabel || ':' || x.dlabel || ',' || y.dlabel || ',' || z.dlabel || ')' AS name, 3::BIGINT AS n_edges, least(count(DISTINCT x.src), count(DISTINCT x.dst), count(DISTINCT y.dst), count(DISTINCT z.dst)) AS isup, count(*) AS n_embeddings FROM arcs x JOIN arcs y ON x.src = y.src AND x.dst <> y.dst AND x.dlabel <= y.dlabel JOIN arcs z ON z.src = x.src AND z.dst <> x.dst AND z.dst <> y.dst AND y.dlabel <= z.dlabel GROUP BY x.slabel, x.dlabel, y.dlabel, z.dlabel",
    "path": "SELECT 'path(' || x.slabel || ',' || x.dlabel || ',' || y.dlabel || ',' || z.dlabel || ')' AS name, 3::BIGINT AS n_edges, least(count(DISTINCT x.src), count(DISTINCT x.dst), count(DISTINCT y.dst), count(DISTINCT z.dst)) AS isup, count(*) AS n_embeddings FROM arcs x JOIN arcs y ON x.dst = y.src AND x.src <> y.dst JOIN arcs z ON y.dst = z.src AND z.dst <> x.dst AND z.dst <> x.src WHERE x.slabel < z.dlabel OR (x.slabel = z.dlabel AND x.dlabel <= y.dlabel) GROUP BY x.slabel, x.dlabel, y.dlabel, z.dlabel",
}


def small_sql(max_edges: int = 3) -> str:
    """SQL over the CTE ``arcs`` for enumerate_small."""
    return " UNION ALL ".join(f"SELECT name, n_edges, isup FROM ({SHAPE_SQL[s]})" for s, m in SHAPES.items() if m <= max_edges)
