"""Queries of the method itself: searches, variants, baselines, spaces, bounds and measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import udfs
from ..functions.pattern import Pattern, code_text, min_code
from ..plans import baselines, workloads
from ..plans.topk import bounds, mine_topk
from ..sources.recipes import build, graph_sql
from ..sources.scratch import cut
from ..streaming import streams
from . import space, support
from .relational import arcs, query

TRIANGLE = lambda a, b, c: Pattern((a, b, c), ((0, 1, "-"), (0, 2, "-"), (1, 2, "-")))
TAILED = Pattern(("LARGE", "MEDIUM", "PROMO", "SMALL"), ((0, 1, "-"), (0, 2, "-"), (1, 2, "-"), (2, 3, "-")))
WEDGE = Pattern(("PROMO", "LARGE", "SMALL"), ((0, 1, "-"), (1, 2, "-")))
STAR = Pattern(("MEDIUM", "LARGE", "LARGE", "PROMO"), ((0, 1, "-"), (0, 2, "-"), (0, 3, "-")))
SOME = {0: WEDGE, 1: TRIANGLE("LARGE", "MEDIUM", "PROMO"), 2: TAILED, 3: STAR}


def _top_sql(k: int, max_edges: int = 3) -> str:
    return f"SELECT name, n_edges, isup FROM ({support.small_sql(max_edges)}) ORDER BY isup DESC, n_edges, name LIMIT {k}"


def _answers(result) -> DataFrame:
    return result.answers.select("name", F.col("n_edges").cast("long").alias("n_edges"), "isup")


# searches
query("topk_small_patterns", _top_sql(20), "copart")(lambda s, d: _answers(mine_topk(build("copart", s, d), 20, max_edges=3)))
for _g, _k in (("catalog", 20), ("vecknn", 20), ("turns", 5), ("coactive", 10)):
    query(f"topk_small_{_g}", _top_sql(_k), _g)(lambda s, d, _n=_g, _k=_k: _answers(mine_topk(build(_n, s, d), _k, max_edges=3)))
for _v in ("plain", "pruned", "full"):
    query(f"topk_variant_{_v}", _top_sql(15), "coactive")(lambda s, d, _v=_v: _answers(mine_topk(build("coactive", s, d), 15, max_edges=3, variant=_v, use_closed_form=False)))
query("topk_join_tier", _top_sql(8), "turns")(lambda s, d: _answers(mine_topk(build("turns", s, d), 8, max_edges=3, tier="join")))
query("topk_join_tier_dense", _top_sql(4), "coactive")(lambda s, d: _answers(mine_topk(build("coactive", s, d), 4, max_edges=3, tier="join", batch=4)))

#: Directed patterns of one or two edges.
_DIRECTED = """SELECT 'arc(' || slabel || ',' || dlabel || ')' AS name, 1::BIGINT AS n_edges, least(count(DISTINCT src), count(DISTINCT dst)) AS isup FROM arcs GROUP BY slabel, dlabel
 UNION ALL SELECT 'chain(' || x.slabel || ',' || x.dlabel || ',' || y.dlabel || ')', 2, least(count(DISTINCT x.src), count(DISTINCT x.dst), count(DISTINCT y.dst)) FROM arcs x JOIN arcs y ON x.dst = y.src AND x.src <> y.dst GROUP BY x.slabel, x.dlabel, y.dlabel
 UNION ALL SELECT 'fork(' || x.slabel || ':' || x.dlabel || ',' || y.dlabel || ')', 2, least(count(DISTINCT x.src), count(DISTINCT x.dst), count(DISTINCT y.dst)) FROM arcs x JOIN arcs y ON x.src = y.src AND x.dst <> y.dst AND x.dlabel <= y.dlabel GROUP BY x.slabel, x.dlabel, y.dlabel
 UNION ALL SELECT 'meet(' || x.dlabel || ':' || x.slabel || ',' || y.slabel || ')', 2, least(count(DISTINCT x.dst), count(DISTINCT x.src), count(DISTINCT y.src)) FROM arcs x JOIN arcs y ON x.dst = y.dst AND x.src <> y.src AND x.slabel <= y.slabel GROUP BY x.dlabel, x.slabel, y.slabel"""


def _directed(spark, d, graph: str):
    from ..sources.graph import LabeledGraph

    g = build(graph, spark, d)
    return LabeledGraph(g.vertices, g.edges, directed=True)


def _register_directed() -> None:
    from .relational import ORACLES

    for name, graph in (("topk_directed", "turns"), ("topk_directed_copart", "copart")):
        query(name)(lambda s, d, _g=graph: _answers(mine_topk(_directed(s, d, _g), 12, max_edges=2, use_closed_form=False)))
        ORACLES[name] = f"WITH {graph_sql(graph, directed=True)} SELECT name, n_edges, isup FROM ({_DIRECTED}) ORDER BY isup DESC, n_edges, name LIMIT 12"


_register_directed()


@query("topk_from_collection", _top_sql(6), "turns")
def topk_from_collection(spark, d):
    """The search over a collection of graphs, one a conversation, as the union of them all."""
    from ..sources.graph import LabeledGraph

    said = spark.read.parquet(f"{d}/conversations.parquet").select(F.col("conv_id").alias("gid"), F.col("turn").cast("long").alias("a"), F.col("role").alias("alabel"))
    after = Window.partitionBy("gid").orderBy("a")
    rows = said.withColumns({"b": F.lead("a").over(after), "blabel": F.lead("alabel").over(after), "elabel": F.lit("-")}).where("b is not null")
    return _answers(mine_topk(LabeledGraph.from_collection(rows), 6, max_edges=3))


_LABELLED = """SELECT n_edges, labels, isup FROM (
 SELECT 1::BIGINT AS n_edges, slabel || '|' || elabel || '|' || dlabel AS labels, least(count(DISTINCT src), count(DISTINCT dst)) AS isup FROM arcs WHERE slabel <= dlabel GROUP BY slabel, elabel, dlabel
 UNION ALL SELECT 2, x.dlabel || '|' || x.elabel || '|' || x.slabel || '|' || y.elabel || '|' || y.dlabel, least(count(DISTINCT x.dst), count(DISTINCT x.src), count(DISTINCT y.dst)) FROM arcs x JOIN arcs y ON x.src = y.src AND x.dst <> y.dst AND (x.dlabel < y.dlabel OR (x.dlabel = y.dlabel AND x.elabel <= y.elabel)) GROUP BY x.dlabel, x.elabel, x.slabel, y.elabel, y.dlabel)"""


@query("topk_edge_labelled", f"SELECT labels, n_edges, isup FROM ({_LABELLED}) WHERE isup >= (SELECT min(isup) FROM (SELECT isup FROM ({_LABELLED}) ORDER BY isup DESC LIMIT 20))", "suppart")
def topk_edge_labelled(spark, d):
    """Every pattern of one or two labelled edges that reaches the twentieth support, with its labels in reading order."""
    answers = mine_topk(build("suppart", spark, d), 20, max_edges=2, ties="all").answers
    v, e = lambda i: F.col("vlabels")[F.lit(i) if isinstance(i, int) else i], F.col("edges")
    centre = F.when(e[0]["i"].isin([e[1]["i"], e[1]["j"]]), e[0]["i"]).otherwise(e[0]["j"])
    arm = lambda k: F.struct(v(F.when(e[k]["i"] == centre, e[k]["j"]).otherwise(e[k]["i"])).alias("l"), e[k]["elabel"].alias("e"))
    x, y = F.least(arm(0), arm(1)), F.greatest(arm(0), arm(1))
    one = F.concat_ws("|", F.least(v(0), v(1)), e[0]["elabel"], F.greatest(v(0), v(1)))
    two = F.concat_ws("|", x["l"], x["e"], v(centre), y["e"], y["l"])
    return answers.select(F.when(F.col("n_edges") == 1, one).otherwise(two).alias("labels"), F.col("n_edges").cast("long").alias("n_edges"), "isup")


@query("topk_collection", "SELECT name, count(DISTINCT conv) AS n_graphs FROM (SELECT 'edge(' || slabel || ',' || dlabel || ')' AS name, src // 1000 AS conv FROM arcs WHERE slabel <= dlabel UNION ALL SELECT 'wedge(' || x.dlabel || ',' || x.slabel || ',' || y.dlabel || ')', x.src // 1000 FROM arcs x JOIN arcs y ON x.src = y.src AND x.dst <> y.dst AND x.dlabel <= y.dlabel) GROUP BY name", "turns")
def topk_collection(spark, d):
    """In how many graphs of the collection each pattern of at most two edges occurs."""
    rows = arcs(spark, d, "turns").withColumn("gid", F.floor(F.col("src") / 1000))
    found = udfs.mine_components(rows, 2)
    return found.groupBy(udfs.readable_name("code").alias("name")).agg(F.count_distinct("gid").alias("n_graphs"))


def _core_sql(k: int, max_edges: int) -> str:
    pair = lambda *xy: " OR ".join(f"(({x} = (SELECT a FROM best) AND {y} = (SELECT b FROM best)) OR ({x} = (SELECT b FROM best) AND {y} = (SELECT a FROM best)))" for x, y in xy)
    has = {
        "edge": pair(("slabel", "dlabel")),
        "wedge": pair(("x.dlabel", "x.slabel"), ("y.dlabel", "x.slabel")),
        "tri": pair(("x.slabel", "x.dlabel"), ("x.dlabel", "y.dlabel"), ("x.slabel", "y.dlabel")),
        "star": pair(("x.slabel", "x.dlabel"), ("x.slabel", "y.dlabel"), ("x.slabel", "z.dlabel")),
        "path": pair(("x.slabel", "x.dlabel"), ("x.dlabel", "y.dlabel"), ("y.dlabel", "z.dlabel")),
    }
    parts = [f"{support.SHAPE_SQL[s]} HAVING {has[s]}" for s, m in support.SHAPES.items() if m <= max_edges]
    every = " UNION ALL ".join(f"SELECT name, n_edges, isup FROM ({p})" for p in parts)
    best = "best AS (SELECT slabel AS a, dlabel AS b FROM arcs WHERE slabel <= dlabel GROUP BY slabel, dlabel ORDER BY least(count(DISTINCT src), count(DISTINCT dst)) DESC, slabel, dlabel LIMIT 1)"
    return f"{best} SELECT name, n_edges, isup FROM ({every}) ORDER BY isup DESC, n_edges, name LIMIT {k}"


def _register_core(name: str, graph: str, k: int, max_edges: int, f) -> None:
    from .relational import ORACLES

    query(name)(f)
    ORACLES[name] = f"WITH {graph_sql(graph)}, {_core_sql(k, max_edges)}"


_register_core("topk_core", "copart", 20, 3, lambda s, d: _answers(mine_topk(g := build("copart", s, d).prepare(), 20, max_edges=3, core=baselines.best_edge(g))))
_register_core("topk_core_join", "coactive", 10, 3, lambda s, d: _answers(baselines.mine_core_join(g := build("coactive", s, d).prepare(), baselines.best_edge(g), 10, 3, search=True)))

_T = "(SELECT coalesce(min(isup), 0) FROM (SELECT isup FROM ({0}) ORDER BY isup DESC LIMIT 10))"


@query("threshold_patterns", f"SELECT name, n_edges, isup FROM ({support.small_sql(3)}) WHERE isup >= {_T.format(support.small_sql(3))}", "coactive")
def threshold_patterns(spark, d):
    """Every pattern that reaches the tenth support, by the threshold miner."""
    g = build("coactive", spark, d).prepare()  # made once for both searches
    return _answers(baselines.mine_threshold(g, mine_topk(g, 10, max_edges=3).bar, 3))


for _m in (2, 3):
    query(f"fixed_size_{_m}", f"SELECT name, n_edges, isup FROM ({support.small_sql(3)}) WHERE n_edges = {_m} AND isup >= 12", "vecknn")(lambda s, d, _m=_m: baselines.mine_fixed_size(build("vecknn", s, d), 12, _m))

# supports by shape
def _searched(g, shape: str, variant: str = "plain", tier: str = "auto") -> DataFrame:
    """(name, n_edges, isup) of every triangle ("tri") or path of four vertices ("path") that occurs, by a witness for each image:
    two neighbours of a vertex are only put together until one pair fits. Graphs that aren't shipped are joined."""
    from ..plans.topk import DEFAULTS, Evaluator

    g.prepare()
    evaluator = Evaluator(g, DEFAULTS | {"variant": variant, "use_closed_form": False, "tier": tier, "ordered": False})
    if evaluator.tier != "local":
        return support.enumerate_shape(g, shape).drop("n_embeddings")
    near: dict[str, list[str]] = {}
    for a, b in sorted({pair for _, a, _, b in evaluator.triples for pair in ((a, b), (b, a))}):
        near.setdefault(a, []).append(b)
    if shape == "tri":
        every = [TRIANGLE(a, b, c) for a in near for b in near[a] for c in near[b] if a <= b <= c and c in near[a]]
    else:
        every = [Pattern(l, ((0, 1, "-"), (1, 2, "-"), (2, 3, "-"))) for a in near for b in near[a] for c in near[b] for e in near[c] if (l := (a, b, c, e)) <= l[::-1]]
    found = evaluator("support", [(p, 0, None) for p in every])
    g.release()
    rows = [(f"{shape}({','.join(p.vlabels)})", p.m, r["support"]) for p, r in zip(every, found, strict=True) if r["support"] > 0]
    return g.edges.sparkSession.createDataFrame(rows, "name string, n_edges long, isup long")


query("support_path4", f"SELECT name, n_edges, isup FROM ({support.SHAPE_SQL['path']})", "coactive")(lambda s, d: _searched(build("coactive", s, d), "path"))
for _name, _shape, _graph in (("support_wedge", "wedge", "copart"), ("support_star3", "star", "turns"), ("support_triangle", "tri", "copart")):
    query(_name, f"SELECT name, n_edges, isup FROM ({support.SHAPE_SQL[_shape]})", _graph)(lambda s, d, _s=_shape, _g=_graph: support.enumerate_shape(build(_g, s, d), _s).drop("n_embeddings"))
query("embedding_counts", f"SELECT name, n_embeddings FROM ({support.SHAPE_SQL['wedge']}) UNION ALL SELECT name, n_embeddings FROM ({support.SHAPE_SQL['edge']})", "commerce")(lambda s, d: (g := build("commerce", s, d)) and support.enumerate_shape(g, "wedge").union(support.enumerate_shape(g, "edge")).select("name", "n_embeddings"))

_CYCLE = "WITH {g}, w AS (SELECT x.dst AS a, x.src AS c, y.dst AS b, x.dlabel AS la, x.slabel AS lc, y.dlabel AS lb FROM arcs x JOIN arcs y ON x.src = y.src AND x.dst <> y.dst) SELECT p.la AS l0, p.lc AS l1, p.lb AS l2, q.lc AS l3, least(count(DISTINCT p.a), count(DISTINCT p.c), count(DISTINCT p.b), count(DISTINCT q.c)) AS isup FROM w p JOIN w q ON p.a = q.a AND p.b = q.b AND p.c <> q.c GROUP BY 1, 2, 3, 4"


def cycles4(g) -> DataFrame:
    """(l0, l1, l2, l3, isup) of all four-cycles. Each is found once: its vertex of the highest rank, by degree and then number,
    is the end of two wedges whose other vertices are below it. So there are fewer wedges than arcs times the lesser degree of
    each. Wedges that share both ends with another one are kept; a cycle is then read from each vertex and in both directions,
    and its labels are looked up last."""
    one = g.edges.select("a", "b").distinct()
    way = one.select(F.explode(F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.col("a").alias("dst")))).alias("way")).select("way.*")
    degree = way.groupBy("src").agg(F.count(F.lit(1)).cast("int").alias("d"))
    ends = way.join(degree, "src").join(degree.toDF("dst", "e"), "dst")
    down = ends.where("e < d OR (e = d AND dst < src)").select(F.col("src").alias("v"), "d", F.col("dst").alias("x"))
    w = down.join(ends.select(F.col("src").alias("x"), F.col("dst").alias("u"), "e"), "x").where("e < d OR (e = d AND u < v)").select("v", "x", "u")
    w = cut(w.withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("v", "u"))).where("n > 1").drop("n"), "wedges")
    cycle = w.join(w.withColumnRenamed("x", "y"), ["v", "u"]).where("x < y")
    ring = ["v", "x", "u", "y"]
    read = [ring[i:] + ring[:i] for i in range(4)]
    read += [[way[0], *way[:0:-1]] for way in read]
    each = cycle.select(F.explode(F.array(*[F.struct(*[F.col(c).alias(f"v{k}") for k, c in enumerate(way)]) for way in read])).alias("c")).select("c.*")
    label = g.vertices if g.named is None else g.named
    for k in range(4):
        each = each.join(label.toDF(f"v{k}", f"l{k}"), f"v{k}")
    return each.groupBy("l0", "l1", "l2", "l3").agg(F.least(*[F.count_distinct(f"v{k}") for k in range(4)]).alias("isup"))


query("support_cycle4")(lambda s, d: cycles4(build("vecknn", s, d)))
query("support_cycle4_bipartite")(lambda s, d: cycles4(build("commerce", s, d)))


_TAILED_SQL = "SELECT x.slabel AS l0, x.dlabel AS l1, y.dlabel AS l2, w.dlabel AS l3, least(count(DISTINCT x.src), count(DISTINCT x.dst), count(DISTINCT y.dst), count(DISTINCT w.dst)) AS isup FROM arcs x JOIN arcs y ON x.dst = y.src JOIN arcs z ON z.src = y.dst AND z.dst = x.src JOIN arcs w ON w.src = y.dst AND w.dst <> x.src AND w.dst <> x.dst WHERE x.slabel <= x.dlabel GROUP BY 1, 2, 3, 4"


@query("support_tailed_triangle", _TAILED_SQL, "vecknn")
def support_tailed_triangle(spark, d):
    a = build("vecknn", spark, d).arcs.select("src", "slabel", "dst", "dlabel")
    x, y = a.toDF("x", "l0", "y", "l1"), a.select(F.col("src").alias("y"), F.col("dst").alias("z"), F.col("dlabel").alias("l2"))
    tail = a.select(F.col("src").alias("z"), F.col("dst").alias("w"), F.col("dlabel").alias("l3"))
    tri = x.where("l0 <= l1").join(y, "y").join(a.select(F.col("src").alias("z"), F.col("dst").alias("x")), ["z", "x"], "left_semi")
    return tri.join(tail, "z").where("w <> x AND w <> y").groupBy("l0", "l1", "l2", "l3").agg(F.least(*[F.count_distinct(v) for v in "xyzw"]).alias("isup"))


def _register_cycles() -> None:
    from .relational import ORACLES

    ORACLES["support_cycle4"] = _CYCLE.format(g=graph_sql("vecknn"))
    ORACLES["support_cycle4_bipartite"] = _CYCLE.format(g=graph_sql("commerce"))


_register_cycles()

# spaces
_LISTS = "SELECT p.pid, p.u, count(v.vid) AS n FROM (VALUES {rows}) p(pid, u, label) LEFT JOIN vertices v ON v.label = p.label GROUP BY 1, 2"


def _rows(patterns: dict[int, Pattern]) -> str:
    return ", ".join(f"({i}, {u}, '{l}')" for i, p in patterns.items() for u, l in enumerate(p.vlabels))


def _demand_rows(patterns: dict[int, Pattern]) -> str:
    return ", ".join(f"({i}, {u}, '{l}', {c})" for i, p in patterns.items() for u in range(p.n) for (_, l), c in p.demand(u).items())


def _link_rows(patterns: dict[int, Pattern]) -> str:
    return ", ".join(f"({i}, {u}, {w}, '{p.vlabels[w]}')" for i, p in patterns.items() for u in range(p.n) for w, _ in p.near(u))


query("space_label_lists", _LISTS.format(rows=_rows(SOME)), "copart")(lambda s, d: _sizes(s, d, lambda g, nodes, needs: space.label_lists(g, nodes)))
query("space_lists", f"SELECT p.pid, p.u, count(c.vid) AS n FROM (VALUES {_rows(SOME)}) p(pid, u, label) LEFT JOIN (SELECT pid, u, vid FROM (SELECT q.pid, q.u, v.vid, count(*) AS met FROM (VALUES {_demand_rows(SOME)}) q(pid, u, nl, need) JOIN (SELECT src AS vid, slabel, dlabel, count(*) AS n FROM arcs GROUP BY 1, 2, 3) v ON v.dlabel = q.nl AND v.n >= q.need JOIN (VALUES {_rows(SOME)}) r(pid, u, label) ON r.pid = q.pid AND r.u = q.u AND r.label = v.slabel GROUP BY 1, 2, 3) k JOIN (SELECT pid, u, count(*) AS kinds FROM (VALUES {_demand_rows(SOME)}) z(pid, u, nl, need) GROUP BY 1, 2) n USING (pid, u) WHERE met = kinds) c ON c.pid = p.pid AND c.u = p.u GROUP BY 1, 2", "copart")(
    lambda s, d: _sizes(s, d, lambda g, nodes, needs: space.nlf_screen(g, space.label_lists(g, nodes), needs))
)


def _sizes(spark, d, make) -> DataFrame:
    g = build("copart", spark, d).prepare()
    nodes, _, needs = space.pattern_tables(spark, SOME)
    return space.list_sizes(make(g, nodes, needs), nodes)


def _unsafe(spark, d, rule: str) -> DataFrame:
    g = build("copart", spark, d).prepare()
    nodes, links, _ = space.pattern_tables(spark, SOME)
    lists = space.label_lists(g, nodes)
    return space.unsafe(g, lists, lists, links, rule).groupBy("pid", "u").agg(F.count(F.lit(1)).alias("n"))


def _cand_sql(patterns: dict[int, Pattern]) -> str:
    return f"c0 AS (SELECT p.pid, p.u, v.vid AS v FROM (VALUES {_rows(patterns)}) p(pid, u, label) JOIN vertices v ON v.label = p.label), links AS (SELECT * FROM (VALUES {_link_rows(patterns)}) l(pid, u, un, nl)), kinds AS (SELECT pid, u, nl, count(*) AS need FROM links GROUP BY 1, 2, 3)"


def _safe_rows(cand: str, ok: str = "n_u = need AND n_v >= need") -> str:
    inner = f"SELECT c.pid, c.u, c.v, l.nl, count(DISTINCT l.un) AS n_u, count(DISTINCT a.dst) AS n_v FROM {cand} c JOIN links l ON l.pid = c.pid AND l.u = c.u JOIN arcs a ON a.src = c.v AND a.dlabel = l.nl JOIN {cand} o ON o.pid = c.pid AND o.u = l.un AND o.v = a.dst GROUP BY 1, 2, 3, 4"
    return f"SELECT g.pid, g.u, g.v FROM (SELECT i.pid, i.u, i.v, count(*) AS met FROM ({inner}) i JOIN kinds k ON k.pid = i.pid AND k.u = i.u AND k.nl = i.nl WHERE {ok} GROUP BY 1, 2, 3) g JOIN (SELECT pid, u, count(*) AS n FROM kinds GROUP BY 1, 2) t ON t.pid = g.pid AND t.u = g.u WHERE met = n"


def _register_spaces() -> None:
    from .relational import ORACLES

    base = f"WITH {graph_sql('copart')}, {_cand_sql(SOME)}"
    for name, rule, ok in (("space_connectivity", "connectivity", "n_u = need"), ("space_neighbor", "neighbour", "n_v >= need"), ("space_violations", "both", "n_u = need AND n_v >= need")):
        query(name)(lambda s, d, _r=rule: _unsafe(s, d, _r))
        ORACLES[name] = f"{base} SELECT pid, u, count(*) AS n FROM (SELECT * FROM c0 EXCEPT {_safe_rows('c0', ok)}) GROUP BY 1, 2"
    rounds = 12
    steps = ", ".join(f"c{i} AS MATERIALIZED ({_safe_rows(f'c{i - 1}')})" for i in range(1, rounds + 1))
    ORACLES["space_cascade"] = f"{base}, {steps} SELECT pid, u, count(*) AS n FROM c{rounds} GROUP BY 1, 2"

    # sweeps along the vertex numbers and back, one vertex at a time
    sweep, last = [], 0
    for turn in range(2):
        for u in range(4) if turn == 0 else range(3, -1, -1):
            side = f"l.un < {u}" if turn == 0 else f"l.un > {u}"
            need = f"SELECT pid, count(*) AS need FROM links l WHERE u = {u} AND {side} GROUP BY pid"
            got = f"SELECT c.pid, c.v, count(DISTINCT l.un) AS got FROM s{last} c JOIN links l ON l.pid = c.pid AND l.u = c.u AND {side} JOIN arcs a ON a.src = c.v AND a.dlabel = l.nl JOIN s{last} o ON o.pid = c.pid AND o.u = l.un AND o.v = a.dst WHERE c.u = {u} GROUP BY 1, 2"
            sweep.append(f"s{last + 1} AS MATERIALIZED (SELECT c.pid, c.u, c.v FROM s{last} c LEFT JOIN ({need}) k ON k.pid = c.pid AND c.u = {u} LEFT JOIN ({got}) x ON x.pid = c.pid AND x.v = c.v AND c.u = {u} WHERE k.need IS NULL OR x.got = k.need)")
            last += 1
    ORACLES["space_dag_sweep"] = f"{base}, s0 AS MATERIALIZED (SELECT * FROM c0), {', '.join(sweep)} SELECT pid, u, count(*) AS n FROM s{last} GROUP BY 1, 2"

    # three numbers for each pattern
    smallest = lambda c: f"SELECT p.pid, min(coalesce(x.n, 0)) AS n FROM (VALUES {_rows(SOME)}) p(pid, u, label) LEFT JOIN (SELECT pid, u, count(*) AS n FROM {c} GROUP BY 1, 2) x ON x.pid = p.pid AND x.u = p.u GROUP BY 1"
    exact = f"SELECT 0 AS pid, coalesce((SELECT isup FROM ({support.SHAPE_SQL['wedge']}) WHERE name = 'wedge(PROMO,LARGE,SMALL)'), 0) AS isup UNION ALL SELECT 1, coalesce((SELECT isup FROM ({support.SHAPE_SQL['tri']}) WHERE name = 'tri(LARGE,MEDIUM,PROMO)'), 0) UNION ALL SELECT 2, coalesce((SELECT isup FROM ({_TAILED_SQL}) WHERE l0 = 'LARGE' AND l1 = 'MEDIUM' AND l2 = 'PROMO' AND l3 = 'SMALL'), 0) UNION ALL SELECT 3, coalesce((SELECT isup FROM ({support.SHAPE_SQL['star']}) WHERE name = 'star(MEDIUM:LARGE,LARGE,PROMO)'), 0)"
    ORACLES["ceiling_compare"] = f"{base}, {steps} SELECT a.pid, a.n AS list_ceiling, b.n AS ceiling, e.isup FROM ({smallest('c0')}) a JOIN ({smallest(f'c{rounds}')}) b ON b.pid = a.pid JOIN ({exact}) e ON e.pid = a.pid"

    # from a triangle to the same with a tail
    tri, child = {0: SOME[1]}, {0: TAILED}
    grown = f"WITH {graph_sql('copart')}, {_cand_sql(tri)}, {steps}"
    tail = f"{grown}, k2 AS (SELECT src AS vid, slabel, dlabel, count(*) AS n FROM arcs GROUP BY 1, 2, 3), tlinks AS (SELECT * FROM (VALUES {_link_rows(child)}) l(pid, u, un, nl)), tkinds AS (SELECT pid, u, nl, count(*) AS need FROM tlinks GROUP BY 1, 2, 3), met AS (SELECT k.u, n.vid AS v FROM tkinds k JOIN (VALUES {_rows(child)}) p(pid, u, label) ON p.u = k.u JOIN k2 n ON n.slabel = p.label AND n.dlabel = k.nl AND n.n >= k.need GROUP BY k.u, n.vid HAVING count(*) = (SELECT count(*) FROM tkinds z WHERE z.u = k.u)), i0 AS MATERIALIZED (SELECT pid, u, v FROM c{rounds} UNION ALL SELECT 0, 3, v FROM met WHERE u = 3)"
    ORACLES["space_inherit"] = f"{tail} SELECT u, count(*) AS n FROM i0 GROUP BY u"
    safe = _safe_rows("i0").replace("JOIN links ", "JOIN tlinks ").replace("JOIN kinds ", "JOIN tkinds ").replace("FROM kinds ", "FROM tkinds ")
    ORACLES["space_initial_dead"] = f"{tail} SELECT u, count(*) AS n FROM (SELECT * FROM i0 WHERE u >= 2 EXCEPT {safe}) GROUP BY u"


_register_spaces()


def _tail_grown(spark, d):
    """(graph, inherited candidates, links, ends) of the tailed triangle, grown from the triangle's live candidates."""
    g = build("copart", spark, d).prepare()
    tri = {0: SOME[1]}
    nodes, links, _ = space.pattern_tables(spark, tri)
    live, _ = space.cascade(g, space.label_lists(g, nodes), links)
    child = {0: (TAILED, 0, SOME[1])}
    return g, space.inherit_space(g, live, child, spark), space.pattern_tables(spark, {0: TAILED})[1], space.new_ends(child)


@query("space_inherit")
def space_inherit(spark, d):
    """List sizes of the tailed triangle's space as it is inherited from the triangle's, the new vertex screened by neighbours."""
    _, cand, _, _ = _tail_grown(spark, d)
    return cand.groupBy("u").agg(F.count(F.lit(1)).alias("n"))


@query("space_initial_dead")
def space_initial_dead(spark, d):
    """Where the tailed triangle's cascade begins: candidates of the new edge's ends that break a rule."""
    g, cand, links, ends = _tail_grown(spark, d)
    return space.initial_dead(g, cand, links, ends, spark).groupBy("u").agg(F.count(F.lit(1)).alias("n"))


@query("space_cascade")
def space_cascade(spark, d):
    """Live list sizes after the fixpoint, from label lists alone."""
    g = build("copart", spark, d).prepare()
    nodes, links, _ = space.pattern_tables(spark, SOME)
    live, _ = space.cascade(g, space.label_lists(g, nodes), links)
    return live.groupBy("pid", "u").agg(F.count(F.lit(1)).alias("n"))


@query("space_dag_sweep")
def space_dag_sweep(spark, d):
    """Live list sizes of the sweeping filter, never below the cascade's."""
    g = build("copart", spark, d).prepare()
    nodes, _, _ = space.pattern_tables(spark, SOME)
    return space.dag_sweep(g, space.label_lists(g, nodes), SOME, spark, passes=2).groupBy("pid", "u").agg(F.count(F.lit(1)).alias("n"))


@query("ceiling_compare")
def ceiling_compare(spark, d):
    """(pid, list_ceiling, ceiling, isup): three ever tighter numbers for each pattern."""
    g = build("copart", spark, d).prepare()
    nodes, links, _ = space.pattern_tables(spark, SOME)
    lists = space.label_lists(g, nodes)
    live, _ = space.cascade(g, lists, links)
    whole = None
    for i, p in SOME.items():
        one = support.support_exhaustive(g, p, live.where(F.col("pid") == i).select("u", "v")).select(F.lit(i).alias("pid"), "isup")
        whole = one if whole is None else whole.union(one)
    return space.ceilings(lists, nodes).withColumnRenamed("ceiling", "list_ceiling").join(space.ceilings(live, nodes), "pid").join(whole, "pid")


# supports of triangles in three ways
_TRI = f"SELECT name, isup FROM ({support.SHAPE_SQL['tri']})"
query("support_exhaustive", f"{_TRI} WHERE isup > 0", "coactive")(lambda s, d: _searched(build("coactive", s, d), "tri").select("name", "isup"))


def _triangles(spark, d, variant: str) -> DataFrame:
    """Exact supports of every triangle that occurs, by the kernel's seeds and witnesses; joins where the graph isn't shipped."""
    return _searched(build("coactive", spark, d), "tri", variant).select("name", "isup")


query("support_basic", _TRI, "coactive")(lambda s, d: _triangles(s, d, "pruned"))
query("support_bounded", _TRI, "coactive")(lambda s, d: _triangles(s, d, "full"))
def _joined_triangles(spark, d, variant: str) -> DataFrame:
    """Exact supports of the triangles that the cascade leaves, by seeds and witnesses in joins, with the seeds that it took."""
    from ..plans.topk import DEFAULTS, Evaluator

    g = build("coactive", spark, d).prepare()
    labels = sorted(r["label"] for r in g.vertices.select("label").distinct().collect())[:3]  # a few labels
    every = [TRIANGLE(a, b, c) for i, a in enumerate(labels) for j, b in enumerate(labels[i:], i) for c in labels[j:]]
    found = Evaluator(g, DEFAULTS | {"variant": variant, "use_closed_form": False, "tier": "join"})("support", [(p, 0, None) for p in every])
    rows = [(f"tri({','.join(p.vlabels)})", r["support"]) for p, r in zip(every, found, strict=True) if r["support"] > 0]
    return spark.createDataFrame(rows, "name string, isup long")


_FEW = f"SELECT name, isup FROM ({support.SHAPE_SQL['tri']}) WHERE name IN (SELECT 'tri(' || a || ',' || b || ',' || c || ')' FROM three x(a), three y(b), three z(c))"
for _name, _v in (("support_bounded_joins", "full"), ("support_basic_joins", "pruned")):
    query(_name, f"SELECT * FROM (WITH three AS (SELECT DISTINCT label FROM vertices ORDER BY label LIMIT 3) {_FEW})", "coactive")(lambda s, d, _v=_v: _joined_triangles(s, d, _v))
_RAINBOW = Pattern(("PROMO", "LARGE", "SMALL", "ECONOMY"), ((0, 1, "-"), (1, 2, "-"), (2, 3, "-")))
query("support_closed_form_tree", f"SELECT isup FROM ({support.SHAPE_SQL['path']}) WHERE name IN ('path(PROMO,LARGE,SMALL,ECONOMY)', 'path(ECONOMY,SMALL,LARGE,PROMO)')", "copart")(lambda s, d: support.closed_form(build("copart", s, d), _RAINBOW))


@query("image_support_agg", f"SELECT name, isup FROM ({support.SHAPE_SQL['wedge']})", "turns")
def image_support_agg(spark, d):
    """Support as an aggregate function of embeddings, grouped by the pattern's labels."""
    a = arcs(spark, d, "turns").select("src", "slabel", "dst", "dlabel")
    x, y = a.toDF("c", "lc", "x", "lx"), a.select(F.col("src").alias("c"), F.col("dst").alias("y"), F.col("dlabel").alias("ly"))
    rows = x.join(y, "c").where("x <> y AND lx <= ly").select(F.concat(F.lit("wedge("), "lx", F.lit(","), "lc", F.lit(","), "ly", F.lit(")")).alias("name"), F.array("x", "c", "y").alias("embedding"))
    return rows.groupBy("name").agg(udfs.image_support_agg("embedding").alias("isup"))


@query("backtrack_batch", "SELECT x.slabel AS label, count(DISTINCT x.src) AS n_hit FROM arcs x JOIN arcs y ON x.dst = y.src AND y.dst <> x.src JOIN arcs z ON z.src = y.dst AND z.dst = x.src WHERE x.slabel = x.dlabel AND x.slabel = y.dlabel GROUP BY 1", "coactive")
def backtrack_batch(spark, d):
    """For each label, the vertices that are in a triangle of it: seeds are dealt to tasks, which search in a shipped graph."""
    g = build("coactive", spark, d)
    found = udfs.backtrack_batch(g, {r["label"]: TRIANGLE(*[r["label"]] * 3) for r in g.ends.select("label").distinct().collect()})
    return found.where("hit").groupBy(F.col("pattern").alias("label")).agg(F.count(F.lit(1)).alias("n_hit"))


@query("shard_search", "SELECT slabel AS label, count(*) AS n_hit FROM (SELECT src, slabel FROM arcs WHERE dlabel = slabel GROUP BY 1, 2 HAVING count(*) >= 2) GROUP BY 1", "copart")
def shard_search(spark, d):
    """For each label, the centres of a star of two leaves of the same label: shards of candidates meet the shards of arcs that leave
    them, so no task holds a graph."""
    g = build("copart", spark, d)
    return udfs.shard_search(g, g.vertices.select(F.col("vid").alias("v"), "label"), 2).groupBy("label").agg(F.count(F.lit(1)).alias("n_hit"))


@query("support_overlap_mis", "SELECT 'edge(user,user)' AS name, 0::BIGINT AS isup LIMIT 0")
def support_overlap_mis(spark, d):
    """The other support by name: most embeddings of a pattern that share no vertex, by exact search in one small conversation;
    never above the image support. Rows would say that it was."""
    from .kernel import overlap_support

    rows = arcs(spark, d, "turns").where("src < 12000 AND dst < 12000").collect()  # a small graph, for show
    from .kernel import ShippedGraph, build_space, support_basic

    g, out = ShippedGraph(map(tuple, rows)), []
    for p in (Pattern(("assistant", "user"), ((0, 1, "-"),)), Pattern(("user", "assistant", "user"), ((0, 1, "-"), (1, 2, "-")))):
        least, most = overlap_support(g, p), support_basic(g, build_space(g, p), 0)[0]
        if least > most:
            out.append(("edge(user,user)", least))
    return spark.createDataFrame(out, "name string, isup long")


query("support_closed_form_star", f"SELECT isup FROM ({support.SHAPE_SQL['star']}) WHERE name = 'star(MEDIUM:LARGE,LARGE,PROMO)'", "copart")(lambda s, d: support.star_support(build("copart", s, d), STAR))
query("image_set_sizes", "SELECT 0 AS u, count(DISTINCT x.dst) AS n FROM arcs x JOIN arcs y ON x.src = y.src WHERE x.slabel = 'LARGE' AND x.dlabel = 'PROMO' AND y.dlabel = 'SMALL' UNION ALL SELECT 1, count(DISTINCT x.src) FROM arcs x JOIN arcs y ON x.src = y.src WHERE x.slabel = 'LARGE' AND x.dlabel = 'PROMO' AND y.dlabel = 'SMALL' UNION ALL SELECT 2, count(DISTINCT y.dst) FROM arcs x JOIN arcs y ON x.src = y.src WHERE x.slabel = 'LARGE' AND x.dlabel = 'PROMO' AND y.dlabel = 'SMALL'", "copart")(
    lambda s, d: support.support_exhaustive(build("copart", s, d), WEDGE).select(F.posexplode("image_sizes").alias("u", "n"))
)


@query("antimonotone_violations", f"SELECT 'isup' AS measure, count(*) AS n FROM ({support.SHAPE_SQL['wedge']}) w JOIN ({support.SHAPE_SQL['edge']}) e ON e.name = 'edge(' || least(split_part(w.name[7:-2], ',', 1), split_part(w.name[7:-2], ',', 2)) || ',' || greatest(split_part(w.name[7:-2], ',', 1), split_part(w.name[7:-2], ',', 2)) || ')' WHERE w.isup > e.isup UNION ALL SELECT 'embeddings', count(*) FROM ({support.SHAPE_SQL['wedge']}) w JOIN ({support.SHAPE_SQL['edge']}) e ON e.name = 'edge(' || least(split_part(w.name[7:-2], ',', 1), split_part(w.name[7:-2], ',', 2)) || ',' || greatest(split_part(w.name[7:-2], ',', 1), split_part(w.name[7:-2], ',', 2)) || ')' WHERE w.n_embeddings > e.n_embeddings", "commerce")
def antimonotone_violations(spark, d):
    """How many wedges outdo the edge they were grown from: none by image support, many by embedding count."""
    g = build("commerce", spark, d)
    w = support.enumerate_shape(g, "wedge").withColumn("p", F.split(F.regexp_extract("name", r"\((.*)\)", 1), ","))
    w = w.select(F.concat(F.lit("edge("), F.least(F.col("p")[0], F.col("p")[1]), F.lit(","), F.greatest(F.col("p")[0], F.col("p")[1]), F.lit(")")).alias("parent"), F.col("isup").alias("ws"), F.col("n_embeddings").alias("wn"))
    both = w.join(support.enumerate_shape(g, "edge"), F.col("parent") == F.col("name"))
    one = both.agg(F.count_if(F.col("ws") > F.col("isup")).alias("a"), F.count_if(F.col("wn") > F.col("n_embeddings")).alias("b"))
    return one.select(F.expr("stack(2, 'isup', a, 'embeddings', b) AS (measure, n)"))


#: The sizes of the k best patterns with no limit of edges: those of at most three edges by shape, larger ones grown in SQL. ``top`` has
#: the k best supports so far; a pattern of more edges enters the answer only above the last of them, and so does all that it was grown
#: from. Ways to grow the same pattern have the same least image, and one of them is kept.
_SIZES = """SELECT n_edges, count(*) AS n FROM (WITH RECURSIVE small AS MATERIALIZED ({small}), first AS MATERIALIZED (SELECT list(isup ORDER BY isup DESC)[:{k}] AS top FROM small),
 grown(m, isup, pat, emb, es, top) AS (
 SELECT 1::BIGINT, least(count(DISTINCT src) OVER w, count(DISTINCT dst) OVER w), slabel || ',' || dlabel, [src, dst], [1::BIGINT], top FROM arcs, first WHERE slabel <= dlabel WINDOW w AS (PARTITION BY slabel, dlabel)
 UNION ALL SELECT m, isup, pat, emb, es, top FROM (
  WITH best AS MATERIALIZED (SELECT any_value(top) AS top FROM grown),
  wide AS MATERIALIZED (SELECT * FROM grown WHERE isup > coalesce(top[{k}], 0) AND m < {k}),
  ext AS MATERIALIZED (
   SELECT g.m + 1 AS m, g.pat || ';' || i || '+' || a.dlabel AS pat, list_append(g.emb, a.dst) AS emb, list_append(g.es, i * 1000 + len(g.emb)) AS es FROM (SELECT *, unnest(range(len(emb))) AS i FROM wide) g JOIN arcs a ON a.src = g.emb[i + 1] WHERE NOT list_contains(g.emb, a.dst)
   UNION ALL SELECT g.m + 1, g.pat || ';' || i || '-' || j, g.emb, list_append(g.es, i * 1000 + j) FROM (SELECT *, unnest(range(i + 1, len(emb))) AS j FROM (SELECT *, unnest(range(len(emb))) AS i FROM wide)) g JOIN arcs a ON a.src = g.emb[i + 1] AND a.dst = g.emb[j + 1] WHERE NOT list_contains(g.es, i * 1000 + j)),
  good AS MATERIALIZED (SELECT pat, min(n) AS isup FROM (SELECT pat, u, count(DISTINCT v) AS n FROM (SELECT pat, unnest(emb) AS v, unnest(range(len(emb))) AS u FROM ext) GROUP BY pat, u) GROUP BY pat HAVING min(n) > (SELECT coalesce(top[{k}], 0) FROM best)),
  image AS (SELECT pat, min(list_sort(list_transform(es, lambda e: [least(emb[e // 1000 + 1], emb[e % 1000 + 1]), greatest(emb[e // 1000 + 1], emb[e % 1000 + 1])]))) AS id FROM ext SEMI JOIN good USING (pat) GROUP BY pat),
  one AS MATERIALIZED (SELECT min(pat) AS pat FROM image GROUP BY id),
  now AS (SELECT list(isup ORDER BY isup DESC)[:{k}] AS top FROM (SELECT unnest(top) AS isup FROM best UNION ALL SELECT good.isup FROM good JOIN one USING (pat) WHERE (SELECT any_value(m) FROM ext) > 3))
  SELECT ext.m, good.isup, ext.pat, ext.emb, ext.es, now.top FROM ext JOIN one USING (pat) JOIN good USING (pat), now))
 SELECT n_edges, isup FROM (SELECT n_edges, isup FROM small UNION ALL SELECT m, any_value(isup) FROM grown WHERE m > 3 GROUP BY pat, m) ORDER BY isup DESC, n_edges LIMIT {k}) GROUP BY n_edges"""


@query("size_distribution", _SIZES.format(small=support.small_sql(3), k=50), "copart")
def size_distribution(spark, d):
    """How many edges the 50 best patterns have, with no limit of edges."""
    return _answers(mine_topk(build("copart", spark, d), 50)).groupBy("n_edges").agg(F.count(F.lit(1)).alias("n"))


@query("bounds_trace")
def bounds_trace(spark, d):
    """(step, u, floor, ceiling, hit) of the bounded support of one pattern."""
    return bounds(build("coactive", spark, d), TRIANGLE("BUILDING", "BUILDING", "HOUSEHOLD"))


def _three(spark, d, graph="coactive", k=15, max_edges=3):
    g = build(graph, spark, d).prepare()  # one graph for the three
    return {v: mine_topk(g, k, max_edges=max_edges, variant=v, ties="any", use_closed_form=False, batch=1) for v in ("plain", "pruned", "full")}


@query("variant_counters")
def variant_counters(spark, d):
    """(variant, name, value): support calls, seeds and the rest for the three variants, in the search's own order."""
    rows = [(v, n, float(x)) for v, r in _three(spark, d).items() for n, x in r.counters.items() if not n.endswith("_s")]
    return spark.createDataFrame(rows, "variant string, name string, value double")


@query("phase_split")
def phase_split(spark, d):
    return mine_topk(build("copart", spark, d), 20, max_edges=3).metrics.where("phase = 'time'").select("name", "value")


@query("canonical_codes", f"SELECT count(*) AS n_patterns, count(*) AS n_codes FROM ({support.SHAPE_SQL['wedge']})", "copart")
def canonical_codes(spark, d):
    """As many codes as wedges: each named labelling has one code, and different ones have different codes."""
    w = support.enumerate_shape(build("copart", spark, d), "wedge").withColumn("p", F.split(F.regexp_extract("name", r"\((.*)\)", 1), ","))
    edge = lambda i, j: F.struct(F.lit(i).alias("i"), F.lit(j).alias("j"), F.lit("-").alias("elabel"))
    return w.agg(F.count(F.lit(1)).alias("n_patterns"), F.count_distinct(udfs.canonical_code("p", F.array(edge(0, 1), edge(1, 2)))).alias("n_codes"))


@query("expand_pattern")
def expand_pattern(spark, d):
    """Growths of the best edge by the six best ones, through the table function in SQL."""
    udfs.register(spark)
    top = baselines.frequent_edges(build("copart", spark, d), 6).collect()
    alphabet = [f"{r['label_a']}|{r['elabel']}|{r['label_b']}" for r in top]
    code = code_text(min_code(baselines.best_edge(build("copart", spark, d))))
    spark.createDataFrame([(code, alphabet)], "code string, alphabet array<string>").createOrReplaceTempView("patmine_seed")
    return spark.sql("SELECT e.code, e.kind, e.i, e.j FROM patmine_seed s, LATERAL expand_pattern(s.code, s.alphabet) e")


def _register_holding() -> None:
    """Which of the best patterns hold the best edge, by the labels of each shape."""
    from .relational import ORACLES

    both = lambda x, y: f"(({x} = (SELECT a FROM best) AND {y} = (SELECT b FROM best)) OR ({x} = (SELECT b FROM best) AND {y} = (SELECT a FROM best)))"
    pairs = {"edge": [("slabel", "dlabel")], "wedge": [("x.dlabel", "x.slabel"), ("y.dlabel", "x.slabel")], "tri": [("x.slabel", "x.dlabel"), ("x.dlabel", "y.dlabel"), ("x.slabel", "y.dlabel")], "star": [("x.slabel", "x.dlabel"), ("x.slabel", "y.dlabel"), ("x.slabel", "z.dlabel")], "path": [("x.slabel", "x.dlabel"), ("x.dlabel", "y.dlabel"), ("y.dlabel", "z.dlabel")]}
    parts = [support.SHAPE_SQL[shape].replace(" AS n_embeddings", f" AS n_embeddings, ({' OR '.join(both(*p) for p in own)}) AS holds_best", 1) for shape, own in pairs.items()]
    best = "best AS (SELECT slabel AS a, dlabel AS b FROM arcs WHERE slabel <= dlabel GROUP BY slabel, dlabel ORDER BY least(count(DISTINCT src), count(DISTINCT dst)) DESC, slabel, dlabel LIMIT 1)"
    ORACLES["topk_patterns"] = f"WITH {graph_sql('copart')}, {best} SELECT name, holds_best FROM ({' UNION ALL '.join(parts)}) ORDER BY isup DESC, n_edges, name LIMIT 20"


_register_holding()


@query("topk_patterns")
def topk_patterns(spark, d):
    """The answers as a view for SQL; those that contain the best one are counted by a function of codes."""
    udfs.register(spark)
    r = mine_topk(build("copart", spark, d), 20, max_edges=3)
    r.answers.createOrReplaceTempView("topk_patterns")
    best = r.answers.where("rank = 1").select(F.col("code").alias("best"))
    spark.table("topk_patterns").join(F.broadcast(best)).createOrReplaceTempView("patmine_with_best")
    return spark.sql("SELECT name, pattern_contains(code, best) AS holds_best FROM patmine_with_best")


@query("compare_with_threshold")
def compare_with_threshold(spark, d):
    """The two-step protocol: what the search and the threshold miner find, and with how many support calls."""
    r = baselines.compare_with_threshold(build("coactive", spark, d), 10, 3)
    rows = [("bar", float(r["bar"])), ("edges", float(r["edges"])), ("top_calls", float(r["top"].counters["support_calls"])), ("threshold_calls", float(r["threshold"].counters["support_calls"]))]
    return spark.createDataFrame(rows, "name string, value double")


# workloads of the experiments, on graphs that a query can afford; bench.py --workloads runs them whole
query("w01_against_threshold")(lambda s, d: workloads.table(s, workloads.against_threshold(s, d, ("coactive",), max_edges=3, deadline_s=20.0)))
query("w03_from_core")(lambda s, d: workloads.table(s, workloads.from_core(s, d, ("vecknn",), (5, 10), deadline_s=20.0)))
query("w04_hard_cycles")(lambda s, d: workloads.table(s, workloads.hard_cycles(s, d, pattern_s=5.0)))
query("w06_ablation")(lambda s, d: workloads.table(s, workloads.ablation(s, d, ("vecknn",), 20)))
query("w09_edge_labelled")(lambda s, d: workloads.table(s, workloads.edge_labelled(s, d, 10, 2)))
query("w10_single_edges", f"SELECT n_edges, count(*) AS n FROM ({_top_sql(10)}) GROUP BY n_edges", "commerce")(lambda s, d: _answers(mine_topk(build("commerce", s, d), 10, max_edges=3)).groupBy("n_edges").agg(F.count(F.lit(1)).alias("n")))
query("w12_degree_gate")(lambda s, d: workloads.table(s, workloads.degree_gate(s, d)))

# streams
_EV = "SELECT event_id, user_id, event_type, json_extract_string(props, '$.k')::BIGINT AS k, ts FROM events"
query("stream_tumbling", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")(streams.tumbling)
query("stream_sliding", "SELECT strftime(d, '%Y-%m-%d') AS day, count(*) AS n FROM (SELECT date_trunc('day', ts) AS d FROM events UNION ALL SELECT date_trunc('day', ts) - INTERVAL 1 DAY FROM events) GROUP BY 1")(streams.sliding)
query("stream_session", "SELECT user_id, count(*) FILTER (WHERE gap IS NULL OR gap >= 21600000000) AS n_sessions, count(*) AS n_events FROM (SELECT user_id, epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM events) GROUP BY user_id")(streams.sessions)
query("stream_late_rows", "SELECT (SELECT count(*) FROM events) AS n_rows, (SELECT count(DISTINCT date_trunc('hour', ts)) FROM events WHERE event_id % 2 = 1 AND date_trunc('hour', ts) + INTERVAL 1 HOUR <= (SELECT max(ts) FROM events WHERE event_id % 2 = 0)) AS n_late")(streams.late_rows)
query("stream_dedup_edges", f"SELECT DISTINCT user_id, k FROM ({_EV})")(streams.dedup_edges)
query("stream_static_join", "SELECT c_mktsegment AS label, event_type, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1, 2")(streams.static_join)
query("stream_interval_join", "SELECT a, b FROM edges", "coactive")(streams.interval_join)
query("stream_edge_support", f"SELECT c_mktsegment AS label, event_type AS elabel, 'k' || (k % 10) AS klabel, least(count(DISTINCT user_id), count(DISTINCT k)) AS isup FROM ({_EV}) JOIN customer ON user_id = c_custkey GROUP BY 1, 2, 3")(streams.edge_support)


@query("stream_topk_refresh", _top_sql(10), "copart")
def stream_topk_refresh(spark, d):
    """Edges arrive in three files of a stream; each micro-batch searches again with the last bar as a bound from below."""
    from ..sources.graph import LabeledGraph
    from ..sources.scratch import scratch_path

    g = build("copart", spark, d)
    path = scratch_path(spark, "arriving")
    edges = g.edges.withColumn("part", F.pmod(F.col("a") + F.col("b"), F.lit(3)))
    for i in range(3):
        edges.where(F.col("part") == i).drop("part").coalesce(1).write.mode("append").parquet(path)
    arriving = spark.readStream.schema("a long, b long, elabel string").option("maxFilesPerTrigger", 1).parquet(path)
    return _answers(streams.refresh_stream(LabeledGraph(g.vertices, g.edges.limit(0)), arriving, 10, max_edges=3))
