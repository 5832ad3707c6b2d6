"""Relational queries on graphs and tables: one plan each, with the SQL it is held against."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources import io
from ..sources.recipes import RECIPES, build, graph_sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None, graph: str | None = None):
    """Registers a plan, with its SQL over the tables or over the CTEs of a graph."""

    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = f"WITH {graph_sql(graph)} {sql}" if graph else sql
        return f

    return keep


def t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def arcs(spark: SparkSession, sf_dir: str, name: str = "copart") -> DataFrame:
    return build(name, spark, sf_dir).arcs


def count_rows():
    return F.count(F.lit(1))


# graphs and files
for _name in RECIPES:
    query(f"graph_{_name}", "SELECT a, b, elabel FROM edges", _name)(lambda spark, d, _n=_name: build(_n, spark, d).edges)

query("arcs_build", "SELECT src, slabel, elabel, dst, dlabel FROM arcs", "commerce")(lambda s, d: arcs(s, d, "commerce"))
query(
    "graph_validate",
    "SELECT 'loops' AS problem, count(*) AS n FROM edges WHERE a = b UNION ALL SELECT 'repeats', count(*) FROM (SELECT 1 FROM edges GROUP BY least(a, b), greatest(a, b) HAVING count(*) > 1) UNION ALL SELECT 'dangling', count(*) FROM (SELECT a AS v FROM edges UNION SELECT b FROM edges) WHERE v NOT IN (SELECT vid FROM vertices) UNION ALL SELECT 'unlabelled', count(*) FROM vertices WHERE label IS NULL OR vid IS NULL",
    "suppart",
)(lambda s, d: build("suppart", s, d).problems())
query(
    "graph_profile",
    "SELECT (SELECT count(*) FROM vertices) AS n_vertices, (SELECT count(*) FROM edges) AS n_edges, (SELECT count(DISTINCT label) FROM vertices) AS n_labels, (SELECT count(DISTINCT elabel) FROM edges) AS n_elabels, (SELECT floor(100 * count(*) / count(DISTINCT src))::BIGINT FROM arcs) AS avg_degree_x100, (SELECT max(n) FROM (SELECT count(*) AS n FROM arcs GROUP BY src)) AS max_degree",
    "userkey",
)(lambda s, d: build("userkey", s, d).profile())
for _kind in ("parquet", "csv", "json", "orc"):
    query(f"io_roundtrip_{_kind}", "SELECT slabel, count(*) AS n, min(dst) AS least FROM arcs GROUP BY slabel", "commerce")(lambda s, d, _k=_kind: io.round_trip(arcs(s, d, "commerce"), _k).groupBy("slabel").agg(count_rows().alias("n"), F.min("dst").alias("least")))
query("io_partition_prune", "SELECT src, dst FROM arcs WHERE slabel = 'PROMO'", "copart")(lambda s, d: io.by_label(arcs(s, d)).where("slabel = 'PROMO'").select("src", "dst"))


@query("io_edge_text", "SELECT s.label AS slabel, d.label AS dlabel, count(*) AS n FROM edges JOIN vertices s ON s.vid = a JOIN vertices d ON d.vid = b GROUP BY 1, 2", "suppart")
def io_edge_text(spark, d):
    path = io.scratch_path(spark, "edge-text")
    io.write_edge_text(build("suppart", spark, d), path)
    g = io.read_edge_text(spark, path)
    s, e = (g.vertices.select(F.col("vid").alias(k), F.col("label").alias(n)) for k, n in (("a", "slabel"), ("b", "dlabel")))
    return g.edges.join(s, "a").join(e, "b").groupBy("slabel", "dlabel").agg(count_rows().alias("n"))


@query("io_python_source", "SELECT a, b, elabel FROM edges", "suppart")
def io_python_source(spark, d):
    """Edges through the Python data source, from edge-list text that the graph was written to."""
    path = io.scratch_path(spark, "edge-list")
    io.write_edge_text(build("suppart", spark, d), path)
    spark.dataSource.register(io.EdgeListSource)
    return spark.read.format("edgelist").option("path", path).load()


# filters, predicates, projections
query("filter_label_pair", "SELECT src, dst FROM arcs WHERE slabel = 'PROMO' AND dlabel = 'SMALL'", "copart")(lambda s, d: arcs(s, d).where("slabel = 'PROMO' AND dlabel = 'SMALL'").select("src", "dst"))
query("filter_label_in", "SELECT src, slabel, dst FROM arcs WHERE slabel IN ('PROMO', 'LARGE')", "copart")(lambda s, d: arcs(s, d).where(F.col("slabel").isin("PROMO", "LARGE")).select("src", "slabel", "dst"))
query("filter_edge_label", "SELECT a, b FROM edges WHERE elabel = 'click'", "userkey")(lambda s, d: build("userkey", s, d).edges.where("elabel = 'click'").select("a", "b"))
query("filter_min_degree", "SELECT src AS vid, count(*) AS degree FROM arcs GROUP BY src HAVING count(*) >= 10", "copart")(lambda s, d: arcs(s, d).groupBy(F.col("src").alias("vid")).agg(count_rows().alias("degree")).where("degree >= 10"))


@query("pred_injective", "SELECT x.slabel AS label, count(*) AS n_maps, count(*) FILTER (WHERE x.dst <> y.dst) AS n_embeddings FROM arcs x JOIN arcs y ON x.src = y.src GROUP BY 1", "copart")
def pred_injective(spark, d):
    a = arcs(spark, d).select("src", "slabel", "dst")
    both = a.join(a.select("src", F.col("dst").alias("other")), "src")
    return both.groupBy(F.col("slabel").alias("label")).agg(count_rows().alias("n_maps"), F.count_if(F.col("dst") != F.col("other")).alias("n_embeddings"))


@query("pred_null_safe", "WITH x AS (SELECT l_orderkey, nullif(l_returnflag, 'N') AS f FROM lineitem), y AS (SELECT o_orderkey, nullif(o_orderstatus, 'O') AS s FROM orders) SELECT s AS status, count(*) AS n FROM x JOIN y ON l_orderkey = o_orderkey WHERE (f IS NULL) IS NOT DISTINCT FROM (s IS NULL) AND nullif(f, f) IS NOT DISTINCT FROM nullif(s, s) GROUP BY s")
def pred_null_safe(spark, d):
    x = t(spark, d, "lineitem").select("l_orderkey", F.nullif("l_returnflag", F.lit("N")).alias("f"))
    y = t(spark, d, "orders").select("o_orderkey", F.nullif("o_orderstatus", F.lit("O")).alias("s"))
    both = x.join(y, F.col("l_orderkey") == F.col("o_orderkey"))
    same = F.col("f").isNull().eqNullSafe(F.col("s").isNull()) & F.nullif("f", "f").eqNullSafe(F.nullif("s", "s"))
    return both.where(same).groupBy(F.col("s").alias("status")).agg(count_rows().alias("n"))


query("proj_case_bucket", "SELECT CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'middle' ELSE 'large' END AS bucket, count(*) AS n FROM part GROUP BY 1")(
    lambda s, d: t(s, d, "part").groupBy(F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "middle").otherwise("large").alias("bucket")).agg(count_rows().alias("n"))
)
query("proj_struct", "SELECT a AS lo, b AS hi, elabel FROM edges", "suppart")(lambda s, d: build("suppart", s, d).edges.select(F.struct(F.col("a").alias("lo"), F.col("b").alias("hi"), "elabel").alias("e")).select("e.lo", "e.hi", "e.elabel"))


# joins
def _pattern_edges(spark):
    return spark.createDataFrame([(0, "PROMO", "SMALL"), (1, "SMALL", "LARGE"), (2, "PROMO", "PROMO")], "pid int, slabel string, dlabel string")


_PATTERN_SQL = "SELECT pid, count(*) AS n, count(DISTINCT src) AS n_src FROM arcs JOIN (VALUES (0, 'PROMO', 'SMALL'), (1, 'SMALL', 'LARGE'), (2, 'PROMO', 'PROMO')) p(pid, x, y) ON slabel = x AND dlabel = y GROUP BY pid"
for _name, _hint in (("join_broadcast_pattern", "broadcast"), ("join_shuffle_hash", "shuffle_hash"), ("join_sort_merge", "merge")):
    query(_name, _PATTERN_SQL, "copart")(lambda s, d, _h=_hint: arcs(s, d).join(_pattern_edges(s).hint(_h), ["slabel", "dlabel"]).groupBy("pid").agg(count_rows().alias("n"), F.count_distinct("src").alias("n_src")))
query("join_semi_connected", "SELECT vid, label FROM vertices WHERE vid IN (SELECT src FROM arcs WHERE dlabel = 'BUILDING')", "commerce")(lambda s, d: (g := build("commerce", s, d)).vertices.join(g.arcs.where("dlabel = 'BUILDING'").select(F.col("src").alias("vid")), "vid", "left_semi"))
query("join_anti_unsafe", "SELECT vid, label FROM vertices WHERE vid NOT IN (SELECT src FROM arcs WHERE dlabel = 'PROMO')", "copart")(lambda s, d: (g := build("copart", s, d)).vertices.join(g.arcs.where("dlabel = 'PROMO'").select(F.col("src").alias("vid")), "vid", "left_anti"))
query("join_left_isolated", "SELECT p_partkey AS vid, coalesce(n, 0) AS degree FROM part LEFT JOIN (SELECT src, count(*) AS n FROM arcs GROUP BY src) ON src = p_partkey", "copart")(
    lambda s, d: t(s, d, "part").select(F.col("p_partkey").alias("vid")).join(arcs(s, d).groupBy(F.col("src").alias("vid")).agg(count_rows().alias("n")), "vid", "left").select("vid", F.coalesce("n", F.lit(0).cast("long")).alias("degree"))
)
_FLAG_SQL = "SELECT slabel AS a, dlabel AS b, least(count(DISTINCT src), count(DISTINCT dst)) AS n FROM arcs WHERE elabel = '{}' AND slabel < dlabel GROUP BY 1, 2"


@query("join_full_diff", f"SELECT coalesce(r.a, s.a) AS label_a, coalesce(r.b, s.b) AS label_b, coalesce(r.n, 0) AS n_r, coalesce(s.n, 0) AS n_s FROM ({_FLAG_SQL.format('R')}) r FULL JOIN ({_FLAG_SQL.format('A')}) s ON r.a = s.a AND r.b = s.b", "suppart")
def join_full_diff(spark, d):
    a = arcs(spark, d, "suppart")
    side = lambda f, n: a.where((F.col("elabel") == f) & (F.col("slabel") < F.col("dlabel"))).groupBy(F.col("slabel").alias("label_a"), F.col("dlabel").alias("label_b")).agg(F.least(F.count_distinct("src"), F.count_distinct("dst")).alias(n))
    zero = F.lit(0).cast("long")
    return side("R", "n_r").join(side("A", "n_s"), ["label_a", "label_b"], "full").select("label_a", "label_b", F.coalesce("n_r", zero).alias("n_r"), F.coalesce("n_s", zero).alias("n_s"))


_DEGREE_SQL = "SELECT slabel AS label, count(*) AS n_arcs, count(DISTINCT src) AS n_v FROM arcs GROUP BY 1"


@query("join_theta_degree", f"SELECT x.label AS low, y.label AS high FROM ({_DEGREE_SQL}) x JOIN ({_DEGREE_SQL}) y ON x.n_arcs * y.n_v < y.n_arcs * x.n_v", "copart")
def join_theta_degree(spark, d):
    by = arcs(spark, d).groupBy(F.col("slabel").alias("label")).agg(count_rows().alias("n_arcs"), F.count_distinct("src").alias("n_v"))
    x, y = (by.toDF(f"{k}_label", f"{k}_arcs", f"{k}_v") for k in "xy")  # a row a label: tiny
    return x.join(F.broadcast(y), F.expr("x_arcs * y_v < y_arcs * x_v")).select(F.col("x_label").alias("low"), F.col("y_label").alias("high"))


@query("join_cross_grid", "SELECT x.label AS label_a, y.label AS label_b, coalesce(n, 0) AS n FROM (SELECT DISTINCT label FROM vertices) x CROSS JOIN (SELECT DISTINCT label FROM vertices) y LEFT JOIN (SELECT slabel, dlabel, count(*) AS n FROM arcs GROUP BY 1, 2) ON slabel = x.label AND dlabel = y.label", "commerce")
def join_cross_grid(spark, d):
    g = build("commerce", spark, d)
    x = g.vertices.select(F.col("label").alias("label_a")).distinct()  # labels times labels: the grid is the result
    y = g.vertices.select(F.col("label").alias("label_b")).distinct()
    n = g.arcs.groupBy(F.col("slabel").alias("label_a"), F.col("dlabel").alias("label_b")).agg(count_rows().alias("n"))
    return x.crossJoin(y).join(n, ["label_a", "label_b"], "left").select("label_a", "label_b", F.coalesce("n", F.lit(0).cast("long")).alias("n"))


query("join_interval_coactive", "SELECT slabel, dlabel, count(*) AS n FROM arcs GROUP BY 1, 2", "coactive")(lambda s, d: arcs(s, d, "coactive").groupBy("slabel", "dlabel").agg(count_rows().alias("n")))


@query("join_asof_event", "SELECT p.event_id, e.event_id AS before_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type <> 'purchase') e ON p.user_id = e.user_id AND p.ts > e.ts")
def join_asof_event(spark, d):
    e = t(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.last(F.when(F.col("event_type") != "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("before_id", seen).where("event_type = 'purchase'").select("event_id", "before_id")


@query("join_range_bucket", "SELECT lo, hi, count(*) AS n FROM part JOIN (VALUES (1, 7), (8, 15), (12, 33), (40, 50)) r(lo, hi) ON p_size BETWEEN lo AND hi GROUP BY lo, hi")
def join_range_bucket(spark, d):
    ranges = spark.createDataFrame([(1, 7), (8, 15), (12, 33), (40, 50)], "lo int, hi int")
    width = 10  # a range is dealt to each bucket it touches; a size is in one
    wide = ranges.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width))))
    sized = t(spark, d, "part").select("p_size", F.floor(F.col("p_size") / width).alias("bucket"))
    return sized.join(wide, "bucket").where(F.col("p_size").between(F.col("lo"), F.col("hi"))).groupBy("lo", "hi").agg(count_rows().alias("n"))


@query("join_lateral_topneighbor", "SELECT src, dst, r FROM (SELECT x.src, x.dst, row_number() OVER (PARTITION BY x.src ORDER BY y.n DESC, x.dst) AS r FROM arcs x JOIN (SELECT src, count(*) AS n FROM arcs GROUP BY src) y ON x.dst = y.src) WHERE r <= 2", "copart")
def join_lateral_topneighbor(spark, d):
    a = arcs(spark, d)
    degree = a.groupBy(F.col("src").alias("dst")).agg(count_rows().alias("n"))
    w = Window.partitionBy("src").orderBy(F.desc("n"), "dst")
    return a.select("src", "dst").join(degree, "dst").withColumn("r", F.row_number().over(w).cast("long")).where("r <= 2").select("src", "dst", "r")


# aggregations
query("nlf_counts", "SELECT src AS vid, elabel, dlabel AS nlabel, count(*) AS n FROM arcs GROUP BY 1, 2, 3", "userkey")(lambda s, d: build("userkey", s, d).nlf)
query("nlf_map", "SELECT vid, string_agg(dlabel || '=' || n, ';' ORDER BY dlabel) AS nlf FROM (SELECT src AS vid, dlabel, count(*) AS n FROM arcs GROUP BY 1, 2) GROUP BY vid", "copart")(
    lambda s, d: build("copart", s, d).nlf.groupBy("vid").agg(F.map_from_entries(F.collect_list(F.struct("nlabel", "n"))).alias("m")).select("vid", F.array_join(F.transform(F.array_sort(F.map_entries("m")), lambda e: F.concat(e["key"], F.lit("="), e["value"].cast("string"))), ";").alias("nlf"))
)
query("degree_histogram", "SELECT degree, count(*) AS n FROM (SELECT src, count(*) AS degree FROM arcs GROUP BY src) GROUP BY degree", "copart")(lambda s, d: arcs(s, d).groupBy("src").agg(count_rows().alias("degree")).groupBy("degree").agg(count_rows().alias("n")))
query("agg_distinct_multi", "SELECT slabel, count(DISTINCT src) AS n_src, count(DISTINCT dst) AS n_dst, count(DISTINCT dlabel) AS n_dlabel FROM arcs GROUP BY slabel", "commerce")(lambda s, d: arcs(s, d, "commerce").groupBy("slabel").agg(F.count_distinct("src").alias("n_src"), F.count_distinct("dst").alias("n_dst"), F.count_distinct("dlabel").alias("n_dlabel")))
query("agg_filtered", "SELECT slabel, count(*) FILTER (WHERE elabel = 'R') AS n_r, count(*) FILTER (WHERE elabel = 'A') AS n_a, max(dst) FILTER (WHERE elabel = 'N') AS last_n FROM arcs GROUP BY slabel", "suppart")(
    lambda s, d: arcs(s, d, "suppart").groupBy("slabel").agg(F.count_if(F.col("elabel") == "R").alias("n_r"), F.count_if(F.col("elabel") == "A").alias("n_a"), F.max(F.when(F.col("elabel") == "N", F.col("dst"))).alias("last_n"))
)
for _name, _kind in (("support_rollup", "ROLLUP (slabel, dlabel)"), ("support_cube", "CUBE (slabel, dlabel)"), ("support_grouping_sets", "GROUPING SETS ((slabel), (dlabel), ())")):
    query(_name, f"SELECT slabel, dlabel, count(*) AS n FROM arcs GROUP BY {_kind}", "copart")(
        lambda s, d, _k=_kind: arcs(s, d).rollup("slabel", "dlabel").agg(count_rows().alias("n")) if "ROLLUP" in _k else arcs(s, d).cube("slabel", "dlabel").agg(count_rows().alias("n")) if "CUBE" in _k else arcs(s, d).groupingSets([["slabel"], ["dlabel"], []], "slabel", "dlabel").agg(count_rows().alias("n"))
    )
query("label_pivot", "SELECT slabel, count(*) FILTER (WHERE dlabel = 'LARGE') AS LARGE, count(*) FILTER (WHERE dlabel = 'PROMO') AS PROMO FROM arcs GROUP BY slabel", "copart")(lambda s, d: arcs(s, d).groupBy("slabel").pivot("dlabel", ["LARGE", "PROMO"]).agg(count_rows()).na.fill(0, ["LARGE", "PROMO"]))
query("agg_sort_based", "SELECT conv_id, string_agg(role, '>' ORDER BY turn) AS roles FROM conversations GROUP BY conv_id")(lambda s, d: t(s, d, "conversations").groupBy("conv_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "role"))), lambda x: x["role"]), ">").alias("roles")))
query("agg_approx_support", "SELECT slabel, true AS near FROM arcs GROUP BY slabel", "copart")(lambda s, d: arcs(s, d).groupBy("slabel").agg((F.abs(F.approx_count_distinct("src", 0.02) - F.count_distinct("src")) * 10 <= F.count_distinct("src")).alias("near")))
query("agg_bit_masks", "SELECT src AS vid, bit_or((1::BIGINT << (dst % 60)::INTEGER)) AS mask FROM arcs GROUP BY src", "copart")(lambda s, d: arcs(s, d).groupBy(F.col("src").alias("vid")).agg(F.expr("bit_or(shiftleft(1L, CAST(dst % 60 AS INT)))").alias("mask")))
query("agg_collect_images", "SELECT slabel, dlabel, string_agg(DISTINCT src::VARCHAR, ',' ORDER BY src::VARCHAR) AS images FROM arcs GROUP BY 1, 2", "catalog")(lambda s, d: arcs(s, d, "catalog").groupBy("slabel", "dlabel").agg(F.array_join(F.array_sort(F.collect_set(F.col("src").cast("string"))), ",").alias("images")))

# windows, sorts, sets
_SUPPORT_SQL = "SELECT slabel AS label_a, elabel, dlabel AS label_b, least(count(DISTINCT src), count(DISTINCT dst)) AS isup FROM arcs WHERE slabel <= dlabel GROUP BY 1, 2, 3"


def supports(spark, d, name="copart"):
    from ..plans.topk import frequent_edges

    return frequent_edges(build(name, spark, d))


query("edge_support", _SUPPORT_SQL, "copart")(supports)
query("edge_support_labelled", _SUPPORT_SQL, "suppart")(lambda s, d: supports(s, d, "suppart"))


@query("edge_support_directed")
def edge_support_directed(spark, d):
    from ..plans.topk import frequent_edges
    from ..sources.graph import LabeledGraph

    g = build("pagelink", spark, d)
    return frequent_edges(LabeledGraph(g.vertices, g.edges, directed=True)).withColumn("elabel", F.substring("elabel", 2, 1 << 20))  # without the mark


ORACLES["edge_support_directed"] = f"WITH {graph_sql('pagelink', directed=True)} SELECT slabel AS label_a, elabel, dlabel AS label_b, least(count(DISTINCT src), count(DISTINCT dst)) AS isup FROM arcs GROUP BY 1, 2, 3"
query("having_threshold", f"SELECT * FROM ({_SUPPORT_SQL}) WHERE isup >= 200", "copart")(lambda s, d: supports(s, d).where("isup >= 200"))
query("topk_edges", f"SELECT * FROM ({_SUPPORT_SQL}) ORDER BY isup DESC, label_a, label_b, elabel LIMIT 10", "copart")(lambda s, d: supports(s, d).orderBy(F.desc("isup"), "label_a", "label_b", "elabel").limit(10))
query("kth_bar", f"SELECT coalesce(min(isup) FILTER (WHERE r = 10), 0) AS bar FROM (SELECT isup, row_number() OVER (ORDER BY isup DESC) AS r FROM ({_SUPPORT_SQL}))", "copart")(lambda s, d: supports(s, d).orderBy(F.desc("isup")).offset(9).limit(1).agg(F.coalesce(F.max("isup"), F.lit(0).cast("long")).alias("bar")))
query("topk_with_ties", f"SELECT label_a, label_b, isup FROM (SELECT *, rank() OVER (ORDER BY isup DESC) AS r FROM ({_SUPPORT_SQL})) WHERE r <= 5", "commerce")(lambda s, d: supports(s, d, "commerce").withColumn("r", F.rank().over(Window.orderBy(F.desc("isup")))).where("r <= 5").select("label_a", "label_b", "isup"))
query("win_topk_per_label", f"SELECT label_a, label_b, isup, r FROM (SELECT *, row_number() OVER (PARTITION BY label_a ORDER BY isup DESC, label_b) AS r FROM ({_SUPPORT_SQL})) WHERE r <= 3", "copart")(
    lambda s, d: supports(s, d).withColumn("r", F.row_number().over(Window.partitionBy("label_a").orderBy(F.desc("isup"), "label_b")).cast("long")).where("r <= 3").select("label_a", "label_b", "isup", "r")
)
query("win_rank_support", f"SELECT label_a, label_b, rank() OVER (ORDER BY isup DESC) AS r, dense_rank() OVER (ORDER BY isup DESC) AS dr FROM ({_SUPPORT_SQL})", "commerce")(
    lambda s, d: supports(s, d, "commerce").select("label_a", "label_b", F.rank().over(Window.orderBy(F.desc("isup"))).cast("long").alias("r"), F.dense_rank().over(Window.orderBy(F.desc("isup"))).cast("long").alias("dr"))
)
query("win_percentile", f"SELECT label_a, label_b, ntile(4) OVER (ORDER BY isup DESC, label_a, label_b) AS quarter, round(1000 * percent_rank() OVER (ORDER BY isup))::BIGINT AS pr FROM ({_SUPPORT_SQL})", "copart")(
    lambda s, d: supports(s, d).select("label_a", "label_b", F.ntile(4).over(Window.orderBy(F.desc("isup"), "label_a", "label_b")).cast("long").alias("quarter"), F.round(1000 * F.percent_rank().over(Window.orderBy("isup"))).cast("long").alias("pr"))
)
query("win_lead_turns", "SELECT conv_id, turn, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS after, lag(role, 1, 'start') OVER (PARTITION BY conv_id ORDER BY turn) AS before FROM conversations")(
    lambda s, d: t(s, d, "conversations").select("conv_id", "turn", F.lead("role").over(Window.partitionBy("conv_id").orderBy("turn")).alias("after"), F.lag("role", 1, "start").over(Window.partitionBy("conv_id").orderBy("turn")).alias("before"))
)
query("win_running_edges", "SELECT strftime(day, '%Y-%m-%d') AS day, sum(n) OVER (ORDER BY day)::BIGINT AS upto FROM (SELECT date_trunc('day', ts) AS day, count(*) AS n FROM events GROUP BY 1)")(
    lambda s, d: t(s, d, "events").groupBy(F.date_trunc("day", F.col("ts").cast("timestamp")).alias("day")).agg(count_rows().alias("n")).select(F.date_format("day", "yyyy-MM-dd").alias("day"), F.sum("n").over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, 0)).alias("upto"))
)
query("win_range_events", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM (SELECT event_id, user_id, date_trunc('second', ts) AS ts FROM events)")(
    lambda s, d: t(s, d, "events").select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(F.unix_timestamp(F.date_trunc("second", F.col("ts").cast("timestamp")))).rangeBetween(-3600, 0)).alias("n"))
)
query("win_first_last", "SELECT DISTINCT conv_id, first_value(role) OVER w AS f, last_value(role) OVER w AS l, nth_value(role, 2) OVER w AS second FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")(
    lambda s, d: t(s, d, "conversations").select("conv_id", *[f.over(Window.partitionBy("conv_id").orderBy("turn").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias(n) for f, n in ((F.first("role"), "f"), (F.last("role"), "l"), (F.nth_value("role", 2), "second"))]).distinct()
)
query("sort_multi", "SELECT row_number() OVER (ORDER BY p_type, p_size DESC, p_partkey) AS pos, p_partkey FROM part QUALIFY pos <= 25")(lambda s, d: t(s, d, "part").sort("p_type", F.desc("p_size"), "p_partkey").limit(25).select(F.row_number().over(Window.orderBy("p_type", F.desc("p_size"), "p_partkey")).cast("long").alias("pos"), "p_partkey"))
query("limit_offset", "SELECT p_partkey FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10 OFFSET 20")(lambda s, d: t(s, d, "part").orderBy(F.desc("p_retailprice"), "p_partkey").offset(20).limit(10).select("p_partkey"))
for _name, _sql, _f in (
    ("set_union_all", "UNION ALL", lambda x, y: x.unionAll(y)), ("set_union", "UNION", lambda x, y: x.union(y).distinct()), ("set_intersect", "INTERSECT", lambda x, y: x.intersect(y)),
    ("set_except", "EXCEPT", lambda x, y: x.subtract(y)), ("set_intersect_all", "INTERSECT ALL", lambda x, y: x.intersectAll(y)), ("set_except_all", "EXCEPT ALL", lambda x, y: x.exceptAll(y)),
):
    query(_name, f"SELECT l_partkey, l_suppkey FROM lineitem WHERE l_returnflag = 'R' {_sql} SELECT l_partkey, l_suppkey FROM lineitem WHERE l_returnflag = 'A'")(lambda s, d, _g=_f: _g(*[t(s, d, "lineitem").where(F.col("l_returnflag") == x).select("l_partkey", "l_suppkey") for x in "RA"]))

# scalar functions
query("fn_string_labels", "SELECT page_id, lower(regexp_extract(url, '://([^/?#]+)', 1)) AS host, length(html) AS n, md5(url) AS h, string_split(url, '/')[3] AS part, substring(url, 1, 5) AS head, concat_ws('|', upper(substring(url, 1, 4)), trim(' x ', ' ')) AS mark FROM pages")(
    lambda s, d: t(s, d, "pages").select("page_id", F.lower(F.regexp_extract("url", "://([^/?#]+)", 1)).alias("host"), F.length("html").cast("long").alias("n"), F.md5("url").alias("h"), F.split("url", "/")[2].alias("part"), F.substring("url", 1, 5).alias("head"), F.concat_ws("|", F.upper(F.substring("url", 1, 4)), F.trim(F.lit(" x "))).alias("mark"))
)
query("fn_date_buckets", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, dayofweek(o_orderdate) + 1 AS dow, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS since, strftime(date_trunc('month', o_orderdate), '%Y-%m') AS bucket, strftime(o_orderdate::DATE + 7, '%Y-%m-%d') AS week_on FROM orders")(
    lambda s, d: t(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.dayofweek("o_orderdate").cast("long").alias("dow"), F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).cast("long").alias("since"), F.date_format(F.date_trunc("month", F.col("o_orderdate").cast("timestamp")), "yyyy-MM").alias("bucket"), F.date_format(F.date_add(F.to_date("o_orderdate"), 7), "yyyy-MM-dd").alias("week_on"))
)
query("fn_math_bounds", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, least(l_partkey, l_suppkey) AS lo, greatest(l_partkey, l_suppkey) AS hi, abs(l_partkey - l_suppkey) AS gap, (l_partkey - 1000) % 7 + CASE WHEN (l_partkey - 1000) % 7 < 0 THEN 7 ELSE 0 END AS m, ceil(l_quantity)::BIGINT AS c, floor(l_quantity / 3)::BIGINT AS f, l_partkey // 3 AS third FROM lineitem")(
    lambda s, d: t(s, d, "lineitem").selectExpr("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "least(l_partkey, l_suppkey) AS lo", "greatest(l_partkey, l_suppkey) AS hi", "abs(l_partkey - l_suppkey) AS gap", "pmod(l_partkey - 1000, 7) AS m", "CAST(ceil(l_quantity) AS BIGINT) AS c", "CAST(floor(l_quantity / 3) AS BIGINT) AS f", "l_partkey div 3 AS third")
)
_Q = "list_transform(embedding, lambda x: floor(1000 * x::DOUBLE + 0.5)::BIGINT)"
query("fn_array_codes", f"SELECT vec_id, list_sum(q)::BIGINT AS total, len(list_filter(q, lambda x: x > 0)) AS n_pos, list_max(q) AS most, list_sort(q)[1] AS least, len(list_distinct(q[1:8])) AS n_head FROM (SELECT vec_id, {_Q} AS q FROM embeddings)")(
    lambda s, d: t(s, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.floor(F.lit(1000) * x.cast("double") + 0.5).cast("long")).alias("q")).select("vec_id", F.aggregate("q", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.size(F.filter("q", lambda x: x > 0)).cast("long").alias("n_pos"), F.array_max("q").alias("most"), F.array_sort("q")[0].alias("least"), F.size(F.array_distinct(F.slice("q", 1, 8))).cast("long").alias("n_head"))
)
query("fn_map_nlf", "SELECT vid, coalesce(max(n) FILTER (WHERE dlabel = 'PROMO'), 0) AS promo, count(*) FILTER (WHERE n >= 2) AS n_twice, (2 * sum(n))::BIGINT AS doubled FROM (SELECT src AS vid, dlabel, count(*) AS n FROM arcs GROUP BY 1, 2) GROUP BY vid", "copart")(
    lambda s, d: build("copart", s, d).nlf.groupBy("vid").agg(F.map_from_entries(F.collect_list(F.struct("nlabel", "n"))).alias("m")).select("vid", F.coalesce(F.try_element_at("m", F.lit("PROMO")), F.lit(0).cast("long")).alias("promo"), F.size(F.map_keys(F.map_filter("m", lambda k, v: v >= 2))).cast("long").alias("n_twice"), F.aggregate(F.map_values(F.transform_values("m", lambda k, v: v * 2)), F.lit(0).cast("long"), lambda a, x: a + x).alias("doubled"))
)
query("fn_json_key", "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k, json_extract_string(props, '$.k')::BIGINT * 2 AS k2 FROM events")(lambda s, d: t(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), (F.from_json("props", "k long")["k"] * 2).alias("k2")))
query("fn_bit_masks", "SELECT p_partkey, (1::BIGINT << (p_size % 50)::INTEGER) AS bit, bit_count(p_partkey)::BIGINT AS ones, p_partkey & 15 AS low, p_partkey | 1 AS odd FROM part")(lambda s, d: t(s, d, "part").selectExpr("p_partkey", "shiftleft(1L, CAST(p_size % 50 AS INT)) AS bit", "CAST(bit_count(p_partkey) AS BIGINT) AS ones", "p_partkey & 15 AS low", "p_partkey | 1 AS odd"))
query("fn_conditional", "SELECT o_orderkey, coalesce(nullif(o_orderstatus, 'O'), 'open') AS status, try_cast(substring(o_orderpriority, 1, 1) AS BIGINT) AS level, try_cast(o_orderpriority AS BIGINT) AS none FROM orders")(lambda s, d: t(s, d, "orders").selectExpr("o_orderkey", "coalesce(nullif(o_orderstatus, 'O'), 'open') AS status", "try_cast(substring(o_orderpriority, 1, 1) AS BIGINT) AS level", "try_cast(o_orderpriority AS BIGINT) AS none"))
