"""Graphs of the test tables: each recipe as a DataFrame plan, and as SQL for the oracles."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .graph import NO_LABEL, LabeledGraph, connected, numbered

CUSTOMER, ORDER, SUPPLIER, NATION, REGION = 10**9, 2 * 10**9, 3 * 10**9, 4 * 10**9, 5 * 10**9
KEY = PATH = 10**9
NEAREST, BLOCK = 5, 2048
LINE_CHARS, LINE_DOCS = 20, 50
HOUR = 3600


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _pairs(df: DataFrame, x: str | Column, y: str | Column, elabel: str = NO_LABEL) -> DataFrame:
    x, y = (F.col(c) if isinstance(c, str) else c for c in (x, y))
    return df.select(F.least(x, y).alias("a"), F.greatest(x, y).alias("b")).where("a < b").distinct().withColumn("elabel", F.lit(elabel))


def _vid(column: str, offset: int = 0) -> Column:
    return (F.col(column).cast("long") + F.lit(offset).cast("long")).alias("vid")


def _named(vertices: DataFrame, edges: DataFrame, directed: bool = False) -> LabeledGraph:
    edges = edges.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b"), "elabel")
    return LabeledGraph(connected(vertices, edges), edges, directed, vertices)


def _copart(spark, sf_dir, label):
    returned = _t(spark, sf_dir, "lineitem").where("l_returnflag = 'R'")
    x, y = (returned.select("l_orderkey", F.col("l_partkey").alias(c)) for c in "xy")
    return _named(_t(spark, sf_dir, "part").select(_vid("p_partkey"), F.col(label).alias("label")), _pairs(x.join(y, "l_orderkey").where("x < y"), "x", "y"))


def copart(spark, sf_dir):
    return _copart(spark, sf_dir, "p_type")


def copart_brand(spark, sf_dir):
    return _copart(spark, sf_dir, "p_brand")


def suppart(spark, sf_dir):
    pair = _t(spark, sf_dir, "lineitem").groupBy(F.col("l_partkey").alias("a"), (F.col("l_suppkey") + SUPPLIER).alias("b")).agg(F.min("l_returnflag").alias("elabel"))
    where = _t(spark, sf_dir, "nation").join(_t(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_nationkey"), "r_name")
    supplier = _t(spark, sf_dir, "supplier").join(where, F.col("s_nationkey") == F.col("n_nationkey")).select(_vid("s_suppkey", SUPPLIER), F.col("r_name").alias("label"))
    return _named(_t(spark, sf_dir, "part").select(_vid("p_partkey"), F.col("p_type").alias("label")).union(supplier), pair)


def commerce(spark, sf_dir):
    orders = _t(spark, sf_dir, "orders")
    bought = _pairs(orders, F.col("o_custkey") + CUSTOMER, F.col("o_orderkey") + ORDER)
    holds = _pairs(_t(spark, sf_dir, "lineitem"), F.col("l_partkey"), F.col("l_orderkey") + ORDER)
    vertices = _t(spark, sf_dir, "customer").select(_vid("c_custkey", CUSTOMER), F.col("c_mktsegment").alias("label"))
    vertices = vertices.union(orders.select(_vid("o_orderkey", ORDER), "o_orderpriority")).union(_t(spark, sf_dir, "part").select(_vid("p_partkey"), "p_type"))
    return _named(vertices, bought.union(holds))


def catalog(spark, sf_dir):
    nation, customer, supplier = (_t(spark, sf_dir, n) for n in ("nation", "customer", "supplier"))
    edges = _pairs(nation, F.col("n_regionkey") + F.lit(REGION), F.col("n_nationkey") + F.lit(NATION))
    edges = edges.union(_pairs(customer, F.col("c_nationkey") + F.lit(NATION), F.col("c_custkey") + F.lit(CUSTOMER)))
    edges = edges.union(_pairs(supplier, F.col("s_nationkey") + F.lit(NATION), F.col("s_suppkey") + F.lit(SUPPLIER)))
    vertices = _t(spark, sf_dir, "region").select(_vid("r_regionkey", REGION), F.lit("region").alias("label")).union(nation.select(_vid("n_nationkey", NATION), F.lit("nation")))
    vertices = vertices.union(customer.select(_vid("c_custkey", CUSTOMER), "c_mktsegment")).union(supplier.select(_vid("s_suppkey", SUPPLIER), F.lit("supplier")))
    return _named(vertices, edges)


def vecknn(spark, sf_dir):
    """Exact neighbours by a stated query set (all vectors) against all rows, block by block: a task multiplies one block of
    at most about BLOCK queries with one block of the table and keeps each query's NEAREST of it."""
    whole = _t(spark, sf_dir, "embeddings").select("vec_id", "label", F.transform("embedding", lambda x: F.floor(F.lit(1000) * x.cast("double") + 0.5)).alias("q"))
    blocks = max(1, -(-whole.count() // BLOCK))
    own, other = F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    asked = whole.select(own.alias("a"), other.alias("b"), "vec_id", "q")
    table = whole.select(own.alias("tb"), other.alias("ta"), "vec_id", "q")

    def nearest(left: pa.Table, right: pa.Table) -> pa.Table:
        rows = lambda t: np.stack([np.asarray(x, np.float64) for x in t.column("q").to_pylist()]) if t.num_rows else np.zeros((0, 1))
        ids = right.column("vec_id").to_numpy()
        order = np.argsort(ids)  # equal products go by identifier
        names, found = left.column("vec_id").to_numpy(), ([], [], [])
        if len(names) and len(ids):
            products = rows(left) @ rows(right).T[:, order]  # whole numbers far below 2 ** 53
            products[names[:, None] == ids[order][None, :]] = -np.inf
            for name, line in zip(names.tolist(), products, strict=True):
                least = np.partition(line, -min(NEAREST, len(line)))[-min(NEAREST, len(line))]
                near = np.flatnonzero((line >= least) & (line > -np.inf))
                near = near[np.argsort(-line[near], kind="stable")][:NEAREST]
                found[0].extend([name] * len(near))
                found[1].extend(ids[order][near].tolist())
                found[2].extend((-line[near]).astype(np.int64).tolist())
        return pa.table({n: pa.array(c, pa.int64()) for n, c in zip(("vec_id", "o", "d"), found, strict=True)})

    best = asked.groupBy("a", "b").cogroup(table.groupBy("ta", "tb")).applyInArrow(nearest, "vec_id long, o long, d long")
    top = best.withColumn("r", F.row_number().over(Window.partitionBy("vec_id").orderBy("d", "o"))).where(F.col("r") <= NEAREST)
    return _named(whole.select(_vid("vec_id"), F.concat(F.lit("L"), F.col("label").cast("string")).alias("label")), _pairs(top, "vec_id", "o"))


def turns(spark, sf_dir):
    said = _t(spark, sf_dir, "conversations").withColumn("vid", F.col("conv_id") * 1000 + F.col("turn"))
    after = said.withColumn("next", F.lead("vid").over(Window.partitionBy("conv_id").orderBy("turn"))).where("next is not null")
    return _named(said.select("vid", F.col("role").alias("label")), _pairs(after, "vid", "next"))


def userkey(spark, sf_dir):
    events = _t(spark, sf_dir, "events").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("k"), "event_type")
    counted = events.groupBy("user_id", "k", "event_type").agg(F.count(F.lit(1)).alias("n"))
    most = counted.groupBy("user_id", "k").agg(F.min(F.struct((-F.col("n")).alias("n"), "event_type")).alias("m"))
    edges = most.select(F.col("user_id").alias("a"), (F.col("k") + KEY).alias("b"), F.col("m.event_type").alias("elabel"))
    keys = events.select((F.col("k") + KEY).alias("vid"), F.concat(F.lit("k"), (F.col("k") % 10).cast("string")).alias("label")).distinct()
    return _named(_t(spark, sf_dir, "customer").select(_vid("c_custkey"), F.col("c_mktsegment").alias("label")).union(keys), edges)


def docshare(spark, sf_dir):
    docs = _t(spark, sf_dir, "documents")
    line = F.lower(F.trim("line"))
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", line.alias("line")).where(F.length("line") >= LINE_CHARS).select("doc_id", F.md5("line").alias("h")).distinct()
    few = lines.groupBy("h").agg(F.count(F.lit(1)).alias("n")).where(F.col("n").between(2, LINE_DOCS)).select("h")
    own = lines.join(few, "h")
    pair = own.select("h", F.col("doc_id").alias("x")).join(own.select("h", F.col("doc_id").alias("y")), "h").where("x < y")
    return _named(docs.select(_vid("doc_id"), F.col("lang").alias("label")), _pairs(pair, "x", "y"))


def coactive(spark, sf_dir):
    """Interval join by hour: an event meets the events of its own hour and of the next one."""
    events = _t(spark, sf_dir, "events").select("user_id", "props", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    events = events.withColumn("hour", F.floor(F.col("us") / (HOUR * 1_000_000)))
    left = events.select(F.col("user_id").alias("x"), "props", F.col("us").alias("xu"), F.explode(F.array("hour", F.col("hour") + 1)).alias("hour"))
    right = events.select(F.col("user_id").alias("y"), "props", F.col("us").alias("yu"), "hour")
    near = left.join(right, ["props", "hour"]).where((F.col("x") != F.col("y")) & F.col("yu").between(F.col("xu"), F.col("xu") + HOUR * 1_000_000))
    g = _named(_t(spark, sf_dir, "customer").select(_vid("c_custkey"), F.col("c_mktsegment").alias("label")), _pairs(near, "x", "y"))
    g.meetings, g.span = events.select(F.col("props").alias("key"), F.col("us").alias("at"), F.col("user_id").cast("long").alias("vid")), HOUR * 1_000_000
    return g


def pagelink(spark, sf_dir):
    pages = _t(spark, sf_dir, "pages")
    links = pages.select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="/([^"]*)"'), F.lit(1)))).alias("path"))
    paths = numbered(links.select("path").distinct(), "path")
    edges = links.join(paths, "path").select(F.col("page_id").alias("a"), (F.col("n") + PATH).alias("b"), F.lit(NO_LABEL).alias("elabel")).distinct()
    vertices = pages.select(_vid("page_id"), F.regexp_extract("url", "://[^/]+/([a-z]+)/", 1).alias("label")).union(paths.select(_vid("n", PATH), F.lit("path")))
    return _named(vertices, edges)


RECIPES: dict[str, Callable[[SparkSession, str], LabeledGraph]] = {f.__name__: f for f in (copart, copart_brand, suppart, commerce, catalog, vecknn, turns, userkey, docshare, coactive, pagelink)}


def build(name: str, spark: SparkSession, sf_dir: str) -> LabeledGraph:
    return RECIPES[name](spark, sf_dir)


_COPART = "SELECT DISTINCT x.l_partkey AS a, y.l_partkey AS b, '-' AS elabel FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey WHERE x.l_returnflag = 'R' AND y.l_returnflag = 'R'"
_SUPPLIERS = f"SELECT s_suppkey + {SUPPLIER} AS vid, r_name AS label FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"

#: name -> (SQL of edges(a, b, elabel), SQL of vertices(vid, label))
SQL: dict[str, tuple[str, str]] = {
    "copart": (_COPART, "SELECT p_partkey AS vid, p_type AS label FROM part"),
    "copart_brand": (_COPART, "SELECT p_partkey AS vid, p_brand AS label FROM part"),
    "suppart": (f"SELECT l_partkey AS a, l_suppkey + {SUPPLIER} AS b, min(l_returnflag) AS elabel FROM lineitem GROUP BY 1, 2", f"SELECT p_partkey AS vid, p_type AS label FROM part UNION ALL {_SUPPLIERS}"),
    "commerce": (
        f"SELECT o_custkey + {CUSTOMER} AS a, o_orderkey + {ORDER} AS b, '-' AS elabel FROM orders UNION SELECT l_partkey, l_orderkey + {ORDER}, '-' FROM lineitem",
        f"SELECT c_custkey + {CUSTOMER} AS vid, c_mktsegment AS label FROM customer UNION ALL SELECT o_orderkey + {ORDER}, o_orderpriority FROM orders UNION ALL SELECT p_partkey, p_type FROM part",
    ),
    "catalog": (
        f"SELECT n_nationkey::BIGINT + {NATION} AS a, n_regionkey::BIGINT + {REGION} AS b, '-' AS elabel FROM nation UNION ALL SELECT c_custkey + {CUSTOMER}, c_nationkey::BIGINT + {NATION}, '-' FROM customer UNION ALL SELECT s_suppkey + {SUPPLIER}, s_nationkey::BIGINT + {NATION}, '-' FROM supplier",
        f"SELECT r_regionkey::BIGINT + {REGION} AS vid, 'region' AS label FROM region UNION ALL SELECT n_nationkey::BIGINT + {NATION}, 'nation' FROM nation UNION ALL SELECT c_custkey + {CUSTOMER}, c_mktsegment FROM customer UNION ALL SELECT s_suppkey + {SUPPLIER}, 'supplier' FROM supplier",
    ),
    "vecknn": (
        f"SELECT DISTINCT least(x, y) AS a, greatest(x, y) AS b, '-' AS elabel FROM (SELECT p.vec_id AS x, o.vec_id AS y, row_number() OVER (PARTITION BY p.vec_id ORDER BY list_sum(list_transform(list_zip(p.q, o.q), lambda z: z[1] * z[2])) DESC, o.vec_id) AS r FROM quantised p JOIN quantised o ON p.vec_id <> o.vec_id) WHERE r <= {NEAREST}",
        "SELECT vec_id AS vid, 'L' || label AS label FROM embeddings",
    ),
    "turns": ("SELECT a, b, '-' AS elabel FROM (SELECT conv_id * 1000 + turn AS a, lead(conv_id * 1000 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM conversations) WHERE b IS NOT NULL", "SELECT conv_id * 1000 + turn AS vid, role AS label FROM conversations"),
    "userkey": (
        f"SELECT user_id AS a, k + {KEY} AS b, event_type AS elabel FROM (SELECT *, row_number() OVER (PARTITION BY user_id, k ORDER BY n DESC, event_type) AS r FROM (SELECT user_id, json_extract_string(props, '$.k')::BIGINT AS k, event_type, count(*) AS n FROM events GROUP BY 1, 2, 3)) WHERE r = 1",
        f"SELECT c_custkey AS vid, c_mktsegment AS label FROM customer UNION ALL SELECT DISTINCT json_extract_string(props, '$.k')::BIGINT + {KEY}, 'k' || (json_extract_string(props, '$.k')::BIGINT % 10) FROM events",
    ),
    "docshare": (
        f"SELECT DISTINCT x.doc_id AS a, y.doc_id AS b, '-' AS elabel FROM own x JOIN own y ON x.h = y.h AND x.doc_id < y.doc_id",
        "SELECT doc_id AS vid, lang AS label FROM documents",
    ),
    "coactive": (
        "SELECT DISTINCT least(x.user_id, y.user_id) AS a, greatest(x.user_id, y.user_id) AS b, '-' AS elabel FROM events x JOIN events y ON x.props = y.props AND x.user_id <> y.user_id AND y.ts BETWEEN x.ts AND x.ts + INTERVAL 1 HOUR",
        "SELECT c_custkey AS vid, c_mktsegment AS label FROM customer",
    ),
    "pagelink": (
        f"SELECT DISTINCT page_id AS a, n + {PATH} AS b, '-' AS elabel FROM links JOIN paths USING (path)",
        f"SELECT page_id AS vid, regexp_extract(url, '://[^/]+/([a-z]+)/', 1) AS label FROM pages UNION ALL SELECT n + {PATH}, 'path' FROM paths",
    ),
}

_HELPERS = {
    "vecknn": "quantised AS (SELECT vec_id, list_transform(embedding, lambda x: floor(1000 * x::DOUBLE + 0.5)::BIGINT) AS q FROM embeddings), ",
    "docshare": f"lines AS (SELECT DISTINCT doc_id, md5(line) AS h FROM (SELECT doc_id, lower(trim(unnest(string_split(text, chr(10))), ' ')) AS line FROM documents) WHERE length(line) >= {LINE_CHARS}), own AS (SELECT * FROM lines WHERE h IN (SELECT h FROM lines GROUP BY h HAVING count(*) BETWEEN 2 AND {LINE_DOCS})), ",
    "pagelink": "links AS (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"/([^\"]*)\"', 1)) AS path FROM pages), paths AS (SELECT path, row_number() OVER (ORDER BY path) AS n FROM (SELECT DISTINCT path FROM links)), ",
}


def graph_sql(name: str, directed: bool = False) -> str:
    """CTEs edges, vertices (with an edge) and arcs of a recipe, to follow WITH."""
    edges, vertices = SQL[name]
    back = "" if directed else " UNION ALL SELECT b, a, elabel FROM edges"
    return (
        f"{_HELPERS.get(name, '')}edges AS ({edges}), vertices AS (SELECT * FROM ({vertices}) WHERE vid IN (SELECT a FROM edges UNION ALL SELECT b FROM edges)), "
        f"arcs AS (SELECT w.src, s.label AS slabel, w.elabel, w.dst, d.label AS dlabel FROM (SELECT a AS src, b AS dst, elabel FROM edges{back}) w JOIN vertices s ON s.vid = w.src JOIN vertices d ON d.vid = w.dst)"
    )
