"""Pattern functions for SQL: codes, names, containment, image support, growth, and mining of many small graphs."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, IntegerType, LongType, StringType, StructType

from ..sources.graph import MOST_SHIPPED_ARCS
from .pattern import Pattern, code_text, contains, from_code, grow, min_code, parse_code, pattern_name, single_edge

EDGE_TYPE = "array<struct<i:int,j:int,elabel:string>>"


@F.pandas_udf(StringType())
def canonical_code(vlabels: pd.Series, edges: pd.Series) -> pd.Series:
    """Least code of a pattern: equal for isomorphic ones."""
    return pd.Series([code_text(min_code(Pattern(tuple(l), tuple(sorted((min(e["i"], e["j"]), max(e["i"], e["j"]), e["elabel"]) for e in es))))) for l, es in zip(vlabels, edges, strict=True)])


@F.pandas_udf(StringType())
def readable_name(code: pd.Series) -> pd.Series:
    return code.map(lambda c: pattern_name(from_code(parse_code(c))))


@F.pandas_udf(BooleanType())
def pattern_contains(code: pd.Series, sub: pd.Series) -> pd.Series:
    return pd.Series([contains(from_code(parse_code(a)), from_code(parse_code(b))) for a, b in zip(code, sub, strict=True)], dtype=bool)


@F.pandas_udf(LongType())
def image_support_agg(embedding: pd.Series) -> int:
    """Least number of different vertices at any position, over a group's embeddings; for small groups."""
    return min((len(set(column)) for column in zip(*embedding, strict=True)), default=0)


@F.udtf(returnType=StructType().add("code", StringType()).add("kind", StringType()).add("i", IntegerType()).add("j", IntegerType()))
class ExpandPattern:
    """Every canonical growth of a code by one edge of the alphabet ("a|elabel|b" strings)."""

    def eval(self, code: str, alphabet: list[str]):
        edges = {tuple(x.split("|")) for x in alphabet}
        for child in grow(parse_code(code), edges):
            i, j, *_ = child[-1]
            yield code_text(child), "forward" if i < j else "backward", i, j


def register(spark: SparkSession) -> None:
    """Makes the functions known to SQL under their names."""
    spark.udf.register("canonical_code", canonical_code)
    spark.udf.register("pattern_name", readable_name)
    spark.udf.register("pattern_contains", pattern_contains)
    spark.udf.register("image_support_agg", image_support_agg)
    spark.udtf.register("expand_pattern", ExpandPattern)


def mine_components(arcs: DataFrame, max_edges: int = 3) -> DataFrame:
    """(gid, code): the patterns of each graph of a collection; arcs have a column gid. One graph is one group, so this is
    for collections of small graphs."""

    def run(table: pa.Table) -> pa.Table:
        from ..operators.kernel import ShippedGraph, build_space, cascade, find_witness

        rows = list(zip(*(table.column(n).to_pylist() for n in ("src", "slabel", "elabel", "dst", "dlabel")), strict=True))
        g = ShippedGraph(rows)
        alphabet = {(min(a, b), e, max(a, b)) for _, a, e, _, b in rows}
        level, found = {min_code(single_edge(a, e, b)) for a, e, b in alphabet}, []
        while level:
            found += sorted(map(code_text, level))
            after = set()
            for code in level:
                for child in grow(code, alphabet) if len(code) < max_edges else ():
                    s = build_space(g, from_code(child))
                    if cascade(g, s, None, 0) and any(find_witness(g, s, 0, v) for v in s.live[0]):
                        after.add(child)
            level = after
        return pa.table({"gid": pa.array([table.column("gid")[0].as_py()] * len(found), pa.int64()), "code": pa.array(found, pa.string())})

    return arcs.groupBy("gid").applyInArrow(run, "gid long, code string")



def backtrack_batch(g, patterns: dict[str, Pattern], most: int = MOST_SHIPPED_ARCS) -> DataFrame:
    """(pattern, v, hit): for each pattern and each vertex of its first label, whether some embedding takes the pattern's first vertex
    to it. Seeds are dealt to tasks and searched in a graph that was shipped whole; embeddings in larger graphs are joined."""
    from pyspark import cloudpickle

    from ..operators.kernel import build_space, cascade, find_witness, ship
    from ..operators.support import embeddings_table

    spark = g.edges.sparkSession
    wanted = spark.createDataFrame([(name, p.vlabels[0]) for name, p in patterns.items()], "pattern string, label string")
    seeds = g.ends.withColumnRenamed("vid", "v").join(F.broadcast(wanted), "label").select("pattern", "v")
    if g.weight() > most:
        hits = [embeddings_table(g, p).select(F.lit(name).alias("pattern"), F.col("v0").alias("v")).distinct() for name, p in patterns.items()]
        return seeds.join(reduce(DataFrame.union, hits).withColumn("hit", F.lit(True)), ["pattern", "v"], "left").select("pattern", "v", F.coalesce("hit", F.lit(False)).alias("hit"))
    shipped = spark.sparkContext.broadcast(cloudpickle.dumps(ship(g)))

    def search(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        graph, spaces = cloudpickle.loads(shipped.value), {}
        known = {l: set(vs.tolist()) for l, vs in graph.by_label.items()}
        for batch in batches:
            hits, there = [], batch["pattern"].map(lambda name: patterns[name].vlabels[0])
            batch = batch[[v in known[l] for v, l in zip(batch["v"], there, strict=True)]]  # ends that have an edge
            for name, v in zip(batch["pattern"], batch["v"], strict=True):
                if name not in spaces:
                    spaces[name] = build_space(graph, patterns[name])
                    cascade(graph, spaces[name], None, 0)
                    spaces[name].ordered = False
                s = spaces[name]
                found = find_witness(graph, s, 0, v) if v in s.live[0] and v not in s.confirmed[0] else None
                for u, x in enumerate(found or ()):
                    s.confirm(u, x)
                hits.append(v in s.confirmed[0])
            yield batch.assign(hit=hits)

    return seeds.mapInPandas(search, "pattern string, v long, hit boolean")


def shard_search(g, candidates: DataFrame, leaves: int, shards: int | None = None) -> DataFrame:
    """The candidates (v, label) that are the centre of a star of so many leaves of their own label. Candidates and arcs are
    cut into shards by the same hash of the vertex, and each pair of shards is searched alone."""
    shards = shards or g.edges.sparkSession.sparkContext.defaultParallelism * 4
    of = lambda c: F.pmod(F.xxhash64(c), F.lit(shards)).cast("int")
    left = candidates.select(of("v").alias("shard"), "v", "label")
    right = g.sights.where("slabel = dlabel").select(of("src").alias("ashard"), "src", "dst")

    def search(own: pa.Table, arcs: pa.Table) -> pa.Table:
        near: dict[int, set[int]] = {}
        for a, b in zip(arcs.column("src").to_pylist(), arcs.column("dst").to_pylist(), strict=True):
            near.setdefault(a, set()).add(b)
        keep = [len(near.get(v, ())) >= leaves for v in own.column("v").to_pylist()]
        return own.select(["v", "label"]).filter(pa.array(keep, pa.bool_()))

    return left.groupBy("shard").cogroup(right.groupBy("ashard")).applyInArrow(search, "v long, label string")
