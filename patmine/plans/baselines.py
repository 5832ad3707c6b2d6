"""The miners that the search is compared with: by threshold, by fixed size, and from a core by joins."""

from __future__ import annotations

import heapq
import time

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType, StringType, StructType

from ..functions.pattern import NO_LABEL, Pattern, code_and_order, code_text, from_code, grow, min_code, one_edge_more, orbits, pattern_name, single_edge, triple
from ..functions.udfs import readable_name
from ..operators import support
from ..sources.graph import LabeledGraph
from ..sources.scratch import cut
from .topk import DEFAULTS, Board, Evaluator, MiningResult, _result, frequent_edges, mine_topk

#: Patterns that are evaluated by one job, so that a deadline can end a level.
BATCH = 256


def mine_threshold(g: LabeledGraph, t: int, max_edges: int, deadline_s: float | None = None, **given) -> MiningResult:
    """Every pattern with a support of at least t: level by level, each level in batches; support by arc consistency and a
    search for each candidate that is left. After ``deadline_s`` what has been found is returned as partial."""
    options = DEFAULTS | {"variant": "pruned", "use_closed_form": False} | given
    began, held = time.perf_counter(), g.prepared
    g.prepare()
    evaluator = Evaluator(g, options)
    rows = [r for r in evaluator.frequent() if r["isup"] >= t]
    level = [(r["isup"], from_code(min_code(single_edge(r["label_a"], r["elabel"], r["label_b"])))) for r in rows]
    alphabet = {triple(r["label_a"], r["elabel"], r["label_b"]) for r in rows}
    board, status = Board(1 << 62, "any"), "complete"
    n = {"support_calls": 0, "seeds": 0, "levels": 1}
    for isup, p in level:
        board.add(isup, p)
    while level and level[0][1].m < max_edges and status == "complete":
        children = [(from_code(c), p) for _, p in level for c in grow(min_code(p), alphabet)]
        level = []
        n["levels"] += 1
        for at in range(0, len(children), BATCH):
            if deadline_s is not None and time.perf_counter() - began > deadline_s:
                status = "partial"
                break
            batch = children[at : at + BATCH]
            results = evaluator("support", [(c, t - 1, p) for c, p in batch])
            n["support_calls"] += len(batch)
            n["seeds"] += sum(r["seeds"] for r in results)
            level += [(r["support"], c) for (c, _), r in zip(batch, results, strict=True) if r["support"] >= t]
        for isup, p in level:
            board.add(isup, p)
    if not held:
        g.release()
    return _result(g.edges.sparkSession, board, status, {"total": time.perf_counter() - began}, n)


def mine_fixed_size(g: LabeledGraph, t: int, m: int) -> DataFrame:
    """(name, n_edges, isup) of the patterns with exactly m edges and a support of at least t, for undirected graphs without
    edge labels. Up to three edges all embeddings of a shape are enumerated for every labelling at once; larger ones by
    growing sets of m data edges, each told by its pattern's code."""
    if m <= 3:
        return support.enumerate_small(g, 3).where((F.col("n_edges") == m) & (F.col("isup") >= t))
    edge = F.struct(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"))
    sets = g.arcs.select(F.array(edge).alias("es")).distinct()
    for _ in range(m - 1):
        ends = F.array_distinct(F.flatten(F.transform("es", lambda e: F.array(e["a"], e["b"]))))
        wider = sets.select("es", F.explode(ends).alias("src")).join(g.arcs.select("src", "dst"), "src").select("es", edge.alias("e"))
        sets = cut(wider.where(~F.array_contains("es", F.col("e"))).select(F.array_sort(F.array_append("es", F.col("e"))).alias("es")).distinct(), "edge-sets")
    label = g.vertices.select(F.col("vid").alias("v"), "label")
    named = sets.withColumn("id", F.xxhash64("es")).select("id", "es", F.explode(F.array_distinct(F.flatten(F.transform("es", lambda e: F.array(e["a"], e["b"]))))).alias("v")).join(label, "v")
    rows = named.groupBy("id", "es").agg(F.sort_array(F.collect_list(F.struct("v", "label"))).alias("vs"))  # m + 1 vertices at most
    images = rows.select(coded("vs", "es").alias("c")).select("c.code", F.posexplode("c.images").alias("at", "v")).select("code", F.get(F.split(F.split_part("code", F.lit("|"), F.lit(2)), ","), F.col("at")).alias("orbit"), "v")
    sizes = images.groupBy("code", "orbit").agg(F.count_distinct("v").alias("n")).groupBy("code").agg(F.min("n").alias("isup"))
    return sizes.where(F.col("isup") >= t).select(readable_name(F.split_part("code", F.lit("|"), F.lit(1))).alias("name"), F.lit(m).cast("long").alias("n_edges"), "isup")


@F.pandas_udf(StructType().add("code", StringType()).add("images", ArrayType(LongType())))
def coded(vs: pd.Series, es: pd.Series) -> pd.DataFrame:
    """A set of data edges as its pattern's code, followed by each vertex's orbit, and the data vertices in the code's order.
    Symmetric vertices have the same images, so an orbit's are counted together."""
    out = []
    for own, edges in zip(vs, es, strict=True):
        ids = [x["v"] for x in own]
        at = {v: i for i, v in enumerate(ids)}
        p = Pattern(tuple(x["label"] for x in own), tuple(sorted((min(at[e["a"]], at[e["b"]]), max(at[e["a"]], at[e["b"]]), NO_LABEL) for e in edges)))
        code, order = code_and_order(p)
        home = {u: o[0] for o in orbits(from_code(code)) for u in o}
        out.append((f"{code_text(code)}|{','.join(str(home[u]) for u in range(p.n))}", [ids[u] for u in order]))
    return pd.DataFrame(out, columns=["code", "images"])


def mine_core_join(g: LabeledGraph, core: Pattern, k: int, max_edges: int, deadline_s: float | None = None, search: bool = False) -> MiningResult:
    """The k best patterns grown from the core, with supports by full joins and the loose bound min(parent's support,
    new edge's support). Takes directed graphs as they are, and undirected ones as both directions of each edge, which their
    arcs are. After ``deadline_s`` what has been found is returned as partial. ``search``: on graphs that are shipped, supports come
    from a witness for each image, where full joins have more rows than a disk holds."""
    began, status = time.perf_counter(), "complete"
    evaluator = Evaluator(g, DEFAULTS | {"variant": "plain", "use_closed_form": False, "ordered": False}) if search else None
    edges = {triple(r["label_a"], r["elabel"], r["label_b"]): r["isup"] for r in (frequent_edges(g).collect() if evaluator is None else evaluator.frequent())}
    board, waiting, seen, n = Board(k, "canonical"), [], set(), {"support_calls": 0, "generated": 0}

    def exact(patterns: list[Pattern]) -> list[int]:
        if evaluator is not None and evaluator.tier == "local":
            n["support_calls"] += len(patterns)
            return [r["support"] for r in evaluator("support", [(p, 0, None) for p in patterns])]
        plans = [support.support_exhaustive(g, p).select(F.lit(i).alias("pid"), "isup") for i, p in enumerate(patterns)]
        whole = plans[0]
        for more in plans[1:]:
            whole = whole.union(more)
        n["support_calls"] += len(patterns)
        got = {r["pid"]: r["isup"] for r in whole.collect()}
        return [got[i] for i in range(len(patterns))]

    def push(p: Pattern, isup: int) -> None:
        if p.m >= max_edges or not board.may_grow(isup, p.m):
            return
        for code in set(one_edge_more(p, set(edges))) - seen:
            seen.add(code)
            n["generated"] += 1
            child = from_code(code)
            bound = min(isup, *(edges[triple(child.vlabels[i], e, child.vlabels[j])] for i, j, e in child.edges))
            if bound > board.cut(child.m, pattern_name(child)):
                heapq.heappush(waiting, (-bound, child.m, pattern_name(child), child))

    core = from_code(min_code(core))
    seen.add(min_code(core))
    (value,) = exact([core])
    if value:
        board.add(value, core)
        push(core, value)
    while waiting:
        if deadline_s is not None and time.perf_counter() - began > deadline_s:
            status = "partial"
            break
        batch = []
        while waiting and len(batch) < 16:
            bound, m, name, p = heapq.heappop(waiting)
            if -bound > board.cut(m, name):
                batch.append((name, p))
        if not batch:
            break
        for (name, p), isup in zip(batch, exact([p for _, p in batch]), strict=True):
            if isup > board.cut(p.m, name):
                board.add(isup, p)
                push(p, isup)
    return _result(g.edges.sparkSession, board, status, {"total": time.perf_counter() - began}, n)


def best_edge(g: LabeledGraph) -> Pattern:
    """The default core."""
    r = Evaluator(g, DEFAULTS).frequent(1)[0] if g.prepared else frequent_edges(g, 1).first()
    return single_edge(r["label_a"], r["elabel"], r["label_b"])


def compare_with_threshold(g: LabeledGraph, k: int, max_edges: int) -> dict:
    """The two-step protocol: the search finds the k-th support and the most edges, which the other miners are given."""
    g.prepare()  # one graph for both miners
    top = mine_topk(g, k, max_edges=max_edges, use_closed_form=False)
    t, m = top.bar, max((r[4] for r in top.rows), default=1)
    level = mine_threshold(g, max(t, 1), m)
    return {"top": top, "threshold": level, "fixed": mine_fixed_size(g, max(t, 1), m), "bar": t, "edges": m}
