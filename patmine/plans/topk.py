"""The best-first search for the k patterns with the largest image support, and its variants.

Codes, bounds and the k answers live on the driver; everything that reads the graph is a Spark job over a whole batch of
patterns. Waiting patterns are taken by their ceiling; a pattern whose ceiling can't beat the k-th answer is never
evaluated, and neither is anything grown from it.
"""

from __future__ import annotations

import heapq
import json
import time
import uuid
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.pattern import AWAY, Pattern, code_text, from_code, grow, min_code, one_edge_more, pattern_name, single_edge, triple
from ..operators import space, support
from ..operators.kernel import Spaces, evaluate, ship
from ..sources.graph import MOST_SHIPPED_ARCS, LabeledGraph
from ..sources.scratch import cut

ANSWERS = "rank int, code string, name string, n_vertices int, n_edges int, isup long, vlabels array<string>, edges array<struct<i:int,j:int,elabel:string>>"
METRICS = "phase string, name string, value double"
DEFAULTS = {"variant": "full", "ties": "canonical", "core": None, "max_edges": None, "cascade_min_avg_degree": 3.0, "max_rounds": None, "fail_ratio_cut": 0.5, "use_orbits": True, "leaf_shortcut": None, "use_closed_form": True, "batch": 8, "tier": "auto", "deadline_s": None, "beam": 16, "start_bar": 0, "pattern_s": None, "ordered": True}


@dataclass
class MiningResult:
    answers: DataFrame
    metrics: DataFrame
    status: str
    bar: int
    rows: list[tuple] = field(repr=False, default_factory=list)
    counters: dict = field(repr=False, default_factory=dict)


def frequent_edges(g: LabeledGraph, k: int | None = None) -> DataFrame:
    """(label_a, elabel, label_b, isup) of every label triple, best first: one pass over the arcs, in which a triple of
    different labels is read from its lesser side, and the two sides of equal labels coincide. A directed edge is read from
    its tail, and its label marked."""
    rows = g.arcs.withColumn("elabel", F.concat(F.lit(AWAY), "elabel")) if g.directed else g.arcs.where("slabel <= dlabel")
    out = rows.groupBy(F.col("slabel").alias("label_a"), "elabel", F.col("dlabel").alias("label_b")).agg(F.least(F.count_distinct("src"), F.count_distinct("dst")).alias("isup"))
    return out if k is None else out.orderBy(F.desc("isup"), "label_a", "label_b", "elabel").limit(k)


class Evaluator:
    """Bounds and supports of batches of patterns, over a shipped graph or over tables."""

    def __init__(self, g: LabeledGraph, options: dict):
        self.g, self.options, self.spark = g, options, g.edges.sparkSession
        self.tier = options["tier"]
        arcs = g.weight() if self.tier in ("auto", "local") else 0
        if self.tier == "auto":
            self.tier = "local" if arcs <= MOST_SHIPPED_ARCS // 2 else "join"
        if self.tier == "local" and arcs > MOST_SHIPPED_ARCS:
            raise ValueError(f"a graph of {arcs} arcs isn't shipped whole; use tier='join'")
        if self.tier == "local":
            if "shipped" not in g._held:  # one graph for all searches in it until it is released
                graph = ship(g).renumbered()  # at most MOST_SHIPPED_ARCS arcs, checked above
                g._held["shipped"] = graph.average_degree, graph.triples(), self.spark.sparkContext.broadcast(cloudpickle.dumps(graph))
            self.average_degree, self.triples, self.shipped = g._held["shipped"]
            self.run = uuid.uuid4().hex
        else:
            one = g.sights.groupBy("src").agg(F.count(F.lit(1)).alias("d")).agg(F.avg("d")).first()[0]
            self.average_degree = one or 0.0
            self.kept: dict[Pattern, tuple[DataFrame, int]] = {}

    def frequent(self, k: int | None = None) -> list[dict]:
        """The rows of ``frequent_edges``, from the arrays where there are any; with ``k``, all that reach the k-th support, as
        answers of equal support are told apart by their names."""
        if self.tier != "local":
            rows = frequent_edges(self.g)
            if k is not None:  # a row a label triple
                rows = rows.withColumn("r", F.rank().over(Window.orderBy(F.desc("isup")))).where(F.col("r") <= k).drop("r")
            return sorted((r.asDict() for r in rows.collect()), key=lambda r: (-r["isup"], r["label_a"], r["label_b"], r["elabel"]))
        best = sorted(self.triples, key=lambda r: (-r[0], r[1], r[3], r[2]))
        least = best[k - 1][0] if k is not None and len(best) >= k else 0
        return [{"label_a": a, "elabel": e, "label_b": b, "isup": isup} for isup, a, e, b in best if isup >= least]

    def __call__(self, what: str, batch: list[tuple[Pattern, int, Pattern | None]]) -> list[dict]:
        """Results of (pattern, bar, the pattern that it was grown from or None); the children of one pattern side by side."""
        if not batch:
            return []
        return self._local(what, batch) if self.tier == "local" else self._join(what, batch)

    def _local(self, what: str, batch: list[tuple[Pattern, int, Pattern | None]]) -> list[dict]:
        told = lambda p: json.dumps([p.vlabels, p.edges]) if p is not None else None
        rows = [(i, told(p), bar, told(above)) for i, (p, bar, above) in enumerate(batch)]
        parts = min(len(rows), self.spark.sparkContext.defaultParallelism)
        options = {k: v for k, v in self.options.items() if k != "core"} | {"run": self.run}
        frame = self.spark.createDataFrame(self.spark.sparkContext.parallelize(rows, parts), "pid int, pattern string, bar long, parent string")
        found = frame.mapInArrow(_evaluator(self.shipped, what, options), "pid int, result string").collect()
        out = {r["pid"]: json.loads(r["result"]) for r in found}
        return [out[i] for i in range(len(batch))]

    def _spaces(self, batch: list[tuple[Pattern, int, Pattern | None]], patterns: dict[int, Pattern], links: DataFrame, filtered: bool) -> tuple[DataFrame, DataFrame | None]:
        """(candidates, initial dead set): spaces that are kept, those inherited from a kept parent's, and new ones."""
        known = {i: self.kept[p] for i, p in patterns.items() if p in self.kept}
        heirs = {i: (p, self.kept[above]) for i, (p, _, above) in enumerate(batch) if i not in known and above in self.kept}
        parts, dead = [], []
        for i, (table, pid) in known.items():
            parts.append(table.where(F.col("pid") == pid).select(F.lit(i).alias("pid"), "u", "v"))
        for table in {id(t): t for _, (t, _) in heirs.values()}.values():
            own = {i: (p, pid, next(q for q, (t, n) in self.kept.items() if t is table and n == pid)) for i, (p, (t, pid)) in heirs.items() if t is table}
            cand = cut(space.inherit_space(self.g, table, own, self.spark, filtered), "inherited")
            parts.append(cand)
            dead.append(space.initial_dead(self.g, cand, links, space.new_ends(own), self.spark))
        fresh = {i: p for i, p in patterns.items() if i not in known and i not in heirs}
        if fresh:
            cand = cut(space.build_space(self.g, fresh, self.spark), "space")
            parts.append(cand)
            dead.append(space.unsafe(self.g, cand, cand, links))
        whole = parts[0]
        for more in parts[1:]:
            whole = whole.unionByName(more)
        first = None
        for more in dead if filtered else []:
            first = more if first is None else first.unionByName(more)
        return whole, first

    def _join(self, what: str, batch: list[tuple[Pattern, int, Pattern | None]]) -> list[dict]:
        patterns = {i: p for i, (p, _, _) in enumerate(batch)}
        bars = {i: bar for i, (_, bar, _) in enumerate(batch)}
        nodes, links, _ = space.pattern_tables(self.spark, patterns)
        filtered = self.options["variant"] != "plain" and self.average_degree >= self.options["cascade_min_avg_degree"]
        cand, dead = self._spaces(batch, patterns, links, filtered)
        if dead is not None:
            cand, _ = space.cascade(self.g, cand, links, self.options["max_rounds"], dead, bars)
        cand = cut(cand, "spaces")
        ceilings = {r["pid"]: r["ceiling"] for r in space.ceilings(cand, nodes).collect()}  # a row a pattern
        out = [{"alive": ceilings[i] > bar, "ceiling": ceilings[i], "support": bar, "seeds": 0, "closed": False, "partial": False, "killed": 0, "touched": 0} for i, bar in bars.items()]
        alive = {i: p for i, p in patterns.items() if out[i]["alive"]}
        self.kept.update({p: (cand, i) for i, p in alive.items()})
        if what == "bound":
            return out
        closed = {i: one for i, p in alive.items() if self.options["use_closed_form"] and (one := support.closed_form(self.g, p)) is not None}
        if closed:
            whole = None
            for i, one in closed.items():
                more = one.select(F.lit(i).alias("pid"), "isup")
                whole = more if whole is None else whole.union(more)
            for r in whole.collect():  # a row a pattern
                out[r["pid"]] |= {"support": max(r["isup"], bars[r["pid"]]), "closed": True}
        searched = {i: p for i, p in alive.items() if i not in closed}
        if searched:
            own = cand.where(F.col("pid").isin(list(searched)))
            o = self.options
            values, seeds, marks = space.supports(self.g, searched, own, {i: bars[i] for i in searched}, o["variant"] == "full", o["fail_ratio_cut"], o["use_orbits"], o["beam"])
            left = marks.select("pid", "u", "v")
            for i, p in searched.items():
                out[i] |= {"support": values[i], "seeds": seeds[i]}
                self.kept[p] = (left, i)
        return out


def _evaluator(shipped, what: str, options: dict):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = shipped.__dict__.get("graph")  # the handle lives as long as the worker
        if held is None:
            held = shipped.__dict__["graph"] = [cloudpickle.loads(shipped.value), None, None]
            shipped.__dict__.pop("_value", None)  # the bytes that the graph was read from
        if held[1] != options["run"]:  # another search in the same graph begins without spaces
            held[1:] = options["run"], Spaces()
        graph, _, spaces = held
        read = lambda text: Pattern(tuple((x := json.loads(text))[0]), tuple(map(tuple, x[1]))) if text else None
        for batch in batches:
            results = []
            for text, bar, above in zip(*(batch.column(i).to_pylist() for i in (1, 2, 3)), strict=True):
                results.append(json.dumps(evaluate(graph, read(text), bar, what, options, read(above), spaces)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(results)], names=["pid", "result"])

    return run


def bounds(g: LabeledGraph, p: Pattern) -> DataFrame:
    """(step, u, floor, ceiling, hit) after each seed of a pattern's bounded support: one task, which gets the arcs between the
    pattern's labels."""
    from ..operators.kernel import build_space, cascade, support_bounded

    spark, own = g.edges.sparkSession, list(set(p.vlabels))
    kept = "edges" in g._held or g.meetings is not None
    if g.meetings is None:
        g.keep_edges()
    elif g.weight() > MOST_SHIPPED_ARCS:
        raise ValueError("so many meetings aren't shipped whole")
    try:
        shipped = spark.sparkContext.broadcast(cloudpickle.dumps(ship(g, own, MOST_SHIPPED_ARCS)))
    finally:
        if not kept:
            g._held.pop("edges").unpersist()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _ in batches:
            graph = cloudpickle.loads(shipped.value)
            s = build_space(graph, p)
            if cascade(graph, s, None, 0):
                support_bounded(graph, s, 0, keep_trace=True)
            columns = list(zip(*s.trace, strict=True)) or [[]] * 5
            kinds = (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.bool_())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["step", "u", "floor", "ceiling", "hit"])

    return spark.range(1, numPartitions=1).mapInArrow(run, "step int, u int, floor long, ceiling long, hit boolean")


class Board:
    """The k best answers so far, in order of support, then edges, then name."""

    def __init__(self, k: int, ties: str, least: int = 0):
        """``least``: a bound from below on the k-th support, known before the search."""
        self.k, self.ties, self.rows, self.least = k, ties, [], least

    def add(self, isup: int, p: Pattern) -> None:
        self.rows.append((-isup, p.m, pattern_name(p), p))
        self.rows.sort(key=lambda r: r[:3])
        if self.ties != "all":
            del self.rows[self.k :]
        elif len(self.rows) > self.k:
            self.rows = [r for r in self.rows if -r[0] >= self.bar]

    @property
    def bar(self) -> int:
        return -self.rows[self.k - 1][0] if len(self.rows) >= self.k else 0

    def cut(self, edges: int, name: str) -> int:
        """A pattern is of use only with a support above this."""
        bar = self.bar
        if bar < self.least:
            return self.least - 1
        if bar == 0 or self.ties == "any":
            return bar
        if self.ties == "all":
            return bar - 1
        last = self.rows[self.k - 1]
        return bar - 1 if (edges, name) < (last[1], last[2]) else bar

    def may_grow(self, isup: int, edges: int) -> bool:
        """Whether a pattern with one edge more and no more support could still be of use."""
        bar = self.bar
        if bar < self.least:
            return isup >= self.least
        if isup > bar or bar == 0:
            return isup > 0 and isup > (bar if bar else 0)
        if self.ties == "any":
            return False
        return isup == bar and (self.ties == "all" or edges + 1 <= self.rows[self.k - 1][1])


def mine_topk(g: LabeledGraph, k: int, **given) -> MiningResult:
    """The k patterns with the largest image support.

    Options: ``variant`` plain (no cascade, basic support), pruned (cascade, basic support) or full (cascade, bounded
    support, leaf shortcut); ``ties`` any, canonical (by edges, then name) or all (needs max_edges); ``core`` a pattern
    that every answer contains; ``max_edges``; ``tier`` local, join or auto; ``batch`` patterns evaluated by one job (1
    gives the search's own order); ``deadline_s`` after which the answers so far are returned as partial; ``beam`` partial
    embeddings of a seed that the join tier follows at first; ``pattern_s`` seconds after which one pattern's search is given up; ``start_bar`` a bound from below on the k-th support that is
    known already; ``ordered`` False lets graphs of meetings try witnesses in any order, which changes the number of seeds only.

    A graph is undirected or directed; the patterns of a directed one have directed edges. A pattern's space is inherited
    from the one that it was grown from, and filtered from the new edge's ends on.
    """
    options = DEFAULTS | given
    unknown = set(options) - set(DEFAULTS)
    if unknown:
        raise TypeError(f"unknown options: {sorted(unknown)}")
    if options["ties"] == "all" and not options["max_edges"]:
        raise ValueError("ties='all' needs max_edges")
    held = g.prepared
    g.prepare()
    try:
        return _search(g, k, options)
    finally:
        if not held:
            g.release()


def _search(g: LabeledGraph, k: int, options: dict) -> MiningResult:
    shortcut = options["variant"] == "full" if options["leaf_shortcut"] is None else options["leaf_shortcut"]
    max_edges = options["max_edges"] or k
    if options["ties"] != "all" and options["core"] is None:
        max_edges = min(max_edges, k)
    began, spent = time.perf_counter(), {"init": 0.0, "generate": 0.0, "bound": 0.0, "support": 0.0}
    n = {"support_calls": 0, "seeds": 0, "closed_form": 0, "bounds": 0, "jobs": 0, "killed": 0, "touched": 0, "generated": 0}

    def timed(phase, start):
        spent[phase] += time.perf_counter() - start

    start = time.perf_counter()
    evaluator = Evaluator(g, options)
    rows = evaluator.frequent(None if options["ties"] == "all" or options["core"] is not None else k)  # label triples, labels squared at most
    edges = [(r["isup"], single_edge(r["label_a"], r["elabel"], r["label_b"])) for r in rows]
    board = Board(k, options["ties"], options["start_bar"])
    waiting: list[tuple] = []
    seen: set = set()
    timed("init", start)

    def push(parents: list[tuple[Pattern, int]]) -> None:
        """Bounds of everything grown from the parents, by one job. Edges that the bar has overtaken are grown no more."""
        start, fresh = time.perf_counter(), []
        for p, isup in parents:
            if p.m >= max_edges or not board.may_grow(isup, p.m):
                continue
            useful = {e for e, value in alphabet.items() if board.may_grow(value, p.m)}
            if options["core"] is not None:
                children = [(code, child) for code, child in one_edge_more(p, useful).items() if code not in seen]
                seen.update(code for code, _ in children)
            else:
                children = [(code, from_code(code)) for code in grow(min_code(p, shortcut), useful, shortcut)]
            n["generated"] += len(children)
            fresh += [(child, isup, pattern_name(child), p) for _, child in children]
        timed("generate", start)
        start = time.perf_counter()
        cuts = [board.cut(c.m, name) for c, _, name, _ in fresh]
        asked = [(c, x, above) for (c, _, _, above), x in zip(fresh, cuts, strict=True)]
        for (child, isup, name, above), bar, r in zip(fresh, cuts, evaluator("bound", asked), strict=True):
            n["bounds"] += 1
            n["killed"] += r["killed"]
            n["touched"] += r["touched"]
            ceiling = min(r["ceiling"], isup)
            if r["alive"] and ceiling > bar:
                heapq.heappush(waiting, (-ceiling, child.m, name, child, above))
        n["jobs"] += bool(fresh)
        timed("bound", start)

    alphabet = {triple(p.vlabels[0], p.edges[0][2], p.vlabels[1]): isup for isup, p in edges}
    if options["core"] is None:
        for isup, p in edges:
            if isup > board.cut(1, pattern_name(p)):
                board.add(isup, p)
        if options["ties"] != "all":
            best = sorted(edges, key=lambda x: (-x[0], pattern_name(x[1])))[:k]
            alphabet = {triple(p.vlabels[0], p.edges[0][2], p.vlabels[1]): isup for isup, p in best}
        push([(from_code(min_code(p)), isup) for isup, p in edges])
    else:
        core = from_code(min_code(options["core"]))
        seen.add(min_code(core))
        value = evaluator("support", [(core, 0, None)])[0]["support"]
        if value > 0:
            board.add(value, core)
            push([(core, value)])
    status = "complete"
    while waiting:
        if options["deadline_s"] is not None and time.perf_counter() - began > options["deadline_s"]:
            status = "partial"
            break
        batch = []
        while waiting and len(batch) < options["batch"]:
            ceiling, m, name, p, above = heapq.heappop(waiting)
            if -ceiling > board.cut(m, name):
                batch.append((name, p, above))
            elif -ceiling < max(board.bar, board.least):
                waiting.clear()  # every other ceiling is lower still
        start = time.perf_counter()
        results = evaluator("support", [(p, board.cut(p.m, name), above) for name, p, above in batch])
        timed("support", start)
        n["jobs"] += bool(batch)
        grown = []
        for (name, p, _), r in zip(batch, results, strict=True):
            n["closed_form" if r["closed"] else "support_calls"] += 1
            n["seeds"] += r["seeds"]
            if r["partial"]:
                status = "partial"  # its support is a bound from below
            if r["support"] > board.cut(p.m, name):
                board.add(r["support"], p)
                grown.append((p, r["support"]))
        push(grown)
    spent["total"] = time.perf_counter() - began
    return _result(g.edges.sparkSession, board, status, spent, n)


def _result(spark: SparkSession, board: Board, status: str, spent: dict, n: dict) -> MiningResult:
    rows = []
    for rank, (neg, m, name, p) in enumerate(board.rows, 1):
        rows.append((rank, code_text(min_code(p)), name, p.n, m, -neg, list(p.vlabels), [(i, j, e) for i, j, e in p.edges]))
    counts = n | {"partial": float(status != "complete")}
    metrics = [("time", k, float(v)) for k, v in spent.items()] + [("count", k, float(v)) for k, v in counts.items()]
    return MiningResult(spark.createDataFrame(rows, ANSWERS), spark.createDataFrame(metrics, METRICS), status, board.bar, rows, n | {f"{k}_s": v for k, v in spent.items()})
