"""The experiment workloads on graphs of the given tables: one record for each run, with its measures."""

from __future__ import annotations

import time
from collections import Counter
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession

from ..functions.pattern import Pattern
from ..sources.recipes import build
from . import baselines
from .topk import DEFAULTS, Evaluator, MiningResult, mine_topk

KS = tuple(range(5, 51, 5))
MOST_EDGES = 4
DEADLINE_S = 120.0
RECORD = "workload string, graph string, k int, variant string, status string, name string, value double"


class Memory:
    """Peak of the JVM's heap while something runs: driver and tasks together on one machine, the driver on a cluster."""

    def __init__(self, spark: SparkSession):
        self.pools = [p for p in spark.sparkContext._jvm.java.lang.management.ManagementFactory.getMemoryPoolMXBeans() if str(p.getType()) == "Heap memory"]
        for p in self.pools:
            p.resetPeakUsage()

    def peak_mb(self) -> float:
        return sum(p.getPeakUsage().getUsed() for p in self.pools) / 1e6


def record(workload: str, graph: str, k: int, variant: str, r: MiningResult, memory: Memory | None = None) -> dict:
    c = r.counters
    keep = ("support_calls", "seeds", "closed_form", "bounds", "generated", "killed", "touched", "jobs", "init_s", "generate_s", "bound_s", "support_s", "total_s")
    sizes = {f"answers_{m}_edges": n for m, n in sorted(Counter(x[4] for x in r.rows).items())}
    more = {"peak_heap_mb": round(memory.peak_mb(), 1)} if memory else {}
    return {"workload": workload, "graph": graph, "k": k, "variant": variant, "status": r.status, "bar": r.bar} | sizes | {n: round(c[n], 3) for n in keep if n in c} | more


def cycle(n: int, labels: list[str]) -> Pattern:
    return Pattern(tuple(labels[i % len(labels)] for i in range(n)), tuple(sorted((min(i, (i + 1) % n), max(i, (i + 1) % n), "-") for i in range(n))))


def against_threshold(spark: SparkSession, sf_dir: str, graphs=("copart", "copart_brand", "commerce", "vecknn"), ks=KS, max_edges=MOST_EDGES, deadline_s=DEADLINE_S) -> Iterator[dict]:
    """Top-k for growing k, with the phase split and memory, and the threshold miners at the k-th support: the same limit of edges
    for all, and a deadline after which a miner counts as unfinished. The one of a fixed size gets the most edges seen."""
    for name in graphs:
        g = build(name, spark, sf_dir).prepare()
        slow = False  # a baseline that didn't finish for some k isn't tried for larger ones
        for k in ks:
            memory = Memory(spark)
            top = mine_topk(g, k, max_edges=max_edges, use_closed_form=False, ties="any", deadline_s=deadline_s)
            yield record("against_threshold", name, k, "full", top, memory)
            if top.bar and top.status == "complete" and not slow:
                memory = Memory(spark)
                level = baselines.mine_threshold(g, top.bar, max_edges, deadline_s)
                slow = level.status != "complete"
                yield record("against_threshold", name, k, "threshold", level, memory)
                most = max(x[4] for x in top.rows)
                if most <= 3:
                    memory, start = Memory(spark), time.perf_counter()
                    n = baselines.mine_fixed_size(g, top.bar, most).count()
                    yield {"workload": "against_threshold", "graph": name, "k": k, "variant": f"fixed size {most}", "status": "complete", "bar": top.bar, "patterns": n, "total_s": round(time.perf_counter() - start, 3), "peak_heap_mb": round(memory.peak_mb(), 1)}
        g.release()


def from_core(spark: SparkSession, sf_dir: str, graphs=("copart", "commerce", "vecknn"), ks=(5, 10, 20, 50), max_edges=3, deadline_s=DEADLINE_S) -> Iterator[dict]:
    """The search from the best edge, and the miner by joins, to the same number of edges."""
    for name in graphs:
        g = build(name, spark, sf_dir).prepare()
        core = baselines.best_edge(g)
        for k in ks:
            memory = Memory(spark)
            yield record("from_core", name, k, "full", mine_topk(g, k, max_edges=max_edges, core=core, use_closed_form=False, deadline_s=deadline_s), memory)
            memory = Memory(spark)
            yield record("from_core", name, k, "core_join", baselines.mine_core_join(g, core, k, max_edges, deadline_s), memory)
        g.release()


def hard_cycles(spark: SparkSession, sf_dir: str, lengths=(4, 6, 8), pattern_s=30.0) -> Iterator[dict]:
    """Long cycles between orders and parts, where a witness is hard to find: a search that is given up counts as partial,
    with the bounds that it has proven."""
    g = build("commerce", spark, sf_dir).prepare()
    evaluate = Evaluator(g, DEFAULTS | {"use_closed_form": False, "pattern_s": pattern_s})
    for n in lengths:
        r = evaluate("support", [(cycle(n, ["1-URGENT", "PROMO"]), 0, None)])[0]
        yield {"workload": "hard_cycles", "graph": "commerce", "k": 0, "variant": f"cycle of {n}", "status": "partial" if r["partial"] else "complete", "support": r["support"], "seeds": r["seeds"], "ceiling": r["ceiling"]}
    g.release()


def size_distribution(spark: SparkSession, sf_dir: str, graphs=("copart", "commerce"), k=50, deadline_s=DEADLINE_S) -> Iterator[dict]:
    """How many edges the k best patterns have, with no limit but k itself, and in the regime of small k."""
    for name in graphs:
        g = build(name, spark, sf_dir).prepare()
        for n in (10, k):
            yield record("size_distribution", name, n, "full", mine_topk(g, n, deadline_s=deadline_s))
        g.release()


def ablation(spark: SparkSession, sf_dir: str, graphs=("copart", "copart_brand", "commerce", "vecknn", "coactive"), k=20, max_edges=3, deadline_s=DEADLINE_S) -> Iterator[dict]:
    """The three variants in the search's own order: seconds, memory, patterns that need support, seeds, and the ratios of
    one variant's to the next one's."""
    for name in graphs:
        g = build(name, spark, sf_dir).prepare()
        found = {}
        for variant in ("plain", "pruned", "full"):
            memory = Memory(spark)
            found[variant] = mine_topk(g, k, max_edges=max_edges, variant=variant, ties="any", use_closed_form=False, batch=1, deadline_s=deadline_s)
            yield record("ablation", name, k, variant, found[variant], memory)
        c = {v: r.counters for v, r in found.items()}
        ratio = lambda x, y: round(x / y, 3) if y else 0.0
        yield {"workload": "ablation", "graph": name, "k": k, "variant": "ratios", "status": "complete", "calls_plain_to_pruned": ratio(c["plain"]["support_calls"], c["pruned"]["support_calls"]), "seeds_pruned_to_full": ratio(c["pruned"]["seeds"], c["full"]["seeds"]), "seconds_plain_to_full": ratio(c["plain"]["total_s"], c["full"]["total_s"])}
        g.release()


def edge_labelled(spark: SparkSession, sf_dir: str, k=10, max_edges=3) -> Iterator[dict]:
    for name in ("userkey", "suppart"):
        g = build(name, spark, sf_dir).prepare()
        yield record("edge_labelled", name, k, "full", mine_topk(g, k, max_edges=max_edges, deadline_s=DEADLINE_S))
        g.release()


def degree_gate(spark: SparkSession, sf_dir: str) -> Iterator[dict]:
    """Near-trees, with the cascade left out under an average degree of three, and with it."""
    for name in ("catalog", "turns"):
        g = build(name, spark, sf_dir).prepare()
        for gate in (3.0, 0.0):
            yield record("degree_gate", name, 10, f"gate {gate}", mine_topk(g, 10, max_edges=3, cascade_min_avg_degree=gate, use_closed_form=False))
        g.release()


WORKLOADS = {f.__name__: f for f in (against_threshold, from_core, hard_cycles, size_distribution, ablation, edge_labelled, degree_gate)}


def run(spark: SparkSession, sf_dir: str, names: list[str] | None = None) -> Iterator[dict]:
    for name in names or WORKLOADS:
        yield from WORKLOADS[name](spark, sf_dir)


def table(spark: SparkSession, records: Iterator[dict]) -> DataFrame:
    """Records as rows (workload, graph, k, variant, status, name, value)."""
    keys = ("workload", "graph", "k", "variant", "status")
    return spark.createDataFrame([(*[r[k] for k in keys], n, float(v)) for r in records for n, v in r.items() if n not in keys], RECORD)
