import random
from collections import defaultdict
from itertools import permutations

from patmine.operators.methods import cycles4
from patmine.sources.graph import LabeledGraph


def _graph(spark, edges, label):
    vertices = spark.createDataFrame([(v, label(v)) for v in sorted({v for e in edges for v in e})], "vid long, label string")
    return LabeledGraph(vertices, spark.createDataFrame([(a, b, "-") for a, b in edges], "a long, b long, elabel string"))


def test_four_cycles_against_brute_force(spark):
    draw = random.Random(3)
    edges = sorted({(min(p), max(p)) for p in ((draw.randrange(14), draw.randrange(14)) for _ in range(45)) if p[0] != p[1]})
    label = lambda v: "abc"[v % 3]
    there = {(x, y) for a, b in edges for x, y in ((a, b), (b, a))}
    images = defaultdict(lambda: [set() for _ in range(4)])
    for c in permutations(range(14), 4):
        if all((c[i], c[(i + 1) % 4]) in there for i in range(4)):
            for i in range(4):
                images[tuple(map(label, c))][i].add(c[i])
    want = {k: min(map(len, s)) for k, s in images.items()}
    got = {tuple(r)[:4]: r["isup"] for r in cycles4(_graph(spark, edges, label)).collect()}
    assert want and got == want


def test_a_hub_without_cycles_makes_no_wedges(spark, monkeypatch):
    """A star has no four-cycle, and none of its leaves' pairs may be built to see that."""
    g, met = _graph(spark, [(0, v) for v in range(1, 301)], lambda v: "l"), []
    g.arcs.count()
    kind, join = type(g.arcs), type(g.arcs).join
    monkeypatch.setattr(kind, "join", lambda self, *a, **k: met.append(join(self, *a, **k)) or met[-1])
    monkeypatch.setattr(kind, "where", lambda self, *a, f=kind.where: met.append(f(self, *a)) or met[-1])
    found = cycles4(g)
    monkeypatch.undo()
    assert found.count() == 0
    ends = [df for df in met if {"v", "x", "u"} <= set(df.columns) or {"a", "b", "c"} <= set(df.columns)]
    assert ends and any(df.count() == 0 for df in ends[:3])
