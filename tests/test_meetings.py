"""Graphs of meetings: the same graph as from its edges, and queries that need no table of its edges."""

import random

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from patmine.catalog import ORACLES, QUERIES
from patmine.functions.pattern import Pattern
from patmine.operators.kernel import ShippedGraph, build_space, find_witness, ship, support_basic, support_bounded
from patmine.sources import recipes
from patmine.sources.graph import LabeledGraph

SF = "/root/testdata/sf0.001"
SQL = ("topk_small_coactive", "topk_variant_plain", "topk_variant_pruned", "topk_variant_full", "topk_core_join", "threshold_patterns", "support_exhaustive", "support_basic", "support_bounded", "support_path4", "backtrack_batch")
MEASURES = ("bounds_trace", "variant_counters", "compare_with_threshold")


def both(spark, seed, n=40, rows=160, keys=4, span=6):
    """(graph of meetings, the same from its edges); a vertex of the list has no row, and a row has a vertex without a label."""
    rng = random.Random(seed)
    label = {v: rng.choice("ABC") for v in range(100, 100 + n)}
    met = [(f"k{rng.randrange(keys)}", rng.randrange(200), rng.choice([*label, 7])) for _ in range(rows)] + [(None, 5, 101), ("k0", None, 102)]
    named = spark.createDataFrame([(v, l) for v, l in [*label.items(), (999, "A")]], "vid long, label string")
    at = [(k, t, v) for k, t, v in met if k is not None and t is not None]
    pairs = sorted({(a, b) for k, t, a in at for q, r, b in at if k == q and abs(t - r) <= span and a < b})
    edges = spark.createDataFrame([(a, b, "-") for a, b in pairs], "a long, b long, elabel string")
    rows = spark.createDataFrame(met, "key string, at long, vid long")
    arcs = [(a, label[a], "-", b, label[b]) for x, y in pairs if x in label and y in label for a, b in ((x, y), (y, x))]
    return LabeledGraph(named, edges, named=named, meetings=rows, span=span), ShippedGraph(arcs)


@pytest.mark.parametrize("seed", range(3))
def test_meetings_are_the_graph_of_their_pairs(spark, seed):
    g, want = both(spark, seed)
    got = ship(g)
    assert {l: v.tolist() for l, v in got.by_label.items()} == {l: v.tolist() for l, v in want.by_label.items()}
    assert sorted(got.triples()) == sorted(want.triples()) and got.average_degree == want.average_degree
    half = want.vids[::2]
    for kind in want.kinds:
        assert all(got.near(v, kind) == want.near(v, kind) for v in want.vids.tolist())
        assert (got.many(want.vids, kind) == want.many(want.vids, kind)).all()
        for some in (half, want.vids):
            assert (got.met(want.vids, kind, [got.mask(some)])[0] == want.met(want.vids, kind, [want.mask(some)])[0]).all()
        assert (got.times_met(half, kind)[got.at(want.vids)] == want.times_met(half, kind)).all()


@pytest.mark.parametrize("ordered", [True, False])
def test_searches_in_meetings(spark, ordered):
    g, want = both(spark, 5, keys=9)
    got = ship(g)
    for labels, edges in (("AB", "01"), ("ABA", "01 12"), ("ABC", "01 02 12"), ("AAB", "01 02 12"), ("ABCA", "01 12 23"), ("ABAC", "01 02 03")):
        p = Pattern(tuple(labels), tuple((int(e[0]), int(e[1]), "-") for e in edges.split()))
        for f in (support_basic, support_bounded):
            s = build_space(got, p)
            s.ordered = ordered
            found, known = f(got, s, 0), f(want, build_space(want, p), 0)
            assert found == known if ordered else found[0] == known[0]
        s = build_space(got, p)
        s.ordered = ordered
        for v in want.by_label[labels[0]].tolist():
            assert (find_witness(got, s, 0, v) is None) == (find_witness(want, build_space(want, p), 0, v) is None)


@pytest.fixture
def no_pairs(monkeypatch):
    """Pairs of events end in an error as soon as one of them is made."""
    broken = lambda df, x, y: df.select(F.raise_error(F.lit("a pair was made")).cast("long").alias("a"), F.lit(1).cast("long").alias("b"), F.lit("-").alias("elabel"))
    monkeypatch.setattr(recipes, "_pairs", broken)


@pytest.mark.parametrize("name", SQL)
def test_no_table_of_pairs_is_made(spark, no_pairs, name):
    duck = duckdb.connect()
    for t in ("customer", "events"):
        duck.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    df, rel = QUERIES[name](spark, SF), duck.sql(ORACLES[name])
    at = [rel.columns.index(c) for c in df.columns]
    assert sorted(map(tuple, df.collect())) == sorted(tuple(row[i] for i in at) for row in rel.fetchall())


@pytest.mark.parametrize("name", MEASURES)
def test_measures_need_no_table_of_pairs(spark, no_pairs, name):
    assert QUERIES[name](spark, "/root/testdata/sf0.01").count() > 0


def test_masks_of_whole_labels_are_degrees(spark):
    _, g = both(spark, 1)
    g.count_met = None  # isn't asked
    for kind in g.kinds:
        assert (g.met(g.vids, kind, [np.ones(len(g.vids), bool)])[0] == g.many(g.vids, kind)).all()
