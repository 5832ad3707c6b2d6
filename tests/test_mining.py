import random
from itertools import combinations

import pytest

from patmine.functions.pattern import AWAY, Pattern, contains, edge_between, embeddings, from_code, grow, min_code, parse_code, pattern_name, single_edge, triple
from patmine.operators import space, support
from patmine.operators.kernel import Counters, ShippedGraph, build_space, cascade, closed_form, find_witness, inherit_space, initial_dead, new_ends, overlap_support, support_basic, support_bounded
from patmine.plans import baselines
from patmine.plans import topk as topk_module
from patmine.plans.topk import DEFAULTS, Evaluator, frequent_edges, mine_topk
from patmine.sources.graph import LabeledGraph
from patmine.sources.recipes import RECIPES, build

SF = "/root/testdata/sf0.001"
VARIANTS = ("plain", "pruned", "full")


def graph(spark, labels, edges, elabels=None):
    v = spark.createDataFrame([(i, l) for l, ids in labels.items() for i in ids], "vid long, label string")
    e = spark.createDataFrame([(min(a, b), max(a, b), (elabels or {}).get((a, b), "-")) for a, b in edges], "a long, b long, elabel string")
    return LabeledGraph(v, e)


@pytest.fixture(scope="module")
def t1(spark):
    return graph(spark, {"A": (1, 2, 6, 7), "B": (3, 5, 8), "C": (4, 9)}, [(1, 3), (2, 3), (5, 6), (5, 7), (6, 8), (7, 8), (3, 4), (4, 5), (8, 9)])


def shipped(g):
    return ShippedGraph(map(tuple, g.arcs.collect()))


P = lambda labels, *edges: Pattern(tuple(labels), tuple((a, b, "-") for a, b in edges))


@pytest.mark.parametrize(("p", "count", "sizes"), [
    (P("BC", (0, 1)), 3, [3, 2]), (P("ABC", (0, 1), (1, 2)), 6, [4, 3, 2]), (P("AB", (0, 1)), 6, [4, 3]),
    (P("ABA", (0, 1), (1, 2)), 6, [4, 3, 4]), (P("ABAB", (0, 1), (1, 2), (2, 3)), 4, [2, 2, 2, 2]), (P("ABAB", (0, 1), (1, 2), (2, 3), (0, 3)), 4, [2, 2, 2, 2]),
])
def test_worked_example_supports(t1, p, count, sizes):
    row = support.support_exhaustive(t1, p).first()
    assert (row["n_embeddings"], row["image_sizes"], row["isup"]) == (count, sizes, min(sizes))
    g = shipped(t1)
    for f in (support_basic, support_bounded):
        assert f(g, build_space(g, p), 0)[0] == min(sizes)


def test_worked_example_answers(t1):
    for v in VARIANTS:
        assert [(r[2], r[5]) for r in mine_topk(t1, 2, variant=v).rows] == [("edge(A,B)", 3), ("wedge(A,B,A)", 3)]


def test_cascade_example(spark):
    g = graph(spark, {"A": (1, 2, 3), "B": (4, 5), "C": (6, 7, 10), "D": (8, 9)}, [(1, 4), (2, 4), (2, 5), (3, 5), (1, 6), (2, 6), (2, 7), (3, 7), (2, 10), (3, 10), (7, 8), (7, 9), (8, 10)])
    p = P("ABACD", (0, 1), (1, 2), (2, 3), (0, 3), (3, 4))
    k = shipped(g)
    s = build_space(k, p, nlf=False)
    assert [len(x) for x in s.live] == [3, 2, 3, 3, 2] and s.ceiling() == 2
    assert not cascade(k, s, None, 1)
    nodes, links, _ = space.pattern_tables(spark, {0: p})
    live, rounds = space.cascade(g, space.label_lists(g, nodes), links)
    sizes = {r["u"]: r["n"] for r in space.list_sizes(live, nodes).collect()}
    assert [sizes[u] for u in range(5)] == [2, 1, 2, 2, 2] and rounds == 3
    row = support.support_exhaustive(g, p).first()
    assert (row["image_sizes"], row["n_embeddings"]) == ([2, 1, 2, 2, 2], 6)


def test_bounds_squeeze(spark):
    ring = [(i, i % 6 + 1) for i in range(1, 7)]
    g = graph(spark, {"A": (*range(1, 7), 11, 12, 13, 21, 22, 23)}, ring + [(11, 12), (12, 13), (11, 13), (21, 22), (22, 23), (21, 23)])
    k, p = shipped(g), P("AAA", (0, 1), (0, 2), (1, 2))
    s = build_space(k, p)
    assert cascade(k, s, None, 0) and s.ceiling() == 12
    value, seeds = support_bounded(k, s, 0, keep_trace=True)
    assert (value, seeds) == (6, 3)
    floors, ceilings = [x[2] for x in s.trace], [x[3] for x in s.trace]
    assert floors == sorted(floors) and ceilings == sorted(ceilings, reverse=True) and all(f <= 6 <= c for f, c in zip(floors, ceilings, strict=True))


def random_graph(spark, seed, n=16, m=30, labels="ABC", elabels="-"):
    draw = random.Random(seed)
    pairs = draw.sample(list(combinations(range(n), 2)), m)
    names = {}
    for i in range(n):
        names.setdefault(draw.choice(labels), []).append(i)
    return graph(spark, names, pairs, {p: draw.choice(elabels) for p in pairs})


def brute_supports(g, most):
    """Every pattern of at most ``most`` edges by growing edge sets of the graph itself."""
    from patmine.functions.pattern import min_code

    label = {r["vid"]: r["label"] for r in g.vertices.collect()}
    edges = [(r["a"], r["b"], r["elabel"]) for r in g.edges.collect()]
    found, level = {}, {frozenset([e]) for e in edges}
    for _ in range(most):
        for es in level:
            ids = sorted({v for a, b, _ in es for v in (a, b)})
            at = {v: i for i, v in enumerate(ids)}
            p = Pattern(tuple(label[v] for v in ids), tuple(sorted((at[a], at[b], e) for a, b, e in es)))
            code = min_code(p)
            q = from_code(code)
            images = found.setdefault(code, [set() for _ in range(q.n)])
            for f in embeddings(q, p):
                for u, v in f.items():
                    images[u].add(ids[v])
        level = {es | {e} for es in level for e in edges if e not in es and any(x in (a, b) for a, b, _ in es for x in e[:2])}
    return {c: min(map(len, images)) for c, images in found.items()}


@pytest.mark.parametrize(("seed", "elabels"), [(1, "-"), (2, "xy")])
def test_search_against_brute_force(spark, seed, elabels):
    g = random_graph(spark, seed, elabels=elabels)
    want = brute_supports(g, 4)
    for k in (3, 12):
        top = sorted(want.values(), reverse=True)[:k]
        for v in VARIANTS:
            for ties in ("canonical", "any"):
                r = mine_topk(g, k, max_edges=4, variant=v, ties=ties, use_closed_form=v != "full", batch=1 if ties == "any" else 8)
                assert [x[5] for x in r.rows] == top
                assert all(want[parse_code(x[1])] == x[5] for x in r.rows)
        ties = mine_topk(g, k, max_edges=4, ties="all")
        assert {parse_code(x[1]) for x in ties.rows} == {c for c, s in want.items() if s >= top[-1]}
        level = baselines.mine_threshold(g, top[-1], 4)
        assert {parse_code(x[1]): x[5] for x in level.rows} == {c: s for c, s in want.items() if s >= top[-1]}


def test_core_answers_hold_the_core(spark):
    g = random_graph(spark, 4)
    core = baselines.best_edge(g)
    want = {c: s for c, s in brute_supports(g, 3).items() if contains(from_code(c), core)}
    got = mine_topk(g, 9, max_edges=3, core=core)
    assert [x[5] for x in got.rows] == sorted(want.values(), reverse=True)[:9]
    assert [x[:6] for x in baselines.mine_core_join(g, core, 9, 3).rows] == [x[:6] for x in got.rows]


def test_tiers_agree_and_sweep_keeps_more(spark):
    g = random_graph(spark, 7)
    local, join = (mine_topk(g, 6, max_edges=3, tier=t).rows for t in ("local", "join"))
    assert local == join
    p = P("ABAC", (0, 1), (1, 2), (0, 2), (2, 3))
    nodes, links, _ = space.pattern_tables(spark, {0: p})
    lists = space.label_lists(g, nodes)
    live = {tuple(r) for r in space.cascade(g, lists, links)[0].collect()}
    swept = {tuple(r) for r in space.dag_sweep(g, lists, {0: p}, spark).collect()}
    early = {tuple(r) for r in space.cascade(g, lists, links, max_rounds=1)[0].collect()}
    k = shipped(g)
    s = build_space(k, p, nlf=False)
    cascade(k, s, None, 0)
    assert live <= swept and live <= early
    assert not s.live or min(map(len, s.live)) == 0 or live == {(0, u, v) for u in range(p.n) for v in s.live[u]}
    images = {(0, u, v) for row in support.embeddings_table(g, p).collect() for u, v in enumerate(row)}
    assert images <= live


def test_witnesses_are_embeddings(spark):
    g = random_graph(spark, 9, m=40)
    k = shipped(g)
    have = {(r["src"], r["dst"]) for r in g.arcs.collect()}
    for p in (P("ABC", (0, 1), (1, 2), (0, 2)), P("AABA", (0, 1), (1, 2), (2, 3), (0, 3))):
        s = build_space(k, p)
        for u in range(p.n):
            for v in s.live[u]:
                f = find_witness(k, s, u, v)
                if f:
                    assert f[u] == v and len(set(f)) == p.n and all((f[i], f[j]) in have for i, j, _ in p.edges)


def test_closed_form_equals_search(spark):
    g = random_graph(spark, 3)
    k = shipped(g)
    for p in (P("AB", (0, 1)), P("AAB", (0, 1), (0, 2)), P("BAAC", (0, 1), (0, 2), (0, 3))):
        assert closed_form(k, p) == support_basic(k, build_space(k, p), 0)[0] == support.star_support(g, p).first()["isup"]
    assert closed_form(k, P("ABC", (0, 1), (0, 2), (1, 2))) is None


def test_edge_cases(spark, t1):
    one = graph(spark, {"A": (1, 2)}, [(1, 2)])
    assert [(r[2], r[5]) for r in mine_topk(one, 5).rows] == [("edge(A,A)", 2)]
    none = graph(spark, {"A": (1, 2)}, [])
    assert mine_topk(none, 5).rows == [] and mine_topk(none, 5).bar == 0
    assert len(mine_topk(t1, 1000, max_edges=3).rows) == len(brute_supports(t1, 3))
    assert mine_topk(t1, 1).rows[0][2] == "edge(A,B)"
    assert mine_topk(t1, 5, deadline_s=0).status == "partial"
    for bad in ([(1, 1)], [(1, 2), (1, 2)], [(1, 9)]):
        with pytest.raises(ValueError, match="simple"):
            graph(spark, {"A": (1, 2)}, bad).validate()
    with pytest.raises(TypeError):
        mine_topk(t1, 3, colour="red")


@pytest.mark.parametrize(("name", "k", "rows"), [
    ("copart", 10, [("edge(PROMO,PROMO)", 37), ("edge(ECONOMY,PROMO)", 32), ("edge(ECONOMY,SMALL)", 31), ("edge(ECONOMY,MEDIUM)", 30), ("edge(SMALL,SMALL)", 30), ("wedge(ECONOMY,PROMO,PROMO)", 30), ("edge(ECONOMY,LARGE)", 29), ("edge(MEDIUM,PROMO)", 29), ("edge(PROMO,SMALL)", 29), ("wedge(LARGE,ECONOMY,PROMO)", 29)]),
    ("catalog", 5, [("edge(FURNITURE,nation)", 22), ("edge(BUILDING,nation)", 19), ("edge(MACHINERY,nation)", 19), ("edge(AUTOMOBILE,nation)", 17), ("wedge(BUILDING,nation,FURNITURE)", 17)]),
])
def test_reference_answers(spark, name, k, rows):
    assert [(r[2], r[5]) for r in mine_topk(build(name, spark, SF), k, max_edges=3).rows] == rows


def test_pruning_saves_support_calls(spark):
    g = build("coactive", spark, "/root/testdata/sf0.01")
    calls = {v: mine_topk(g, 20, max_edges=3, variant=v, ties="any", batch=1, use_closed_form=False).counters for v in VARIANTS}
    assert calls["full"]["support_calls"] <= calls["pruned"]["support_calls"] <= calls["plain"]["support_calls"]
    assert calls["full"]["seeds"] <= calls["plain"]["seeds"]


def test_plans_prune_and_never_cross(spark):
    g = build("copart", spark, SF)
    plan = support.embeddings_table(g, P(["PROMO", "SMALL", "LARGE"], (0, 1), (1, 2)))._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan
    for name in RECIPES:
        text = build(name, spark, SF).arcs._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in text and "NestedLoop" not in text, name
    assert "l_extendedprice" not in frequent_edges(g)._jdf.queryExecution().executedPlan().toString()


def test_fixed_size_by_edge_sets_equals_levels(spark):
    g = random_graph(spark, 6, n=12, m=18, labels="AB")
    want = {c: s for c, s in brute_supports(g, 4).items() if len(c) == 4 and s >= 2}
    got = {r["name"]: r["isup"] for r in baselines.mine_fixed_size(g, 2, 4).collect()}
    assert got == {pattern_name(from_code(c)): s for c, s in want.items()}


@pytest.mark.parametrize("seed", [2, 8])
def test_inherited_spaces_equal_new_ones(spark, seed):
    """From a parent's live candidates and the new edge's ends on, the cascade ends in the same sets, and looks at less than twice
    the arcs for each pattern edge."""
    g = random_graph(spark, seed, n=24, m=60)
    k, arcs = shipped(g), g.arcs.count()
    alphabet = {triple(r["label_a"], r["elabel"], r["label_b"]) for r in frequent_edges(g).collect()}
    level = [from_code(min_code(single_edge(*t))) for t in sorted(alphabet)]
    for _ in range(2):
        after = []
        for p in level:
            above = build_space(k, p)
            if not cascade(k, above, None, 0):
                continue
            for code in grow(min_code(p), alphabet):
                child = from_code(code)
                s, new = inherit_space(k, above, child), build_space(k, child)
                counters = Counters(k, s)
                alive = cascade(k, s, initial_dead(s, counters, new_ends(p, child)), 0, counters)
                assert alive == cascade(k, new, None, 0)
                if alive:
                    assert s.live == new.live
                    after.append(child)
                assert s.touched <= 2 * child.m * arcs
        level = after[:40]


def directed(spark, seed):
    g = random_graph(spark, seed, n=14, m=30)
    return LabeledGraph(g.vertices, g.edges, directed=True)


def brute_directed(g, most):
    label = {r["vid"]: r["label"] for r in g.vertices.collect()}
    edges = [(r["a"], r["b"]) for r in g.edges.collect()]
    found, level = {}, {frozenset([e]) for e in edges}
    for _ in range(most):
        for es in level:
            ids = sorted({v for e in es for v in e})
            at = {v: i for i, v in enumerate(ids)}
            p = Pattern(tuple(label[v] for v in ids), tuple(sorted(edge_between(at[a], at[b], AWAY + "-") for a, b in es)))
            code = min_code(p)
            images = found.setdefault(code, [set() for _ in range(p.n)])
            for f in embeddings(from_code(code), p):
                for u, v in f.items():
                    images[u].add(ids[v])
        level = {es | {e} for es in level for e in edges if e not in es and any(x in f for f in es for x in e)}
    return {c: min(map(len, images)) for c, images in found.items()}


@pytest.mark.parametrize("tier", ["local", "join"])
def test_directed_patterns_against_brute_force(spark, tier):
    g = directed(spark, 5)
    want = brute_directed(g, 3)
    got = mine_topk(g, 5, max_edges=3, tier=tier, use_closed_form=False)
    assert [x[5] for x in got.rows] == sorted(want.values(), reverse=True)[:5]
    assert all(want[parse_code(x[1])] == x[5] for x in got.rows)


@pytest.mark.parametrize("variant", ["pruned", "full"])
def test_supports_by_joins(spark, variant):
    g = random_graph(spark, 9, n=20, m=50)
    k = shipped(g)
    every = {0: P("ABC", (0, 1), (1, 2), (0, 2)), 1: P("ABAB", (0, 1), (1, 2), (2, 3)), 2: P("AAB", (0, 1), (1, 2))}
    want = {i: support_basic(k, build_space(k, p), 0)[0] for i, p in every.items()}
    for beam in (1, 16):
        values, seeds, _ = space.supports(g, every, space.build_space(g, every, spark), dict.fromkeys(every, 0), variant == "full", beam=beam, least_seeds=3)
        assert values == want and sum(seeds.values()) > 0
    barred, _, _ = space.supports(g, every, space.build_space(g, every, spark), {i: n + 1 for i, n in want.items()}, variant == "full")
    assert barred == {i: n + 1 for i, n in want.items()}


def test_a_known_bar_changes_no_answer(spark):
    g = random_graph(spark, 3)
    plain = mine_topk(g, 8, max_edges=3)
    for least in (1, plain.bar):
        again = mine_topk(g, 8, max_edges=3, start_bar=least)
        assert again.rows == plain.rows
    assert again.counters["bounds"] <= plain.counters["bounds"]


def test_tree_closed_form_and_hard_patterns(spark):
    g = random_graph(spark, 12, n=30, m=70, labels="ABCD")
    k = shipped(g)
    for p in (P("ABCD", (0, 1), (1, 2), (2, 3)), P("BACD", (0, 1), (1, 2), (0, 3))):
        assert closed_form(k, p) == support_basic(k, build_space(k, p), 0)[0] == support.closed_form(g, p).first()["isup"]
    assert closed_form(k, P("ABCA", (0, 1), (1, 2), (2, 3))) is None
    hard = Evaluator(g, DEFAULTS | {"pattern_s": -1.0})("support", [(P("ABCA", (0, 1), (1, 2), (2, 3)), 0, None)])[0]
    assert hard["partial"] and hard["support"] <= hard["ceiling"]
    with pytest.raises(ValueError, match="shipped"):
        topk_module.MOST_SHIPPED_ARCS, kept = 3, topk_module.MOST_SHIPPED_ARCS
        try:
            mine_topk(g, 2, tier="local")
        finally:
            topk_module.MOST_SHIPPED_ARCS = kept


def test_overlap_support_is_no_larger(spark, t1):
    k = shipped(t1)
    for p in (P("AB", (0, 1)), P("ABA", (0, 1), (1, 2)), P("ABAB", (0, 1), (1, 2), (2, 3))):
        assert 0 < overlap_support(k, p) <= support_basic(k, build_space(k, p), 0)[0]
    assert overlap_support(k, P("ABAB", (0, 1), (1, 2), (2, 3))) == 1


def test_wedges_without_pairs(spark):
    """Brute force on a small graph; and a centre of 300,000 leaves, whose 9e10 pairs nobody can build."""
    from itertools import permutations

    rng = random.Random(5)
    labels = {v: rng.choice("ABC") for v in range(30)}
    pairs = sorted({tuple(sorted(rng.sample(range(30), 2))) for _ in range(60)})
    near = {v: [b if a == v else a for a, b in pairs if v in (a, b)] for v in labels}
    images, n = {}, {}
    for c, others in near.items():
        for x, y in permutations(others, 2):
            if labels[x] <= labels[y]:
                name = f"wedge({labels[x]},{labels[c]},{labels[y]})"
                n[name] = n.get(name, 0) + 1
                for s, v in zip(images.setdefault(name, (set(), set(), set())), (x, c, y), strict=True):
                    s.add(v)
    g = LabeledGraph(spark.createDataFrame(list(labels.items()), "vid long, label string"), spark.createDataFrame([(a, b, "-") for a, b in pairs], "a long, b long, elabel string"))
    got = {r["name"]: (r["isup"], r["n_embeddings"]) for r in support.enumerate_shape(g, "wedge").collect()}
    assert got == {name: (min(map(len, s)), n[name]) for name, s in images.items()}
    leaves = spark.range(1, 300_001)
    star = LabeledGraph(leaves.selectExpr("id AS vid", "'L' AS label").union(spark.sql("SELECT 0L, 'C'")), leaves.selectExpr("0L AS a", "id AS b", "'-' AS elabel"))
    assert [(r["name"], r["isup"], r["n_embeddings"]) for r in support.enumerate_shape(star, "wedge").collect()] == [("wedge(L,C,L)", 1, 300_000 * 299_999)]


@pytest.mark.parametrize("kind", ["undirected", "directed"])
def test_shipped_arrays_hold_the_arcs(spark, kind):
    """What is sent to the tasks takes a few bytes an arc, holds the same neighbours as the arcs, and gives a trace like theirs."""
    from pyspark import cloudpickle

    from patmine.operators.kernel import ship
    from patmine.plans.topk import bounds

    g = directed(spark, 5) if kind == "directed" else random_graph(spark, 5, n=60, m=700)
    k, rows = ship(g), list(map(tuple, g.sights.collect()))
    want = {}
    for src, _, e, dst, label in rows:
        want.setdefault((src, (e, label)), set()).add(dst)
    assert {key: set(k.near(*key)) for key in want} == want and len(k.dst) == sum(map(len, want.values()))
    if kind == "undirected":
        assert len(cloudpickle.dumps(k)) < 30 * len(rows) + 60_000
        a, b, c = sorted({r[1] for r in rows})[:3]
        p = P((a, b, c), (0, 1), (0, 2), (1, 2))
        s = build_space(k, p)
        if cascade(k, s, None, 0):
            support_bounded(k, s, 0, keep_trace=True)
        assert list(map(tuple, bounds(g, p).collect())) == s.trace


@pytest.mark.parametrize("shape", ["tri", "path"])
def test_shapes_by_search_are_those_by_joins(spark, shape):
    """No plan of all embeddings: the same rows from a witness for each image."""
    from patmine.operators.methods import _searched

    g = random_graph(spark, 11, n=18, m=50)
    want = sorted(map(tuple, support.enumerate_shape(g, shape).drop("n_embeddings").collect()))
    assert sorted(map(tuple, _searched(g, shape).collect())) == want
    core = baselines.best_edge(g)
    joins, search = (baselines.mine_core_join(g, core, 8, 3, search=x).rows for x in (False, True))
    assert [r[2:6] for r in joins] == [r[2:6] for r in search]


def test_many_deaths_at_once_leave_the_same_candidates(spark, monkeypatch):
    """A cascade that tells the neighbours of many dead candidates together leaves what one death at a time leaves, also where
    neighbours are alike and where the space is inherited."""
    from patmine.operators import kernel

    for seed in (3, 4, 5, 6):
        g = shipped(random_graph(spark, seed, n=40, m=60))
        parent, child = P("ABA", (0, 1), (1, 2)), P("ABAB", (0, 1), (1, 2), (0, 3))
        same = P("AAAB", (0, 1), (0, 2), (1, 2), (2, 3))
        left = []
        for many in (1, 1 << 30):
            monkeypatch.setattr(kernel, "MANY_DEATHS", many)
            for p in (parent, same):
                s = build_space(g, p, nlf=False)
                cascade(g, s, None, -1)
                left.append((many, s.live, s.killed))
            above = build_space(g, parent)
            cascade(g, above, None, -1)
            s = inherit_space(g, above, child)
            counters = Counters(g, s)
            cascade(g, s, initial_dead(s, counters, new_ends(parent, child)), -1, counters)
            left.append((many, s.live, s.killed))
        assert [x[1:] for x in left[:3]] == [x[1:] for x in left[3:]]


def test_waves_of_deaths_make_no_neighbour_sets(spark):
    """A large wave is counted down in arrays; the neighbours of its thousands of dead are never put into sets."""
    n = 600
    rows = [(i, "A", "-", n + i, "B") for i in range(n)] + [(n + i, "B", "-", i, "A") for i in range(n)]
    rows += [(n + i, "B", "-", 2 * n + i, "C") for i in range(n)] + [(2 * n + i, "C", "-", n + i, "B") for i in range(n)]
    rows += [(2 * n, "C", "-", 3 * n, "D"), (3 * n, "D", "-", 2 * n, "C")]
    g = ShippedGraph(rows)
    s = build_space(g, P("ABCD", (0, 1), (1, 2), (2, 3)), nlf=False)
    assert cascade(g, s, None, 0) and [len(x) for x in s.live] == [1, 1, 1, 1] and len(g.sets) < 100


def test_label_triples_from_arrays(spark):
    """The supports of single edges that a shipped graph tells are those of the table, directed or not, also without edges."""
    from patmine.operators.kernel import ship

    empty = LabeledGraph(spark.createDataFrame([], "vid long, label string"), spark.createDataFrame([], "a long, b long, elabel string"))
    for g in (random_graph(spark, 7, elabels="xy"), directed(spark, 5), empty):
        want = sorted((r["isup"], r["label_a"], r["elabel"], r["label_b"]) for r in frequent_edges(g).collect())
        assert sorted(ship(g).triples()) == want == sorted(ship(g).renumbered().triples())


def test_edges_without_a_vertex_are_not_shipped(spark):
    from patmine.operators.kernel import ship

    v = spark.createDataFrame([(1, "A"), (2, "B"), (9, "B")], "vid long, label string")
    g = LabeledGraph(v, spark.createDataFrame([(1, 2, "-"), (1, 5, "-"), (0, 9, "-")], "a long, b long, elabel string"))
    k = ship(g)
    assert len(k.dst) == 2 and k.near(1, ("-", "B")) == {2}


def test_one_graph_serves_all_searches_in_it(spark, monkeypatch):
    """A graph is shipped once while it is kept, and each search begins without the spaces of the one before."""
    made, ship = [], topk_module.ship
    monkeypatch.setattr(topk_module, "ship", lambda g: made.append(g) or ship(g))
    g = random_graph(spark, 9).prepare()
    first = [mine_topk(g, 8, max_edges=3, variant=v, batch=1, use_closed_form=False) for v in VARIANTS]
    r = baselines.compare_with_threshold(g, 5, 2)
    assert len(made) == 1 and r["top"].bar > 0
    g.release()
    again = [mine_topk(g, 8, max_edges=3, variant=v, batch=1, use_closed_form=False) for v in VARIANTS]
    assert len(made) == 4 and [x.rows for x in first] == [x.rows for x in again]
    assert [x.counters["killed"] for x in first] == [x.counters["killed"] for x in again] and first[0].counters["killed"] == 0


def test_overlap_support_of_many_small_graphs():
    """Thirty paths apart: the search must not try their combinations."""
    rows = []
    for c in range(30):
        for i in range(9):
            x, y = (100 * c + i, "ab"[i % 2]), (100 * c + i + 1, "ab"[(i + 1) % 2])
            rows += [(*x, "-", *y), (*y, "-", *x)]
    g = ShippedGraph(rows)
    assert overlap_support(g, P("ab", (0, 1))) == 30 * 5 and overlap_support(g, P("aba", (0, 1), (1, 2))) == 30 * 2


def test_backtracking_in_a_graph_too_large_to_ship(spark):
    """Beyond the limit the same rows come from joins, where there was an error."""
    from patmine.functions import udfs

    g = random_graph(spark, 12, n=18, m=60)
    wanted = {a: P(a * 3, (0, 1), (0, 2), (1, 2)) for a in "ABC"}
    rows = lambda **o: sorted(map(tuple, udfs.backtrack_batch(g, wanted, **o).collect()))
    assert rows() == rows(most=0) and any(r[2] for r in rows())


@pytest.mark.parametrize("tier", ["local", "join"])
def test_best_edges_of_equal_support_go_by_name(spark, tier):
    """A label that another one begins with: by labels (A, X) comes first, by name edge(A B,X)."""
    v = spark.createDataFrame([(0, "A"), (1, "X"), (2, "A B"), (3, "X")], "vid long, label string")
    e = spark.createDataFrame([(0, 1, "-"), (2, 3, "-")], "a long, b long, elabel string")
    assert mine_topk(LabeledGraph(v, e), 1, tier=tier).rows[0][2] == "edge(A B,X)"
