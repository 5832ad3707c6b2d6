import itertools

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from patmine.functions.pattern import (
    Pattern,
    brute_min_code,
    code_text,
    contains,
    embeddings,
    from_code,
    grow,
    is_canonical,
    min_code,
    one_edge_more,
    orbits,
    parse_code,
    pattern_name,
    single_edge,
)


def connected(n, pairs):
    seen = {0}
    for _ in range(n):
        for a, b in pairs:
            if a in seen or b in seen:
                seen |= {a, b}
    return len(seen) == n


def patterns(most, labels="AB"):
    for n in range(2, most + 1):
        pairs = list(itertools.combinations(range(n), 2))
        for mask in range(1, 1 << len(pairs)):
            es = [p for i, p in enumerate(pairs) if mask >> i & 1]
            if connected(n, es):
                for ls in itertools.product(labels, repeat=n):
                    yield Pattern(ls, tuple((a, b, "-") for a, b in es))


def test_codes_name_patterns_up_to_isomorphism():
    codes = {}
    for p in patterns(4):
        code = min_code(p)
        assert code == min_code(p, leaf_shortcut=False) and is_canonical(code)
        assert codes.setdefault(brute_min_code(p), code) == code
    assert len(set(codes.values())) == len(codes)


def test_growth_reaches_every_pattern_once():
    alphabet = {("A", "-", "A"), ("A", "-", "B"), ("B", "-", "B")}
    want = {min_code(p) for p in patterns(4)}
    for every in (False, True):
        level = {min_code(single_edge(*e)) for e in alphabet}
        found = set(level)
        while level:
            grown = [c for code in level for c in grow(code, alphabet, all_vertices=every) if from_code(c).n <= 4]
            level = set(grown) - found
            found |= level
        assert found == want
    from_core = {c for p in map(from_code, want) for c in one_edge_more(p, alphabet) if from_code(c).n <= 4}
    assert from_core | {min_code(single_edge(*e)) for e in alphabet} == want


@settings(max_examples=60, deadline=None)
@given(st.integers(2, 5), st.data())
def test_relabelling_changes_nothing(n, data):
    pairs = list(itertools.combinations(range(n), 2))
    es = data.draw(st.lists(st.sampled_from(pairs), unique=True, min_size=n - 1).filter(lambda x: connected(n, x)))
    p = Pattern(tuple(data.draw(st.sampled_from("AB")) for _ in range(n)), tuple((a, b, data.draw(st.sampled_from("xy"))) for a, b in sorted(es)))
    q = p.relabel(data.draw(st.permutations(range(n))))
    assert min_code(p) == min_code(q) and pattern_name(p) == pattern_name(q)
    assert parse_code(code_text(min_code(p))) == min_code(p) and contains(p, q)
    own = {u: frozenset(f[u] for f in embeddings(p, p)) for u in range(n)}
    assert sorted(map(sorted, {frozenset(x) for x in own.values()})) == sorted(map(sorted, orbits(p)))


def test_edge_labels_split_orbits_and_leaves_share_them():
    assert orbits(Pattern(("A", "B", "A"), ((0, 1, "x"), (1, 2, "y")))) == [[0], [1], [2]]
    star = Pattern(("C",) + ("L",) * 8, tuple((0, i, "-") for i in range(1, 9)))
    assert sorted(map(len, orbits(star))) == [1, 8] and min_code(star)[0][:2] == (0, 1)


@pytest.mark.parametrize(("p", "name"), [
    (single_edge("B", "-", "A"), "edge(A,B)"),
    (Pattern(("B", "A", "C"), ((0, 1, "-"), (1, 2, "-"))), "wedge(B,A,C)"),
    (Pattern(("C", "B", "A"), ((0, 1, "-"), (0, 2, "-"), (1, 2, "-"))), "tri(A,B,C)"),
    (Pattern(("M", "C", "A", "B"), ((0, 1, "-"), (0, 2, "-"), (0, 3, "-"))), "star(M:A,B,C)"),
    (Pattern(("D", "A", "B", "C"), ((0, 1, "-"), (1, 2, "-"), (2, 3, "-"))), "path(C,B,A,D)"),
])
def test_names(p, name):
    assert pattern_name(p) == name


def test_labels_with_separators():
    code = min_code(Pattern(("a,b", "c;d", "e%"), ((0, 1, "x,y"), (1, 2, "-"))))
    assert parse_code(code_text(code)) == code
