"""Patterns and their codes: minimum depth-first codes, growth, symmetry, containment and readable names."""

from __future__ import annotations

import sys
import types
from collections import Counter
from dataclasses import dataclass, field
from itertools import permutations

NO_LABEL = "-"
#: Marks in front of a directed edge's label: it leaves, or enters, the vertex from which it is looked at.
AWAY, HERE = "\u2192", "\u2190"
#: Codes that a process remembers.
MOST_CODES = 200_000
Tuple5 = tuple[int, int, str, str, str]


def flip(elabel: str) -> str:
    """An edge's label as seen from its other end; only directed edges look different."""
    return HERE + elabel[1:] if elabel.startswith(AWAY) else AWAY + elabel[1:] if elabel.startswith(HERE) else elabel


def edge_between(i: int, j: int, elabel: str) -> tuple[int, int, str]:
    """The edge that i sees to j under a label, as (lesser, greater, label seen from the lesser)."""
    return (i, j, elabel) if i < j else (j, i, flip(elabel))


def triple(a: str, elabel: str, b: str) -> tuple[str, str, str]:
    """Labels of an edge, read from the end that gives the lesser reading."""
    return min((a, elabel, b), (b, flip(elabel), a))


@dataclass(frozen=True)
class Pattern:
    """Connected pattern: labels of vertices 0..n-1, and edges (i, j, edge label) with i < j. A directed edge's label begins
    with AWAY if it runs from i to j, and with HERE if it runs from j to i."""

    vlabels: tuple[str, ...]
    edges: tuple[tuple[int, int, str], ...]
    _near: dict = field(default=None, init=False, repr=False, compare=False, hash=False)

    @property
    def n(self) -> int:
        return len(self.vlabels)

    @property
    def m(self) -> int:
        return len(self.edges)

    def near(self, u: int) -> list[tuple[int, str]]:
        """(neighbour, edge label) of a vertex."""
        if self._near is None:
            table: dict[int, list] = {v: [] for v in range(self.n)}
            for i, j, e in self.edges:
                table[i].append((j, e))
                table[j].append((i, flip(e)))
            object.__setattr__(self, "_near", table)
        return self._near[u]

    def adjacent(self, u: int, v: int) -> bool:
        return any(w == v for w, _ in self.near(u))

    def demand(self, u: int) -> Counter:
        """How many neighbours of each (edge label, vertex label) a data vertex needs to take u."""
        return Counter((e, self.vlabels[v]) for v, e in self.near(u))

    def relabel(self, order: list[int]) -> Pattern:
        """The same pattern with vertex order[k] called k."""
        new = {v: k for k, v in enumerate(order)}
        return Pattern(tuple(self.vlabels[v] for v in order), tuple(sorted(edge_between(new[i], new[j], e) for i, j, e in self.edges)))

    def grown(self, i: int, j: int, elabel: str, label: str) -> Pattern:
        """The pattern with an edge more from i to j; j may be a new vertex, which then gets the label."""
        return Pattern((*self.vlabels, label) if j == self.n else self.vlabels, tuple(sorted((*self.edges, edge_between(i, j, elabel)))))


def single_edge(a: str, elabel: str, b: str) -> Pattern:
    a, elabel, b = triple(a, elabel, b)
    return Pattern((a, b), ((0, 1, elabel),))


def _rank(t: Tuple5) -> tuple:
    """Position of the next tuple among all that may follow a prefix: closing edges first, to the earliest vertex; then
    new vertices, from the deepest one; then labels."""
    i, j, *labels = t
    return (0, j, *labels) if j < i else (1, -i, *labels)


class _Walk:
    __slots__ = ("at", "number", "path", "used")

    def __init__(self, at, number, path, used):
        self.at, self.number, self.path, self.used = at, number, path, used

    def steps(self, p: Pattern, shortcut: bool):
        """(tuple, edge, new vertex or None) of every step that keeps to the rightmost path."""
        deep = self.path[-1]
        for v, e in p.near(deep):
            if v in self.number and frozenset((deep, v)) not in self.used and v in self.path[:-1]:
                yield (self.number[deep], self.number[v], p.vlabels[deep], e, p.vlabels[v]), (deep, v), None
        for u in reversed(self.path):
            fresh = [(v, e) for v, e in p.near(u) if v not in self.number]
            if shortcut and len(fresh) > 1 and len({(e, p.vlabels[v]) for v, e in fresh}) == 1 and all(len(p.near(v)) == 1 for v, _ in fresh):
                fresh = fresh[:1]  # leaves alike: any order gives the same code
            for v, e in fresh:
                yield (self.number[u], len(self.at), p.vlabels[u], e, p.vlabels[v]), (u, v), v
            if any(True for _ in fresh):
                return  # a deeper vertex with something left comes first

    def go(self, edge, new) -> _Walk:
        used = self.used | {frozenset(edge)}
        if new is None:
            return _Walk(self.at, self.number, self.path, used)
        at = self.path.index(edge[0])
        return _Walk([*self.at, new], self.number | {new: len(self.at)}, [*self.path[: at + 1], new], used)


def _starts(p: Pattern) -> list[_Walk]:
    found = [((p.vlabels[a], x, p.vlabels[b]), a, b) for i, j, e in p.edges for a, b, x in ((i, j, e), (j, i, flip(e)))]
    least = min(found)[0]
    return [_Walk([a, b], {a: 0, b: 1}, [a, b], frozenset([frozenset((a, b))])) for key, a, b in found if key == least]


def min_code(p: Pattern, leaf_shortcut: bool = True) -> tuple[Tuple5, ...]:
    """The least code of all walks over the pattern: equal for isomorphic patterns, different for others."""
    return _min_code(p, leaf_shortcut)[0]


def code_and_order(p: Pattern) -> tuple[tuple[Tuple5, ...], tuple[int, ...]]:
    """The least code, and the pattern's vertices in its order."""
    return _min_code(p, True)


def _known() -> dict:
    """Codes that this process has worked out; they stay behind when the functions here travel to a worker."""
    return sys.modules.setdefault("patmine_known_codes", types.ModuleType("patmine_known_codes")).__dict__.setdefault("codes", {})


def _min_code(p: Pattern, leaf_shortcut: bool) -> tuple[tuple[Tuple5, ...], tuple[int, ...]]:
    known, key = _known(), (p.vlabels, p.edges, leaf_shortcut)
    if key not in known:
        if len(known) >= MOST_CODES:
            known.clear()
        known[key] = _walked_code(p, leaf_shortcut)
    return known[key]


def _walked_code(p: Pattern, leaf_shortcut: bool) -> tuple[tuple[Tuple5, ...], tuple[int, ...]]:
    walks = _starts(p)
    w = walks[0]
    code = [(0, 1, p.vlabels[w.at[0]], next(e for v, e in p.near(w.at[0]) if v == w.at[1]), p.vlabels[w.at[1]])]
    while len(code) < p.m:
        best, after = None, []
        for w in walks:
            for t, edge, new in w.steps(p, leaf_shortcut):
                r = _rank(t)
                if best is None or r < best[0]:
                    best, after = (r, t), []
                if r == best[0]:
                    after.append(w.go(edge, new))
        code.append(best[1])
        walks = after
    return tuple(code), tuple(walks[0].at)


def canonical(p: Pattern) -> Pattern:
    """The pattern with its vertices in the order of its least code."""
    return from_code(min_code(p))


def from_code(code: tuple[Tuple5, ...]) -> Pattern:
    labels: dict[int, str] = {}
    for i, j, li, _, lj in code:
        labels[i], labels[j] = li, lj
    return Pattern(tuple(labels[k] for k in range(len(labels))), tuple(sorted(edge_between(i, j, e) for i, j, _, e, _ in code)))


def _safe(label: str) -> str:
    return label.replace("%", "%25").replace(",", "%2C").replace(";", "%3B")


def _plain(label: str) -> str:
    return label.replace("%3B", ";").replace("%2C", ",").replace("%25", "%")


def code_text(code: tuple[Tuple5, ...]) -> str:
    return ";".join(f"{i},{j},{_safe(a)},{_safe(e)},{_safe(b)}" for i, j, a, e, b in code)


def parse_code(text: str) -> tuple[Tuple5, ...]:
    out = []
    for part in text.split(";"):
        i, j, a, e, b = part.split(",")
        out.append((int(i), int(j), _plain(a), _plain(e), _plain(b)))
    return tuple(out)


def is_canonical(code: tuple[Tuple5, ...], leaf_shortcut: bool = True) -> bool:
    return min_code(from_code(code), leaf_shortcut) == tuple(code)


def rightmost_path(code: tuple[Tuple5, ...]) -> list[int]:
    """Vertices from the last discovered one back to the first, along discovering edges."""
    back = {j: i for i, j, *_ in code if i < j}
    path = [max(max(i, j) for i, j, *_ in code)]
    while path[-1] in back:
        path.append(back[path[-1]])
    return path


def _kinds(alphabet: set[tuple[str, str, str]]) -> dict[str, set[tuple[str, str]]]:
    """By vertex label, the (edge label, neighbour's label) that the alphabet allows."""
    kinds: dict[str, set[tuple[str, str]]] = {}
    for a, e, b in alphabet:
        kinds.setdefault(a, set()).add((e, b))
        kinds.setdefault(b, set()).add((flip(e), a))
    return kinds


def grow(code: tuple[Tuple5, ...], alphabet: set[tuple[str, str, str]], leaf_shortcut: bool = True, all_vertices: bool = False) -> list[tuple[Tuple5, ...]]:
    """Canonical codes with one tuple more, made of alphabet edges (lesser label, edge label, other label): closing edges
    from the last vertex, new vertices from the rightmost path (or from every vertex, which finds the same patterns)."""
    p = from_code(code)
    path = rightmost_path(code)
    kinds = _kinds(alphabet)
    found = []
    last = path[0]
    for v in path[1:]:
        if not p.adjacent(last, v):
            found += [(*code, (last, v, p.vlabels[last], e, p.vlabels[v])) for e, b in kinds.get(p.vlabels[last], ()) if b == p.vlabels[v]]
    for u in range(p.n) if all_vertices else path:
        found += [(*code, (u, p.n, p.vlabels[u], e, b)) for e, b in kinds.get(p.vlabels[u], ())]
    return [c for c in found if is_canonical(c, leaf_shortcut)]


def one_edge_more(p: Pattern, alphabet: set[tuple[str, str, str]]) -> dict[tuple[Tuple5, ...], Pattern]:
    """Every pattern with one alphabet edge more, wherever it is, by its least code: growth from a core. Vertices keep
    their numbers, and a new one comes last."""
    kinds, out = _kinds(alphabet), {}
    for u in range(p.n):
        for e, b in sorted(kinds.get(p.vlabels[u], ())):
            for child in [p.grown(u, p.n, e, b), *(p.grown(u, v, e, b) for v in range(p.n) if v != u and p.vlabels[v] == b and not p.adjacent(u, v))]:
                out.setdefault(min_code(child), child)
    return out


def embeddings(small: Pattern, large: Pattern, fixed: dict[int, int] | None = None, first: bool = False) -> list[dict[int, int]]:
    """Injective maps of small into large that keep labels and edges."""
    have = {(i, j): e for i, j, e in large.edges} | {(j, i): flip(e) for i, j, e in large.edges}
    out: list[dict[int, int]] = []
    order = list(fixed or {}) + [u for u in _min_code(small, True)[1] if u not in (fixed or {})]

    def go(k, f):
        if k == len(order):
            out.append(dict(f))
            return first
        u = order[k]
        for v in [fixed[u]] if fixed and u in fixed else range(large.n):
            if v in f.values() or large.vlabels[v] != small.vlabels[u]:
                continue
            if all(have.get((v, f[w])) == e for w, e in small.near(u) if w in f):
                f[u] = v
                if go(k + 1, f):
                    return True
                del f[u]
        return False

    go(0, {})
    return out


def contains(large: Pattern, small: Pattern) -> bool:
    return bool(embeddings(small, large, first=True))


def orbits(p: Pattern) -> list[list[int]]:
    """Vertices that some symmetry of the pattern takes to each other; refined colours first, then search."""
    colour = {u: (p.vlabels[u],) for u in range(p.n)}
    for _ in range(p.n):
        names = {c: i for i, c in enumerate(sorted({(colour[u], tuple(sorted((e, colour[v]) for v, e in p.near(u)))) for u in colour}))}
        colour = {u: (names[colour[u], tuple(sorted((e, colour[v]) for v, e in p.near(u)))],) for u in colour}
        if len(names) == p.n:
            break
    out: list[list[int]] = []
    for u in range(p.n):
        home = next((o for o in out if colour[o[0]] == colour[u] and embeddings(p, p, {o[0]: u}, first=True)), None)
        if home is None:
            out.append([u])
        else:
            home.append(u)
    return out


def pattern_name(p: Pattern) -> str:
    """Readable name of up to three edges without edge labels, or two directed ones; ``g<edges>:`` and the least code otherwise."""
    if all(e in (AWAY + NO_LABEL, HERE + NO_LABEL) for *_, e in p.edges) and p.m < 3:
        return _directed_name(p)
    labelled = any(e != NO_LABEL for *_, e in p.edges)
    if labelled or p.m > 3:
        return f"g{p.m}:{code_text(min_code(p))}"
    degree = Counter(u for i, j, _ in p.edges for u in (i, j))
    l = p.vlabels  # noqa: E741
    if p.m == 1:
        return f"edge({','.join(sorted(l))})"
    if p.m == 2:
        centre = next(u for u in degree if degree[u] == 2)
        x, y = sorted(l[v] for v, _ in p.near(centre))
        return f"wedge({x},{l[centre]},{y})"
    if p.n == 3:
        return f"tri({','.join(sorted(l))})"
    if max(degree.values()) == 3:
        centre = next(u for u in degree if degree[u] == 3)
        return f"star({l[centre]}:{','.join(sorted(l[v] for v, _ in p.near(centre)))})"
    walk = [next(u for u in degree if degree[u] == 1)]
    while len(walk) < 4:
        walk.append(next(v for v, _ in p.near(walk[-1]) if v not in walk))
    names = tuple(l[u] for u in walk)
    return f"path({','.join(min(names, names[::-1]))})"


def _directed_name(p: Pattern) -> str:
    """arc(tail,head), chain(first,second,third), fork(tail:heads) or meet(head:tails)."""
    arcs = [(i, j) if e.startswith(AWAY) else (j, i) for i, j, e in p.edges]
    l = p.vlabels  # noqa: E741
    if p.m == 1:
        return f"arc({l[arcs[0][0]]},{l[arcs[0][1]]})"
    (a, b), (c, d) = arcs
    if a == c or b == d:
        centre, ends = (a, (b, d)) if a == c else (b, (a, c))
        return f"{'fork' if a == c else 'meet'}({l[centre]}:{','.join(sorted(l[v] for v in ends))})"
    x, y, z = (a, b, d) if b == c else (c, d, b)
    return f"chain({l[x]},{l[y]},{l[z]})"


def brute_min_code(p: Pattern) -> Pattern:
    """Least relabelling over all vertex orders, for tests."""
    return min((p.relabel(list(o)) for o in permutations(range(p.n))), key=lambda q: (q.vlabels, q.edges))
