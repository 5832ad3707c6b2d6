"""The method on one pattern, inside one task, over a graph that was shipped whole.

Candidate lists, the cascade, and exact support with or without bounds; a Spark job runs it for a batch of patterns at a
time. Graphs beyond the shipping limit use the table forms in ``space`` and ``support`` instead; both give equal answers.
"""

from __future__ import annotations

import time
from collections import Counter, OrderedDict, deque
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import functions as F

from ..functions.pattern import AWAY, HERE, Pattern, flip, orbits
from ..sources.graph import LabeledGraph

#: Neighbours in sets that a worker keeps, and arcs that are looked at in one step.
MOST_KEPT, MOST_LOOKED_AT = 1_000_000, 4_000_000
#: Deaths of one pattern vertex from which on a cascade tells the neighbours of all of them at once.
MANY_DEATHS = 32
#: Pairs of a vertex and a kind that a graph keeps a table of, so that its neighbours are found without a search.
MOST_LOOKED_UP = 8_000_000


class ShippedGraph:
    """Neighbours of each vertex by kind, (edge label, neighbour label), in arrays: a few bytes an arc. What a search looks at
    becomes sets, of which the last ones are kept; whole lists are looked at in the arrays."""

    def __init__(self, arcs: Iterable[tuple[int, str, str, int, str]]):
        rows = [list(c) for c in zip(*arcs, strict=True)] or [[], [], [], [], []]
        vids, first = np.unique(np.array(rows[0], np.int64), return_index=True)
        labels, own = np.unique(np.array(rows[1], object)[first].astype(str) if len(vids) else np.array([], str), return_inverse=True)
        elabels, by = np.unique(np.array(rows[2], str), return_inverse=True)
        at = vids.searchsorted(np.array(rows[0], np.int64)), vids.searchsorted(np.array(rows[3], np.int64))
        self._fill(vids, labels.tolist(), own, elabels.tolist(), at[0], by, at[1])

    @classmethod
    def of(cls, vids: np.ndarray, labels: list[str], own: np.ndarray, elabels: list[str], src: np.ndarray, by: np.ndarray, dst: np.ndarray) -> ShippedGraph:
        """From ascending vertices with positions of their labels, and arcs as positions of vertices and edge labels."""
        g = cls.__new__(cls)
        g._fill(vids, labels, own, elabels, src, by, dst)
        return g

    def _fill(self, vids, labels, own, elabels, src, by, dst):
        n, self.n_kinds = max(1, len(vids)), max(1, len(elabels) * len(labels))
        key = src.astype(np.int64)
        key *= self.n_kinds
        key += by.astype(np.int32) * np.int32(len(labels))
        key += own[dst]
        key *= n
        key += dst
        key.sort()
        if len(key):
            key = key[np.concatenate([[True], key[1:] != key[:-1]])]
        self.vids, self.dst = vids, (key % n).astype(np.int32)
        key //= n
        self.starts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
        self.groups = key[self.starts]  # (vertex, kind), ascending
        self.ends = np.append(self.starts[1:], len(key))[: len(self.starts)]
        self.kinds = {(e, l): i * len(labels) + j for i, e in enumerate(elabels) for j, l in enumerate(labels)}
        self.by_label = {l: vids[own == j] for j, l in enumerate(labels)}
        self.labels, self.elabels, self.own = list(labels), list(elabels), own
        self.average_degree = len(key) / len(vids) if len(vids) else 0.0
        self.sets, self.size, self.table, self.plain = OrderedDict(), 0, None, bool(len(vids)) and vids[0] == 0 and vids[-1] == len(vids) - 1
        if len(self.groups) and n * self.n_kinds <= MOST_LOOKED_UP:
            self.table = np.full(n * self.n_kinds, -1, np.int32)
            self.table[self.groups] = np.arange(len(self.groups))

    def renumbered(self) -> ShippedGraph:
        """The same graph with vertices 0, 1, 2 ... in their order, for results without identifiers: they need no search."""
        self.vids, self.plain = np.arange(len(self.vids)), bool(len(self.vids))
        self.by_label = {l: np.flatnonzero(self.own == j) for j, l in enumerate(self.labels)}
        return self

    def at(self, vs):
        """The places of vertices of the graph."""
        return vs if self.plain else self.vids.searchsorted(vs)

    def near(self, v: int, kind: tuple[str, str]) -> frozenset[int]:
        """The neighbours of one kind."""
        found = self.sets.get((v, kind))
        if found is not None:
            return found
        lo = hi = 0
        if kind in self.kinds and len(self.groups):
            wanted = int(self.at(v)) * self.n_kinds + self.kinds[kind]
            at = int(self.groups.searchsorted(wanted)) if self.table is None else int(self.table[wanted])
            if 0 <= at < len(self.groups) and self.groups[at] == wanted:
                lo, hi = self.starts[at], self.ends[at]
        found = self.sets[v, kind] = frozenset(self.vids[self.dst[lo:hi]].tolist())
        self.size += len(found) + 8
        while self.size > MOST_KEPT and len(self.sets) > 1:
            self.size -= len(self.sets.popitem(last=False)[1]) + 8
        return found

    def spans(self, vs: np.ndarray, kind: tuple[str, str]) -> tuple[np.ndarray, np.ndarray]:
        """Where the neighbours of one kind begin and end, for each vertex; all of them are in the graph."""
        if kind not in self.kinds or not len(self.groups):
            return np.zeros(len(vs), np.int64), np.zeros(len(vs), np.int64)
        wanted = self.at(vs) * self.n_kinds + self.kinds[kind]
        at = np.minimum(self.groups.searchsorted(wanted), len(self.groups) - 1) if self.table is None else self.table[wanted]
        met = self.groups[at] == wanted  # at -1, the last group: not the wanted one unless it is there
        return np.where(met, self.starts[at], 0), np.where(met, self.ends[at], 0)

    def many(self, vs: np.ndarray, kind: tuple[str, str]) -> np.ndarray:
        """How many neighbours of one kind each vertex has."""
        lo, hi = self.spans(vs, kind)
        return hi - lo

    def mask(self, vs: Iterable[int]) -> np.ndarray:
        out = np.zeros(len(self.vids), bool)
        out[self.at(np.fromiter(vs, np.int64))] = True
        return out

    def met(self, vs: np.ndarray, kind: tuple[str, str], masks: list[np.ndarray]) -> list[np.ndarray]:
        """For each mask, how many neighbours of one kind each vertex has in it. Where a mask has all vertices of the kind's label,
        it is the number of neighbours, and no arc is looked at."""
        alike = self.at(self.by_label.get(kind[1], np.zeros(0, np.int64)))
        whole = [bool(mask[alike].all()) for mask in masks]
        rest = iter(self.count_met(vs, kind, [m for m, known in zip(masks, whole, strict=True) if not known]) if not all(whole) else ())
        return [self.many(vs, kind) if known else next(rest) for known in whole]

    def count_met(self, vs: np.ndarray, kind: tuple[str, str], masks: list[np.ndarray]) -> list[np.ndarray]:
        """As ``met``, arc by arc; a few million at a time."""
        lo, hi = self.spans(vs, kind)
        long, out = hi - lo, [np.zeros(len(vs), np.int64) for _ in masks]
        before = np.concatenate([[0], np.cumsum(long)])
        at = 0
        while at < len(vs):
            to = max(at + 1, int(before.searchsorted(before[at] + MOST_LOOKED_AT, "right")) - 1)
            own = self.dst[np.repeat(lo[at:to] - (before[at:to] - before[at]), long[at:to]) + np.arange(before[to] - before[at])]
            for mask, counts in zip(masks, out, strict=True):
                sums = np.concatenate([[0], np.cumsum(mask[own])])
                counts[at:to] = sums[before[at + 1 : to + 1] - before[at]] - sums[before[at:to] - before[at]]
            at = to
        return out

    def times_met(self, vs: np.ndarray, kind: tuple[str, str]) -> np.ndarray:
        """For each vertex of the graph, how many of the given ones have it as a neighbour of one kind."""
        lo, hi = self.spans(vs, kind)
        long, out = hi - lo, np.zeros(len(self.vids), np.int64)
        before = np.concatenate([[0], np.cumsum(long)])
        at = 0
        while at < len(vs):
            to = max(at + 1, int(before.searchsorted(before[at] + MOST_LOOKED_AT, "right")) - 1)
            own = self.dst[np.repeat(lo[at:to] - (before[at:to] - before[at]), long[at:to]) + np.arange(before[to] - before[at])]
            out += np.bincount(own, minlength=len(out))
            at = to
        return out

    def triples(self) -> list[tuple[int, str, str, str]]:
        """(isup, label_a, elabel, label_b) of every label triple that occurs: a triple's images on one side are the vertices that
        have a neighbour of the other side's kind. Directed edges are read from their tails."""
        n = len(self.labels)
        mine = np.bincount(self.own[self.groups // self.n_kinds] * self.n_kinds + self.groups % self.n_kinds, minlength=n * self.n_kinds).reshape(n, self.n_kinds)
        out = []
        for i, a in enumerate(self.labels):
            for (e, b), kind in self.kinds.items():
                if mine[i, kind] and not e.startswith(HERE) and (e.startswith(AWAY) or a <= b):
                    out.append((int(min(mine[i, kind], mine[self.labels.index(b), self.kinds[flip(e), a]])), a, e, b))
        return out

    def enough(self, vs: Iterable[int], need: dict[tuple[str, str], int]) -> np.ndarray:
        """The vertices that have so many neighbours of each kind."""
        vs = np.asarray(vs if isinstance(vs, np.ndarray) else list(vs), np.int64)
        for kind, c in need.items():
            vs = vs[self.many(vs, kind) >= c]
        return vs

    def options(self, ways: list[tuple[int, tuple[str, str]]], s: Space, w: int, used: set[int]) -> Iterator[int]:
        """Live candidates of w that each of some vertices has as a neighbour of a kind: open ones first, in order of number; the
        confirmed ones are only sorted where those are used up."""
        sets = sorted((self.near(v, kind) for v, kind in ways), key=len)
        found = sets[0].intersection(*sets[1:], s.live[w]) - used
        yield from sorted(found - s.confirmed[w])
        yield from sorted(found & s.confirmed[w])


def ship(g: LabeledGraph, between: list[str] | None = None, most: int | None = None) -> ShippedGraph:
    """The arcs of a graph in arrays, or those between vertices of some labels. Executors turn vertices and edge labels into their
    positions, so an edge takes ten bytes on its way here; the rows on the driver are vertices and edges of a graph whose size
    the caller has checked, or is checked here: ValueError above ``most`` arcs. No table of arcs is made. Of a graph of meetings, its rows are shipped."""
    if g.meetings is not None:
        from .meetings import ship_meetings

        return ship_meetings(g, between)
    spark, directed = g.edges.sparkSession, g.directed
    ends = (g.ends if between is None else g.ends.where(F.col("label").isin(between))).toArrow()
    vids, first = np.unique(ends.column(0).to_numpy(), return_index=True)
    names = ends.column(1).combine_chunks().dictionary_encode()
    labels, own = names.dictionary.to_pylist(), names.indices.to_numpy().astype(np.int32)[first]
    elabels = sorted(r["elabel"] for r in g.edges.select("elabel").distinct().collect())  # labels of edges, not edges
    sent = spark.sparkContext.broadcast((vids.tobytes(), elabels))

    def positions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, known = np.frombuffer(sent.value[0], np.int64), pa.array(sent.value[1], pa.string())
        for batch in batches if len(ids) else ():
            x, y = (batch.column(i).to_numpy() for i in (0, 1))
            a, b = (np.minimum(ids.searchsorted(v), len(ids) - 1).astype(np.int32) for v in (x, y))
            there = (ids[a] == x) & (ids[b] == y) & ((x != y) | directed)
            rows = [pa.array(a), pa.array(b), pc.index_in(batch.column(2), known).cast(pa.int16())]
            yield pa.RecordBatch.from_arrays(rows, names=["a", "b", "e"]).filter(pa.array(there))

    rows = g.edges.select("a", "b", "elabel").mapInArrow(positions, "a int, b int, e short")
    if most is not None and (arcs := 2 * rows.count()) > most:
        raise ValueError(f"{arcs} arcs aren't shipped whole")
    rows = rows.toArrow()
    a, b, e = (rows.column(i).to_numpy() for i in range(3))
    if directed:
        elabels, back = [AWAY + x for x in elabels] + [HERE + x for x in elabels], e + np.int16(len(elabels))
    else:
        back = e
    return ShippedGraph.of(vids, labels, own, elabels, np.concatenate([a, b]), np.concatenate([e, back]), np.concatenate([b, a]))


@dataclass
class Space:
    """Candidates of each pattern vertex: live ones, and those proven to be images."""

    pattern: Pattern
    live: list[set[int]]
    confirmed: list[set[int]]
    killed: int = 0
    touched: int = 0
    trace: list[tuple] = field(default_factory=list)
    until: float | None = None
    #: Whether witnesses are tried in order of number, so that seeds are counted alike on every graph; any order gives the support.
    ordered: bool = True
    #: Of some vertices, flags of the open candidates by their places in a graph, and what tells the place.
    open: dict[int, tuple] = field(default_factory=dict, repr=False)

    def confirm(self, u: int, v: int) -> None:
        self.confirmed[u].add(v)
        if u in self.open:
            flags, at = self.open[u]
            flags[at(v)] = False

    def ceiling(self) -> int:
        return min(map(len, self.live))

    def floor(self) -> int:
        return min(map(len, self.confirmed))


def build_space(g: ShippedGraph, p: Pattern, nlf: bool = True) -> Space:
    """Candidates by label; with ``nlf``, those with enough neighbours of each kind."""
    live = []
    for u in range(p.n):
        live.append(set(g.enough(g.by_label.get(p.vlabels[u], ()), p.demand(u) if nlf else {}).tolist()))
    return Space(p, live, [set() for _ in range(p.n)])


def inherit_space(g: ShippedGraph, parent: Space, child: Pattern, filtered: bool = True) -> Space:
    """The space of a pattern grown by one edge, from the live candidates of the one that it was grown from, whose vertices
    keep their numbers. Marks are open again; a new vertex gets its label's vertices with enough neighbours of each kind.
    Without a cascade to come, the other end is screened alike; with one it isn't, as what hangs on such candidates must
    hear of their death."""
    live = [set(x) for x in parent.live]
    if child.n > parent.pattern.n:
        live.append(set(g.enough(g.by_label.get(child.vlabels[-1], ()), {}).tolist()))
    for u in new_ends(parent.pattern, child):
        if filtered and u < parent.pattern.n:
            continue
        live[u] = set(g.enough(live[u], child.demand(u)).tolist())
    return Space(child, live, [set() for _ in range(child.n)])


def new_ends(parent: Pattern, child: Pattern) -> tuple[int, int]:
    """The ends of the edge that the child has and the parent hasn't."""
    ((i, j, _),) = set(child.edges) - set(parent.edges)
    return i, j


class Counters:
    """For each candidate that was looked at: how many live candidates of each pattern neighbour lie next to it, and, where
    neighbours are alike, which ones and how often. Made when a candidate is first looked at, then counted down: a death
    counts from the moment on at which the neighbours hear of it."""

    def __init__(self, g: ShippedGraph, s: Space):
        self.g, self.s, p = g, s, s.pattern
        self.counted = [set(x) for x in s.live]
        self.held: dict[tuple[int, int], tuple[dict[int, int], dict[int, Counter]]] = {}
        self.whole: dict[tuple[int, int], tuple[np.ndarray, np.ndarray | None, list[int]]] = {}
        self.kinds: list[list[tuple[tuple[str, str], list[int]]]] = []
        for u in range(p.n):
            kinds: dict[tuple[str, str], list[int]] = {}
            for w, e in p.near(u):
                kinds.setdefault((e, p.vlabels[w]), []).append(w)
            self.kinds.append(list(kinds.items()))

    def safe(self, u: int, v: int) -> bool:
        """Looks at a candidate: each pattern neighbour has a live candidate next to it, and those of one kind have enough
        different ones together."""
        counts, shared, good = {}, {}, True
        for kind, ws in self.kinds[u]:
            near = self.g.near(v, kind)
            self.s.touched += len(near) * len(ws)
            if len(ws) == 1:
                counts[ws[0]] = len(near & self.counted[ws[0]])
                good = good and counts[ws[0]] > 0
                continue
            together: Counter = Counter()
            for w in ws:
                found = near & self.counted[w]
                counts[w] = len(found)
                shared[w] = together
                together.update(found)
                good = good and counts[w] > 0
            good = good and len(together) >= len(ws)
        self.held[u, v] = counts, shared
        return good

    def unsafe(self, u: int) -> list[int]:
        """Looks at all live candidates of a vertex at once, as ``safe`` does at one."""
        vs = np.array(sorted(self.s.live[u]), np.int64)
        good, at = np.ones(len(vs), bool), self.g.at(vs)
        for kind, ws in self.kinds[u]:
            self.s.touched += int(self.g.many(vs, kind).sum()) * len(ws)
            masks = [self.g.mask(self.counted[w]) for w in ws]
            counts = self.g.met(vs, kind, masks if len(ws) == 1 else [*masks, np.logical_or.reduce(masks)])
            together = None
            if len(ws) > 1:
                good &= counts[-1] >= len(ws)
                together = np.zeros(len(self.g.vids), np.int32)
                together[at] = counts.pop()
            for w, found in zip(ws, counts, strict=True):
                good &= found > 0
                left = np.zeros(len(self.g.vids), np.int32)
                left[at] = found
                self.whole[u, w] = left, together, ws
        return vs[~good].tolist()

    def lose(self, u: int, v: int, w: int, x: int) -> bool:
        """Whether candidate v of u is still safe now that x has died as a candidate of the pattern neighbour w."""
        if (u, w) in self.whole:
            left, together, ws = self.whole[u, w]
            at = self.g.at(v)
            self.s.touched += 1
            left[at] -= 1
            if together is not None and not any(x in self.counted[o] for o in ws if o != w):
                together[at] -= 1
            return left[at] > 0 and (together is None or together[at] >= len(ws))
        if (u, v) not in self.held:
            return self.safe(u, v)
        self.s.touched += 1
        counts, shared = self.held[u, v]
        counts[w] -= 1
        if not counts[w]:
            return False
        together = shared.get(w)
        if together is None:
            return True
        together[x] -= 1
        if not together[x]:
            del together[x]
        return len(together) >= sum(other is together for other in shared.values())


    def lose_all(self, u: int, w: int, e: str, dead: np.ndarray) -> list[int]:
        """As ``lose`` for every candidate of w and all of these deaths of its pattern neighbour u, which sees it by an edge e and
        counts them no more: the live candidates that are no longer safe."""
        g, s = self.g, self.s
        if (w, u) not in self.whole:
            return self.unsafe(w)
        left, together, ws = self.whole[w, u]
        kind = e, s.pattern.vlabels[w]
        met = g.times_met(dead, kind)
        s.touched += int(met.sum())
        left -= met.astype(left.dtype)
        if together is not None:
            others = np.logical_or.reduce([g.mask(self.counted[o]) for o in ws if o != u])
            gone = dead[~others[g.at(dead)]]
            together -= g.times_met(gone, kind).astype(together.dtype)
        vs = np.fromiter(s.live[w], np.int64, len(s.live[w]))
        at = g.at(vs)
        bad = left[at] <= 0
        if together is not None:
            bad |= together[at] < len(ws)
        return vs[bad].tolist()


def initial_dead(s: Space, counters: Counters, ends: Iterable[int] | None = None) -> list[tuple[int, int]]:
    """Candidates that break a rule now: of the ends of a new edge, or of every vertex."""
    return [(u, v) for u in (range(s.pattern.n) if ends is None else ends) for v in counters.unsafe(u)]


def cascade(g: ShippedGraph, s: Space, dead: Iterable[tuple[int, int]] | None, bar: int, counters: Counters | None = None) -> bool:
    """Removes what can't be part of an embedding, and what that takes with it. ``dead`` None: every candidate that breaks
    a rule now. False as soon as some list is no longer than the bar."""
    counters = counters or Counters(g, s)
    queue, p = [deque() for _ in s.live], s.pattern

    def kill(u, v):
        s.live[u].discard(v)
        s.confirmed[u].discard(v)
        s.killed += 1
        queue[u].append(v)
        return len(s.live[u]) > bar

    for u, v in initial_dead(s, counters) if dead is None else dead:
        if v in s.live[u] and not kill(u, v):
            return False
    while any(queue):
        u = max(range(p.n), key=lambda u: len(queue[u]))
        if len(queue[u]) >= MANY_DEATHS:
            gone = np.fromiter(queue[u], np.int64, len(queue[u]))
            queue[u].clear()
            counters.counted[u].difference_update(gone.tolist())
            for w, e in p.near(u):
                for x in counters.lose_all(u, w, e, gone):
                    if not kill(w, x):
                        return False
            continue
        v = queue[u].popleft()
        counters.counted[u].discard(v)
        for w, e in p.near(u):
            for x in g.near(v, (e, p.vlabels[w])):
                if x in s.live[w] and not counters.lose(w, x, u, v) and not kill(w, x):
                    return False
    return s.ceiling() > bar


def find_witness(g: ShippedGraph, s: Space, u: int, v: int) -> list[int] | None:
    """An embedding that takes u to v; candidates not yet confirmed are tried first. A search that is still on when the
    space's time is up ends in TimeoutError."""
    p = s.pattern
    order, bound = [u], {u}
    while len(order) < p.n:
        rest = [w for w in range(p.n) if w not in bound and any(x in bound for x, _ in p.near(w))]
        w = min(rest, key=lambda w: (-sum(x in bound for x, _ in p.near(w)), len(s.live[w])))
        order.append(w)
        bound.add(w)
    f: dict[int, int] = {u: v}
    used = {v}

    def options(w):
        return g.options([(f[x], (flip(e), p.vlabels[w])) for x, e in p.near(w) if x in f], s, w, used)

    stack, turns = [options(order[1])] if p.n > 1 else [], 0
    while stack:
        turns += 1
        if s.until is not None and turns % 1024 == 1 and time.monotonic() > s.until:
            raise TimeoutError
        w = order[len(stack)]
        if w in f:
            used.discard(f.pop(w))
        x = next(stack[-1], None)
        if x is None:
            stack.pop()
            continue
        f[w] = x
        used.add(x)
        if len(f) == p.n:
            return [f[i] for i in range(p.n)]
        stack.append(options(order[len(stack) + 1]))
    return None


def support_basic(g: ShippedGraph, s: Space, bar: int) -> tuple[int, int]:
    """(max of support and bar, seeds): vertex after vertex, every candidate that no witness has confirmed is a seed."""
    best, seeds = None, 0
    for u in range(s.pattern.n):
        for v in sorted(s.live[u]):
            if v in s.confirmed[u]:
                continue
            seeds += 1
            found = find_witness(g, s, u, v)
            if found is None:
                s.live[u].discard(v)
            else:
                for w, x in enumerate(found):
                    s.confirm(w, x)
        size = len(s.confirmed[u])
        if size <= bar:
            return bar, seeds
        best = size if best is None else min(best, size)
    return max(best, bar), seeds


def choose_vertex(s: Space, fail_ratio: float, cut: float = 0.5) -> int:
    """Where searches mostly fail, the vertex with the shortest live list, so that failures lower the ceiling; where they
    mostly hit, the one with the fewest confirmed, so that hits raise the floor."""
    unfinished = [u for u in range(s.pattern.n) if len(s.confirmed[u]) < len(s.live[u])]
    by = (lambda u: (len(s.live[u]), len(s.confirmed[u]), u)) if fail_ratio > cut else (lambda u: (len(s.confirmed[u]), len(s.live[u]), u))
    return min(unfinished, key=by)


def support_bounded(g: ShippedGraph, s: Space, bar: int, fail_ratio_cut: float = 0.5, use_orbits: bool = True, keep_trace: bool = False, counters: Counters | None = None) -> tuple[int, int]:
    """(max of support and bar, seeds): witnesses raise the floor, failures lower the ceiling, until both meet or the
    ceiling is no higher than the bar. Symmetric vertices share their images. Every vertex's candidates are walked through
    once: one that has been confirmed or has died never needs a search again."""
    p = s.pattern
    home = {u: o for o in (orbits(p) if use_orbits else [[u] for u in range(p.n)]) for u in o}
    counters = counters or Counters(g, s)
    open_ = [iter(sorted(x)) for x in s.live]
    seeds = fails = 0
    while s.floor() < s.ceiling():
        u = choose_vertex(s, fails / seeds if seeds else 0.0, fail_ratio_cut)
        v = next(v for v in open_[u] if v in s.live[u] and v not in s.confirmed[u])
        seeds += 1
        found = find_witness(g, s, u, v)
        if found is None:
            fails += 1
            alive = cascade(g, s, [(w, v) for w in home[u]], bar, counters)
        else:
            alive = True
            for w, x in enumerate(found):
                for y in home[w]:
                    s.confirm(y, x)
        if keep_trace:
            s.trace.append((seeds, u, s.floor(), s.ceiling(), found is not None))
        if not alive or s.ceiling() <= bar:
            return bar, seeds
    return max(s.ceiling(), bar), seeds


def closed_form(g: ShippedGraph, p: Pattern) -> int | None:
    """Support without a search, or None. A star: a vertex is the centre of an embedding iff it has enough neighbours of
    each kind, and a leaf's image iff it lies next to such a vertex. A tree of different labels: the candidates that are
    left when each has a neighbour towards every side, since different labels never collide."""
    if p.m != p.n - 1:
        return None
    degree = [len(p.near(u)) for u in range(p.n)]
    if max(degree) == p.m:
        c = degree.index(p.m)
        need = p.demand(c)
        centres = g.enough(g.by_label.get(p.vlabels[c], ()), need)
        sizes, own = [len(centres)], g.mask(centres)
        for e, label in need:  # leaves that see a centre
            sizes.append(np.count_nonzero(g.met(g.enough(g.by_label.get(label, ()), {}), (flip(e), p.vlabels[c]), [own])[0]))
        return int(min(sizes))
    if len(set(p.vlabels)) < p.n:
        return None
    order, parent = [0], {0: None}
    for u in order:
        for w, _ in p.near(u):
            if w not in parent:
                parent[w] = u
                order.append(w)
    live = [g.enough(g.by_label.get(l, ()), {}) for l in p.vlabels]

    def keep_next_to(u: int, w: int) -> None:
        """Of u's candidates, those with a candidate of its neighbour w next to them."""
        kind = next((e, p.vlabels[w]) for x, e in p.near(u) if x == w)
        live[u] = live[u][g.met(live[u], kind, [g.mask(live[w])])[0] > 0]

    for u in reversed(order[1:]):
        keep_next_to(parent[u], u)
    for u in order[1:]:
        keep_next_to(u, parent[u])
    return min(map(len, live))


def overlap_support(g: ShippedGraph, p: Pattern) -> int:
    """The most embeddings that share no vertex: exact search over the conflicts of all embeddings, for toys. Groups of images without
    a conflict between them are searched apart, and an image with no or one conflict left is taken at once."""
    s = build_space(g, p)
    found = set()

    def go(f: list[int]) -> None:
        u = len(f)
        if u == p.n:
            found.add(frozenset(f))
            return
        for v in s.live[u]:
            if v not in f and all(v in g.near(f[w], (flip(e), p.vlabels[u])) for w, e in p.near(u) if w < u):
                go([*f, v])

    go([])
    images, holders = sorted(found, key=sorted), {}
    for i, x in enumerate(images):
        for v in x:
            holders.setdefault(v, set()).add(i)
    apart = {i: frozenset().union(*(holders[v] for v in x)) - {i} for i, x in enumerate(images)}

    def groups(rest: set[int]) -> Iterator[set[int]]:
        """The rest in parts without conflicts between them."""
        while rest:
            part, ways = set(), [next(iter(rest))]
            while ways:
                i = ways.pop()
                if i not in part:
                    part.add(i)
                    ways += (apart[i] & rest) - part
            rest = rest - part
            yield part

    def most(rest: set[int]) -> int:
        taken, ways = 0, deque(rest)
        rest = set(rest)
        while ways:
            i = ways.popleft()
            if i in rest and len(apart[i] & rest) <= 1:
                taken += 1
                met = apart[i] & rest
                rest -= {i} | met
                for x in met:
                    ways += apart[x] & rest
        parts = list(groups(rest))
        if len(parts) > 1:
            return taken + sum(map(most, parts))
        if not parts:
            return taken
        i = max(rest, key=lambda i: len(apart[i] & rest))
        return taken + max(1 + most(rest - apart[i] - {i}), most(rest - {i}))

    return most(set(range(len(images))))


class Spaces:
    """Live lists of the last patterns that a worker looked at, for those that are grown from them; at most ``most``
    candidates in all, beside those of the last pattern."""

    def __init__(self, most: int = 1_000_000):
        self.most, self.size, self.held = most, 0, OrderedDict()

    def keep(self, s: Space) -> None:
        key = s.pattern.vlabels, s.pattern.edges  # plain values: the class itself may have travelled anew
        self.size += sum(map(len, s.live)) - sum(map(len, self.held.pop(key, ())))
        self.held[key] = [frozenset(x) for x in s.live]
        while self.size > self.most and len(self.held) > 1:
            self.size -= sum(map(len, self.held.popitem(last=False)[1]))

    def get(self, p: Pattern) -> Space | None:
        key = p.vlabels, p.edges
        if key not in self.held:
            return None
        self.held.move_to_end(key)
        return Space(p, [set(x) for x in self.held[key]], [set() for _ in range(p.n)])


def evaluate(g: ShippedGraph, p: Pattern, bar: int, what: str, options: dict, parent: Pattern | None = None, spaces: Spaces | None = None) -> dict:
    """One pattern's ceiling (``what`` = 'bound') or support, with the counters of the run. With ``parent``, the space is
    inherited from the parent's and filtered from the new edge's ends on; a parent's space that isn't at hand is made anew."""
    variant, spaces = options["variant"], spaces if spaces is not None else Spaces()
    filtered = variant != "plain" and g.average_degree >= options["cascade_min_avg_degree"]
    s = spaces.get(p)
    if s is None:
        above = ends = None
        if parent is not None:
            above = spaces.get(parent)
            if above is None:
                above = build_space(g, parent)
                if filtered:
                    cascade(g, above, None, 0)
                spaces.keep(above)
            ends = new_ends(parent, p)
        s = build_space(g, p) if above is None else inherit_space(g, above, p, filtered)
        alive = s.ceiling() > bar
        if alive and filtered:
            counters = Counters(g, s)
            alive = cascade(g, s, initial_dead(s, counters, ends), bar, counters)
        if alive:  # lists that were left early aren't those of the fixpoint
            spaces.keep(s)
    alive = s.ceiling() > bar
    out = {"alive": alive, "ceiling": s.ceiling(), "support": bar, "seeds": 0, "closed": False, "partial": False, "killed": s.killed, "touched": s.touched}
    if what == "bound" or not alive:
        return out
    if options["use_closed_form"] and (known := closed_form(g, p)) is not None:
        return out | {"support": max(known, bar), "closed": True}
    s.ordered = options.get("ordered", True)
    s.until = time.monotonic() + options["pattern_s"] if options.get("pattern_s") is not None else None
    try:
        if variant == "full":
            value, seeds = support_bounded(g, s, bar, options["fail_ratio_cut"], options["use_orbits"])
        else:
            value, seeds = support_basic(g, s, bar)
    except TimeoutError:  # proven so far: at least the floor
        return out | {"ceiling": s.ceiling(), "support": max(bar, s.floor()), "partial": True}
    if value > bar:  # what is left is what children inherit
        spaces.keep(s)
    return out | {"support": value, "seeds": seeds, "killed": s.killed, "touched": s.touched}
