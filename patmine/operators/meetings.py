"""Graphs whose edges are meetings: two vertices are neighbours where each has a row of the same key and the rows' times lie no
further apart than the span. The rows are shipped in arrays and a vertex's neighbours are found when a search asks for them, so
a graph takes memory by its rows, however many pairs they make."""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import functions as F

from ..sources.graph import NO_LABEL, LabeledGraph, numbered
from .kernel import MOST_LOOKED_AT, ShippedGraph, Space

#: Flags of neighbours that are held at a time, and neighbours in lists that a worker keeps.
MOST_FLAGS, MOST_LISTED = 8_000_000, 1_000_000
#: Rows of a vertex that are looked at first where any witness will do.
GLANCE = 4


class MeetingGraph(ShippedGraph):
    """Answers as ``ShippedGraph`` does, from rows [vertices' places, keys, times], a list that is emptied so that no column is held
        longer than it is needed; the vertices ascend."""

    def __init__(self, vids: np.ndarray, labels: list[str], own: np.ndarray, rows: list[np.ndarray], span: int):
        times, rank = np.unique(rows.pop(), return_inverse=True)
        self.n_times = max(1, len(times))
        self.earliest, self.latest = times.searchsorted(times - span).astype(np.int32), times.searchsorted(times + span, "right").astype(np.int32)
        code = rank.astype(np.int64, copy=False)
        del rank
        code += rows.pop() * np.int64(self.n_times)
        order = np.argsort(code)
        code, vertex = code[order], rows.pop()[order]
        self.vids, self.labels, self.own, self.elabels = vids, list(labels), own.astype(np.int32), [NO_LABEL]
        self.kinds = {(NO_LABEL, l): j for j, l in enumerate(labels)}
        self.members = [np.flatnonzero(self.own == j).astype(np.int32) for j in range(len(labels))]
        place = np.zeros(len(vids), np.int32)
        for own_ones in self.members:
            place[own_ones] = np.arange(len(own_ones))
        self.place = place
        self.seen = []  # of each label, rows by key and time: (codes, places)
        for j in range(len(labels)):
            mine = np.flatnonzero(self.own[vertex] == j)
            self.seen.append((code[mine], place[vertex[mine]]))
        self.first = np.concatenate([[0], np.cumsum(np.bincount(vertex, minlength=len(vids)))])
        order = np.argsort(vertex, kind="stable")
        self.codes = code[order]
        self.degree, self.flag = None, np.zeros(len(vids), bool)
        self.lists, self.size = OrderedDict(), 0
        self.plain = bool(len(vids)) and vids[0] == 0 and vids[-1] == len(vids) - 1

    def counted(self, degree: np.ndarray) -> MeetingGraph:
        """The graph with the numbers of each vertex's neighbours by label; those without a neighbour are no vertices of it."""
        self.degree = degree
        self.there = degree.sum(1) > 0
        self.by_label = {l: self.vids[own[self.there[own]]] for l, own in zip(self.labels, self.members, strict=True)}
        self.average_degree = int(degree.sum(dtype=np.int64)) / max(1, int(self.there.sum()))
        return self

    def renumbered(self) -> MeetingGraph:
        self.vids, self.plain = np.arange(len(self.vids)), bool(len(self.vids))
        return self.counted(self.degree)

    def windows(self, codes: np.ndarray, j: int) -> tuple[np.ndarray, np.ndarray]:
        """Where the rows of one label that meet each row begin and end."""
        key = codes // self.n_times
        rank = codes - key * self.n_times
        key *= self.n_times
        known = self.seen[j][0]
        return known.searchsorted(key + self.earliest[rank]), known.searchsorted(key + self.latest[rank])

    def reach(self, v: int, j: int) -> np.ndarray:
        """The places in the graph of the neighbours of one label, ascending, of the vertex at a place."""
        found = self.lists.get((v, j))
        if found is not None:
            return found
        lo, hi = self.windows(self.codes[self.first[v] : self.first[v + 1]], j)
        long = hi - lo
        met = self.seen[j][1][np.repeat(lo - (np.cumsum(long) - long), long) + np.arange(long.sum())]
        if len(self.members[j]) < 16 * len(met):
            flags = np.zeros(len(self.members[j]), bool)
            flags[met] = True
            if self.own[v] == j:
                flags[self.place[v]] = False
            met = np.flatnonzero(flags)
        else:
            met = np.unique(met)
            if self.own[v] == j:
                met = met[met != self.place[v]]
        found = self.lists[v, j] = self.members[j][met]
        self.size += len(found) + 8
        while self.size > MOST_LISTED and len(self.lists) > 1:
            self.size -= len(self.lists.popitem(last=False)[1]) + 8
        return found

    def each(self, places: np.ndarray, j: int) -> Iterator[tuple[int, int, np.ndarray]]:
        """(from, to, flags): which vertices of a label are neighbours of each of some vertices, a few at a time; a row of flags
        is a multiple of eight long."""
        wide = -(-max(1, len(self.members[j])) // 8) * 8
        rows, looked = max(1, MOST_FLAGS // wide), self.first[places + 1] - self.first[places]
        at = 0
        while at < len(places):
            to = min(len(places), at + rows)
            some, many = places[at:to], looked[at:to]
            codes = self.codes[np.repeat(self.first[some] - (np.cumsum(many) - many), many) + np.arange(many.sum())]
            lo, hi = self.windows(codes, j)
            long, flags = hi - lo, np.zeros((to - at, wide), bool)
            base, flat, before = np.repeat(np.arange(to - at) * wide, many), flags.reshape(-1), np.concatenate([[0], np.cumsum(long)])
            i = 0
            while i < len(codes):
                k = max(i + 1, int(before.searchsorted(before[i] + MOST_LOOKED_AT, "right")) - 1)
                met = self.seen[j][1][np.repeat(lo[i:k] - (before[i:k] - before[i]), long[i:k]) + np.arange(before[k] - before[i])]
                flat[np.repeat(base[i:k], long[i:k]) + met] = True
                i = k
            mine = np.flatnonzero(self.own[some] == j)
            flags[mine, self.place[some[mine]]] = False
            yield at, to, flags
            at = to

    def degrees(self, places: np.ndarray) -> np.ndarray:
        """The numbers of neighbours by label of the vertices at some places."""
        out = np.zeros((len(places), len(self.labels)), np.int32)
        for j in range(len(self.labels)):
            for at, to, flags in self.each(places, j):
                out[at:to, j] = np.bitwise_count(flags.view(np.uint64)).sum(1)
        return out

    def near(self, v: int, kind: tuple[str, str]) -> frozenset[int]:
        return frozenset(self.vids[self.reach(int(self.at(v)), self.kinds[kind])].tolist()) if kind in self.kinds else frozenset()

    def many(self, vs: np.ndarray, kind: tuple[str, str]) -> np.ndarray:
        return self.degree[self.at(vs), self.kinds[kind]].astype(np.int64) if kind in self.kinds else np.zeros(len(vs), np.int64)

    def count_met(self, vs: np.ndarray, kind: tuple[str, str], masks: list[np.ndarray]) -> list[np.ndarray]:
        out = [np.zeros(len(vs), np.int64) for _ in masks]
        if kind in self.kinds:
            j = self.kinds[kind]
            own = [mask[self.members[j]] for mask in masks]
            for at, to, flags in self.each(self.at(vs), j):
                for mask, counts in zip(own, out, strict=True):
                    both = flags.copy()
                    both[:, : len(mask)] &= mask
                    counts[at:to] = np.bitwise_count(both.view(np.uint64)).sum(1)
        return out

    def times_met(self, vs: np.ndarray, kind: tuple[str, str]) -> np.ndarray:
        out = np.zeros(len(self.vids), np.int64)
        if kind in self.kinds:
            own = self.members[self.kinds[kind]]
            for _, _, flags in self.each(self.at(vs), self.kinds[kind]):
                out[own] += flags.sum(0)[: len(own)]
        return out

    def triples(self) -> list[tuple[int, str, str, str]]:
        images = np.array([(self.degree[own] > 0).sum(0) for own in self.members]).reshape(len(self.labels), len(self.labels))
        pairs = [(i, j) for i, a in enumerate(self.labels) for j, b in enumerate(self.labels) if a <= b and images[i, j]]
        return [(int(min(images[i, j], images[j, i])), self.labels[i], NO_LABEL, self.labels[j]) for i, j in pairs]

    def glance(self, v: int, j: int) -> np.ndarray:
        """The places of some neighbours of one label, and of the vertex itself: those that its first rows meet."""
        lo, hi = self.windows(self.codes[self.first[v] : min(self.first[v] + GLANCE, self.first[v + 1])], j)
        long = hi - lo
        return self.members[j][self.seen[j][1][np.repeat(lo - (np.cumsum(long) - long), long) + np.arange(long.sum())]]

    def options(self, ways: list[tuple[int, tuple[str, str]]], s: Space, w: int, used: set[int]) -> Iterator[int]:
        live, used, given = s.live[w], frozenset(used), set()
        if w not in s.open:
            s.open[w] = self.mask(live - s.confirmed[w]), self.at
        open_ = s.open[w][0]
        ways = [(int(self.at(v)), self.kinds[kind]) for v, kind in ways]
        if not s.ordered and len(ways) == 1:
            some = self.glance(*ways[0])
            first = some[open_[some]]
            if not len(first) and not open_.any():
                first = some
            for v in self.vids[first].tolist():
                if v in live and v not in used and v not in given:
                    given.add(v)
                    yield v
        lists = sorted((self.reach(*way) for way in ways), key=len)
        found = lists[0]
        for more in lists[1:]:
            self.flag[more] = True
            found = found[self.flag[found]]
            self.flag[more] = False
        unseen = open_[found]
        for part in (found[unseen], found[~unseen]):
            for v in self.vids[part].tolist():
                if v in live and v not in used and v not in given:
                    yield v


def ship_meetings(g: LabeledGraph, between: Iterable[str] | None = None) -> MeetingGraph:
    """The rows of a graph of meetings in arrays, or those of vertices of some labels. Executors turn vertices into their positions and
    count the neighbours of each; the driver sees a vertex's label and sixteen bytes a row, whose number the caller has checked."""
    spark = g.meetings.sparkSession
    rows = g.meetings.where("key is not null and at is not null and vid is not null")
    ends = (g.ends if between is None else g.ends.where(F.col("label").isin(list(between)))).toArrow()
    vids, first = np.unique(ends.column(0).to_numpy(), return_index=True)
    names = ends.column(1).combine_chunks().dictionary_encode()
    labels, own = sorted(names.dictionary.to_pylist()), names.dictionary.to_pylist()
    own = np.array([labels.index(l) for l in own], np.int32)[names.indices.to_numpy()][first] if len(vids) else np.zeros(0, np.int32)
    sent = spark.sparkContext.broadcast(vids.tobytes())

    def positions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = np.frombuffer(sent.value, np.int64)
        for batch in batches if len(ids) else ():
            x = batch.column(0).to_numpy()
            at = np.minimum(ids.searchsorted(x), len(ids) - 1).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(at), batch.column(1), batch.column(2)], names=["v", "k", "t"]).filter(pa.array(ids[at] == x))

    keys = numbered(rows.select("key").distinct(), "key").select("key", (F.col("n") - 1).cast("int").alias("k"))
    found = rows.join(keys, "key").select("vid", "k", F.col("at").alias("t")).mapInArrow(positions, "v int, k int, t long").toArrow()
    columns = []
    for name in ("v", "k", "t"):
        columns.append(found.column(name).to_numpy())
        found = found.drop_columns([name])
    graph = MeetingGraph(vids, labels, own, columns, g.span)
    shipped = spark.sparkContext.broadcast(cloudpickle.dumps(graph))
    parts = max(1, min(len(vids), 4 * spark.sparkContext.defaultParallelism))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        whole = cloudpickle.loads(shipped.value)
        for batch in batches:
            for i in batch.column(0).to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array([i], pa.int64()), pa.array([whole.degrees(np.arange(i, len(whole.vids), parts)).tobytes()])], names=["i", "d"])

    degree = np.zeros((len(vids), len(labels)), np.int32)
    for r in spark.range(parts, numPartitions=parts).mapInArrow(count, "i long, d binary").collect():  # four bytes a vertex and label
        degree[r["i"] :: parts] = np.frombuffer(r["d"], np.int32).reshape(-1, len(labels))
    shipped.destroy()
    return graph.counted(degree)
