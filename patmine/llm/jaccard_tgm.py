"""Jaccard self-join on word shingles by token groups, exact up to 63-bit hashes of shingles and 128-bit keys of sets.

Equal sets are one node. Nodes are partitioned into groups of at most ``GROUP`` similar ones, each with the union of its
tokens: a query set whose overlap with a group's union is too small for the threshold can be similar to no member, and the
group stays closed; only other groups are opened and their members compared. What is looked for are components, so a
member that is already connected with the query needs no comparison.

1. Nodes with the same least token form groups; inside a group, members are linked exactly. Large families of near copies
   are linked in rounds, one node of each component going on.
2. For links across groups, tokens are ordered with frequent ones last, and a query meets a group if any token of its
   prefix is in the prefix of a member and both have enough tokens left from there on; no pair at the threshold escapes
   this. Components that are already one are passed over, so a family of thousands of copies costs one row a group and
   token, not one a pair.
3. For each meeting the query's overlap with the group's token union is bounded on folded bitmaps, one row a group in a
   token-group matrix. Only where the bound allows a link are the token sets fetched, bounded once more by the exact
   union, and compared.

Texts are read three times: once for every set's key, prefix and bitmap, from which all candidates are found, and once
each for the sets of families and of opened groups. Everything else is narrow rows, in few files.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import Shipped, discard, hold, materialise, small_batches
from .shingles import Shingler, fold_to, folded, keys_of, mix, most_common, prefix_lengths, signatures

PERCENT = 80
GROUP = 128
#: Queries that meet one copy of a group at a time.
QUERIES = 1024
#: Where a component has more members than this, its leader asks first; that saves work in large families and decides nothing.
LARGE = 32 * GROUP
#: Edges of which one task finds the components, in a few dozen bytes each; more of them are joined in rounds.
MOST_IN_TASK = 1_000_000
#: Bits for each wanted row in the bitmap that says whose sets are sent, and the most bits it may have.
BITS_EACH, MOST_BITS = 16, 27
#: One document in SAMPLE shows which tokens are frequent; it decides the order of tokens only, never a result.
SAMPLE, SAMPLE_COUNT, MOST_HEAVY = 16, 8, 500_000
PORTION = 100_000


def _texts(column) -> Iterator[bytes | None]:
    return (t.as_buffer().to_pybytes() if t.is_valid else None for t in column)


def _portions(columns: list, names: list[str]) -> Iterator[pa.RecordBatch]:
    for at in range(0, len(columns[0]), PORTION):
        yield pa.RecordBatch.from_arrays([pa.array(c[at : at + PORTION]) for c in columns], names=names)


def heavy_tokens(docs: DataFrame) -> np.ndarray:
    """Frequent tokens, at most MOST_HEAVY, counted in a sample of whole documents."""
    some = docs.where(F.pmod(F.xxhash64("__id", F.length("__text")), F.lit(SAMPLE)) == 0).select("__text")

    def emit(batches):
        tool = Shingler()
        for batch in batches:
            for _, tokens, _ in tool.sets(_texts(batch.column(0))):
                yield from _portions([tokens.view(np.int64)], ["t"])

    counts = some.mapInArrow(emit, "t long").groupBy("t").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= SAMPLE_COUNT)
    return counts.orderBy(F.desc("n"), "t").limit(MOST_HEAVY).select("t").toArrow().column("t").to_numpy().view(np.uint64)


def describe(docs: DataFrame, heavy: Shipped) -> DataFrame:
    """(__id, n, k1, k2, m, bits, p) for every row: size of the set, its key in two numbers, its least token whether frequent
    or not (which near copies mostly share), its signature, and its prefix of tokens in the common order. Columns after the
    text, of longs, are carried along."""
    more, percent = docs.columns[2:], PERCENT

    def emit(batches):
        tool = Shingler(heavy.value)
        for batch in batches:
            ids = batch.column(0)
            for first, tokens, counts in tool.sets(_texts(batch.column(1))):
                keys, take, starts = keys_of(tokens, counts), prefix_lengths(counts, percent), np.cumsum(counts) - counts
                lead = np.zeros(len(counts), np.uint64)
                full = np.flatnonzero(counts)
                if len(full):
                    lead[full] = np.minimum.reduceat(tokens & np.uint64((1 << 63) - 1), starts[full])
                upto = np.cumsum(take)
                prefix = tokens[np.arange(upto[-1]) + np.repeat(starts - (upto - take), take)] if len(take) else tokens
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], upto]), pa.int32()), pa.array(prefix.view(np.int64)))
                numbers = [counts.astype(np.int32), keys[:, 0].view(np.int64), keys[:, 1].view(np.int64), lead.view(np.int64)]
                yield pa.RecordBatch.from_arrays([ids.slice(first, len(counts)), *[pa.array(np.ascontiguousarray(c)) for c in numbers], pa.array(signatures(tokens, counts), pa.binary()), lists, *[c.slice(first, len(counts)) for c in batch.columns[2:]]], names=["__id", "n", "k1", "k2", "m", "bits", "p", *more])

    return docs.mapInArrow(emit, ", ".join(["__id long, n int, k1 long, k2 long, m long, bits binary, p array<bigint>", *[f"{c} long" for c in more]]))


def _row_numbers(k1: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """One number for a set and the row that stands for it."""
    return mix(k1.view(np.uint64) ^ mix(ids.astype(np.int64).view(np.uint64)))


class Bitmap:
    """Places of numbers, folded to a power of two of bits."""

    def __init__(self, bits: int, slots: np.ndarray):
        self.bits, self.slots = bits, slots

    def holds(self, numbers: np.ndarray) -> np.ndarray:
        spot = folded(numbers, self.bits)
        return (self.slots[spot >> 6] >> (spot & 63).astype(np.uint64) & np.uint64(1)).astype(bool)


def bitmap(wanted: DataFrame) -> Shipped:
    """A bitmap of the rows (k1, rep): BITS_EACH bits a row, 2 ** MOST_BITS at most, added up map-side."""
    bits = min(MOST_BITS, max(10, (BITS_EACH * wanted.count()).bit_length()))

    def fold(batches):
        slots = np.zeros(1 << (bits - 6), np.uint64)
        for batch in batches:
            reps = batch.column(1).fill_null(0).to_numpy(zero_copy_only=False)
            spot = folded(_row_numbers(batch.column(0).to_numpy(zero_copy_only=False), reps), bits)
            np.bitwise_or.at(slots, spot >> 6, np.uint64(1) << (spot & 63).astype(np.uint64))
        full = np.flatnonzero(slots)
        yield from _portions([full.astype(np.int64), slots[full].view(np.int64)], ["slot", "bits"])

    rows = wanted.select("k1", "rep").mapInArrow(fold, "slot long, bits long").groupBy("slot").agg(F.bit_or("bits").alias("bits")).toArrow()
    slots = np.zeros(1 << (bits - 6), np.uint64)
    slots[rows.column("slot").to_numpy()] = rows.column("bits").to_numpy().view(np.uint64)
    return Shipped(wanted.sparkSession, Bitmap(bits, slots))


def fetch_sets(docs: DataFrame, heavy: Shipped, nodes: DataFrame) -> DataFrame:
    """(nid, s): the tokens of the nodes (nid, k1, k2, rep), 8 bytes each, from the rows that stand for them."""
    wanted = bitmap(nodes)

    def emit(batches):
        tool, there = Shingler(heavy.value), wanted.value
        for batch in batches:
            ids = batch.column(0).fill_null(0).to_numpy(zero_copy_only=False)
            for first, tokens, counts in tool.sets(_texts(batch.column(1))):
                keys = keys_of(tokens, counts)
                hit = np.flatnonzero(there.holds(_row_numbers(np.ascontiguousarray(keys[:, 0]).view(np.int64), ids[first : first + len(counts)])) & (counts > 0))
                ends = np.cumsum(counts)
                if len(hit):
                    own = keys[hit].view(np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(own[:, 0])), pa.array(np.ascontiguousarray(own[:, 1])), pa.array([tokens[ends[i] - counts[i] : ends[i]].tobytes() for i in hit], pa.binary())], names=["k1", "k2", "s"])

    found = docs.mapInArrow(emit, "k1 long, k2 long, s binary").dropDuplicates(["k1", "k2"])
    return found.join(nodes.select("nid", "k1", "k2"), ["k1", "k2"]).select("nid", "s")


def similar(a: np.ndarray, b: np.ndarray, percent: int = PERCENT) -> bool:
    if 100 * min(len(a), len(b)) < percent * max(len(a), len(b)):
        return False
    common = len(a) + len(b) - len(np.union1d(a, b))
    return 100 * common >= percent * (len(a) + len(b) - common)


def _link_group(keys: list[int], sets: list[np.ndarray]) -> list[int]:
    """Root of each member; exact, but pairs that are already connected aren't compared."""
    root = list(range(len(keys)))

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    order = sorted(range(len(keys)), key=lambda i: (len(sets[i]), keys[i]))
    for x, i in enumerate(order):
        for j in order[x + 1 :]:
            if PERCENT * len(sets[j]) > 100 * len(sets[i]):
                break
            a, b = find(i), find(j)
            if a != b and similar(sets[i], sets[j]):
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(keys))]


def link_inside(members: DataFrame, sets: DataFrame) -> DataFrame:
    """(m, nid, r): each member of the groups with its component's root. members: (m, part, nid)."""

    def run(table: pa.Table) -> pa.Table:
        nodes = table.column("nid").to_pylist()
        found = _link_group(nodes, [np.frombuffer(s, np.uint64) for s in table.column("s").to_pylist()])
        return pa.table({"m": table.column("m"), "nid": pa.array(nodes, pa.int64()), "r": pa.array([nodes[i] for i in found], pa.int64())})

    return members.join(sets, "nid").select("m", "part", "nid", "s").groupBy("m", "part").applyInArrow(run, "m long, nid long, r long")


def _parted(members: DataFrame) -> DataFrame:
    """Members of families of two or more, dealt into groups of about GROUP."""
    sizes = members.groupBy("m").agg(F.count(F.lit(1)).alias("c")).where("c > 1")
    parts = F.ceil(F.col("c") / F.lit(GROUP))
    return members.join(sizes, "m").select("m", "nid", "c", F.pmod(F.xxhash64("nid", F.lit(7)), parts).cast("int").alias("part"))


def _least_reached(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nodes of the edges, and for each the least one of its component. Roots take the least root that an edge leads to, and
    all nodes then their root's."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y, root = at[: len(a)], at[len(a) :], np.arange(len(nodes))
    while True:
        p, q = root[x], root[y]
        apart = p != q
        if not apart.any():
            return nodes, nodes[root]
        x, y, p, q = x[apart], y[apart], p[apart], q[apart]
        np.minimum.at(root, np.maximum(p, q), np.minimum(p, q))
        while not np.array_equal(root, above := root[root]):
            root = above


def _unite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    ends = [[np.zeros(0, np.int64)], [np.zeros(0, np.int64)]]
    for batch in batches:
        for i in (0, 1):
            ends[i].append(batch.column(i).to_numpy())
    yield from _portions(list(_least_reached(*map(np.concatenate, ends))), ["nid", "comp"])


def components(edges: DataFrame) -> DataFrame:
    """(nid, comp) for every node of the edges (a, b): comp is the component's least number. A task takes all edges where they
    are few. Otherwise labels go to neighbours and then jump to their own labels, so long chains take few rounds."""
    if edges.where("a <> b").count() <= MOST_IN_TASK:
        return materialise(edges.where("a <> b").select("a", "b").coalesce(1).mapInArrow(_unite, "nid long, comp long"), "labels", True)
    both = hold(edges.where("a <> b").select("a", "b").union(edges.where("a <> b").select("b", "a")).distinct())
    labels = materialise(both.groupBy("a").agg(F.min("b").alias("x")).select(F.col("a").alias("nid"), F.least("a", "x").alias("comp")), "labels", True)
    held = [both, labels]
    while True:
        near = both.join(labels, F.col("b") == F.col("nid")).groupBy("a").agg(F.min("comp").alias("x"))
        lower = labels.join(near, F.col("nid") == F.col("a")).select("nid", F.col("comp").alias("old"), F.least("comp", "x").alias("comp"))
        jump = labels.select(F.col("nid").alias("j"), F.col("comp").alias("far"))
        after = materialise(lower.join(jump, F.col("comp") == F.col("j"), "left").select("nid", "old", F.least("comp", F.coalesce("far", "comp")).alias("comp")), "labels", True)
        labels, changed = after.select("nid", "comp"), after.where("old <> comp").count()
        held.append(after)
        if not changed:
            discard(*held[:-1])
            labels.scratch_uri = after.scratch_uri
            return labels


def family_edges(nodes: DataFrame, docs: DataFrame, heavy: Shipped) -> tuple[DataFrame, DataFrame]:
    """Links inside families of nodes with the same least token, in rounds: edges (a, b), and the token sets (nid, s) of
    all nodes in such families."""
    members = materialise(_parted(nodes.select("m", "nid")), "members", True)
    sets = materialise(fetch_sets(docs, heavy, members.select("nid").join(nodes.select("nid", "k1", "k2", "rep"), "nid")), "member-sets")
    rounds, last = [], members.count()
    while last:
        linked = hold(link_inside(members, sets))
        rounds.append(linked.select(F.col("nid").alias("a"), F.col("r").alias("b")))
        again = members.where(F.col("c") > GROUP).select("m").distinct()
        after = materialise(_parted(linked.join(again, "m", "left_semi").select("m", F.col("r").alias("nid")).distinct()), "members", True)
        members, count = after, after.count()
        if 2 * count > last:  # what is left in these families is not alike
            break
        last = count
    out = rounds[0] if rounds else docs.sparkSession.createDataFrame([], "a long, b long")
    for more in rounds[1:]:
        out = out.union(more)
    return out, sets


def shared_prefixes(nodes: DataFrame) -> DataFrame:
    """(t, nid, rest) of prefix tokens that two nodes or more have: ``rest`` is the number of tokens from this one on, in
    the common order. One shuffle by token; frequent tokens, whose numbers are negative, are shared anyway and take no part in it."""
    each = nodes.select("nid", "n", F.posexplode("p").alias("place", "t")).select("t", "nid", (F.col("n") - F.col("place")).alias("rest"))
    rare = each.where("t >= 0").select("t", "nid", "rest", F.count(F.lit(1)).over(Window.partitionBy("t")).alias("c")).where("c > 1").drop("c")
    return rare.unionByName(each.where("t < 0"))


def meetings(postings: DataFrame, placed: DataFrame, leaders: bool) -> DataFrame:
    """(q, g): queries and groups of other components with a prefix token in common and lengths that allow a link.
    postings: (t, nid, rest); placed: (nid, n, comp, size, g). The smaller component asks; between equals, the one with the
    lesser number. With ``leaders``, one node for each component of two or more asks, and only for groups of such components."""
    some = placed.where("size > 1") if leaders else placed
    leads = F.col("nid") == F.col("comp")
    postings = postings.join(some.select("nid", "n", "comp", F.col("size").cast("int").alias("size"), "g", leads.alias("leads")), "nid")
    groups = postings.groupBy("t", "g", F.col("comp").alias("gcomp"), F.col("size").alias("gsize")).agg(F.min("n").alias("lo"), F.max("n").alias("hi"), F.max("rest").alias("grest"))
    asks = (postings.where("leads") if leaders else postings).select("t", F.col("nid").alias("q"), "n", "rest", "comp", "size")
    smaller = (F.col("size") < F.col("gsize")) | (F.col("size") == F.col("gsize")) & (F.col("comp") < F.col("gcomp"))
    fits = (F.lit(100).cast("long") * F.col("hi") >= F.lit(PERCENT).cast("long") * F.col("n")) & (F.lit(100).cast("long") * F.col("n") >= F.lit(PERCENT).cast("long") * F.col("lo"))
    # where a linked pair's first common token stands, both have enough tokens left for the whole overlap
    needed = PERCENT * (F.col("n").cast("long") + F.greatest(F.col("lo").cast("long"), F.ceil(F.lit(PERCENT) * F.col("n").cast("long") / 100)))
    left = (100 + PERCENT) * F.least("rest", "grest").cast("long") >= needed
    return asks.join(groups, "t").where(smaller & fits & left).select("q", "g").distinct()


def group_rows(grouped: DataFrame) -> DataFrame:
    """The token-group matrix: (g, size, lo, gbits), a group's number of members, least set size and token union.
    grouped: (g, n, bits)."""
    alone = grouped.groupBy("g").agg(F.count(F.lit(1)).alias("size"))
    sized = grouped.join(alone, "g")

    def unite(table: pa.Table) -> pa.Table:
        members = table.column("bits").to_pylist()
        size, union = 8 * min(map(len, members)), 0
        for m in members:
            union |= fold_to(int.from_bytes(m, "little"), 8 * len(m), size)
        return pa.table({"g": table.column("g").slice(0, 1), "size": pa.array([len(members)], pa.int64()), "lo": pa.array([min(table.column("n").to_pylist())], pa.int32()), "gbits": pa.array([union.to_bytes(size // 8, "little")])})

    many = sized.where("size > 1").groupBy("g").applyInArrow(unite, "g long, size long, lo int, gbits binary")
    return sized.where("size = 1").select("g", "size", F.col("n").alias("lo"), F.col("bits").alias("gbits")).union(many)


def qualifying(met: DataFrame, placed: DataFrame, nodes: DataFrame) -> DataFrame:
    """(q, g): the meetings whose overlap bound allows a link with some member. nodes: (nid, n, bits)."""
    members = placed.select("g", "nid").join(met.select("g").distinct(), "g", "left_semi")
    # a table of its own, so that no task needs two Python workers at a time
    groups = hold(group_rows(members.join(nodes.select("nid", "n", "bits"), "nid").select("g", "n", "bits")))
    rows = met.join(nodes.select(F.col("nid").alias("q"), "n", "bits"), "q").join(groups, "g").select("q", "g", "n", "bits", "size", "lo", "gbits")

    def bound(batches):
        for batch in batches:
            keep = []
            for n, own, size, lo, other in zip(*(batch.column(i).to_pylist() for i in range(2, 7)), strict=True):
                need = max(-(-PERCENT * n // 100), -(-PERCENT * (n + lo) // (100 + PERCENT)))
                fits = most_common(n, own, other) >= need and (size > 1 or most_common(lo, other, own) >= need)
                keep.append(fits)
            yield batch.select([0, 1]).filter(pa.array(keep, pa.bool_()))

    out = materialise(rows.mapInArrow(bound, "q long, g long"), "qualifying", True)
    discard(groups)
    return out


def open_groups(met: DataFrame, grouped: DataFrame, sets: DataFrame) -> DataFrame:
    """Edges (a, b) between queries and a member of each group that they are linked with. grouped: (g, nid)."""
    counts = met.groupBy("g").agg(F.ceil(F.count(F.lit(1)) / F.lit(QUERIES)).cast("int").alias("copies"))
    asks = met.join(counts, "g").select("g", F.pmod(F.xxhash64("q", F.lit(9)), F.col("copies")).cast("int").alias("part"), F.col("q").alias("nid")).join(sets, "nid").select("g", "part", F.col("nid").alias("qk"), F.col("s").alias("qs"))
    rows = grouped.join(counts, "g").select("g", F.explode(F.sequence(F.lit(0), F.col("copies") - 1)).alias("part"), "nid").join(sets, "nid").select(F.col("g").alias("mg"), F.col("part").alias("mpart"), F.col("nid").alias("mk"), F.col("s").alias("ms"))

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        a, b = [], []
        members = sorted(((np.frombuffer(s, np.uint64), k) for s, k in zip(right.column("ms").to_pylist(), right.column("mk").to_pylist(), strict=True)), key=lambda x: (len(x[0]), x[1]))
        union = np.unique(np.concatenate([s for s, _ in members])) if members else np.zeros(0, np.uint64)
        for s, k in zip(left.column("qs").to_pylist(), left.column("qk").to_pylist(), strict=True):
            tokens = np.frombuffer(s, np.uint64)
            spot = np.minimum(np.searchsorted(union, tokens), len(union) - 1)
            if 100 * int((union[spot] == tokens).sum()) < PERCENT * len(tokens):
                continue  # no member can hold enough of the query
            for other, name in members:
                if name != k and similar(tokens, other):
                    a.append(k)
                    b.append(name)
                    break
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return asks.groupBy("g", "part").cogroup(rows.groupBy("mg", "mpart")).applyInArrow(run, "a long, b long")


def cross_links(postings: DataFrame, placed: DataFrame, nodes: DataFrame, docs: DataFrame, heavy: Shipped, known: DataFrame | None, spent: list[DataFrame]) -> DataFrame | None:
    """Edges (a, b) between components that the meetings lead to; None where nothing meets. ``known``: the sets of all
    nodes in components of two or more; with it, the components' leaders ask. ``spent`` gets what the edges come from."""
    leaders = known is not None
    first = hold(meetings(postings, placed, leaders))
    met = qualifying(first, placed, nodes)
    discard(first)
    spent.append(met)
    if not met.count():
        return None
    grouped = placed.join(met.select("g").distinct(), "g", "left_semi").select("g", "nid")
    if leaders:
        return materialise(open_groups(met, grouped, known), "late-edges", True)
    wanted = grouped.select("nid").union(met.select(F.col("q").alias("nid"))).distinct()
    sets = materialise(fetch_sets(docs, heavy, nodes.select("nid", "k1", "k2", "rep").join(wanted, "nid", "left_semi")), "open-sets")
    spent.append(sets)
    return materialise(open_groups(met, grouped, sets), "late-edges", True)


def relabelled(placed: DataFrame, labels: DataFrame) -> DataFrame:
    """The nodes with the components, and their sizes, that the labels give now. Groups stay as they are."""
    now = labels.join(labels.groupBy("comp").agg(F.count(F.lit(1)).alias("now_size")), "comp").select("nid", F.col("comp").alias("now"), "now_size")
    out = placed.join(now, "nid", "left").withColumns({"comp": F.coalesce("now", "comp"), "size": F.coalesce("now_size", "size")})
    return materialise(out.select(*placed.columns), "placed", True)


def similarity_components(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row a document: doc_id, n_shingles, component_id (the least identifier that links reach, its own included).

    A null or empty text has no shingles and stands alone; repeated rows and equal texts are in one component; a null
    identifier never becomes a component's name unless all of it are null; texts of any length are read whole; other columns
    are left out, whatever their names; an empty table gives an empty result.
    """
    slim = docs.select(F.col(id_col).cast("long").alias("__id"), F.col(text_col).alias("__text"))
    with small_batches(docs.sparkSession):
        rows, nodes, labels = _labelled(slim)
    named = nodes.join(labels, "nid", "left").select("nid", "rep", F.coalesce("comp", "nid").alias("comp"))
    least = named.groupBy("comp").agg(F.min("rep").alias("least"))
    names = named.join(least, "comp").select("nid", "least")
    out = rows.select("__id", "n", "nid").join(names, "nid", "left")
    return out.select(F.col("__id").alias("doc_id"), F.col("n").cast("long").alias("n_shingles"), F.when(F.col("n") > 0, F.col("least")).otherwise(F.col("__id")).alias("component_id"))


def _labelled(slim: DataFrame, marks: dict[str, Column] | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(rows, nodes, labels) of the whole table, all of them narrow tables in the shared folder: rows (__id, n, nid, marks),
    nid null without shingles; nodes (nid, rep); labels (nid, comp) of the nodes with a link."""
    spark = slim.sparkSession
    heavy = Shipped(spark, heavy_tokens(slim))
    told = materialise(describe(slim.withColumns(marks) if marks else slim, heavy), "rows")
    nodes = told.where("n > 0").groupBy("k1", "k2").agg(F.min("__id").alias("rep"), F.min("n").alias("n"), F.min("m").alias("m"), F.first("bits").alias("bits"), F.first("p").alias("p"))
    nodes = materialise(nodes.withColumn("nid", F.monotonically_increasing_id()), "nodes")
    rows = materialise(told.select("__id", "n", "k1", "k2", *(marks or {})).join(nodes.select("k1", "k2", "nid", F.col("n").alias("__n")), ["k1", "k2"], "left").drop("k1", "k2", "__n"), "row-nodes", True)
    discard(told)
    family, member_sets = family_edges(nodes, slim, heavy)
    first_edges = materialise(family, "family-edges", True)
    families = components(first_edges)
    sizes = families.groupBy("comp").agg(F.count(F.lit(1)).alias("size"))
    placed = nodes.select("nid", "n").join(families.join(sizes, "comp"), "nid", "left").select("nid", "n", F.coalesce("comp", "nid").alias("comp"), F.coalesce("size", F.lit(1)).alias("size"))
    part = F.pmod(F.xxhash64("nid", F.lit(8)), F.ceil(F.col("size") / F.lit(GROUP))).cast("int")
    placed = materialise(placed.withColumn("g", F.xxhash64("comp", part)), "placed", True)
    postings = materialise(shared_prefixes(nodes), "postings")
    edges, labels, spent = first_edges, families, [first_edges, families, placed, postings, member_sets, nodes]
    large = placed.where(F.col("size") > LARGE).limit(1).count()
    for known in [member_sets, None] if large else [None]:  # leaders first; then every node asks, whatever they left
        late = cross_links(postings, placed, nodes, slim, heavy, known, spent)
        if late is not None and late.count():
            edges, labels = edges.union(late), components(edges.union(late))
            placed = relabelled(placed, labels) if known is not None else placed
            spent += [late, labels, placed]
    names = materialise(nodes.select("nid", "rep"), "node-names", True)
    discard(*[df for df in spent if df is not labels])  # what is held can be computed again as long as the written tables stay
    return rows, names, labels


def keep_one_of_each(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Exactly one row of each group of similar documents, columns unchanged: that with the least identifier, a null one
    being the last, and among different texts under it that with the least hash. Rows without shingles are alike to
    nothing; of equal ones (same identifier and text) one stays. An empty table gives an empty result."""
    mark = lambda text: {f"__x{i}": F.xxhash64(text, F.lit(i)) for i in (1, 2)}
    slim = docs.select(F.col(id_col).cast("long").alias("__id"), F.col(text_col).alias("__text"))
    with small_batches(docs.sparkSession):
        rows, nodes, labels = _labelled(slim, mark(F.col("__text")))
    named = nodes.join(labels, "nid", "left").select("nid", F.coalesce("comp", "nid").alias("comp"))
    row = F.struct(F.col("__id").isNull().alias("last"), "__id", "__x1", "__x2")
    each = rows.groupBy("nid", "n", "__id", "__x1", "__x2").agg(F.count(F.lit(1)).alias("times"))
    best = each.where("n > 0").join(named, "nid").groupBy("comp").agg(F.min_by(F.struct("__id", "__x1", "__x2", "times"), row).alias("row")).select("row.*")
    stay = materialise(best.unionByName(each.where("n = 0").select("__id", "__x1", "__x2", "times")), "survivors", True)
    discard(rows, nodes, labels)
    stay = stay.withColumnsRenamed({"__id": "__stay", "__x1": "__y1", "__x2": "__y2"})
    marked = docs.withColumns(mark(F.col(text_col)))
    same = F.col(id_col).cast("long").eqNullSafe(F.col("__stay")) & (F.col("__x1") == F.col("__y1")) & (F.col("__x2") == F.col("__y2"))
    once = marked.join(stay.where("times = 1"), same, "left_semi")
    repeated = marked.join(stay.where("times > 1"), same, "left_semi").dropDuplicates([id_col, "__x1", "__x2"])
    return once.unionByName(repeated).drop("__x1", "__x2")
