"""Contiguous shards of near-equal bytes: prefix sums over the whole table, cut at equal targets.

The rows are dealt into ranges of the order column. Each range's total is added up map-side, the totals of all ranges
(their number is bounded, whatever the input) are prefix-summed, and a running sum inside each range completes the
global prefix. No range, and so no task, depends on a single text, source or group of copies.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh

COARSE = 32
FINE = 32
RANGES = COARSE * FINE
#: Parts, by a hash of the tie, of the rows under a null or frequent key.
TIES = 128


def _range_of(order: Column, cuts: list[int]) -> Column:
    """Number of cuts below the key, found in two steps of at most 32 comparisons."""
    if not cuts:
        return F.lit(0)
    blocks = [cuts[i : i + FINE] for i in range(0, len(cuts), FINE)]
    literal = lambda xs: F.array(*[F.lit(int(x)) for x in xs]).cast("array<bigint>")
    heads = literal([b[-1] for b in blocks])
    coarse = F.size(F.filter(heads, lambda c: c < order))
    body = F.array(*[literal(b) for b in blocks])
    inner = F.coalesce(F.size(F.filter(F.get(body, coarse), lambda c: c < order)), F.lit(0))
    return F.when(order.isNull(), F.lit(-1)).otherwise(coarse * F.lit(FINE) + F.greatest(inner, F.lit(0))).cast("int")


def shard_by_bytes(df: DataFrame, n_shards: int, size: Column, order_col: str = "doc_id", tie: Column | None = None) -> DataFrame:
    """Adds ``size``, ``shard`` (0..n_shards-1) and ``slot`` (gapless from 0 in each shard).

    Rows keep ascending ``order_col`` order, nulls first; ties go by a hash of ``tie``, by ``tie`` and then size, and full
    ties are interchangeable. A key that is null or fills whole ranges is parted by that hash, so that many tasks place its rows. A row belongs to the shard in which the middle of its byte span lies, so a shard misses its target
    by at most the size of one row. An empty table gives an empty result; a null size counts as 0. Input columns named
    like an output column are replaced.
    """
    tie = F.lit(0) if tie is None else tie
    sized = df.withColumn("__size", F.coalesce(size.cast("long"), F.lit(0).cast("long"))).withColumn("__tie", tie).withColumn("__dealt", F.pmod(F.xxhash64("__tie"), F.lit(TIES)).cast("int"))
    cuts = df.select(F.percentile_approx(F.col(order_col), [i / RANGES for i in range(1, RANGES)], F.lit(20 * RANGES)).alias("c")).first()["c"] or []
    hot = sorted({a for a, b in zip(cuts, cuts[1:], strict=False) if a == b})  # RANGES of them at most
    often = F.col(order_col).isNull() | (F.col(order_col).isin(hot) if hot else F.lit(False))
    # in its range, a frequent key comes last
    part = F.when(F.coalesce(often, F.lit(False)), F.col("__dealt") + 1).otherwise(0)
    ranged = sized.withColumn("__range", _range_of(F.col(order_col), sorted(set(cuts))) * (TIES + 1) + part)
    ahead = Window.orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)
    totals = ranged.groupBy("__range").agg(F.sum("__size").alias("__b"), F.count(F.lit(1)).alias("__n"))
    starts = totals.select(
        "__range",
        F.coalesce(F.sum("__b").over(ahead), F.lit(0)).alias("__b0"),
        F.coalesce(F.sum("__n").over(ahead), F.lit(0)).alias("__n0"),
        F.sum("__b").over(Window.partitionBy()).alias("__all"),
        F.sum("__n").over(Window.partitionBy()).alias("__rows"),
    )
    inside = Window.partitionBy("__range").orderBy(F.col(order_col).asc_nulls_first(), "__dealt", "__tie", "__size")
    placed = (
        ranged.join(F.broadcast(starts), "__range")  # at most RANGES + 1 rows, and TIES for each frequent key
        .withColumn("__at", F.col("__b0") + F.sum("__size").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("__size"))
        .withColumn("__row", F.col("__n0") + F.row_number().over(inside) - 1)
        .withColumn("__shard", _shard(F.col("__at"), F.col("__size"), F.col("__all"), F.col("__row"), F.col("__rows"), n_shards))
    )
    first = placed.groupBy("__shard").agg(F.min("__row").alias("__first"))
    out = fresh(placed, "size", "shard", "slot").join(F.broadcast(first), "__shard")  # n_shards rows
    out = out.withColumns({"size": F.col("__size"), "shard": F.col("__shard").cast("int"), "slot": F.col("__row") - F.col("__first")})
    return out.drop(*[c for c in out.columns if c.startswith("__")])


def _shard(at: Column, size: Column, total: Column, row: Column, rows: Column, n: int) -> Column:
    """By bytes; by rows where there are no bytes at all."""
    by_bytes = F.floor((F.lit(2) * at + size).cast("double") * n / (F.lit(2) * total).cast("double"))
    by_rows = F.floor(row.cast("double") * n / rows)
    return F.least(F.greatest(F.when(total > 0, by_bytes).otherwise(by_rows), F.lit(0)), F.lit(n - 1)).cast("int")
