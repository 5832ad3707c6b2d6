"""Mixing sources to target weights by weighted sampling without replacement, epoch by epoch.

Every document draws an exponential key divided by its quality weight; ascending keys give an Efraimidis-Spirakis order
inside each source. A source's word budget is filled with complete epochs first, and the rest goes along the key order
through prefix sums. A source's rows are cut into cells at quantiles of its keys, so that a source with a third of all
rows is ordered by many tasks, whatever its weights; the cells' totals are summed map-side and give each cell its starting
point.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh, n_words

#: Cells of a source, found in two steps of STEP comparisons.
STEP = 32
CELLS = STEP * STEP
#: Sources whose cuts, 8 KB each, are broadcast; with more, none can be large enough to be hot but a few, and rows are joined.
MOST_SOURCES = 1000
MOST_EPOCHS = 3
HASH_DIGITS = 13


def quality_weight(text: Column) -> Column:
    """Share of letters among all characters, from 0.05 to 1; 0.05 without text."""
    letters = F.length(F.regexp_replace(text, r"[\x00-\x40\x5B-\x60\x7B-\x7F]+", ""))
    return F.greatest(F.lit(0.05), F.coalesce(letters / F.nullif(F.length(text), F.lit(0)), F.lit(0.0)).cast("double"))


def sampling_key(ident: Column, weight: Column, seed: str = "") -> Column:
    """Exponential draw with the weight as rate, from a hash of the identifier: the same in every run."""
    digest = F.substring(F.md5(F.concat(F.lit(seed), F.coalesce(ident.cast("string"), F.lit("null"))).cast("binary")), 1, HASH_DIGITS)
    u = (F.conv(digest, 16, 10).cast("long") + 1).cast("double") / F.lit(float(16**HASH_DIGITS))
    return -F.log(u) / weight


def source_targets(sizes: DataFrame, most: int = MOST_EPOCHS) -> DataFrame:
    """From (src_null, src, source_size) to targets: weights 1, 2, 3 repeating by code point, nulls last, shares of the
    total, never above ``most`` times a source's size. The excess is reshared by weight; the level at which sharing
    stops is the first one in order of cap per weight that all later sources can bear."""
    order = Window.orderBy("src_null", "src")
    capped = sizes.withColumn("w", ((F.row_number().over(order) - 1) % 3 + 1).cast("double")).withColumn("cap", (F.lit(most) * F.col("source_size")).cast("double"))
    by_level = Window.orderBy(F.col("cap") / F.col("w"), "src_null", "src")
    before = by_level.rowsBetween(Window.unboundedPreceding, -1)
    after = by_level.rowsBetween(0, Window.unboundedFollowing)
    every = Window.partitionBy()
    levels = capped.withColumn("level", (F.sum("source_size").over(every) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("w").over(after)).withColumn("k", F.row_number().over(by_level))
    levels = levels.withColumn("lam", F.min_by(F.when(F.col("level") <= F.col("cap") / F.col("w"), F.col("level")), F.when(F.col("level") <= F.col("cap") / F.col("w"), F.col("k"))).over(every))
    return levels.select("src_null", "src", "source_size", F.least(F.col("cap"), F.coalesce(F.col("lam"), F.lit(0.0)) * F.col("w")).alias("target"))


def _with_cells(keyed: DataFrame) -> DataFrame:
    """Adds __cell, from 0 up in order of __key inside each source: near-equal numbers of rows, by approximate quantiles."""
    cuts = keyed.groupBy("__null", "__src").agg(F.percentile_approx("__key", [i / CELLS for i in range(1, CELLS)], F.lit(4 * CELLS)).alias("__cuts"))
    cuts = cuts.withColumn("__heads", F.transform(F.sequence(F.lit(STEP - 1), F.lit(CELLS - 2), F.lit(STEP)), lambda i: F.get(F.col("__cuts"), i)))
    coarse = F.size(F.filter("__heads", lambda c: c < F.col("__key")))
    fine = F.size(F.filter(F.slice("__cuts", coarse * STEP + 1, F.lit(STEP)), lambda c: c < F.col("__key")))
    few = keyed.select("__null", "__src").distinct().count() <= MOST_SOURCES
    # a cut that equals its neighbours hides no row: equal keys fall into one cell
    return keyed.join(F.broadcast(cuts) if few else cuts, ["__null", "__src"]).withColumn("__cell", (coarse * STEP + fine).cast("int")).drop("__cuts", "__heads")


def mix(df: DataFrame, size: Column, weight: Column, source_col: str = "source", id_col: str = "doc_id", whole_documents: bool = False, seed: str = "") -> DataFrame:
    """Adds ``size``, ``source_size``, ``target`` and ``taken``.

    ``taken`` counts the words the mix takes from the row: its size times the complete epochs, plus what the fractional
    epoch takes along the key order. The last row of the fraction is taken in part, or, with ``whole_documents``, taken
    whole or not at all, whichever is nearer. A null source is a source of its own; a null or empty text has size 0 and
    is never taken; repeated rows are rows of their own (equal identifiers tie on the key and go by size); an empty table
    gives an empty result. Input columns named like an output column are replaced.
    """
    keyed = df.withColumns({"__size": F.coalesce(size.cast("long"), F.lit(0).cast("long")), "__key": sampling_key(F.col(id_col), weight, seed), "__null": F.col(source_col).isNull(), "__src": F.coalesce(F.col(source_col), F.lit(""))})
    keyed = _with_cells(keyed)
    cells = keyed.groupBy("__null", "__src", "__cell").agg(F.sum("__size").alias("__words"))
    sizes = cells.groupBy(F.col("__null").alias("src_null"), F.col("__src").alias("src")).agg(F.sum("__words").alias("source_size"))
    targets = source_targets(sizes)
    ahead = Window.partitionBy("__null", "__src").orderBy("__cell").rowsBetween(Window.unboundedPreceding, -1)
    started = cells.withColumn("__before", F.coalesce(F.sum("__words").over(ahead), F.lit(0))).drop("__words")
    started = started.join(targets.withColumnsRenamed({"src_null": "__null", "src": "__src", "source_size": "__ssize", "target": "__target"}), ["__null", "__src"])
    inside = Window.partitionBy("__null", "__src", "__cell").orderBy("__key", id_col, "__size")
    placed = keyed.join(started, ["__null", "__src", "__cell"]).withColumn("__at", F.col("__before") + F.sum("__size").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("__size"))
    budget = F.floor(F.col("__target") + 0.5).cast("long")
    epochs = F.when(F.col("__ssize") > 0, F.floor(budget / F.col("__ssize"))).otherwise(0).cast("long")
    rest = budget - epochs * F.col("__ssize")
    part = F.least(F.col("__size"), F.greatest(F.lit(0).cast("long"), rest - F.col("__at")))
    if whole_documents:
        part = F.when(F.lit(2) * part >= F.col("__size"), F.col("__size")).otherwise(0)
    out = fresh(placed, "size", "source_size", "target", "taken")
    out = out.withColumns({"size": F.col("__size"), "source_size": F.col("__ssize"), "target": F.col("__target"), "taken": (epochs * F.col("__size") + part).cast("long")})
    return out.drop(*[c for c in out.columns if c.startswith("__")])


def mix_documents(docs: DataFrame, text_col: str = "text", source_col: str = "source", id_col: str = "doc_id") -> DataFrame:
    """The mixed corpus itself: every taken document once for each time it is taken, whole; the rest goes. Rows without a
    text or a word are never taken; a null source is a source; repeated rows are taken or left one by one; columns stay as
    they are, whatever their names; an empty table gives an empty result."""
    row = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("packed_row"), F.col(id_col).alias("mix_id"), F.col(source_col).alias("mix_source"), F.col(text_col).alias("mix_text"))
    mixed = mix(row, n_words(F.col("mix_text")), quality_weight(F.col("mix_text")), "mix_source", "mix_id", whole_documents=True)
    times = F.when(F.col("size") > 0, (F.col("taken") / F.col("size")).cast("int")).otherwise(0)
    copies = F.explode(F.when(times > 0, F.sequence(F.lit(1), times)).otherwise(F.array().cast("array<int>")))
    return mixed.select("packed_row", copies.alias("epoch")).select("packed_row.*")
