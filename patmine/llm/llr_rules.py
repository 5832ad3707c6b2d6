"""Quality rules on words and lines, and a log-likelihood ratio of hashed n-grams between trusted and raw text.

Two multinomials over ``BUCKETS`` hash buckets of words and word pairs are counted: one over all rows of the corpus, one
over trusted rows. A document's score is the mean log ratio of its n-grams; the verdict compares it with a fixed
threshold, so equal texts always get equal verdicts. Everything is DataFrame expressions: the counts are a map-side
combined aggregate of at most ``BUCKETS`` groups, and the ratios come back to the rows as one constant array.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WHITE, WORD, fresh, let, marked, settled

BUCKETS = 16_384
#: Pseudo-counts per bucket that pull the trusted multinomial towards the raw one where little is known.
PRIOR = 10
#: Nats per n-gram: a kept document's n-grams are on average less than 5 % rarer in trusted text than in the corpus.
THRESHOLD = -0.05
LEAST_WORDS = 50
SYMBOLS = r"[#*$%&|<>]"


def words_of(text: Column) -> Column:
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(WORD), F.lit(0))


def hashes_of(words: Column) -> Column:
    """64-bit hashes of the words; pairs and windows are hashed from these."""
    return F.transform(words, lambda w: F.xxhash64(w))


def _bucket(*hashes: Column) -> Column:
    return F.pmod(hashes[0] if len(hashes) == 1 else F.xxhash64(*hashes), F.lit(BUCKETS)).cast("int")


def gram_buckets(hashes: Column) -> Column:
    """Hash buckets of all words and all pairs of neighbours."""
    singles = F.transform(hashes, lambda h: _bucket(h))
    pairs = F.zip_with(F.slice(hashes, 1, F.greatest(F.size(hashes) - 1, F.lit(0))), F.slice(hashes, 2, F.greatest(F.size(hashes) - 1, F.lit(0))), lambda a, b: _bucket(a, b))
    return F.concat(singles, pairs)


def repeat_words(hashes: Column) -> Column:
    """Words inside 3-word windows that the text has twice or more. Windows are compared by 64-bit hash; only a text in
    which some window repeats has its windows sorted, with equal ones side by side, so a long text costs n log n."""
    n = F.size(hashes)
    pad = F.struct(F.lit(None).cast("bigint").alias("h"), F.lit(None).cast("int").alias("p"))

    def tied(ranked: Column) -> Column:
        """Positions of the windows that equal a neighbour in the sorted array."""
        ahead = F.concat(F.array(pad), ranked)
        behind = F.slice(ranked, 2, F.size(ranked))
        near = F.zip_with(F.zip_with(ranked, ahead, lambda x, a: F.struct(x["h"].alias("h"), x["p"].alias("p"), a["h"].alias("a"))), behind, lambda x, z: F.when((x["a"] == x["h"]) | (x["h"] == z["h"]), x["p"]))
        return F.sort_array(F.filter(near, lambda p: p.isNotNull()))

    def covered(windows: Column) -> Column:
        spots = F.sort_array(F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("p"))))
        start = F.struct(F.lit(0).alias("n"), F.lit(-3).alias("last"))
        return F.aggregate(let(spots, tied), start, lambda acc, p: F.struct((acc["n"] + F.least(F.lit(3), p - acc["last"])).alias("n"), p.alias("last")))["n"]

    windows = F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.xxhash64(F.get(hashes, i), F.get(hashes, i + 1), F.get(hashes, i + 2)))
    found = let(windows, lambda w: F.when(F.size(F.array_distinct(w)) < F.size(w), covered(w)).otherwise(0))
    return F.when(n >= 4, found).otherwise(0).cast("long")


def dup_lines(text: Column) -> Column:
    full = F.filter(F.split(F.coalesce(text, F.lit("")), "\n", -1), lambda x: F.rlike(x, F.lit(f"[^{WHITE}]")))
    return (F.size(full) - F.size(F.array_distinct(full))).cast("long")


def trusted_ids(labels: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """All identifiers whose every label says quality 1; nulls never."""
    good = labels.where(F.col(id_col).isNotNull()).groupBy(id_col).agg(F.min(F.coalesce(F.col("quality"), F.lit(0))).alias("q")).where("q = 1")
    return good.select(F.col(id_col).alias("trusted_id"))


def fit_ratios(docs: DataFrame, trusted: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> list[float]:
    """log p(bucket | trusted) - log p(bucket | all rows); the raw multinomial, itself with one added to every count, is the
    Dirichlet prior of the trusted one."""
    flagged = marked(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("t")), trusted, "id", "trusted")
    grams = flagged.select(F.when(F.col("trusted"), 1).alias("good"), hashes_of(words_of(F.col("t"))).alias("h")).select("good", F.explode(gram_buckets(F.col("h"))).alias("b"))
    rows = grams.groupBy("b").agg(F.count(F.lit(1)).alias("all_n"), F.count("good").alias("good_n")).collect()  # at most BUCKETS rows
    all_n, good_n = [0] * BUCKETS, [0] * BUCKETS
    for r in rows:
        all_n[r["b"]], good_n[r["b"]] = r["all_n"], r["good_n"]
    if not any(good_n):
        return [0.0] * BUCKETS
    raw = [(a + 1) / (sum(all_n) + BUCKETS) for a in all_n]
    weight = PRIOR * BUCKETS
    fine = sum(good_n) + weight
    return [math.log((g + weight * r) / fine) - math.log(r) for g, r in zip(good_n, raw, strict=True)]


def _constant(values: list[float]) -> Column:
    """An array that the optimizer folds into one constant."""
    return F.split(F.lit(",".join(map(repr, values))), ",").cast("array<double>")


def score(hashes: Column, ratios: list[float]) -> Column:
    """Mean log ratio of all words and pairs."""
    table = _constant(ratios)
    each = F.zip_with(hashes, F.slice(hashes, 2, F.greatest(F.size(hashes), F.lit(1))), lambda a, b: F.get(table, _bucket(a)) + F.when(b.isNotNull(), F.get(table, _bucket(a, b))).otherwise(F.lit(0.0)))
    total = F.aggregate(each, F.lit(0.0), lambda acc, x: acc + x)
    return F.when(F.size(hashes) > 0, total / (2 * F.size(hashes) - 1)).otherwise(F.lit(0.0))


def quality_rules(docs: DataFrame, labels: DataFrame, text_col: str = "text", id_col: str = "doc_id", threshold: float = THRESHOLD) -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, llr_score and kept.

    A null or empty text has no words, fails the base rules and scores 0. Without trusted rows every score is 0, so the
    base rules alone decide. Repeated rows get equal verdicts. Input columns named like an output column are replaced.
    """
    ratios = fit_ratios(docs, trusted_ids(labels, id_col), text_col, id_col)
    text = F.coalesce(F.col("__text"), F.lit(""))
    first = docs.withColumn("__text", F.col(text_col)).withColumn("__hashes", hashes_of(words_of(F.col(text_col))))
    hashes = F.col("__hashes")
    out = settled(fresh(first, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "llr_score", "kept"), {
        "n_words": F.size(hashes).cast("long"),
        "word_chars": F.length(F.regexp_replace(text, f"[{WHITE}]+", "")).cast("long"),
        "n_symbols": F.regexp_count(text, F.lit(SYMBOLS)).cast("long"),
        "n_dup_lines": dup_lines(text),
        "n_repeat_words": repeat_words(hashes),
        "llr_score": score(hashes, ratios),
    })
    failed = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    out = out.withColumn("base_failed", failed).withColumn("kept", ~failed & (F.col("llr_score") >= F.lit(threshold)))
    return out.drop("__text", "__hashes")
