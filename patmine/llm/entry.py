"""Queries of the corpus operators over whole tables, and the SQL they are held against."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontam, html_diff, jaccard_tgm, kn_quality, license_scan, llr_rules, mixing, oracles, sharding, sstable, warc_zstd
from .common import n_words, table


def op1_url_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_diff.extract_main_text(table(spark, sf_dir, "pages").select("page_id", "url", "html"))


def op2_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    slim = docs.select("doc_id", "source", n_words(F.col("text")).alias("words"), mixing.quality_weight(F.col("text")).alias("weight")).checkpoint()
    mixed = mixing.mix(slim, F.col("words"), F.col("weight"))
    return mixed.select("doc_id", "size", "source_size", "target", "taken")


def op3_llr_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    judged = llr_rules.quality_rules(docs, table(spark, sf_dir, "labels"))
    return judged.drop("text")


def op4_token_tables(spark: SparkSession, sf_dir: str) -> DataFrame:
    from patmine import _tokenizer_assets

    return sstable.table_round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op5_suffix_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = decontam.find_contamination(docs, table(spark, sf_dir, "benchmark"))
    n_hit = F.aggregate("hit_spans", F.lit(0).cast("long"), lambda acc, s: acc + s[1] - s[0])
    return found.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size("hit_items").cast("long").alias("n_items"), F.sha2(F.array_join("hit_items", ","), 256).alias("items_sha256"), (F.size("hit_spans") > 0).alias("contaminated"))


def op6_token_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_tgm.similarity_components(table(spark, sf_dir, "documents"))


def op7_kn_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    return kn_quality.classify(docs, table(spark, sf_dir, "labels")).drop("text")


def op8_shard_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    text = F.coalesce(F.col("text"), F.lit(""))
    slim = docs.select("doc_id", (F.octet_length(text) + 8).cast("long").alias("bytes"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32")).checkpoint()
    placed = sharding.shard_by_bytes(slim, 24, F.col("bytes"), tie=F.col("text_crc32"))
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op9_license_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return license_scan.scan_licenses(docs).drop("text")


def op10_warc_dictionary(spark: SparkSession, sf_dir: str) -> DataFrame:
    back = warc_zstd.archive_round_trip(table(spark, sf_dir, "pages"))
    return back.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


QUERIES = {
    "op6_token_groups": op6_token_groups,
    "op7_kn_quality": op7_kn_quality,
    "op1_url_diff": op1_url_diff,
    "op4_token_tables": op4_token_tables,
    "op5_suffix_automaton": op5_suffix_automaton,
    "op10_warc_dictionary": op10_warc_dictionary,
    "op2_mix_sources": op2_mix_sources,
    "op3_llr_quality": op3_llr_quality,
    "op8_shard_bytes": op8_shard_bytes,
    "op9_license_rules": op9_license_rules,
}

#: The others hash or code as SQL can't; the tests hold them against brute force.
ORACLES: dict[str, str] = {
    "op2_mix_sources": oracles.MIX,
    "op5_suffix_automaton": oracles.LEAKS,
    "op6_token_groups": oracles.COMPONENTS,
    "op10_warc_dictionary": oracles.ARCHIVES,
}
