import collections

import corpus_pipeline
import pytest
from pyspark.sql import functions as F
from test_decontam import brute as leaks
from test_jaccard import brute as classes
from test_native import brute_mix

from patmine.llm import kn_quality, mixing
from patmine.llm.common import n_words

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def outputs(spark, tmp_path_factory):
    docs, found = spark.read.parquet(f"{SF}/documents.parquet"), []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        path = str(tmp_path_factory.mktemp("stages") / str(k))
        stage(spark, docs, SF).write.parquet(path)
        docs = spark.read.parquet(path)
        found.append(docs)
    return found


def test_each_stage_on_its_own_input(spark, outputs):
    documents = spark.read.parquet(f"{SF}/documents.parquet")
    judged, single, clean, mixed, shards = outputs
    assert [n for n, _ in corpus_pipeline.STAGES][0] == "quality classifier" and len(corpus_pipeline.STAGES) == 5
    for df in outputs[:-1]:
        assert df.columns == documents.columns
    kept = {r["doc_id"] for r in kn_quality.classify(documents, spark.read.parquet(f"{SF}/labels.parquet")).where("kept").collect()}
    assert {r["doc_id"] for r in judged.collect()} == kept
    rows = [(r["doc_id"], r["text"]) for r in judged.collect()]
    assert sorted(r["doc_id"] for r in single.collect()) == sorted({c for _, _, c in classes(rows)})
    items = [tuple(r) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    before = {r["doc_id"]: r["text"] for r in single.collect()}
    after = {r["doc_id"]: r for r in clean.collect()}
    for d, text in before.items():
        n, hit, *_ = leaks(text, items)
        assert (d in after) == (2 * hit <= n)
        if d in after:
            assert (after[d]["text"] == text) == (hit == 0) and not leaks(after[d]["text"], items)[4]
            assert hit == 0 or after[d]["n_chars"] == len(after[d]["text"])
    slim = clean.select("source", n_words(F.col("text")).alias("n"), mixing.quality_weight(F.col("text")).alias("w"), "doc_id").collect()
    target, sizes, _ = brute_mix([tuple(r) for r in slim])
    times = collections.Counter(r["doc_id"] for r in mixed.collect())
    assert max(times.values()) <= 3
    longest = max(r["n"] for r in slim)
    for s in sizes:
        assert abs(sum(times[r["doc_id"]] * r["n"] for r in slim if r["source"] == s) - target[s]) <= longest / 2 + 1
    assert shards.count() == mixed.count() and shards.select("shard").distinct().count() == 24


def test_run_gives_the_stages_rows(spark, outputs):
    columns = ["doc_id", "size", "text_crc32", "shard", "slot"]
    got = sorted(map(tuple, corpus_pipeline.run(spark, SF).select(*columns).collect()))
    assert got == sorted(map(tuple, outputs[-1].select(*columns).collect()))


def test_stages_stand_empty_and_odd_tables(spark, odd_docs):
    plain = odd_docs.select("doc_id", "text", "lang", "source", "n_chars")
    for docs in (plain, odd_docs, plain.limit(0)):
        for _, stage in corpus_pipeline.STAGES:
            out = stage(spark, docs, SF)
            assert out.count() >= 0
