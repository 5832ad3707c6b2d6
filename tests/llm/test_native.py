import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from patmine.llm import entry, license_scan, license_signatures, llr_rules, mixing, sharding
from patmine.llm.common import n_words

SF = "/root/testdata/sf0.001"
WORD = re.compile("[^\x20\x09-\x0d]+")
ALNUM = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")


def lowered(text):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")


def docs_of(spark, sf=SF):
    return spark.read.parquet(f"{sf}/documents.parquet")


def brute_base(text):
    words = WORD.findall(text or "")
    windows = defaultdict(list)
    for i in range(len(words) - 2):
        windows[tuple(words[i : i + 3])].append(i)
    covered = {j for at in windows.values() if len(at) > 1 for i in at for j in (i, i + 1, i + 2)}
    lines = [x for x in (text or "").split("\n") if WORD.search(x)]
    return {"n_words": len(words), "word_chars": sum(map(len, words)), "n_symbols": len(re.findall("[#*$%&|<>]", text or "")), "n_dup_lines": len(lines) - len(set(lines)), "n_repeat_words": len(covered)}


@pytest.mark.parametrize("which", ["table", "odd"])
def test_quality_rules(spark, odd_docs, which):
    docs = odd_docs if which == "odd" else docs_of(spark)
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    got = llr_rules.quality_rules(docs, labels).select("text", *brute_base(""), "base_failed", "kept", "llr_score").collect()
    assert len(got) == docs.count()
    for r in got:
        want = brute_base(r["text"])
        assert {k: r[k] for k in want} == want, r["text"]
        failed = want["n_words"] < 50 or 100 * want["n_repeat_words"] > 50 * want["n_words"]
        assert r["base_failed"] == failed and r["kept"] == (not failed and r["llr_score"] >= llr_rules.THRESHOLD)


def test_ratio_and_score_by_hand(spark):
    docs = spark.createDataFrame([(1, "good good words"), (2, "bad bad things"), (3, "good words")], "doc_id long, text string")
    ratios = llr_rules.fit_ratios(docs, spark.createDataFrame([(1,), (3,)], "trusted_id long"))
    bucket = {w: spark.range(1).select(F.pmod(F.xxhash64(F.lit(w)), F.lit(llr_rules.BUCKETS))).first()[0] for w in ("good", "bad")}
    raw = {w: (n + 1) / (13 - 0 + llr_rules.BUCKETS) for w, n in (("good", 3), ("bad", 2))}
    fine = 8 + llr_rules.PRIOR * llr_rules.BUCKETS
    for w, good in (("good", 3), ("bad", 0)):
        assert ratios[bucket[w]] == pytest.approx(math.log((good + llr_rules.PRIOR * llr_rules.BUCKETS * raw[w]) / fine / raw[w]))
    assert llr_rules.fit_ratios(docs, spark.createDataFrame([], "trusted_id long")) == [0.0] * llr_rules.BUCKETS


def test_junk_goes_and_clean_text_stays(spark):
    sf = "/root/testdata/sf0.01"
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    got = llr_rules.quality_rules(docs_of(spark, sf), labels).where("not base_failed").join(labels, "doc_id").groupBy("quality").agg(F.avg(F.col("kept").cast("double")).alias("k")).collect()
    kept = {r["quality"]: r["k"] for r in got}
    assert kept[1] > 0.97 and kept[0] < 0.3, kept


@pytest.mark.parametrize("which", ["table", "odd", "copies", "empty"])
def test_shards(spark, odd_docs, which):
    docs = {"table": docs_of(spark), "odd": odd_docs, "copies": spark.range(3000).select(F.col("id").alias("doc_id"), F.lit("abc" * 50).alias("text")), "empty": docs_of(spark).limit(0)}[which]
    size = F.octet_length("text") + 8
    rows = sharding.shard_by_bytes(docs, 24, size, tie=F.crc32("text")).collect()
    assert len(rows) == docs.count()
    by = defaultdict(list)
    for r in rows:
        by[r["shard"]].append(r)
    for shard, own in by.items():
        assert 0 <= shard < 24 and sorted(r["slot"] for r in own) == list(range(len(own)))
    at, total = 0, sum(r["size"] for r in rows)
    for r in sorted(rows, key=lambda r: (r["shard"], r["slot"])):
        if total:
            assert r["shard"] == min(23, (2 * at + r["size"]) * 24 // (2 * total))
        at += r["size"]
    ids = [r["doc_id"] for r in sorted(rows, key=lambda r: (r["shard"], r["slot"])) if r["doc_id"] is not None]
    assert ids == sorted(ids)


def brute_mix(rows):
    """rows: (source, words, weight, id) -> taken, as a loop over sources."""
    sizes = Counter()
    for s, n, _, _ in rows:
        sizes[s] += n
    names = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: i % 3 + 1 for i, s in enumerate(names)}
    target, left, open_ = {}, float(sum(sizes.values())), list(names)
    while True:
        level = left / sum(weight[s] for s in open_) if open_ else 0
        full = [s for s in open_ if 3 * sizes[s] < level * weight[s]]
        if not full:
            break
        for s in full:
            target[s] = 3.0 * sizes[s]
            left -= target[s]
            open_.remove(s)
    target |= {s: level * weight[s] for s in open_}
    out = []
    for s in names:
        own = []
        for _, n, w, i in (r for r in rows if r[0] == s):
            u = (int(hashlib.md5(("null" if i is None else str(i)).encode()).hexdigest()[:13], 16) + 1) / 16**13
            own.append((-math.log(u) / w, i is not None, i or 0, n))
        budget = math.floor(target[s] + 0.5)
        epochs, at = (budget // sizes[s] if sizes[s] else 0), 0
        for _, _, i, n in sorted(own):
            out.append((s, i, n, epochs * n + min(n, max(0, budget - epochs * sizes[s] - at))))
            at += n
    return target, sizes, out


@pytest.mark.parametrize("which", ["table", "odd", "tiny"])
def test_mix(spark, odd_docs, which):
    docs = {"table": docs_of(spark), "odd": odd_docs, "tiny": spark.createDataFrame([(1, "a b", "x"), (2, "c " * 900, "y"), (3, "", "z")], "doc_id long, text string, source string")}[which]
    slim = docs.select("doc_id", "source", n_words(F.col("text")).alias("n"), mixing.quality_weight(F.col("text")).alias("w"))
    target, sizes, want = brute_mix([(r["source"], r["n"], r["w"], r["doc_id"]) for r in slim.collect()])
    got = mixing.mix(docs, n_words(F.col("text")), mixing.quality_weight(F.col("text"))).collect()
    key = lambda x: (str(x[0]), str(x[1]), x[2], x[3])
    assert sorted([(r["source"], r["doc_id"] or 0, r["size"], r["taken"]) for r in got], key=key) == sorted(want, key=key)
    for r in got:
        assert r["source_size"] == sizes[r["source"]] and r["target"] == pytest.approx(target[r["source"]])
        assert r["taken"] <= 3 * r["size"]
    for s in sizes:
        assert abs(sum(r["taken"] for r in got if r["source"] == s) - target[s]) <= 1


def test_mix_documents_keeps_columns_and_epochs(spark, odd_docs):
    out = mixing.mix_documents(odd_docs)
    assert out.columns == odd_docs.columns
    assert out.where("text is null or text = ''").count() == 0
    assert mixing.mix_documents(odd_docs.limit(0)).count() == 0


def brute_licenses(text):
    words = ALNUM.findall(lowered(text))
    norm = " ".join(words)
    hits = []
    for r in license_scan.rules():
        for m in re.finditer(r["regex"], norm):
            s = norm[: m.start()].count(" ")
            hits.append((s, s + m.group().count(" "), r))
    base = [h for h in hits if h[2]["base"]]
    labels = {h[2]["label"] for h in base}
    for s, e, r in hits:
        if not any((s2, -e2, r2["priority"]) < (s, -e, r["priority"]) and e2 >= e for s2, e2, r2 in hits):
            labels.add(r["label"])
    return {"n_words": len(words), "n_base": len(base), "first_word": min((h[0] for h in base), default=None), "last_word": max((h[0] for h in base), default=None), "base_labels": ",".join(sorted({h[2]["label"] for h in base})), "labels": ",".join(sorted(labels))}


@pytest.mark.parametrize("which", ["table", "odd"])
def test_licenses(spark, odd_docs, which):
    docs = odd_docs if which == "odd" else docs_of(spark, "/root/testdata/sf0.01")
    for r in license_scan.scan_licenses(docs).collect():
        want = brute_licenses(r["text"])
        assert {k: r[k] for k in want} == want, r["text"]
        assert 0 <= r["score"] <= 1


def test_rule_table_is_large_and_ordered():
    found = license_scan.rules()
    assert len(found) > 300 and [r["priority"] for r in found] == list(range(len(found)))
    assert len({x[3] for x in license_signatures.signatures()}) == len(license_signatures.signatures())
    assert len(license_signatures.signatures()) > 240 and all(0 < r["weight"] <= 1 for r in found)


def test_every_rule_passes_its_own_gates():
    """Texts made from each rule's regular expression hold one of its keywords and one of all, so no gate hides a match."""
    from hypothesis import HealthCheck, given, settings
    from hypothesis import strategies as st

    def check(rule):
        body = rule["regex"].removeprefix("(?<![^ ])").removesuffix("(?![^ ])")

        @settings(max_examples=12, deadline=None, database=None, suppress_health_check=list(HealthCheck))
        @given(st.from_regex(body, fullmatch=True, alphabet=st.characters(max_codepoint=0x17F, categories=["Ll", "Nd", "Zs"])))
        def one(text):
            text = " ".join(text.split())
            if re.search(rule["regex"], text) is None:
                return
            assert any(k in text for k in rule["keywords"]), (rule, text)
            assert any(k in text for k in license_scan.ANY_KEYWORD) or re.search(license_scan.SHORT, text), (rule, text)

        one()

    for rule in license_scan.rules():
        check(rule)


@pytest.mark.parametrize(("text", "label"), [
    ("Licensed under the GNU General Public License.", "gpl"), ("This is licensed under GPLv3", "gpl-3"), ("released under the BSD License", "bsd"), ("Licensed under the Apache License, Version 2.0 (the License)", "apache-2"),
    ("SPDX-License-Identifier: MIT", "mit"), ("https://creativecommons.org/licenses/by-nc-sa/4.0/", "cc-by-nc-sa"), ("GNU Lesser General Public License v2.1", "lgpl-2.1"), ("under the MIT license", "mit"), ("All rights reserved.", "all-rights-reserved"),
    ("This is free and unencumbered software released into the public domain.", "unlicense"), ("Mozilla Public License 2.0", "mpl-2"), ("CC BY-SA 4.0", "cc-by-sa-4"),
])
def test_common_statements_are_found(spark, text, label):
    row = license_scan.scan_licenses(spark.createDataFrame([(f"Some words. {text} More words.",)], "text string")).first()
    assert label in row["labels"].split(","), row["labels"]


def test_registered_queries_cover_every_document(spark):
    for name in ("op2_mix_sources", "op3_llr_quality", "op8_shard_bytes", "op9_license_rules"):
        assert entry.QUERIES[name](spark, SF).count() == 200
    row = entry.op8_shard_bytes(spark, SF).join(docs_of(spark), "doc_id").first()
    assert row["text_crc32"] == zlib.crc32(row["text"].encode())


def test_cells_of_a_source_are_even_whatever_its_weights(spark):
    rows = spark.range(40_000).select(F.col("id").alias("doc_id"), F.lit(3).alias("n"), F.when(F.col("id") % 3 == 0, 0.05).otherwise(1.0).alias("w"), F.when(F.col("id") % 2 == 0, F.lit("a")).alias("source"))
    keyed = rows.select(mixing.sampling_key(F.col("doc_id"), F.col("w")).alias("__key"), F.col("source").isNull().alias("__null"), F.coalesce("source", F.lit("")).alias("__src"))
    cells = mixing._with_cells(keyed).groupBy("__null", "__src", "__cell").agg(F.count("*").alias("n"), F.min("__key").alias("lo"), F.max("__key").alias("hi")).orderBy("__null", "__cell").collect()
    assert sum(r["n"] for r in cells) == 40_000 and len(cells) > 1500 and max(r["n"] for r in cells) < 100
    for a, b in zip(cells, cells[1:], strict=False):
        assert a["__null"] != b["__null"] or a["hi"] < b["lo"]


@pytest.mark.parametrize("ident", ["null", "7", "id % 3"])
def test_frequent_and_null_keys_are_parted(spark, ident):
    docs = spark.range(6000).selectExpr(f"cast({ident} as long) as doc_id", "concat('text ', id) as text")
    size = F.octet_length("text") + 8
    out = sharding.shard_by_bytes(docs, 24, size, tie=F.crc32("text"))
    rows = sorted(out.collect(), key=lambda r: (r["shard"], r["slot"]))
    assert [r["doc_id"] for r in rows] == sorted(r["doc_id"] for r in rows) if ident != "null" else len(rows) == 6000
    total, at = sum(r["size"] for r in rows), 0
    for r in rows:
        assert r["shard"] == min(23, (2 * at + r["size"]) * 24 // (2 * total))
        at += r["size"]
    again = sharding.shard_by_bytes(docs.repartition(5), 24, size, tie=F.crc32("text")).collect()
    assert sorted((r["text"], r["shard"], r["slot"]) for r in again) == sorted((r["text"], r["shard"], r["slot"]) for r in rows)
