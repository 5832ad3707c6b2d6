import hashlib
import random
import re

import pytest

from patmine.llm import decontam, entry

SF = "/root/testdata/sf0.01"
WORD = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")


def words(text):
    return WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))


def brute(text, items, window=10):
    w = words(text)
    grams = {}
    for name, item in items:
        x = words(item)
        for i in range(max(1, len(x) - window + 1) if x else 0):
            grams.setdefault(tuple(x[i : i + window]), set()).add(str(name))
    hit, names = set(), set()
    for n in {len(g) for g in grams}:
        for i in range(len(w) - n + 1):
            if tuple(w[i : i + n]) in grams:
                hit |= set(range(i, i + n))
                names |= grams[tuple(w[i : i + n])]
    return len(w), len(hit), len(names), hashlib.sha256(",".join(sorted(names)).encode()).hexdigest(), bool(hit)


def test_query_against_brute_force(spark):
    items = [tuple(r) for r in spark.read.parquet(f"{SF}/benchmark.parquet").select("item_id", "text").collect()]
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    got = entry.op5_suffix_automaton(spark, SF).collect()
    assert len(got) == len(texts)
    for r in got:
        assert (r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"], r["contaminated"]) == brute(texts[r["doc_id"]], items), r["doc_id"]


@pytest.mark.parametrize("most_words", [5, 10**6])
def test_small_alphabet_and_blocks(spark, most_words):
    draw = random.Random(3)
    say = lambda n: " ".join(draw.choice("ab") for _ in range(n))
    items = [(i, say(draw.randrange(8))) for i in range(25)] + [(99, None), (98, "..."), (97, "A b,a")]
    docs = [(i, say(draw.randrange(40))) for i in range(40)] + [(50, None), (51, ""), (52, "b " * 4000)]
    found = decontam.find_contamination(spark.createDataFrame(docs, "doc_id long, text string").selectExpr("*", "'x' as hit_items"), spark.createDataFrame(items, "item_id long, text string"), window=4, most_words=most_words)
    for r in found.collect():
        n, hit, count, sha, _ = brute(r["text"], items, 4)
        assert (r["n_words"], sum(b - a for a, b in r["hit_spans"]), len(r["hit_items"])) == (n, hit, count)
        assert hashlib.sha256(",".join(r["hit_items"]).encode()).hexdigest() == sha


def test_spans_are_cut_and_covered_documents_go(spark, odd_docs):
    item = "alpha beta gamma delta epsilon zeta eta theta iota kappa"
    filler = " ".join(f"w{i}" for i in range(30))
    items = spark.createDataFrame([(1, item)], "item_id long, text string")
    docs = spark.createDataFrame([(1, f"{filler}. {item.upper()}! {filler}", 0), (2, item, 0), (3, None, 5), (4, f"{filler} alpha beta gamma {item} delta epsilon zeta eta theta iota kappa {filler}", 0), (5, "", 0)], "doc_id long, text string, n_chars int")
    got = {r["doc_id"]: r for r in decontam.decontaminate(docs, items).collect()}
    assert set(got) == {1, 3, 4, 5} and got[3]["text"] is None and got[3]["n_chars"] == 5
    assert got[1]["text"] == f"{filler}. \n! {filler}" and got[1]["n_chars"] == len(got[1]["text"])
    assert not brute(got[4]["text"], [(1, item)])[4]
    assert decontam.decontaminate(odd_docs, items).count() == odd_docs.count()
    assert decontam.decontaminate(docs, items.limit(0)).count() == 5
    assert decontam.decontaminate(docs.limit(0), items).count() == 0


def test_cutting_passes_all_blocks_one_at_a_time(spark):
    items = [(i, " ".join(f"w{i}x{j}" for j in range(12))) for i in range(6)]
    texts = [f"start {items[0][1]} middle {items[5][1]} end and many more words of its own " + " ".join(f"own{j}" for j in range(60)), "clean text", None, items[2][1]]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(2)
    table = spark.createDataFrame(items, "item_id long, text string")
    whole, parted = (sorted(map(tuple, decontam.decontaminate(docs, table, most_words=n).collect()), key=str) for n in (10**6, 13))
    assert whole == parted and len(whole) == 3
    assert "w0x3" not in whole[0][1] and "w5x3" not in whole[0][1] and "middle" in whole[0][1]
    blocks = decontam.Blocks(spark, table, "item_id", "text", 10, 13)
    assert blocks.alone is None and len(blocks.files) == 6
