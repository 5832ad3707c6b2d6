import random
import re
from collections import defaultdict

import numpy as np
import pytest

from patmine.llm import entry, jaccard_tgm
from patmine.llm.shingles import Shingler, keys_of, prefix_lengths

SF = "/root/testdata/sf0.01"
WORD = re.compile("[^\x20\x09-\x0d]+")


def shingles(text):
    words = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def brute(rows):
    """rows: (doc_id, text) -> sorted (doc_id, n, component) with every pair that shares a shingle compared."""
    sets = [shingles(t) for _, t in rows]
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    holders = defaultdict(list)
    for i, s in enumerate(sets):
        for x in s:
            holders[x].append(i)
    pairs = {(a, b) for own in holders.values() for k, a in enumerate(own) for b in own[k + 1 :]}
    for a, b in pairs:
        if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
            root[find(b)] = find(a)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    return sorted(((d, len(s), least.get(find(i))) for i, ((d, _), s) in enumerate(zip(rows, sets, strict=True))), key=str)


def test_query_against_brute_force(spark):
    rows = [tuple(r) for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()]
    assert sorted(map(tuple, entry.op6_token_groups(spark, SF).collect()), key=str) == brute(rows)


@pytest.mark.parametrize("group", [3, 128])
def test_families_chains_and_shared_passages(spark, monkeypatch, group):
    monkeypatch.setattr(jaccard_tgm, "GROUP", group)
    monkeypatch.setattr(jaccard_tgm, "QUERIES", 2)
    draw = random.Random(11)
    word = lambda: "".join(draw.choice("abcde") for _ in range(4))
    passage = [word() for _ in range(60)]
    texts = []
    for _ in range(6):
        base = [word() for _ in range(70)]
        for _ in range(12):  # a family of near copies
            own = list(base)
            for _ in range(draw.randrange(4)):
                own[draw.randrange(len(own))] = word()
            texts.append(own)
    chain = [word() for _ in range(80)]
    for i in range(20):  # each is alike with the next one only
        texts.append(chain[i * 4 :] + [word() for _ in range(i * 4)])
        chain[:] = texts[-1][:0] + chain
    for _ in range(15):
        texts.append([word() for _ in range(draw.randrange(5, 20))] + passage)
    rows = [(i, " ".join(t)) for i, t in enumerate(texts)]
    rows += [(500, " ".join(texts[0]).upper()), (501, None), (502, ""), (503, "a b"), (504, "A  B"), (505, "a b c"), (3, rows[3][1]), (None, rows[3][1]), (None, "lonely null")]
    draw.shuffle(rows)
    got = jaccard_tgm.similarity_components(spark.createDataFrame(rows, "doc_id long, text string").repartition(5))
    got = sorted(map(tuple, got.collect()), key=str)
    want = brute(rows)
    assert [g for g in got if g[0] is not None and g[1]] == [w for w in want if w[0] is not None and w[1]]
    assert len(got) == len(want)


def test_one_of_each_stays(spark, odd_docs):
    kept = jaccard_tgm.keep_one_of_each(odd_docs)
    assert kept.columns == odd_docs.columns
    texts = [r["text"] for r in kept.collect()]
    assert texts.count("dup") == 1 and texts.count("one") == 1 and texts.count("no id at all") == 1
    assert jaccard_tgm.keep_one_of_each(odd_docs.limit(0)).count() == 0


def test_sets_of_blocks_equal_sets_of_texts():
    draw = random.Random(2)
    texts = [" ".join(draw.choice("abcdefgh") * draw.randrange(1, 4) for _ in range(draw.randrange(12))).encode() for _ in range(300)] + [b"", None, b"\t\n", b"x"]
    tool = Shingler()
    ((_, tokens, counts),) = tool.sets(texts)
    at = np.cumsum(counts) - counts
    for i, t in enumerate(texts):
        own = tokens[at[i] : at[i] + counts[i]]
        assert len(own) == len(shingles((t or b"").decode()))
        ((_, alone, _),) = tool.sets([t])
        assert (alone == own).all() and (keys_of(tokens, counts)[i] == keys_of(alone, np.array([len(alone)]))[0]).all()
    marked = Shingler(tokens[:5])
    ((_, again, _),) = marked.sets(texts)
    assert (again >> np.uint64(63)).any()
    assert list(prefix_lengths(np.array([0, 1, 5, 10, 11]), 80)) == [0, 1, 2, 3, 3]


def test_signature_bound_never_underrates():
    from patmine.llm.shingles import most_common, signatures

    draw = np.random.default_rng(4)
    for _ in range(200):
        a = np.unique(draw.integers(0, 3000, draw.integers(1, 700)).astype(np.uint64))
        b = np.unique(np.concatenate([draw.choice(a, len(a) // 2), draw.integers(0, 9000, draw.integers(1, 90)).astype(np.uint64)]))
        (x,), (y,) = signatures(a, np.array([len(a)])), signatures(b, np.array([len(b)]))
        assert most_common(len(a), x, y) >= len(np.intersect1d(a, b)) <= most_common(len(b), y, x)
