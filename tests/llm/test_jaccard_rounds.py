import random

import test_jaccard

from patmine.llm import jaccard_tgm


def test_few_edges_take_one_task_and_many_take_rounds(spark, monkeypatch):
    draw = random.Random(5)
    chain = [(i + 1, i) for i in range(60)]
    edges = [*chain, *((100 + draw.randrange(80), 100 + draw.randrange(80)) for _ in range(70)), (300, 300), (2**40, 7)]
    least = {v: v for e in edges if e[0] != e[1] for v in e}
    for _ in range(len(least)):
        for a, b in edges:
            if a != b:
                least[a] = least[b] = min(least[a], least[b])
    written, write = [], jaccard_tgm.materialise
    monkeypatch.setattr(jaccard_tgm, "materialise", lambda df, name, narrow=False: written.append(name) or write(df, name, narrow))
    rows = spark.createDataFrame(edges, "a long, b long").repartition(5)
    assert dict(map(tuple, jaccard_tgm.components(rows).collect())) == least
    assert written == ["labels"]  # one table, not one a round
    monkeypatch.setattr(jaccard_tgm, "MOST_IN_TASK", 0)
    assert dict(map(tuple, jaccard_tgm.components(rows).collect())) == least
    assert len(written) > 2
    assert jaccard_tgm.components(rows.limit(0)).count() == 0


def test_leaders_of_large_components_ask_first(spark, monkeypatch):
    monkeypatch.setattr(jaccard_tgm, "MOST_IN_TASK", 0)
    monkeypatch.setattr(jaccard_tgm, "LARGE", 1)
    test_jaccard.test_families_chains_and_shared_passages(spark, monkeypatch, 3)
