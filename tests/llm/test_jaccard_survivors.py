from patmine.llm import jaccard_tgm


def test_one_row_of_each_component_whatever_its_identifier(spark):
    a, b, c, d, e, f = (" ".join(f"{w}{i}" for i in range(40)) for w in "abcdef")
    rows = [(None, a), (None, b), (None, b), (None, c), (1, c + " end"), (7, d), (7, e), (7, e + " end"), (8, f), (8, f), (None, ""), (9, None)]
    docs = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, more string")
    got = sorted(((r["doc_id"], r["text"]) for r in jaccard_tgm.keep_one_of_each(docs).collect()), key=str)
    late = [r for r in got if r[0] == 7 and r[1].startswith("e0")]
    assert len(late) == 1
    want = [(None, a), (None, b), (1, c + " end"), (7, d), *late, (8, f), (None, ""), (9, None)]
    assert got == sorted(want, key=str)
