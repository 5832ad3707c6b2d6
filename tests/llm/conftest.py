import pytest

ODD_TEXTS = [
    None, "", " \t\n", "one", "A bÉ c", "x" * 5000, "w " * 3000, "a b c a b c d", "你好 \U0001f600 z", "same text here\nsame text here\n\nsame text here",
    "under the MIT license, Apache License, Version 2.0; CC-BY-NC 4.0", "under the mit license under the mit license", "licensed under the terms of the GNU General Public License version 3",
    "# * $ % & | < > !", "dup", "dup",
]


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls, empties, long texts, ties, repeated rows, and extra columns whose names clash with outputs and helpers."""
    rows = [(i, t, "en", None if i % 3 == 0 else "s" + str(i % 2), len(t or ""), -1, "clash") for i, t in enumerate(ODD_TEXTS)]
    rows += [(1, "", "en", "s1", 0, -1, "clash"), (None, "no id at all", None, None, None, -1, None), (3, "one", "en", None, 3, -1, "clash")]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, size int, kept string")
