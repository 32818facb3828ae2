"""Near duplicates among rows whose doc_ids are null or stand on several texts."""

from collections import Counter

import pytest

from roundgraph.llm import near_duplicates


def text(name, n=60, change=None):
    return " ".join("changed" if i == change else f"{name}{i}" for i in range(n))


A, B, C, D, E = (text(name) for name in "abcde")
#: Groups: A with three null ids and 10; B with a null id and 11; C alone with a null id; D and E under one id.
ROWS = [
    (None, A), (None, A), (None, text("a", change=59)), (10, text("a", change=0)),
    (None, B), (11, text("b", change=0)), (None, C), (7, D), (7, E), (12, text("e", change=0)), (7, None),
]


@pytest.mark.parametrize("options", [{}, {"group_rows": 2, "block_rows": 2}])
def test_links_belong_to_the_text(spark, options):
    docs = spark.createDataFrame(ROWS, "doc_id long, text string").repartition(3)
    got = Counter(tuple(r) for r in near_duplicates.near_duplicates(docs, **options).collect())
    expected = [
        (None, None, None, 2), (None, None, None, 2), (None, None, None, 2), (10, 10, None, 2),
        (None, None, None, 1), (11, 11, None, 1), (None, None, None, 0), (7, 7, 7, 0), (7, 7, 7, 1), (12, 12, 7, 1), (7, 7, 7, 0),
    ]
    assert got == Counter(expected)


def test_one_row_of_each_group_stays(spark):
    docs = spark.createDataFrame([(*r, "x") for r in ROWS], "doc_id long, text string, _row string").repartition(3)
    kept = near_duplicates.deduplicated(docs)
    assert kept.columns == docs.columns
    rows = Counter((r.doc_id, r.text) for r in kept.collect())
    group_a = [r for r in rows if r[1] in (A, text("a", change=59), text("a", change=0))]
    assert len(group_a) == 1 and group_a[0][0] is None and set(rows.values()) == {1}
    assert set(rows) - set(group_a) == {(None, B), (None, C), (7, D), (7, E), (7, None)}
