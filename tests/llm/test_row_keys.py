"""Repeated and null ids: just one row of a group stays, and no link is lost."""

from __future__ import annotations

import pytest

from rankfence.llm import op06_exact_dedup, op10_minhash
from rankfence.llm.components import components


def table(spark, rows):
    return spark.createDataFrame([(i, t, k) for k, (i, t) in enumerate(rows)], "doc_id long, text string, digest int")


def kept(frame):
    return sorted(((r["doc_id"], r["text"]) for r in frame.collect()), key=str)


@pytest.mark.parametrize(
    ("rows", "stay"),
    [
        ([(1, "aa bb"), (None, "aabb"), (None, "zzz"), (7, "q q"), (7, "q q")], [(1, "aa bb"), (None, "zzz"), (7, "q q")]),
        ([(None, "x"), (None, "x"), (None, "x ")], [(None, "x ")]),
        ([(3, "a b"), (3, "c d"), (2, "c d"), (3, "ab")], [(2, "c d"), (3, "a b")]),
        ([(5, None), (5, ""), (4, " ")], [(4, " ")]),
        ([(5, "ab c"), (5, "a bc"), (5, "a bc")], None),
    ],
)
def test_one_row_of_each_group_stays(spark, rows, stay):
    frame = table(spark, rows)
    found = op06_exact_dedup.without_repeats(frame)
    assert found.columns == frame.columns
    if stay is None:
        assert len(kept(found)) == 1
    else:
        assert kept(found) == sorted(stay, key=str)
    decided = op06_exact_dedup.exact_dedup(frame).collect()
    assert len(decided) == len(rows) and sum(r["kept"] for r in decided) == len({r["text_sha256"] for r in decided})


WORDS = [f"w{i}" for i in range(60)]
OTHER = [f"v{i}" for i in range(60)]


def near(words, at):
    return " ".join([*words[:at], "changed", *words[at + 1 :]])


def test_a_repeated_id_with_two_texts_loses_no_link(spark):
    rows = [(4, " ".join(WORDS)), (4, " ".join(OTHER)), (5, near(WORDS, 0)), (6, near(OTHER, 59)), (9, "a b c d e f g h"), (9, "a b c d e f g h")]
    found = {(r["doc_id"], r["component_id"], r["kept"]) for r in op10_minhash.near_duplicates(table(spark, rows)).collect()}
    assert found == {(4, 4, True), (5, 4, False), (6, 4, False), (9, 9, True)}
    assert len(kept(op10_minhash.without_near_duplicates(table(spark, rows)))) == 2


def test_texts_of_one_id_in_two_families_join_them(spark):
    rows = [(2, near(WORDS, 0)), (8, " ".join(WORDS)), (8, " ".join(OTHER)), (3, " ".join(OTHER)), (7, near(OTHER, 0))]
    found = {r["doc_id"]: r["component_id"] for r in op10_minhash.near_duplicates(table(spark, rows)).collect()}
    assert found == {2: 2, 8: 2, 3: 2, 7: 2}


def test_components_that_do_not_settle_are_an_error(spark, monkeypatch):
    monkeypatch.setattr("rankfence.llm.components.MAX_ROUNDS", 1)
    with pytest.raises(RuntimeError):
        components(spark.createDataFrame([(i, i + 1) for i in range(60)], "a long, b long"))
