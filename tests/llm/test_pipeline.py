from __future__ import annotations

import math

import duckdb
import pytest

import corpus_pipeline
from rankfence.llm import queries as q
from rankfence.llm.common import read_table


def test_stages_take_effect(spark, tiny):
    docs = read_table(spark, tiny, "documents")
    names, counts = docs.columns, [docs.count()]
    ids = {r["doc_id"] for r in docs.select("doc_id").collect()}
    for name, stage in corpus_pipeline.STAGES[:4]:
        docs = stage(spark, docs, tiny).cache()
        assert docs.columns == names, name
        now = {r["doc_id"] for r in docs.select("doc_id").collect()}
        assert now <= ids
        if name in ("exact_duplicates", "near_duplicates"):
            assert docs.count() == len(now)
        ids = now
        counts.append(docs.count())
    assert counts[0] >= counts[1] > counts[2] >= counts[3]
    assert corpus_pipeline.STAGES[4][1](spark, docs, tiny).where("not round_trip").count() == 0


def test_run(spark, tiny):
    found = corpus_pipeline.run(spark, tiny)
    assert found.count() > 100 and {"doc_id", "ids"} <= set(found.columns)


@pytest.mark.parametrize("name", [n for n, _ in corpus_pipeline.STAGES])
def test_stages_on_odd_rows(spark, tiny, name):
    """Nulls, blanks, repeated rows, a long text, columns with the operators' own names; then no rows at all."""
    long_text = " ".join(f"w{i % 97}x{i}" for i in range(3000))
    rows = [(1, None, "a"), (2, "", "a"), (3, " \t\n", None), (4, "a b c d e f", "b"), (4, "a b c d e f", "b"), (5, "a  b c d e f", "c"), (6, long_text, "b"), (7, long_text + " z", "b"), (None, "a b c d e f", "b"), (None, "only here", "a"), (8, "x" * 5000, "a")]
    wide = "doc_id long, text string, source string, lang string, n_chars long, size long, score double, band long, digest string, _row int, id long, copies long, tokens string"
    docs = spark.createDataFrame([(*r, "en", 0, 1, 0.5, 2, "d", 3, 4, 5, "t") for r in rows], wide)
    stage = dict(corpus_pipeline.STAGES)[name]
    found = stage(spark, docs, tiny)
    ids = [r["doc_id"] for r in found.collect()]
    assert set(ids) <= {r[0] for r in rows} and stage(spark, docs.limit(0), tiny).count() == 0
    if name == "tokens":
        assert len(ids) == len(rows) and found.where("not round_trip").count() == 0
    else:
        assert found.columns == docs.columns
    if name == "exact_duplicates":
        assert sorted(ids, key=str) == [3, 5, 6, 7, 8, None]
    if name == "near_duplicates":
        assert sorted(ids, key=str) == [1, 2, 3, 4, 6, 8, None, None]


def test_run_is_the_stages_in_turn(spark, tiny):
    docs = read_table(spark, tiny, "documents")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, tiny).cache()
    shown = lambda f: sorted((r["doc_id"], r["n_tokens"], tuple(r["ids"])) for r in f.collect())
    assert shown(corpus_pipeline.run(spark, tiny)) == shown(docs)


def cell(value):
    if value is None or (isinstance(value, float) and math.isnan(value)):
        return ""
    return repr(float(value)) if isinstance(value, (int, float)) and not isinstance(value, bool) else str(value)


@pytest.mark.parametrize("name", sorted(q.oracle_sql()))
def test_query_equals_sql(spark, tiny, name):
    duck = duckdb.connect()
    for table in ("documents", "embeddings", "labels"):
        duck.sql(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{tiny}/{table}.parquet')")
    ours, theirs = q.queries()[name](spark, tiny).toPandas(), duck.sql(q.oracle_sql()[name]).df()
    columns = sorted(ours.columns)
    assert columns == sorted(theirs.columns)
    rows = [sorted(tuple(map(cell, r)) for r in f[columns].itertuples(index=False)) for f in (ours, theirs)]
    assert rows[0] == rows[1]
