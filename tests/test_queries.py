from __future__ import annotations

import math

import duckdb
import pytest

from rankfence.plans.queries import ORACLE, QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
@pytest.fixture(scope="module")
def duck(tiny):
    connection = duckdb.connect()
    for name in TABLES:
        connection.sql(f"CREATE VIEW {name} AS SELECT * FROM read_parquet('{tiny}/{name}.parquet')")
    return connection


def cell(value):
    if value is None or (isinstance(value, float) and math.isnan(value)):
        return ""
    return repr(float(value)) if isinstance(value, (int, float)) and not isinstance(value, bool) else str(value)


@pytest.mark.parametrize("name", sorted(ORACLE))
def test_query_equals_sql(spark, duck, tiny, name):
    ours = QUERIES[name](spark, tiny).toPandas()
    theirs = duck.sql(ORACLE[name]).df()
    columns = sorted(ours.columns)
    assert columns == sorted(theirs.columns)
    rows = [sorted(tuple(map(cell, r)) for r in frame[columns].itertuples(index=False)) for frame in (ours, theirs)]
    assert rows[0] == rows[1]


def test_every_oracle_has_a_query():
    assert set(ORACLE) <= set(QUERIES)


def test_fences_of_every_component(spark, tiny):
    size = spark.read.parquet(f"{tiny}/embeddings.parquet").selectExpr("max(size(embedding))").first()[0]
    assert {r["dim"] for r in QUERIES["embedding_dim_fences"](spark, tiny).select("dim").distinct().collect()} == set(range(size))


@pytest.mark.parametrize("name", ["rank_bounds_every_value", "rank_bounds_every_hold"])
def test_ranks_of_every_order(spark, tiny, name):
    assert QUERIES[name](spark, tiny).count() == spark.read.parquet(f"{tiny}/orders.parquet").count()
