from __future__ import annotations

from datetime import datetime

import duckdb
import pytest

from rankfence.operators import baselines
from rankfence.plans import profile
from rankfence.plans.queries import ORACLE, QUERIES
from tests.test_queries import cell


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory) -> str:
    """Small tables with null values, one row in the last run of orders, and no events at all."""
    d = str(tmp_path_factory.mktemp("odd"))
    rows = [(i, i % 7, "O", None if i % 5 == 0 else float(i * 37 % 1009), datetime(2020, 1, 1), "1") for i in range(3001)]
    spark.createDataFrame(rows, "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string").write.parquet(f"{d}/orders.parquet")
    spark.createDataFrame([(i // 4, float(i % 50), float(i * 7 % 4001)) for i in range(9000)], "l_orderkey long, l_quantity double, l_extendedprice double").write.parquet(f"{d}/lineitem.parquet")
    for table, key, value in (("customer", "c_custkey", "c_acctbal"), ("supplier", "s_suppkey", "s_acctbal"), ("part", "p_partkey", "p_retailprice")):
        spark.createDataFrame([(i, None if i % 3 == 0 else i / 4) for i in range(100)], f"{key} long, {value} double").write.parquet(f"{d}/{table}.parquet")
    spark.createDataFrame([], "event_id long, user_id long, value double").write.parquet(f"{d}/events.parquet")
    return d


def as_sql(spark, name: str, d: str) -> list:
    """The rows of a query, which must read files and equal those of its SQL."""
    ours = QUERIES[name](spark, d)
    assert ours.inputFiles()
    connection = duckdb.connect()
    for table in ("customer", "supplier", "part", "orders", "lineitem", "events"):
        connection.sql(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{d}/{table}.parquet{'/*.parquet' if '/testdata/' not in d else ''}')")
    theirs = connection.sql(ORACLE[name]).fetchall()
    rows = ours.select(*connection.sql(ORACLE[name]).columns).collect()
    assert sorted(tuple(map(cell, r)) for r in rows) == sorted(tuple(map(cell, r)) for r in theirs)
    return rows


def test_rows_needed_for_the_runs_of_tables(spark, odd, tiny):
    rows = as_sql(spark, "isoefficiency_table", odd)
    assert {(r["fixture"], r["n"], r["run_rows"], r["samples"]) for r in rows} == {("uniform", 2400, 2400, 19), ("unequal", 9000, 9000, 71)}
    assert len(as_sql(spark, "isoefficiency_table", tiny)) == 36


def test_merge_times_of_the_lists_of_tables(spark, odd):
    rows = {(r["fixture"], r["p"]): r for r in as_sql(spark, "merge_cost_table", odd)}
    assert {k: r["list_rows"] for k, r in rows.items() if k[0] == "uniform"} == {("uniform", 2): 250, ("uniform", 4): 250, ("uniform", 8): 250, ("uniform", 16): 250}
    assert rows["unequal", 2]["list_rows"] == 100 and ("skewed", 2) not in rows


def test_winner_of_the_merges_changes_with_the_list(spark):
    rows = as_sql(spark, "merge_cost_table", "/root/testdata/sf0.01")
    assert {r["winner"] for r in rows} == {"bitonic", "splitters"}


def test_plans_for_the_elements_of_tables(spark, odd, tiny):
    rows = as_sql(spark, "param_plan", odd)
    assert {r["source"]: r["n"] for r in rows} == {"customer": 66, "supplier": 66, "part": 66, "orders": 2400, "lineitem": 9000}
    assert all(r["runs"] * r["run_rows"] >= r["n"] and r["samples_per_run"] <= r["run_rows"] for r in rows)
    assert len(as_sql(spark, "param_plan", tiny)) == 18


def test_steps_for_the_runs_of_tables(spark, odd, tiny):
    rows = {(r["fixture"], r["s"]): r for r in as_sql(spark, "seq_cost_table", odd)}
    assert {(k[0], r["n"], r["runs"]) for k, r in rows.items()} == {("uniform", 2400, 1), ("unequal", 9000, 1)}
    assert rows["uniform", 250]["merge"] == 0 and rows["uniform", 250]["memory"] == 2650
    several = as_sql(spark, "seq_cost_table", "/root/testdata/sf0.1")
    assert {(r["fixture"], r["n"]) for r in several} == {("uniform", 150000), ("skewed", 100000), ("unequal", 600000)} and all(r["merge"] > 0 for r in several)
    assert len(as_sql(spark, "seq_cost_table", tiny)) == 9


def test_traits_hold_on_a_table(spark, odd, tiny):
    for d, n in ((odd, 2400), (tiny, 1500)):
        rows = as_sql(spark, "method_traits", d)
        assert len(rows) == 8 and {(r["n"], r["alpha"]) for r in rows} == {(n, n // 2)}


def test_traits_of_odd_columns(spark):
    schema = "v double, k long"
    assert profile.kept_bounds(spark.createDataFrame([(None, 1)], schema), "v", "k", 10).count() == 0
    for values in ([3.5], [7.0] * 40, [None, -2.0, 0.0, 1e9]):
        rows = profile.kept_bounds(spark.createDataFrame(list(zip(values, range(len(values)), strict=True)), schema), "v", "k", 10).collect()
        assert len(rows) == 8 and all(r["kept"] for r in rows if r["method"] in ("run_fences", "recursive_partition", "full_memory", "narrowing"))


def test_a_method_off_its_bound_is_told(spark, monkeypatch):
    df = spark.range(1000).selectExpr("cast(id as double) as v", "id as k")
    monkeypatch.setattr(baselines, "partition_select", lambda df, value, fractions: spark.createDataFrame([(500.0,)], "value double"))
    monkeypatch.setattr(baselines, "marker_quantiles", lambda df, value, fractions: spark.createDataFrame([(560.0,)], "estimate double"))
    kept = {r["method"]: r["kept"] for r in profile.kept_bounds(df, "v", "k", 1200).collect()}
    assert [m for m, ok in sorted(kept.items()) if not ok] == ["constant_markers", "recursive_partition"]
