from __future__ import annotations

import datetime as dt
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from rankfence.functions.ranks import Fraction, qtiles
from rankfence.operators import exact, measures
from rankfence.operators.fences import fences, fences_indexed, merge_global, opening_slack, quantile_fences, rank_bounds
from rankfence.operators.grouped import compact, grouped_fences
from rankfence.operators.ir import totals
from rankfence.operators.sampling import runs_by_key, sample_runs_arrow, sample_runs_sql
from rankfence.session import materialise


def samples_of(spark, runs, stride, kind="long"):
    rows = [(i, v) for i, run in enumerate(runs) for v in run]
    return sample_runs_sql(spark.createDataFrame(rows, f"run long, v {kind}"), stride=stride)


def pairs(spark, runs, stride, alphas, n, tight=False):
    found = quantile_fences(samples_of(spark, runs, stride), [Fraction(a, n) for a in alphas], tight).collect()
    return {r["alpha"]: (r["lo"], r["hi"], r["lo_is_min"]) for r in found}


def test_one_run(spark):
    found = pairs(spark, [range(1, 9)], 2, [4, 3, 1], 8)
    assert found == {4: (4, 4, False), 3: (2, 4, False), 1: (1, 2, True)}


def test_two_runs(spark):
    assert pairs(spark, [[1, 3, 5, 7], [2, 4, 6, 8]], 2, [4, 5], 8) == {4: (3, 4, False), 5: (4, 7, False)}


def test_all_equal_and_full_sample(spark):
    found = pairs(spark, [[5] * 4, [5] * 4], 2, [1, 2, 3, 8], 8)
    assert {x[:2] for x in found.values()} == {(5, 5)} and found[2][2] and not found[3][2]
    assert {a: x[:2] for a, x in pairs(spark, [[1, 3, 5], [2, 4]], 1, [1, 2, 3, 4, 5], 5).items()} == {a: (a, a) for a in range(1, 6)}


def test_disjoint_runs_and_tail(spark):
    runs = [[1, 2, 3, 4], [11, 12, 13, 14]]
    assert pairs(spark, runs, 2, [6], 8)[6][:2] == (4, 12)
    assert pairs(spark, runs, 2, [6], 8, tight=True)[6][:2] == (12, 12)
    assert pairs(spark, [[1, 2, 3, 4, 5]], 2, [5], 5)[5][:2] == (4, 5)


def test_random_cases_enclose_and_keep_the_limits(spark):
    """Unequal runs, ties, any stride, every rank: one grouped job for all cases."""
    rng, rows, data, strides = random.Random(5), [], {}, {}
    for case in range(120):
        top = rng.choice([2, 5, 50])
        runs = [[rng.randint(0, top) for _ in range(rng.randint(1, 9))] for _ in range(rng.randint(1, 4))]
        data[case], strides[case] = runs, rng.randint(1, 5)
        rows += [(case, strides[case], i, v) for i, run in enumerate(runs) for v in run]
    table = spark.createDataFrame(rows, "case int, stride int, run long, v long")
    fractions = [Fraction(i, 12) for i in range(1, 13)]
    found = None
    for stride in range(1, 6):
        part = grouped_fences(sample_runs_sql(table.where(F.col("stride") == stride).select("case", "run", "v"), stride=stride, keys=("case",)), ("case",), fractions)
        found = part if found is None else found.unionByName(part)
    seen = 0
    for r in found.collect():
        ordered = sorted(v for run in data[r["case"]] for v in run)
        truth = ordered[r["alpha"] - 1]
        assert r["lo"] <= truth <= r["hi"]
        below = max(0, r["alpha"] - sum(v <= r["lo"] for v in ordered))
        above = max(0, sum(v < r["hi"] for v in ordered) - r["alpha"])
        assert below <= r["slack"] and above <= max(0, r["slack"] - 1)
        seen += 1
    assert seen == 120 * 12


@pytest.fixture(scope="module")
def prices(spark, tiny):
    return spark.read.parquet(f"{tiny}/orders.parquet").select("o_orderkey", "o_totalprice")


def test_forms_agree_on_equal_runs(spark, prices):
    kept = materialise(sample_runs_sql(runs_by_key(prices, "o_totalprice", "o_orderkey", 150), 30), "samples")
    total, merged = totals(kept), merge_global(kept, tight=True)
    assert (total.n, total.runs, total.slack) == (1500, 10, 40)
    by_prefix = [tuple(r)[:6] for r in fences(merged, total, qtiles(10)).orderBy("num").collect()]
    by_index = [tuple(r) for r in fences_indexed(merged, 1500, 150, 30, 10, qtiles(10), total.vmin).orderBy("num").collect()]
    assert by_prefix == by_index
    tight = fences(merged, total, qtiles(10), True, opening_slack(kept)).orderBy("num").collect()
    truth = np.sort([r[0] for r in prices.select("o_totalprice").collect()])
    for plain, close in zip(by_prefix, tight, strict=True):
        assert plain[3] <= close["lo"] <= truth[plain[2] - 1] <= close["hi"] <= plain[4]


def test_compaction_still_encloses(spark, prices):
    kept = materialise(sample_runs_sql(runs_by_key(prices, "o_totalprice", "o_orderkey", 150), stride=3), "samples")
    small, total = compact(merge_global(kept), totals(kept), 50)
    assert small.count() <= 51
    truth = np.sort([r[0] for r in prices.select("o_totalprice").collect()])
    for r in fences(small, total, qtiles(10)).collect():
        assert r["lo"] <= truth[r["alpha"] - 1] <= r["hi"]


def test_wrong_number_of_runs_is_noticed(spark, prices):
    """With the slack of one run instead of all, some lower fence passes the truth: the runs' number matters."""
    kept = materialise(sample_runs_sql(runs_by_key(prices, "o_totalprice", "o_orderkey % 10"), stride=50), "samples")
    total = totals(kept)
    broken = type(total)(total.n, 1, 0, total.vmin, total.vmax)
    truth = np.sort([r[0] for r in prices.select("o_totalprice").collect()])
    low = fences(merge_global(kept), broken, [Fraction(i, 100) for i in range(1, 100)]).collect()
    assert any(r["lo"] > truth[r["alpha"] - 1] for r in low)


def test_rank_bounds(spark):
    kept = materialise(samples_of(spark, [[1, 3, 5, 7], [2, 4, 6, 8]], 2), "samples")
    row = rank_bounds(spark.createDataFrame([(5,), (0,), (9,)], "x long"), merge_global(kept), totals(kept)).orderBy("x").collect()
    assert tuple(row[1])[1:] == (4, 6, 4, 6)
    assert row[0]["le_low"] == 0 and row[2]["le_low"] == 8


@pytest.mark.parametrize("selector", ["bisect", "worst_case", "random", "sort"])
def test_arrow_sampling_equals_sql(spark, prices, selector):
    one = prices.orderBy("o_orderkey").coalesce(1)
    by_arrow = sample_runs_arrow(one, "o_totalprice", 150, samples_per_run=7, selector=selector).orderBy("run", "seq").collect()
    by_sql = sample_runs_sql(runs_by_key(prices, "o_totalprice", "o_orderkey", 150), 7).orderBy("run", "seq").collect()
    assert [tuple(r)[1:] for r in by_arrow] == [tuple(r)[1:] for r in by_sql]


@pytest.mark.parametrize(
    ("kind", "values"),
    [
        ("string", ["b", "a", None, "ç", "a"]),
        ("date", [dt.date(2024, 1, d) for d in (3, 1, 2, 9)]),
        ("timestamp", [dt.datetime(2024, 1, 1, h) for h in (3, 1, 2)]),
        ("decimal(10,2)", [__import__("decimal").Decimal(x) for x in ("1.50", "-2.25", "0.00")]),
        ("double", [2.0, -0.0, 0.0, float("nan"), None, -5.5]),
        ("boolean", [True, False, True]),
        ("int", [3, 1, 2, None]),
    ],
)
def test_types(spark, kind, values):
    df = spark.createDataFrame([(v,) for v in values], f"x {kind}").coalesce(1)
    present = [v for v in values if v is not None]
    found = exact.exact_quantiles(df, "x", [Fraction(1, 2), Fraction(1, 1)], run_rows=2, stride=1).orderBy("num", "den").collect() if kind != "double" else None
    fence = quantile_fences(sample_runs_arrow(df, "x", 100, stride=1), [Fraction(1, 2)]).first()
    expected = sorted(present, key=lambda v: (v != v, v))[-(-len(present) // 2) - 1]
    assert fence["lo"] == expected == fence["hi"]
    if found:
        assert {r["value"] for r in found} >= {expected}


def test_empty_input(spark):
    empty = spark.createDataFrame([], "x long")
    assert quantile_fences(sample_runs_arrow(empty, "x", 10, stride=2), qtiles(4)).count() == 0
    assert exact.exact_quantiles(empty, "x", qtiles(4)).count() == 0


def test_exact_pass(spark, prices):
    truth = np.sort([r[0] for r in prices.select("o_totalprice").collect()])
    for limit in (None, 20):
        found = exact.exact_quantiles(prices, "o_totalprice", qtiles(10), run_rows=200, stride=20, max_candidates=limit).collect()
        assert len(found) == 9 and all(r["value"] == truth[r["alpha"] - 1] for r in found)


def test_measures_stay_under_their_ceilings(spark, prices):
    worst = {}
    for points in (15, 30):
        kept = materialise(sample_runs_sql(runs_by_key(prices, "o_totalprice", "o_orderkey", 150), points), "samples")
        rows = materialise(fences(merge_global(kept), totals(kept), qtiles(10, last=True)), "fences")
        located = materialise(measures.positions(prices, "o_totalprice", rows, exact.exact_from_bounds(prices, "o_totalprice", exact.enclosing(rows))), "located")
        span = max(r["open_span"] for r in measures.span_error(located).collect())
        worst[points] = span
        assert span <= 200 / points
        assert measures.gap_error(located, 10).first()[0] <= 1000 / points and measures.shift_error(located, 10).first()[0] <= 1000 / points
        assert measures.encloses(located).first()[0]
    assert worst[30] < worst[15]
