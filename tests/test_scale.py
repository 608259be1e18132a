"""The paths for long lists, many fractions and unbounded streams give what the short ones give, within their promises."""

from __future__ import annotations

import datetime
import decimal

import numpy as np
import pytest
from pyspark.sql import functions as F

from rankfence.functions import cells
from rankfence.functions.ranks import qtiles
from rankfence.operators import baselines, fences, grouped
from rankfence.operators.ir import totals
from rankfence.operators.joins import interval_join
from rankfence.operators.sampling import runs_by_key, sample_runs_arrow, sample_runs_sql
from rankfence.operators.store import SampleStore
from rankfence.session import materialise, release
from rankfence.streaming.fences import WindowSamples


def shown(frame):
    return sorted(map(str, frame.collect()))


@pytest.mark.parametrize(
    ("kind", "make"),
    [
        ("double", lambda i: float(i) / 4 if i % 9 else float("nan")),
        ("long", lambda i: i * 10**15),
        ("string", lambda i: f"k{i:05d}é"),
        ("date", lambda i: datetime.date(2020, 1, 1) + datetime.timedelta(days=i)),
        ("timestamp_ntz", lambda i: datetime.datetime(2020, 1, 1) + datetime.timedelta(minutes=i)),
        ("decimal(20,3)", lambda i: decimal.Decimal(i) / 8),
    ],
)
def test_few_and_many_cuts_agree(spark, kind, make, monkeypatch):
    rows = spark.createDataFrame([(make(i),) for i in range(300)] + [(None,)], f"v {kind}")
    cuts = sorted({make(i) for i in range(4, 300, 7) if make(i) == make(i)})
    inside = list(range(3, 20))

    def places():
        cell, kept = cells.cell_of(F.col("v"), cuts, inside)
        known = rows.where("v is not null")
        return shown(rows.select("v", cells.cuts_below(F.col("v"), cuts).alias("n"))), shown(known.select("v", cell.cast("long").alias("cell"), kept.alias("kept")))

    few = places()
    monkeypatch.setattr(cells, "FEW_CUTS", 0)
    assert places() == few
    monkeypatch.setattr(cells, "MOST_CUTS", 10)
    with pytest.raises(ValueError):
        places()


def keyed(spark, tiny):
    return sample_runs_sql(runs_by_key(spark.read.parquet(f"{tiny}/lineitem.parquet"), "l_extendedprice", "l_orderkey", 150), stride=30)


@pytest.mark.parametrize("tight", [False, True])
def test_short_and_long_lists_agree(spark, tiny, tight, monkeypatch):
    kept = materialise(keyed(spark, tiny), "samples")
    short = shown(fences.quantile_fences(kept, qtiles(40), tight))
    monkeypatch.setattr(fences, "ONE_TASK_ROWS", 10)
    assert shown(fences.quantile_fences(kept, qtiles(40), tight)) == short
    monkeypatch.setattr(fences, "FEW_FRACTIONS", 5)
    assert shown(fences.quantile_fences(kept, qtiles(40), tight)) == short
    assert fences.quantile_fences(kept.limit(0), qtiles(40), tight).count() == 0
    assert fences.quantile_fences(kept, [], tight).count() == 0


def test_tight_limits_hold_and_are_no_looser(spark, tiny):
    values = np.sort([r[0] for r in spark.read.parquet(f"{tiny}/lineitem.parquet").select("l_extendedprice").collect()])
    kept = materialise(keyed(spark, tiny), "samples")
    loose = {r["num"]: r for r in fences.quantile_fences(kept, qtiles(50)).collect()}
    for r in fences.quantile_fences(kept, qtiles(50), tight=True).collect():
        below = max(0, r["alpha"] - int(np.searchsorted(values, r["lo"], side="right")))
        above = max(0, int(np.searchsorted(values, r["hi"], side="left")) - r["alpha"])
        assert below <= r["max_rows_below"] <= loose[r["num"]]["max_rows_below"] and above <= r["max_rows_above"] <= loose[r["num"]]["max_rows_above"]
        assert loose[r["num"]]["lo"] <= r["lo"] and r["hi"] == loose[r["num"]]["hi"]


def test_groups_of_any_size_agree(spark, tiny):
    rows = spark.read.parquet(f"{tiny}/lineitem.parquet").withColumn("g", F.when(F.col("l_returnflag") != "N", F.col("l_returnflag"))).withColumn("h", F.col("l_linenumber") % 2)
    kept = materialise(sample_runs_sql(runs_by_key(rows, "l_extendedprice", "l_orderkey", 150, ("g", "h")), stride=10, keys=("g", "h")), "samples")
    by_window = grouped.grouped_fences(kept, ("g", "h"), qtiles(4))
    assert shown(by_window) == shown(grouped.grouped_fences(kept, ("g", "h"), qtiles(4), one_task_rows=5))
    assert by_window.where("g is null").count() == 6


@pytest.mark.parametrize("seed", range(8))
def test_window_state_is_bounded_and_encloses(seed):
    rng = np.random.default_rng(seed)
    held, seen = WindowSamples(50, 5, keep=64), []
    for _ in range(400):
        part = np.round(rng.exponential(100, rng.integers(0, 120)), rng.integers(0, 3))
        held.add(part)
        seen.append(part)
        assert held.points() < 50 + 2 * 64 + 64 * 12
    values = np.sort(np.concatenate(seen))
    found = held.fences(qtiles(10))
    assert found[0][-1] == len(values) and held.slack < 0.35 * len(values)
    for num, den, alpha, low, high, n in found:
        exact = values[alpha - 1]
        assert low <= exact <= high and alpha == -(-num * n // den)


def test_compacted_store_encloses_and_replays(spark, tiny, tmp_path):
    rows = spark.read.parquet(f"{tiny}/lineitem.parquet").select("l_orderkey", "l_extendedprice")
    values = np.sort([r[1] for r in rows.collect()])
    store = SampleStore(spark, str(tmp_path / "store"))
    for batch in range(4):
        store.append(sample_runs_arrow(rows.where(F.col("l_orderkey") % 4 == batch), "l_extendedprice", 500, stride=10), batch)
        if batch in (1, 2):
            store.compact(150)
            store.compact(150)
    assert store._open_batches() == ([0, 1, 2], [3])
    found = store.fences(qtiles(10)).collect()
    for r in found:
        assert r["lo"] <= values[r["alpha"] - 1] <= r["hi"]
        assert r["alpha"] - np.searchsorted(values, r["lo"], side="right") <= r["max_rows_below"] < len(values) / 10
    assert sum(r["hi"] - r["lo"] for r in found) > 0 and store.fences(qtiles(10)).count() == 9
    with pytest.raises(ValueError):
        store.fences(qtiles(10), tight=True)


def test_long_intervals_touch_few_cells(spark):
    points = spark.createDataFrame([(float(i),) for i in range(-50, 50)] + [(None,)], "x double")
    spans = [(1, 0.0, 1e6), (2, -1e6, 1e6), (3, 3.0, 4.5), (4, 5.0, 5.0), (5, None, 2.0), (6, -7.25, 9.5), (7, 8.0, 2.0)]
    found = interval_join(points, "x", spark.createDataFrame(spans, "id int, a double, b double"), "a", "b", 2.0)
    assert found.columns == ["x", "id", "a", "b"]
    expected = sorted((float(i), k) for i in range(-50, 50) for k, a, b in spans if a is not None and a <= i < b)
    assert sorted((r["x"], r["id"]) for r in found.collect()) == expected
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan


def test_narrowing_gives_up_instead_of_going_on(spark, tiny, monkeypatch):
    monkeypatch.setattr(baselines, "MOST_ROUNDS", 1)
    with pytest.raises(RuntimeError):
        baselines.narrowing_select(spark.read.parquet(f"{tiny}/lineitem.parquet"), "l_extendedprice", qtiles(2)[0], 50, "l_orderkey")


def test_released_tables_are_gone(spark):
    table = materialise(spark.range(5), "gone")
    assert table.count() == 5
    release(table)
    with pytest.raises(Exception, match="(?i)not exist|no such|FILE"):
        table.select("id").collect()


def test_totals_of_a_short_list(spark, tiny):
    kept = materialise(keyed(spark, tiny), "samples")
    total = totals(kept)
    first = fences.quantile_fences(kept, qtiles(2)).first()
    assert first["max_rows_below"] == total.slack and first["alpha"] == -(-total.n // 2)
