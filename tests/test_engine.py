from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from rankfence.functions.ranks import qtiles
from rankfence.operators import apps, baselines, exact, measures, merge
from rankfence.operators.fences import fences, merge_global, quantile_fences
from rankfence.operators.ir import totals
from rankfence.operators.sampling import runs_by_key, sample_runs_arrow, sample_runs_sql
from rankfence.operators.store import SampleStore
from rankfence.plans import profile
from rankfence.session import materialise
from rankfence.sources.datagen import gen_uniform, gen_zipf, zipf_cdf
from rankfence.sources.tables import load, save, stream_of


@pytest.mark.parametrize("make", [gen_uniform, gen_zipf])
def test_published_setting_on_a_million_keys(spark, make):
    """Ten runs of 100,000, 1000 points each: the spans of the published tables lie between 0.06 and 0.10 percent."""
    data = materialise(make(spark, 10**6, seed=3, parts=2).select("v"), "keys").coalesce(1)
    spans = {}
    for points in (500, 1000):
        kept = materialise(sample_runs_arrow(data, "v", 100_000, samples_per_run=points), "samples")
        total = totals(kept)
        assert (total.n, total.runs, total.slack) == (10**6, 10, 10 * (100_000 // points - 1))
        found = materialise(fences(merge_global(kept), total, qtiles(10)), "fences")
        located = materialise(measures.positions(data, "v", found, exact.exact_from_bounds(data, "v", exact.enclosing(found))), "located")
        spans[points] = [r["open_span"] for r in measures.span_error(located).collect()]
        assert max(spans[points]) <= 200 / points
        assert measures.encloses(located).first()[0]
    assert 0.03 <= np.mean(spans[1000]) <= 0.15
    assert 1.3 <= np.mean(spans[500]) / np.mean(spans[1000]) <= 3


def test_generators_repeat_and_follow_their_shares(spark):
    a, b = (gen_zipf(spark, 5000, 50, theta=0.2, seed=4, parts=p).orderBy("id").collect() for p in (1, 3))
    assert a == b
    top = max(np.unique([r["v"] for r in a], return_counts=True)[1]) / 5000
    assert abs(top - zipf_cdf(50, 0.2)[0]) < 0.03
    assert gen_uniform(spark, 1000, 10).select("v").distinct().count() == 10
    far = gen_zipf(spark, 4000, 10**7, theta=0.5, exact_up_to=10).select("v").distinct().count()
    assert far > 2000


def test_merges_agree(spark, tiny):
    kept = materialise(sample_runs_sql(runs_by_key(load(spark, tiny, "events"), "value", "event_id", 100), stride=10), "samples")
    expected = sorted((r["v"], r["w"]) for r in kept.collect())
    bitonic = merge.merge_bitonic(kept, 4).orderBy("block", "pos").collect()
    assert [(r["v"], r["w"]) for r in bitonic] == expected
    routed = merge.merge_by_splitters(kept, 4, 32)
    parts = routed.rdd.glom().map(lambda rows: [(r["bucket"], r["v"], r["w"]) for r in rows]).collect()
    flat = [x for part in parts for x in part]
    assert [(v, w) for _, v, w in flat] == expected and [b for b, _, _ in flat] == sorted(b for b, _, _ in flat)
    assert merge.bucket_expansion(routed, 4).first()[0] <= 1.5


def test_store_replays_and_adds(spark, tiny, tmp_path):
    orders = load(spark, tiny, "orders")
    store = SampleStore(spark, str(tmp_path / "store"))
    for _ in range(2):  # the second time replaces the first
        for batch, part in enumerate((orders.where("o_orderkey < 750"), orders.where("o_orderkey >= 750"))):
            store.append(sample_runs_sql(runs_by_key(part, "o_totalprice", "o_orderkey", 150), 30), batch)
    whole = quantile_fences(sample_runs_sql(runs_by_key(orders, "o_totalprice", "o_orderkey", 150), 30), qtiles(10))
    assert sorted(store.fences(qtiles(10)).collect()) == sorted(whole.collect())


def test_rivals(spark, tiny):
    orders = load(spark, tiny, "orders")
    truth = np.sort([r[0] for r in orders.select("o_totalprice").collect()])
    exact_rows = {(r["num"], r["value"]) for r in baselines.full_memory_quantile(orders, "o_totalprice", qtiles(4)).collect()}
    assert exact_rows == {(i, truth[-(-i * 1500 // 4) - 1]) for i in (1, 2, 3)}
    assert {(r["num"], r["value"]) for r in baselines.partition_select(orders, "o_totalprice", qtiles(4)).collect()} == exact_rows
    assert {(r["num"], r["value"]) for f in qtiles(4) for r in baselines.narrowing_select(orders, "o_totalprice", f, 100, "o_orderkey").collect()} == exact_rows
    assert {(r["num"], r["value"]) for r in baselines.native_quantiles(orders, "o_totalprice", qtiles(4)).collect()} == exact_rows
    for estimates in (
        baselines.adaptive_grid(orders, "o_totalprice", 100, qtiles(4)),
        baselines.fixed_grid(orders, "o_totalprice", 100, qtiles(4)),
        baselines.marker_quantiles(orders, "o_totalprice", qtiles(4), "o_orderkey"),
        baselines.marker_quantiles(orders, "o_totalprice", qtiles(4)),
    ):
        errors = measures.point_error(orders, "o_totalprice", estimates, 1500).collect()
        assert len(errors) == 3 and max(r["error"] for r in errors) < 5


def test_applications(spark, tiny):
    lines = load(spark, tiny, "lineitem")
    kept = sample_runs_sql(runs_by_key(lines, "l_extendedprice", "l_orderkey", 150), stride=20)
    parts = apps.partition_for_sort(lines, "l_extendedprice", kept, 1000, lines.count())
    chunks = parts.select("l_extendedprice").rdd.glom().map(lambda rows: [r[0] for r in rows]).collect()
    flat = [x for c in chunks for x in c]
    assert flat == sorted(flat) and len(flat) == lines.count()
    hist = apps.equi_depth_histogram(lines, "l_extendedprice", kept, 10).collect()
    assert sum(r["rows"] for r in hist) == lines.count()
    assert max(r["imbalance"] for r in apps.balanced_split(lines, "l_extendedprice", kept, 4).collect()) < 0.2


def test_measured_profiles(spark, tiny):
    lines = load(spark, tiny, "lineitem")
    shares = profile.phase_profile(lines, "l_extendedprice", 2, 1000, 50).collect()
    assert {r["phase"] for r in shares} == {"scan", "sampling", "local_merge", "global_merge", "fences"} and abs(sum(r["fraction"] for r in shares) - 1) < 1e-9
    row = profile.passes(lines, "l_extendedprice", 500, 50).first()
    assert row["rows"] == row["rows_seen"] == lines.count() and row["rows_kept"] < row["rows"] / 10
    assert 0 < profile.io_share(lines, "l_extendedprice", 1000, 50) <= 1
    report = profile.scale_report("speed_up", lambda n, p: gen_uniform(spark, n, parts=p), "v", [1, 2], 20000, 1000, 50, spark)
    assert report.count() == 2
    assert profile.merge_work(100, 4) == {"range": (1, 100), "splitters": (1, 100), "bitonic": (3, 300)}


def test_sources_and_sinks(spark, tiny, tmp_path):
    region = load(spark, tiny, "region")
    for fmt in ("parquet", "csv", "json", "orc"):
        save(region, str(tmp_path / f"region.{fmt}"), fmt)
        assert load(spark, str(tmp_path), "region", fmt).count() == region.count()
    save(region, "", "noop")
    with pytest.raises(ValueError):
        save(region, "", "xml")


def test_plan_prunes_and_pushes(spark, tiny):
    lines = load(spark, tiny, "lineitem").where("l_returnflag = 'R'")
    plan = sample_runs_arrow(lines, "l_extendedprice", 1000, stride=10)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_extendedprice:double,l_returnflag:string>" in plan and "EqualTo(l_returnflag,R)" in plan and "Exchange" not in plan


def test_stream_into_store(spark, tiny, tmp_path):
    from rankfence.streaming.fences import into_store

    events = load(spark, tiny, "events")
    source = str(tmp_path / "source")
    events.repartition(3).write.parquet(source)
    store = SampleStore(spark, str(tmp_path / "store"))
    query = into_store(stream_of(spark, source, events.schema), "value", store, 200, 10).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    query.awaitTermination(120)
    truth = np.sort([r[0] for r in events.select("value").collect()])
    found = store.fences(qtiles(10)).collect()
    assert len(found) == 9 and all(r["lo"] <= truth[r["alpha"] - 1] <= r["hi"] for r in found)


def test_windowed_stream(spark, tiny, tmp_path):
    from rankfence.streaming.fences import windowed_fences

    events = load(spark, tiny, "events").where("ts < timestamp_ntz'2024-01-08'")
    late = spark.createDataFrame([(-1, "2024-03-01 00:00:00")], "event_id long, t string").select("event_id", F.to_timestamp_ntz("t").alias("ts"), F.lit(1.0).alias("value"))
    source = str(tmp_path / "source")
    events.select("event_id", "ts", "value").coalesce(1).write.parquet(source)
    late.coalesce(1).write.mode("append").parquet(source)
    stream = stream_of(spark, source, late.schema)
    query = windowed_fences(stream, "ts", "value", "1 day", "1 hour", qtiles(4), 50, 5).writeStream.format("memory").queryName("fenced").outputMode("append").option("checkpointLocation", str(tmp_path / "ck")).start()
    query.processAllAvailable()
    query.processAllAvailable()
    query.stop()
    rows = spark.table("fenced").collect()
    by_day = {}
    for r in events.collect():
        by_day.setdefault(r["ts"].date(), []).append(r["value"])
    assert rows
    for r in rows:
        own = sorted(by_day[r["window_start"].date()])
        assert r["n"] <= len(own)
        if r["n"] == len(own):
            assert r["lo"] <= own[r["alpha"] - 1] <= r["hi"]


def test_sql_surface(spark, tiny):
    from rankfence.sqlapi import publish, register

    register(spark)
    load(spark, tiny, "orders").select("o_orderstatus", F.col("o_totalprice").alias("v")).createOrReplaceTempView("prices")
    rows = spark.sql("SELECT * FROM fence_table(TABLE(SELECT v FROM prices) WITH SINGLE PARTITION, 4, 200, 10)").collect()
    truth = sorted(r["v"] for r in spark.table("prices").collect())
    assert len(rows) == 3 and all(r["lo"] <= truth[r["alpha"] - 1] <= r["hi"] for r in rows)
    picked = spark.sql("SELECT o_orderstatus, run_samples(v, 100) AS s FROM prices GROUP BY o_orderstatus")
    picked.createOrReplaceTempView("picked")
    assert spark.sql("SELECT rank_in(s, 1e9D) AS r, size(s) AS n FROM picked").where("r <> n").count() == 0
    publish(spark, sample_runs_sql(runs_by_key(load(spark, tiny, "orders"), "o_totalprice", "o_orderkey", 150), stride=10))
    assert spark.sql("SELECT max(cum_w) FROM merged").first()[0] == 1500
