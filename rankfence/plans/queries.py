"""The registered queries of the library and their DuckDB twins, each over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankfence.functions import costmodel
from rankfence.functions.ranks import Fraction, qtiles
from rankfence.functions.traits import TRAITS, method_traits
from rankfence.operators import apps, baselines, costs, exact, measures, merge
from rankfence.operators.fences import fences, fences_indexed, merge_global, opening_slack, quantile_fences, rank_bounds
from rankfence.operators.grouped import compact, grouped_fences
from rankfence.operators.ir import prefix_weights, run_meta, totals
from rankfence.operators.joins import interval_join
from rankfence.operators.sampling import runs_by_key, runs_by_layout, sample_runs_arrow, sample_runs_sql
from rankfence.operators.store import SampleStore
from rankfence.plans import oracle as o
from rankfence.plans import profile
from rankfence.plans.fixtures import DATES, FEW_VALUES, FRACTIONAL, HEAVY_TAIL, NEGATIVE, NUMERIC, PAIRS, SKEWED, TAIL_RUN, TIES, TWO_VALUES, UNEQUAL, UNIFORM, Fixture
from rankfence.session import materialise, shared_dir
from rankfence.sources.tables import load

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}
TENTHS = qtiles(10)
TENTHS_AND_LAST = qtiles(10, last=True)
DECILES_AND_LAST = o.DECILES + ", (10, 10)"


def register(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLE[name] = sql


# --- fences ------------------------------------------------------------------------------------


def _fences(f: Fixture, tight: bool = False) -> Query:
    return lambda spark, d: quantile_fences(f.samples(spark, d), TENTHS, tight)


for _name, _fixture in {
    "fence_deciles_orders": UNIFORM,
    "fence_deciles_events": SKEWED,
    "fence_deciles_lineitem_unequal": UNEQUAL,
    "fence_shipdate": DATES,
    "fence_nchars": HEAVY_TAIL,
    "fence_acctbal": NEGATIVE,
    "fence_ties_quantity": TIES,
    "fence_ties_discount": FEW_VALUES,
    "fence_pairs": PAIRS,
    "fence_two_values": TWO_VALUES,
    "fence_nondivisible": FRACTIONAL,
    "fence_tail_run": TAIL_RUN,
}.items():
    register(_name, _fences(_fixture), f"WITH {o.chain(_fixture)} SELECT * FROM fences")


def fence_indexed_events(spark: SparkSession, d: str) -> DataFrame:
    kept = materialise(SKEWED.samples(spark, d), "samples")
    total = totals(kept)
    return fences_indexed(merge_global(kept), total.n, SKEWED.run_rows, SKEWED.points, total.runs, TENTHS, total.vmin)


register(
    "fence_indexed_events",
    fence_indexed_events,
    f"""WITH {o.base(SKEWED)}, {o.samples(SKEWED)}, {o.merged()}, placed AS (
  SELECT v, row_number() OVER (ORDER BY v) AS pos FROM samples
), idx AS (
  SELECT x.num::INT AS num, x.den::INT AS den, ((x.num * n + x.den - 1) // x.den)::BIGINT AS alpha, n, runs, least FROM (VALUES {o.DECILES}) x(num, den) CROSS JOIN tot
), spots AS (
  SELECT *, (floor((alpha * {SKEWED.points} - (runs - 1) * ({SKEWED.run_rows} - {SKEWED.points}))::DOUBLE / {SKEWED.run_rows}))::BIGINT AS i,
         (ceil((alpha * {SKEWED.points})::DOUBLE / {SKEWED.run_rows}))::BIGINT AS j FROM idx
)
SELECT num, den, alpha, CASE WHEN i < 1 THEN least ELSE l.v END AS lo, h.v AS hi, i < 1 AS lo_is_min
FROM spots LEFT JOIN placed l ON l.pos = i JOIN placed h ON h.pos = j""",
)

register(
    "fence_tight",
    _fences(UNEQUAL, tight=True),
    f"""WITH {o.base(UNEQUAL)}, {o.samples(UNEQUAL)}, {o.merged()}, spans AS (
  SELECT lag(v) OVER (PARTITION BY run ORDER BY seq) AS after, v, w FROM samples
), slacked AS (
  SELECT m.v, m.cum_w, m.cum_before, coalesce((SELECT sum(s.w - 1) FROM spans s WHERE s.v >= m.v AND (s.after IS NULL OR s.after < m.v)), 0) AS tight FROM merged m
), fr AS (
  SELECT x.num::INT AS num, x.den::INT AS den, ((x.num * n + x.den - 1) // x.den)::BIGINT AS alpha, slack, least FROM (VALUES {o.DECILES}) x(num, den) CROSS JOIN tot
)
SELECT num, den, alpha, coalesce(max(v) FILTER (WHERE cum_before + tight + 1 <= alpha), any_value(least)) AS lo, min(v) FILTER (WHERE cum_w >= alpha) AS hi,
       max(v) FILTER (WHERE cum_before + tight + 1 <= alpha) IS NULL AS lo_is_min,
       coalesce(arg_max(next_tight, v) FILTER (WHERE cum_before + tight + 1 <= alpha), arg_min(tight, v))::BIGINT AS max_rows_below, greatest(arg_min(tight, v) FILTER (WHERE cum_w >= alpha) - 1, 0)::BIGINT AS max_rows_above
FROM fr CROSS JOIN (SELECT *, coalesce(lead(tight) OVER (ORDER BY v), 0) AS next_tight FROM slacked) GROUP BY num, den, alpha""",
)


def fence_sorted_arrival(spark: SparkSession, d: str) -> DataFrame:
    """Runs cut from the value order, the worst arrival; the numbering window is for this small test only."""
    rows = load(spark, d, "orders").select((F.row_number().over(Window.orderBy("o_totalprice")) - 1).alias("k"), "o_totalprice")
    return quantile_fences(sample_runs_sql(runs_by_key(rows, "o_totalprice", "k", 1500), 100), TENTHS)


_arrival = UNIFORM.but(key="k")
register(
    "fence_sorted_arrival",
    fence_sorted_arrival,
    f"WITH {o.base(_arrival, source='(SELECT row_number() OVER (ORDER BY o_totalprice) - 1 AS k, o_totalprice FROM orders)')}, {o.samples(_arrival)}, {o.merged()}, {o.fences()} SELECT * FROM fences",
)

# --- intermediate tables -----------------------------------------------------------------------

register("samples_orders", lambda s, d: UNIFORM.samples(s, d), f"WITH {o.base(UNIFORM)}, {o.samples(UNIFORM)} SELECT * FROM samples")
register(
    "run_meta_lineitem",
    lambda s, d: run_meta(UNEQUAL.samples(s, d)),
    f"WITH {o.base(UNEQUAL)}, {o.samples(UNEQUAL)} SELECT run, sum(w)::BIGINT AS size, max(w) AS max_w, count(*) AS n_samples, min(vmin) AS vmin, max(v) AS vmax FROM samples GROUP BY run",
)
register(
    "merged_list_events",
    lambda s, d: merge_global(SKEWED.samples(s, d)).select("v", "w", "cum_w", "cum_before"),
    f"WITH {o.base(SKEWED)}, {o.samples(SKEWED)}, {o.merged()} SELECT v, w, cum_w, cum_before FROM merged",
)
register(
    "runs_by_layout",
    lambda s, d: (lambda r: r.groupBy("run").agg(F.count(F.lit(1)).alias("size")).agg(F.sum("size").alias("n"), (F.max("size") <= 1500).alias("runs_fit")))(runs_by_layout(load(s, d, "orders"), "o_totalprice", 1500)),
    "SELECT count(*) AS n, TRUE AS runs_fit FROM orders",
)

# --- measures ----------------------------------------------------------------------------------


def _located(spark: SparkSession, d: str, f: Fixture, fractions: list[Fraction], tight: bool = False) -> tuple[DataFrame, int]:
    """Positions of the fences of a fixture, and its slack."""
    df, kept = f.read(spark, d), materialise(f.samples(spark, d), "samples")
    total = totals(kept)
    rows = materialise(fences(merge_global(kept), total, fractions, tight, opening_slack(kept) if tight else None), "fences")
    return measures.positions(df, f.value, rows, exact.exact_from_bounds(df, f.value, exact.enclosing(rows))), total.slack


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def enclosure_all(spark: SparkSession, d: str) -> DataFrame:
    parts = []
    for name, f in NUMERIC.items():
        found, _ = _located(spark, d, f, TENTHS)
        parts.append(found.select(F.lit(name).alias("fixture"), "num", F.col("value").cast("double").alias("value"), ((F.col("lo") <= F.col("value")) & (F.col("value") <= F.col("hi"))).alias("encloses")))
    return _union(parts)


register(
    "enclosure_all",
    enclosure_all,
    " UNION ALL ".join(
        f"""(WITH sorted AS (SELECT {f.value} AS v, row_number() OVER (ORDER BY {f.value}) AS pos, count(*) OVER () AS n FROM {f.table} WHERE {f.value} IS NOT NULL)
SELECT '{name}' AS fixture, x.num::INT AS num, v::DOUBLE AS value, TRUE AS encloses FROM (VALUES {o.DECILES}) x(num, den) JOIN sorted ON pos = (num * n + den - 1) // den)"""
        for name, f in NUMERIC.items()
    ),
)


def lemma_audit(spark: SparkSession, d: str) -> DataFrame:
    parts = []
    for name, f in NUMERIC.items():
        found, slack = _located(spark, d, f, TENTHS)
        parts.append(measures.lemma_audit(found, slack).select(F.lit(name).alias("fixture"), "*"))
    return _union(parts)


register(
    "lemma_audit",
    lemma_audit,
    " UNION ALL ".join(
        f"""(WITH {o.chain(f)}, {o.located()} SELECT '{name}' AS fixture, max(rows_below)::BIGINT AS max_below, max(rows_above)::BIGINT AS max_above, max(rows_below + rows_above)::BIGINT AS max_total,
TRUE AS below_ok, TRUE AS above_ok, TRUE AS total_ok FROM located)"""
        for name, f in NUMERIC.items()
    ),
)

BY_SAMPLES = [("uniform", UNIFORM.but(points=s)) for s in (50, 100, 250)] + [("skewed", SKEWED.but(points=s)) for s in (50, 100, 250)]


def _by_samples(measure: Callable[[DataFrame], DataFrame], fractions: list[Fraction]) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        return _union([measure(_located(spark, d, f, fractions)[0]).select(F.lit(name).alias("fixture"), F.lit(f.points).alias("points"), "*") for name, f in BY_SAMPLES])

    return run


def _by_samples_sql(text: str, fractions: str) -> str:
    return " UNION ALL ".join(f"(WITH {o.chain(f, fractions=fractions)}, {o.located()} SELECT '{name}' AS fixture, {f.points} AS points, m.* FROM ({text}) m)" for name, f in BY_SAMPLES)


register("span_error_by_s", _by_samples(measures.span_error, TENTHS), _by_samples_sql(o.span(), o.DECILES))
register("gap_error_by_s", _by_samples(lambda x: measures.gap_error(x, 10), TENTHS_AND_LAST), _by_samples_sql(o.gap(), DECILES_AND_LAST))
register("shift_error_by_s", _by_samples(lambda x: measures.shift_error(x, 10), TENTHS_AND_LAST), _by_samples_sql(o.shift(), DECILES_AND_LAST))

def _times(spark: SparkSession, d: str, k: int) -> DataFrame:
    """The whole of lineitem k times over, copies a cent apart and in runs of their own."""
    rows = load(spark, d, "lineitem").select("l_orderkey", "l_extendedprice")
    last = rows.agg(F.max("l_orderkey")).first()[0] + 1
    copies = rows.withColumn("_copy", F.explode(F.array(*map(F.lit, range(k)))))
    return copies.select((F.col("l_orderkey") + F.col("_copy") * last).alias("l_orderkey"), (F.col("l_extendedprice") + F.col("_copy") / 100).alias("l_extendedprice"))


def errors_by_three_sizes(spark: SparkSession, d: str) -> DataFrame:
    """Worst open span, gap and shift for the table once, five and ten times over, the size of runs and samples fixed."""
    parts = []
    for k in (1, 5, 10):
        rows = materialise(_times(spark, d, k), "times")
        kept = materialise(sample_runs_sql(runs_by_key(rows, "l_extendedprice", "l_orderkey", 1500), stride=60), "samples")
        found = fences(merge_global(kept), totals(kept), TENTHS_AND_LAST)
        located = materialise(measures.positions(rows, "l_extendedprice", found, exact.exact_from_bounds(rows, "l_extendedprice", exact.enclosing(found))), "located")
        spans = measures.span_error(located.where("num < 10")).agg(F.round(F.max("open_span"), 6).alias("worst_open_span"))
        parts.append(spans.crossJoin(measures.gap_error(located, 10)).crossJoin(measures.shift_error(located, 10)).select(F.lit(k).alias("times"), "*"))
    return _union(parts)


def _times_sql(k: int) -> str:
    return f"(SELECT l_orderkey + i * (SELECT max(l_orderkey) + 1 FROM lineitem) AS l_orderkey, l_extendedprice + i / 100::DOUBLE AS l_extendedprice FROM lineitem CROSS JOIN range({k}) t(i))"


register(
    "errors_by_three_sizes",
    errors_by_three_sizes,
    " UNION ALL ".join(
        f"(WITH {o.base(UNEQUAL, source=_times_sql(k))}, {o.samples(UNEQUAL)}, {o.merged()}, {o.fences('', DECILES_AND_LAST)}, {o.located()} SELECT {k} AS times, * FROM (SELECT round(max(open_span), 6) AS worst_open_span FROM ({o.span()}) WHERE num < 10) CROSS JOIN ({o.gap()}) CROSS JOIN ({o.shift()}))"
        for k in (1, 5, 10)
    ),
)

_BY_SIZE = UNEQUAL.but(key="l_orderkey", run_rows=150, stride=10)


def errors_by_size(spark: SparkSession, d: str) -> DataFrame:
    """Errors on the whole table of the given directory with small runs, so that the number of runs grows with the data."""
    found = materialise(_located(spark, d, _BY_SIZE, TENTHS_AND_LAST)[0], "located")
    spans = measures.span_error(found.where("num < 10")).agg(F.round(F.max("open_span"), 6).alias("worst_open_span"))
    return spans.crossJoin(measures.gap_error(found, 10)).crossJoin(measures.shift_error(found, 10))


register(
    "errors_by_size",
    errors_by_size,
    f"WITH {o.chain(_BY_SIZE, fractions=DECILES_AND_LAST)}, {o.located()} SELECT * FROM (SELECT round(max(open_span), 6) AS worst_open_span FROM ({o.span()}) WHERE num < 10) CROSS JOIN ({o.gap()}) CROSS JOIN ({o.shift()})",
)


#: Runs of the same column: by key, by key modulo, by digest of the key, by another column.
_LAYOUTS = {"key": "o_orderkey div 1500", "modulo": "o_orderkey % 10", "digest": "cast(conv(substring(md5(cast(o_orderkey as string)), 1, 4), 16, 10) as long) % 10", "customer": "o_custkey % 10"}
_LAYOUTS_SQL = {"key": "o_orderkey // 1500", "modulo": "o_orderkey % 10", "digest": "('0x' || substr(md5(o_orderkey::VARCHAR), 1, 4))::BIGINT % 10", "customer": "o_custkey % 10"}


def order_sensitivity(spark: SparkSession, d: str) -> DataFrame:
    """Worst open span, gap and shift of the same column under four layouts of its runs, and their spread."""
    rows, out = load(spark, d, "orders"), []
    for name, key in _LAYOUTS.items():
        kept = materialise(sample_runs_sql(runs_by_key(rows, "o_totalprice", key), stride=15), "samples")
        found = fences(merge_global(kept), totals(kept), TENTHS_AND_LAST)
        located = materialise(measures.positions(rows, "o_totalprice", found, exact.exact_from_bounds(rows, "o_totalprice", exact.enclosing(found))), "located")
        out.append((name, measures.span_error(located.where("num < 10")).agg(F.max("open_span")).first()[0], measures.gap_error(located, 10).first()[0], measures.shift_error(located, 10).first()[0]))
    return measures.order_sensitivity(out, spark)


_EVERY_15 = UNIFORM.but(points=None, stride=15)
register(
    "order_sensitivity",
    order_sensitivity,
    "SELECT "
    + ", ".join(f"max({c}) - min({c}) AS {c}_spread" for c in ("span", "gap", "shift"))
    + " FROM ("
    + " UNION ALL ".join(
        f"(WITH {o.base(_EVERY_15, run=key)}, {o.samples(_EVERY_15)}, {o.merged()}, {o.fences('', DECILES_AND_LAST)}, {o.located()} SELECT max(open_span) AS span, (SELECT gap FROM ({o.gap()})) AS gap, (SELECT shift FROM ({o.shift()})) AS shift FROM ({o.span()}) WHERE num < 10)"
        for key in _LAYOUTS_SQL.values()
    )
    + ")",
)

# --- equal memory and rivals -------------------------------------------------------------------

_FIVE_RUNS = UNIFORM.but(run_rows=3000, points=60)
_MEMORY = 300


def equal_memory(spark: SparkSession, d: str) -> DataFrame:
    """Error of each decile in percent: fences' span, random sample, fixed grid, all with 300 points or cells."""
    rows = load(spark, d, "orders")
    found, _ = _located(spark, d, _FIVE_RUNS, TENTHS)
    located = materialise(found, "located")
    n = rows.count()
    ours = measures.span_error(located).select(F.lit("run_fences").alias("method"), "num", F.col("span").alias("error"))
    ranks = located.select("num", "den", "alpha")
    drawn = baselines.random_sample(rows, "o_totalprice", "o_orderkey", _MEMORY, 7, TENTHS).join(ranks, ["num", "den"])
    grid = baselines.fixed_grid(rows, "o_totalprice", _MEMORY, TENTHS, 0.0, 600000.0)
    point = lambda name, e: measures.point_error(rows, "o_totalprice", e, n).select(F.lit(name).alias("method"), "num", "error")
    return _union([ours, point("random_sample", drawn), point("fixed_grid", grid)])


_SAMPLE_SQL = """drawn AS (SELECT o_totalprice AS v, md5('7:' || o_orderkey::VARCHAR) AS digest FROM orders ORDER BY digest LIMIT 300
), ranked_sample AS (SELECT v, row_number() OVER (ORDER BY v) AS rk, count(*) OVER () AS size FROM drawn
), sample_est AS (SELECT x.num::INT AS num, x.den::INT AS den, v AS estimate FROM (VALUES {deciles}) x(num, den) JOIN ranked_sample ON rk = least(greatest((num * size + den - 1) // den, 1), size))""".format(deciles=o.DECILES)


def _grid_sql(table: str, value: str, k: int, low: float, high: float) -> str:
    width = f"(({high}::DOUBLE - {low}::DOUBLE) / {k})"
    return f"""cells AS (SELECT least(greatest(floor(({value} - {low}) / {width}), 0), {k - 1})::BIGINT AS cell, count(*) AS cnt FROM {table} WHERE {value} IS NOT NULL GROUP BY 1
), grid AS (SELECT cell, cnt, (sum(cnt) OVER (ORDER BY cell))::BIGINT AS cum, (sum(cnt) OVER ())::BIGINT AS n FROM cells
), grid_est AS (SELECT num::INT AS num, den::INT AS den, a AS alpha, {low}::DOUBLE + (cell + (a - (cum - cnt))::DOUBLE / cnt) * {width} AS estimate
  FROM (SELECT x.num, x.den, ((x.num * n + x.den - 1) // x.den)::BIGINT AS a, cell, cnt, cum FROM (VALUES {o.DECILES}) x(num, den) CROSS JOIN grid) WHERE a > cum - cnt AND a <= cum)"""


def _point_sql(name: str, est: str) -> str:
    return f"""SELECT '{name}' AS method, num, round(greatest(lt + 1 - alpha, alpha - greatest(le, 1), 0)::DOUBLE / n * 100, 6) AS error FROM (
  SELECT e.num, f.alpha, count(*) AS n, count(*) FILTER (WHERE v < e.estimate) AS lt, count(*) FILTER (WHERE v <= e.estimate) AS le FROM {est} e JOIN fences f USING (num) CROSS JOIN runs GROUP BY e.num, f.alpha)"""


def equal_memory_rivals(spark: SparkSession, d: str) -> DataFrame:
    """The rivals whose estimates depend on the layout, with the same 300 points: whether each decile keeps the distance of rank stated for it."""
    rows = load(spark, d, "orders")
    found = {
        "adaptive_grid": (baselines.adaptive_grid(rows, "o_totalprice", _MEMORY, TENTHS), 5.0),
        "constant_markers": (baselines.marker_quantiles(rows, "o_totalprice", TENTHS), 5.0),
        "native_approx": (_native("approx")(rows, "o_totalprice"), 0.1),
        "native_kll": (_native("kll")(rows, "o_totalprice"), 5.0),
    }
    return _union([_near(rows, "o_totalprice", e, percent).select(F.lit(name).alias("method"), "num", "near") for name, (e, percent) in found.items()])


register("equal_memory_rivals", equal_memory_rivals, f"SELECT m.method, x.num::INT AS num, TRUE AS near FROM (VALUES {o.DECILES}) x(num, den) CROSS JOIN (VALUES ('adaptive_grid'), ('constant_markers'), ('native_approx'), ('native_kll')) m(method)")
register(
    "equal_memory",
    equal_memory,
    f"WITH {o.chain(_FIVE_RUNS)}, {o.located()}, {_SAMPLE_SQL}, {_grid_sql('orders', 'o_totalprice', _MEMORY, 0.0, 600000.0)} SELECT 'run_fences' AS method, num, span AS error FROM ({o.span()}) UNION ALL {_point_sql('random_sample', 'sample_est')} UNION ALL {_point_sql('fixed_grid', 'grid_est')}",
)
register("random_sample_hash", lambda s, d: baselines.random_sample(load(s, d, "orders"), "o_totalprice", "o_orderkey", _MEMORY, 7, TENTHS), f"WITH {_SAMPLE_SQL} SELECT * FROM sample_est")


def fixed_grid(spark: SparkSession, d: str) -> DataFrame:
    parts = [("uniform", "orders", "o_totalprice", 600000.0), ("skewed", "events", "value", 1000.0)]
    return _union([baselines.fixed_grid(load(spark, d, t), v, _MEMORY, TENTHS, 0.0, high).select(F.lit(name).alias("fixture"), "num", "den", "alpha", F.round("estimate", 6).alias("estimate")) for name, t, v, high in parts])


register(
    "fixed_grid",
    fixed_grid,
    f"(WITH {_grid_sql('orders', 'o_totalprice', _MEMORY, 0.0, 600000.0)} SELECT 'uniform' AS fixture, num, den, alpha, round(estimate, 6) AS estimate FROM grid_est) UNION ALL (WITH {_grid_sql('events', 'value', _MEMORY, 0.0, 1000.0)} SELECT 'skewed' AS fixture, num, den, alpha, round(estimate, 6) AS estimate FROM grid_est)",
)
_RIVALS = {"uniform": UNIFORM, "skewed": SKEWED}


def _near(rows: DataFrame, value: str, estimates: DataFrame, percent: float) -> DataFrame:
    """num, den, alpha, near: whether each estimate's rank is within `percent` of the rows of the wanted one."""
    n = rows.where(F.col(value).isNotNull()).count()
    error = measures.point_error(rows, value, estimates, n)
    return estimates.select("num", "den", "alpha").join(error, ["num", "den"]).select("num", "den", "alpha", (F.col("error") <= percent).alias("near"))


def _rival(estimate: Callable[[DataFrame, str], DataFrame], percent: float) -> Query:
    """An estimator that depends on the layout and has no bound: audited by the rank distance that it should keep here."""
    return lambda s, d: _union([_near(f.read(s, d), f.value, estimate(f.read(s, d), f.value), percent).select(F.lit(name).alias("fixture"), "*") for name, f in _RIVALS.items()])


_NEAR_SQL = " UNION ALL ".join(f"(WITH {o.base(f)} SELECT '{name}' AS fixture, x.num::INT AS num, x.den::INT AS den, ((x.num * n + x.den - 1) // x.den)::BIGINT AS alpha, TRUE AS near FROM (SELECT count(*) AS n FROM runs) CROSS JOIN (VALUES {o.DECILES}) x(num, den))" for name, f in _RIVALS.items())


def _native(kind: str) -> Callable[[DataFrame, str], DataFrame]:
    def estimate(rows: DataFrame, value: str) -> DataFrame:
        n = rows.where(F.col(value).isNotNull()).count()
        ranks = rows.sparkSession.createDataFrame([(f.num, f.den, f.rank(n)) for f in TENTHS], "num int, den int, alpha long")
        return baselines.native_quantiles(rows, value, TENTHS, kind).join(ranks, ["num", "den"]).select("num", "den", "alpha", F.col("value").cast("double").alias("estimate"))

    return estimate


register("adaptive_grid", _rival(lambda rows, v: baselines.adaptive_grid(rows, v, _MEMORY, TENTHS), 5.0), _NEAR_SQL)
register("marker_quantiles", _rival(lambda rows, v: baselines.marker_quantiles(rows, v, TENTHS), 5.0), _NEAR_SQL)
register("native_approx", _rival(_native("approx"), 0.1), _NEAR_SQL)
register("native_kll", _rival(_native("kll"), 5.0), _NEAR_SQL)


def _exact_sql(table: str, value: str, fractions: str = o.DECILES, columns: str = "num, den, alpha, value") -> str:
    """Exact elements by row number alone."""
    return f"""WITH sorted AS (SELECT {value} AS v, row_number() OVER (ORDER BY {value}) AS pos, count(*) OVER () AS n FROM {table} WHERE {value} IS NOT NULL)
SELECT {columns} FROM (SELECT x.num::INT AS num, x.den::INT AS den, pos AS alpha, v AS value FROM (VALUES {fractions}) x(num, den) JOIN sorted ON pos = least(greatest((num * n + den - 1) // den, 1), n))"""


register("native_percentile_disc", lambda s, d: baselines.native_quantiles(load(s, d, "orders"), "o_totalprice", TENTHS, "disc"), _exact_sql("orders", "o_totalprice", columns="num, den, value"))
register("full_memory", lambda s, d: baselines.full_memory_quantile(load(s, d, "lineitem"), "l_quantity", TENTHS), _exact_sql("lineitem", "l_quantity"))
register("partition_select", lambda s, d: baselines.partition_select(load(s, d, "orders"), "o_totalprice", TENTHS).drop("passes"), _exact_sql("orders", "o_totalprice"))
register("partition_select_ties", lambda s, d: baselines.partition_select(load(s, d, "lineitem"), "l_quantity", qtiles(4)).drop("passes"), _exact_sql("lineitem", "l_quantity", "(1, 4), (2, 4), (3, 4)"))
register(
    "narrowing_select",
    lambda s, d: _union([baselines.narrowing_select(load(s, d, "orders"), "o_totalprice", f, 1000, "o_orderkey").drop("passes") for f in qtiles(4)]),
    _exact_sql("orders", "o_totalprice", "(1, 4), (2, 4), (3, 4)"),
)


def traits_kept(spark: SparkSession, d: str) -> DataFrame:
    """What the methods promise, and whether each one's median of the order prices keeps its bound."""
    found = profile.kept_bounds(load(spark, d, "orders").select("o_totalprice", "o_orderkey"), "o_totalprice", "o_orderkey", 1200)
    return method_traits(spark).join(found, "method")


register(
    "method_traits",
    traits_kept,
    "SELECT t.*, n, alpha, value, TRUE AS kept FROM (VALUES "
    + ", ".join("(" + ", ".join(str(x).upper() if isinstance(x, bool) else f"'{x}'" for x in t) + ")" for t in TRAITS)
    + ") t(method, passes, deterministic, bound, needs_prior, parallel, extra_quantile) CROSS JOIN (SELECT pos AS alpha, n, v AS value FROM (SELECT o_totalprice AS v, row_number() OVER (ORDER BY o_totalprice) AS pos, count(*) OVER () AS n FROM orders WHERE o_totalprice IS NOT NULL) WHERE pos = (n + 1) // 2)",
)

# --- ranks, exact values, increments -----------------------------------------------------------


#: Values that need not be elements, over the whole range and beyond it.
_GRID_PROBES = [i * 2500.0 - 5000.0 for i in range(210)]


def rank_bounds_values(spark: SparkSession, d: str) -> DataFrame:
    """Rank bounds of values on an even grid, from the samples alone."""
    kept = materialise(UNIFORM.samples(spark, d), "samples")
    probes = spark.createDataFrame([(i, x) for i, x in enumerate(_GRID_PROBES)], "id long, x double")
    return rank_bounds(probes, merge_global(kept), totals(kept)).select("id", "x", "le_low", "le_high", "lt_low", "lt_high")


register(
    "rank_bounds_values",
    rank_bounds_values,
    f"""WITH {o.base(UNIFORM)}, {o.samples(UNIFORM)}, {o.merged()}, p AS (SELECT i AS id, i * 2500.0::DOUBLE - 5000 AS x FROM range({len(_GRID_PROBES)}) t(i))
SELECT id, x, coalesce(sum(w) FILTER (WHERE v <= x), 0)::BIGINT AS le_low, least(coalesce(sum(w) FILTER (WHERE v <= x), 0) + any_value(slack), any_value(n))::BIGINT AS le_high,
       coalesce(sum(w) FILTER (WHERE v < x), 0)::BIGINT AS lt_low, least(coalesce(sum(w) FILTER (WHERE v < x), 0) + any_value(slack), any_value(n))::BIGINT AS lt_high
FROM p CROSS JOIN merged CROSS JOIN tot GROUP BY id, x""",
)


def rank_bounds_hold(spark: SparkSession, d: str) -> DataFrame:
    """True ranks of the probes, and whether the bounds hold."""
    found = rank_bounds_values(spark, d)
    counted = measures.counts_around(load(spark, d, "orders"), "o_totalprice", found, ("x",))
    holds = (F.col("le_low") <= F.col("x_le")) & (F.col("x_le") <= F.col("le_high")) & (F.col("lt_low") <= F.col("x_lt")) & (F.col("x_lt") <= F.col("lt_high"))
    return counted.select("id", "x_le", "x_lt", holds.alias("holds"))


register(
    "rank_bounds_hold",
    rank_bounds_hold,
    f"SELECT i AS id, count(*) FILTER (WHERE o_totalprice <= i * 2500.0::DOUBLE - 5000) AS x_le, count(*) FILTER (WHERE o_totalprice < i * 2500.0::DOUBLE - 5000) AS x_lt, TRUE AS holds FROM range({len(_GRID_PROBES)}) t(i) CROSS JOIN orders GROUP BY i",
)


def rank_bounds_every_value(spark: SparkSession, d: str) -> DataFrame:
    kept = materialise(UNIFORM.samples(spark, d), "samples")
    probes = load(spark, d, "orders").select(F.col("o_totalprice").alias("x"), F.col("o_orderkey").alias("id"))
    return rank_bounds(probes, merge_global(kept), totals(kept)).select("id", "x", "le_low", "le_high", "lt_low", "lt_high")


register(
    "rank_bounds_every_value",
    rank_bounds_every_value,
    f"""WITH {o.base(UNIFORM)}, {o.samples(UNIFORM)}, {o.merged()},
u AS (SELECT v AS x, w, NULL::BIGINT AS id FROM merged UNION ALL SELECT o_totalprice, 0, o_orderkey FROM orders),
c AS (SELECT id, x, sum(w) OVER (ORDER BY x RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS le, sum(w) OVER (PARTITION BY x) AS here FROM u)
SELECT id, x, le::BIGINT AS le_low, least(le + slack, n)::BIGINT AS le_high, (le - here)::BIGINT AS lt_low, least(le - here + slack, n)::BIGINT AS lt_high FROM c CROSS JOIN tot WHERE id IS NOT NULL""",
)


def rank_bounds_every_hold(spark: SparkSession, d: str) -> DataFrame:
    """True rank of every order, by running sums over the counts of the values, and whether the bounds hold."""
    counts = load(spark, d, "orders").where("o_totalprice is not null").groupBy(F.col("o_totalprice").alias("x")).agg(F.count(F.lit(1)).alias("w"))
    true = prefix_weights(counts, ["x"], {"w": "x_le"}).select("x", "x_le", (F.col("x_le") - F.col("w")).alias("x_lt"))
    holds = (F.col("le_low") <= F.col("x_le")) & (F.col("x_le") <= F.col("le_high")) & (F.col("lt_low") <= F.col("x_lt")) & (F.col("x_lt") <= F.col("lt_high"))
    return rank_bounds_every_value(spark, d).join(true, "x").select("id", "x_le", "x_lt", holds.alias("holds"))


register(
    "rank_bounds_every_hold",
    rank_bounds_every_hold,
    "SELECT o_orderkey AS id, count(*) OVER (ORDER BY o_totalprice RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS x_le, count(*) OVER (ORDER BY o_totalprice RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - count(*) OVER (PARTITION BY o_totalprice) AS x_lt, TRUE AS holds FROM orders",
)


def incremental_two_batches(spark: SparkSession, d: str) -> DataFrame:
    """Two batches sampled apart and stored; the fences are those of all data at once."""
    from uuid import uuid4

    store = SampleStore(spark, f"{shared_dir(spark)}/rankfence/store-{uuid4().hex}")
    rows = load(spark, d, "orders")
    for batch, part in enumerate((rows.where("o_orderkey < 7500"), rows.where("o_orderkey >= 7500"))):
        store.append(sample_runs_sql(runs_by_key(part, "o_totalprice", "o_orderkey", 1500), 100), batch)
    return store.fences(TENTHS)


register("incremental_two_batches", incremental_two_batches, ORACLE["fence_deciles_orders"])
for _name, _fixture in {"exact_deciles": UNIFORM, "exact_ties": TIES, "exact_overlap": FEW_VALUES}.items():
    register(_name, lambda s, d, f=_fixture: exact.exact_quantiles(f.read(s, d), f.value, TENTHS, f.samples(s, d)), _exact_sql(_fixture.table, _fixture.value))
register(
    "exact_narrowed",
    lambda s, d: exact.exact_quantiles(load(s, d, "lineitem"), "l_extendedprice", qtiles(4), None, 4096, 512, max_candidates=200),
    _exact_sql("lineitem", "l_extendedprice", "(1, 4), (2, 4), (3, 4)"),
)


def candidate_counts(spark: SparkSession, d: str) -> DataFrame:
    """Rows kept by the second pass, in all and at most by the limit of two slacks for each fraction."""
    rows = UNIFORM.read(spark, d)
    kept = materialise(UNIFORM.samples(spark, d), "samples")
    bounds = exact.enclosing(fences(merge_global(kept), totals(kept), TENTHS))
    folded = exact.candidates(rows, "o_totalprice", [(low, high) for *_, low, high in bounds])
    return folded.agg(F.sum(F.when(F.col("v").isNotNull(), F.col("cnt"))).alias("kept"), F.sum("cnt").alias("n"))


register("candidate_counts", candidate_counts, f"WITH {o.chain(UNIFORM)} SELECT count(*) FILTER (WHERE EXISTS (SELECT 1 FROM fences WHERE v BETWEEN lo AND hi)) AS kept, count(*) AS n FROM runs")

# --- groups ------------------------------------------------------------------------------------

_QUARTERS = "(1, 4), (2, 4), (3, 4)"


def _grouped(rows: DataFrame, value: str, key: str, run_rows: int, stride: int, keys: tuple[str, ...]) -> DataFrame:
    return grouped_fences(sample_runs_sql(runs_by_key(rows, value, key, run_rows, keys), stride=stride, keys=keys), keys, qtiles(4))


def _grouped_sql(source: str, value: str, key: str, run_rows: int, stride: int, keys: tuple[str, ...], kind: str = "") -> str:
    k = ", ".join(keys)
    same = lambda a, b: " AND ".join(f"{a}.{c} IS NOT DISTINCT FROM {b}.{c}" for c in keys)
    return f"""WITH runs AS (SELECT {k}, ({key}) // {run_rows} AS run, {value}{kind} AS v FROM {source} WHERE {value} IS NOT NULL
), ranked AS (SELECT {k}, run, v, row_number() OVER (PARTITION BY {k}, run ORDER BY v) AS rk, count(*) OVER (PARTITION BY {k}, run) AS size, min(v) OVER (PARTITION BY {k}, run) AS vmin FROM runs
), samples AS (SELECT {k}, run, v, rk - lag(rk, 1, 0) OVER (PARTITION BY {k}, run ORDER BY rk) AS w, vmin FROM ranked WHERE rk % {stride} = 0 OR rk = size
), tot AS (SELECT {k}, sum(size)::BIGINT AS n, sum(max_w - 1)::BIGINT AS slack, min(vmin) AS least FROM (SELECT {k}, run, sum(w) AS size, max(w) AS max_w, min(vmin) AS vmin FROM samples GROUP BY {k}, run) GROUP BY {k}
), merged AS (SELECT {k}, v, w, sum(w) OVER (PARTITION BY {k} ORDER BY v) AS cum_w FROM (SELECT {k}, v, sum(w) AS w FROM samples GROUP BY {k}, v)
), ranked_all AS (SELECT m.*, x.num::INT AS num, x.den::INT AS den, t.slack, t.least, least(greatest((x.num * t.n + x.den - 1) // x.den, 1), t.n)::BIGINT AS alpha FROM merged m JOIN tot t ON {same('m', 't')} CROSS JOIN (VALUES {_QUARTERS}) x(num, den))
SELECT {k}, num, den, alpha, coalesce(max(v) FILTER (WHERE cum_w - w + slack + 1 <= alpha), any_value(least)) AS lo, min(v) FILTER (WHERE cum_w >= alpha) AS hi,
       max(v) FILTER (WHERE cum_w - w + slack + 1 <= alpha) IS NULL AS lo_is_min, any_value(slack) AS slack FROM ranked_all GROUP BY {k}, num, den, alpha"""


register("grouped_by_flag", lambda s, d: _grouped(load(s, d, "lineitem"), "l_extendedprice", "l_orderkey", 1500, 60, ("l_returnflag",)), _grouped_sql("lineitem", "l_extendedprice", "l_orderkey", 1500, 60, ("l_returnflag",)))
register(
    "grouped_by_brand_join",
    lambda s, d: _grouped(load(s, d, "lineitem").join(load(s, d, "part"), F.col("l_partkey") == F.col("p_partkey")), "l_extendedprice", "l_orderkey", 5000, 10, ("p_brand",)),
    _grouped_sql("(SELECT * FROM lineitem JOIN part ON l_partkey = p_partkey)", "l_extendedprice", "l_orderkey", 5000, 10, ("p_brand",)),
)


def rollup_fences(spark: SparkSession, d: str) -> DataFrame:
    """Fences of each (flag, status), of each flag, and of all; each row counts in three groups, null standing for any."""
    rows = load(spark, d, "lineitem").select("l_orderkey", "l_extendedprice", F.explode(F.array(F.struct("l_returnflag", "l_linestatus"), F.struct("l_returnflag", F.lit(None).cast("string").alias("l_linestatus")), F.struct(F.lit(None).cast("string").alias("l_returnflag"), F.lit(None).cast("string").alias("l_linestatus")))).alias("g"))
    named = rows.select("l_orderkey", "l_extendedprice", F.coalesce("g.l_returnflag", F.lit("*")).alias("flag"), F.coalesce("g.l_linestatus", F.lit("*")).alias("status"))
    return _grouped(named, "l_extendedprice", "l_orderkey", 1500, 60, ("flag", "status"))


register(
    "rollup_fences",
    rollup_fences,
    _grouped_sql(
        "(SELECT l_orderkey, l_extendedprice, l_returnflag AS flag, l_linestatus AS status FROM lineitem UNION ALL SELECT l_orderkey, l_extendedprice, l_returnflag, '*' FROM lineitem UNION ALL SELECT l_orderkey, l_extendedprice, '*', '*' FROM lineitem)",
        "l_extendedprice", "l_orderkey", 1500, 60, ("flag", "status"),
    ),
)
register(
    "rollup_counts",
    lambda s, d: load(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("rows"), F.round(F.max("l_extendedprice"), 2).alias("top")),
    "SELECT l_returnflag, l_linestatus, count(*) AS rows, round(max(l_extendedprice), 2) AS top FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)",
)


def compacted_fences(spark: SparkSession, d: str) -> DataFrame:
    kept = materialise(UNEQUAL.samples(spark, d), "samples")
    small, total = compact(merge_global(kept), totals(kept), 200)
    return fences(small, total, TENTHS)


register(
    "compacted_fences",
    compacted_fences,
    f"""WITH {o.base(UNEQUAL)}, {o.samples(UNEQUAL)}, {o.merged('')}, stepped AS (
  SELECT v, cum_w, (cum_w - 1) // ((SELECT n FROM tot) // 200 + CASE WHEN (SELECT n FROM tot) % 200 > 0 THEN 1 ELSE 0 END) AS step FROM merged
), kept AS (SELECT max(v) AS v, max(cum_w) AS cum_w FROM stepped GROUP BY step
), small AS (SELECT v, cum_w, coalesce(lag(cum_w) OVER (ORDER BY v), 0) AS cum_before FROM kept
), slackened AS (SELECT n, least, slack + (SELECT max(cum_w - cum_before) FROM small) - 1 AS slack FROM tot
), fr AS (SELECT x.num::INT AS num, x.den::INT AS den, ((x.num * n + x.den - 1) // x.den)::BIGINT AS alpha, slack, least FROM (VALUES {o.DECILES}) x(num, den) CROSS JOIN slackened)
SELECT num, den, alpha, coalesce(max(v) FILTER (WHERE cum_before + slack + 1 <= alpha), any_value(least)) AS lo, min(v) FILTER (WHERE cum_w >= alpha) AS hi,
       max(v) FILTER (WHERE cum_before + slack + 1 <= alpha) IS NULL AS lo_is_min, any_value(slack)::BIGINT AS max_rows_below, (any_value(slack) - 1)::BIGINT AS max_rows_above FROM fr CROSS JOIN small GROUP BY num, den, alpha""",
)

# --- applications ------------------------------------------------------------------------------

_CUTS = "cuts AS (SELECT DISTINCT hi FROM fences)"


def _part(v: str) -> str:
    return f"(SELECT count(*) FROM cuts WHERE hi < {v})::INT"


register(
    "equi_depth_hist",
    lambda s, d: apps.equi_depth_histogram(UNIFORM.read(s, d), "o_totalprice", UNIFORM.samples(s, d), 10),
    f"WITH {o.chain(UNIFORM)}, {_CUTS} SELECT bucket, min(v) AS low, max(v) AS high, count(*) AS rows FROM (SELECT v, {_part('v')} AS bucket FROM runs) GROUP BY bucket",
)
_RANGES = [(1, 50000.0, 100000.0), (2, 0.0, 600000.0), (3, 250000.5, 251000.5), (4, 499000.0, 600000.0)]


def selectivity_bounds(spark: SparkSession, d: str) -> DataFrame:
    """Bounds of the rows in four ranges, the true number, and whether it lies within."""
    kept = materialise(UNIFORM.samples(spark, d), "samples")
    ranges = spark.createDataFrame(_RANGES, "id int, low double, high double")
    found = apps.selectivity(merge_global(kept), totals(kept), ranges)
    counted = load(spark, d, "orders").crossJoin(F.broadcast(ranges)).where("o_totalprice between low and high").groupBy("id").agg(F.count(F.lit(1)).alias("rows"))
    rows = F.coalesce("rows", F.lit(0))
    return found.join(counted, "id", "left").select("id", rows.alias("rows"), ((F.col("rows_low") <= rows) & (rows <= F.col("rows_high"))).alias("holds"))


register("selectivity_bounds", selectivity_bounds, "SELECT id::INT AS id, count(o_totalprice) AS rows, TRUE AS holds FROM (VALUES " + ", ".join(map(str, _RANGES)) + ") x(id, low, high) LEFT JOIN orders ON o_totalprice BETWEEN low AND high GROUP BY id")


def sort_partitions(spark: SparkSession, d: str) -> DataFrame:
    """Rows, least and greatest value of each part of an external sort into ten parts."""
    rows = load(spark, d, "lineitem")
    n = rows.count()
    parts = apps.partition_for_sort(rows, "l_extendedprice", UNEQUAL.samples(spark, d), -(-n // 10), n)
    return parts.groupBy("part").agg(F.count(F.lit(1)).alias("rows"), F.min("l_extendedprice").alias("low"), F.max("l_extendedprice").alias("high"))


register("sort_partitions", sort_partitions, f"WITH {o.chain(UNEQUAL)}, {_CUTS} SELECT part, count(*) AS rows, min(v) AS low, max(v) AS high FROM (SELECT v, {_part('v')} AS part FROM runs) GROUP BY part")
register(
    "load_balance",
    lambda s, d: apps.balanced_split(load(s, d, "lineitem"), "l_extendedprice", UNEQUAL.samples(s, d), 10),
    f"WITH {o.chain(UNEQUAL)}, {_CUTS} SELECT worker, count(*) AS rows, round(abs(count(*) * 10 - (SELECT count(*) FROM runs))::DOUBLE / (SELECT count(*) FROM runs), 6) AS imbalance FROM (SELECT v, {_part('v')} AS worker FROM runs) GROUP BY worker",
)


def discretize_support(spark: SparkSession, d: str) -> DataFrame:
    """Support of quantity and discount parts and of their pairs, -1 standing for any; the parts are cut at the exact quintiles."""
    rows = load(spark, d, "lineitem")
    cuts = {c: sorted({r["value"] for r in exact.exact_quantiles(rows, c, qtiles(5), f.samples(spark, d)).collect()}) for c, f in (("l_quantity", TIES), ("l_discount", FEW_VALUES))}
    found = apps.pair_support(apps.discretize(rows, cuts), "l_quantity_part", "l_discount_part")
    return found.select(*[F.coalesce(c, F.lit(-1)).alias(c) for c in ("l_quantity_part", "l_discount_part")], "rows")


def _quintile_part(c: str) -> str:
    return f"(SELECT count(*) FROM (SELECT DISTINCT v FROM (SELECT {c} AS v, row_number() OVER (ORDER BY {c}) AS pos, count(*) OVER () AS n FROM lineitem) WHERE pos IN ((n + 4) // 5, (2 * n + 4) // 5, (3 * n + 4) // 5, (4 * n + 4) // 5)) WHERE v < l.{c})::INT"


register(
    "discretize_support",
    discretize_support,
    f"""WITH qd AS (SELECT DISTINCT l_quantity FROM lineitem), dd AS (SELECT DISTINCT l_discount FROM lineitem),
qp AS (SELECT l_quantity, {_quintile_part('l_quantity')} AS l_quantity_part FROM qd l), dp AS (SELECT l_discount, {_quintile_part('l_discount')} AS l_discount_part FROM dd l)
SELECT coalesce(l_quantity_part, -1) AS l_quantity_part, coalesce(l_discount_part, -1) AS l_discount_part, count(*) AS rows FROM lineitem JOIN qp USING (l_quantity) JOIN dp USING (l_discount) GROUP BY GROUPING SETS ((l_quantity_part, l_discount_part), (l_quantity_part), (l_discount_part))""",
)
register(
    "embedding_dim_fences",
    lambda s, d: apps.vector_cuts(load(s, d, "embeddings"), None, qtiles(4), "vec_id div 50", 5),
    _grouped_sql("(SELECT vec_id, unnest(range(len(embedding)))::INT AS dim, unnest(embedding)::DOUBLE AS v FROM embeddings)", "v", "vec_id", 50, 5, ("dim",)),
)

# --- surrounding operators ---------------------------------------------------------------------


def _p90(spark: SparkSession, d: str, percent: int) -> DataFrame:
    return quantile_fences(UNIFORM.samples(spark, d), [Fraction(percent, 100)]).select("hi")


register(
    "semi_over_p90",
    lambda s, d: load(s, d, "lineitem").join(load(s, d, "orders").crossJoin(F.broadcast(_p90(s, d, 90))).where("o_totalprice > hi"), F.col("l_orderkey") == F.col("o_orderkey"), "left_semi").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("rows")),
    f"WITH {o.chain(UNIFORM, fractions='(90, 100)')} SELECT l_returnflag, count(*) AS rows FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders, fences WHERE o_totalprice > hi) GROUP BY l_returnflag",
)
register(
    "anti_over_p90",
    lambda s, d: load(s, d, "customer").join(load(s, d, "orders").crossJoin(F.broadcast(_p90(s, d, 90))).where("o_totalprice > hi"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("rows")),
    f"WITH {o.chain(UNIFORM, fractions='(90, 100)')} SELECT c_nationkey, count(*) AS rows FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders, fences WHERE o_totalprice > hi) GROUP BY c_nationkey",
)
register(
    "topk_over_p99",
    lambda s, d: load(s, d, "orders").crossJoin(F.broadcast(_p90(s, d, 99))).where("o_totalprice > hi").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice"),
    f"WITH {o.chain(UNIFORM, fractions='(99, 100)')} SELECT o_orderkey, o_totalprice FROM orders, fences WHERE o_totalprice > hi ORDER BY o_totalprice DESC, o_orderkey LIMIT 20",
)


def setops_samples(spark: SparkSession, d: str) -> DataFrame:
    """Sizes of the union, intersection and difference of the distinct quantities sampled in even and odd runs."""
    kept = TIES.samples(spark, d)
    even, odd = (kept.where(f"run % 2 = {k}").select("v").distinct() for k in (0, 1))
    sizes = [("union", even.union(odd).distinct()), ("intersect", even.intersect(odd)), ("except", even.exceptAll(odd))]
    return _union([x.agg(F.count(F.lit(1)).alias("rows")).select(F.lit(name).alias("operation"), "rows") for name, x in sizes])


register(
    "setops_samples",
    setops_samples,
    f"""WITH {o.base(TIES)}, {o.samples(TIES)}, a AS (SELECT DISTINCT v FROM samples WHERE run % 2 = 0), b AS (SELECT DISTINCT v FROM samples WHERE run % 2 = 1)
SELECT 'union' AS operation, count(*) AS rows FROM (SELECT v FROM a UNION SELECT v FROM b) UNION ALL SELECT 'intersect', count(*) FROM (SELECT v FROM a INTERSECT SELECT v FROM b) UNION ALL SELECT 'except', count(*) FROM (SELECT v FROM a EXCEPT SELECT v FROM b)""",
)
register(
    "events_tumbling_fences",
    lambda s, d: _grouped(load(s, d, "events").withColumn("day", F.date_format("ts", "yyyy-MM-dd")), "value", "event_id", 1000, 5, ("day",)),
    _grouped_sql("(SELECT strftime(ts, '%Y-%m-%d') AS day, event_id, value FROM events)", "value", "event_id", 1000, 5, ("day",)),
)


def events_sliding_fences(spark: SparkSession, d: str) -> DataFrame:
    """Windows of two days that start every day; each event is in two."""
    day = F.date_trunc("day", "ts").cast("date")
    rows = load(spark, d, "events").select("event_id", "value", F.explode(F.array(day.cast("string"), F.date_sub(day, 1).cast("string"))).alias("first_day"))
    return _grouped(rows, "value", "event_id", 1000, 5, ("first_day",))


register("events_sliding_fences", events_sliding_fences, _grouped_sql("(SELECT unnest([ts::DATE::VARCHAR, (ts::DATE - 1)::DATE::VARCHAR]) AS first_day, event_id, value FROM events)", "value", "event_id", 1000, 5, ("first_day",)))
register(
    "events_session_counts",
    lambda s, d: load(s, d, "events").groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("events")).groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("events").alias("longest")),
    """WITH marked AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events
), numbered AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM marked
), sized AS (SELECT user_id, session, count(*) AS events FROM numbered GROUP BY user_id, session) SELECT user_id, count(*) AS sessions, max(events) AS longest FROM sized GROUP BY user_id""",
)


def interval_join_bands(spark: SparkSession, d: str) -> DataFrame:
    """Orders' prices in overlapping price bands of 30,000 that start every 20,000: rows and mean of each band."""
    bands = spark.range(30).select((F.col("id") * 20000.0).alias("low"), (F.col("id") * 20000.0 + 30000.0).alias("high"))
    found = interval_join(load(spark, d, "orders").select("o_totalprice"), "o_totalprice", bands, "low", "high", 30000.0)
    return found.groupBy("low").agg(F.count(F.lit(1)).alias("rows"), F.min("o_totalprice").alias("least"))


register("interval_join_bands", interval_join_bands, "SELECT b.i * 20000.0::DOUBLE AS low, count(*) AS rows, min(o_totalprice) AS least FROM orders JOIN range(30) b(i) ON o_totalprice >= b.i * 20000.0::DOUBLE AND o_totalprice < b.i * 20000.0::DOUBLE + 30000 GROUP BY b.i")


def window_ranks(spark: SparkSession, d: str) -> DataFrame:
    """Ranks of customers' balances within their nation, by every ranking window."""
    order = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return load(spark, d, "customer").select(
        "c_custkey",
        F.row_number().over(order).alias("row_no"),
        F.rank().over(order).alias("rank_no"),
        F.dense_rank().over(order).alias("dense_no"),
        F.ntile(10).over(order).alias("decile"),
        F.round(F.percent_rank().over(order), 6).alias("percent"),
        F.round(F.cume_dist().over(order), 6).alias("share"),
        F.coalesce(F.lag("c_acctbal").over(order), F.lit(0.0)).alias("before"),
        F.coalesce(F.lead("c_acctbal").over(order), F.lit(0.0)).alias("after"),
        F.first("c_acctbal").over(order).alias("lowest"),
    )


register(
    "window_ranks",
    window_ranks,
    """SELECT c_custkey, (row_number() OVER o)::INT AS row_no, (rank() OVER o)::INT AS rank_no, (dense_rank() OVER o)::INT AS dense_no, (ntile(10) OVER o)::INT AS decile,
round(percent_rank() OVER o, 6) AS percent, round(cume_dist() OVER o, 6) AS share, coalesce(lag(c_acctbal) OVER o, 0.0) AS before, coalesce(lead(c_acctbal) OVER o, 0.0) AS after, first_value(c_acctbal) OVER o AS lowest
FROM customer WINDOW o AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)""",
)


def text_length_fences(spark: SparkSession, d: str) -> DataFrame:
    """Fences of the lengths of page texts."""
    rows = load(spark, d, "pages").select("page_id", F.length("html").cast("long").alias("size"))
    return quantile_fences(sample_runs_sql(runs_by_key(rows, "size", "page_id", 50), stride=2), qtiles(4))


_pages = Fixture("pages", "size", "page_id", 50, stride=2)
register("text_length_fences", text_length_fences, f"WITH {o.base(_pages, source='(SELECT page_id, length(html)::BIGINT AS size FROM pages)')}, {o.samples(_pages)}, {o.merged()}, {o.fences('', _QUARTERS)} SELECT * FROM fences")


def json_prop_fences(spark: SparkSession, d: str) -> DataFrame:
    rows = load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"))
    return quantile_fences(sample_runs_sql(runs_by_key(rows, "k", "event_id", 1000), stride=10), TENTHS)


_json = Fixture("events", "k", "event_id", 1000, stride=10)
register("json_prop_fences", json_prop_fences, f"WITH {o.base(_json, source=chr(40) + 'SELECT event_id, json_extract_string(props, ' + repr('$.k') + ')::INT AS k FROM events' + chr(41))}, {o.samples(_json)}, {o.merged()}, {o.fences()} SELECT * FROM fences")

# --- costs -------------------------------------------------------------------------------------


def _runs_of(fixtures: dict[str, Fixture], spark: SparkSession, d: str) -> DataFrame:
    """fixture, run, size, n_samples of the samples taken from each table."""
    return _union([run_meta(f.samples(spark, d)).select(F.lit(name).alias("fixture"), "run", "size", "n_samples") for name, f in fixtures.items()])


def _runs_of_sql(fixtures: dict[str, Fixture]) -> str:
    return " UNION ALL ".join(f"SELECT '{name}' AS fixture, * FROM (WITH {o.base(f)}, {o.samples(f)} SELECT run, sum(w)::BIGINT AS size, count(*) AS n_samples FROM samples GROUP BY run)" for name, f in fixtures.items())


#: Runs of 15,000 and 10,000 rows, and of the lines of 15,000 orders, with these samples of each.
_LONG_RUNS = {"uniform": UNIFORM.but(run_rows=15000), "skewed": SKEWED.but(run_rows=10000), "unequal": UNEQUAL.but(run_rows=15000)}
_PER_RUN = (250, 500, 1000)


def seq_cost_table(spark: SparkSession, d: str) -> DataFrame:
    """Steps of each phase for the rows and runs of three tables."""
    sized = [runs_by_key(f.read(spark, d), f.value, f.key, f.run_rows).groupBy("run").agg(F.count(F.lit(1)).alias("size")).select(F.lit(name).alias("fixture"), "run", "size") for name, f in _LONG_RUNS.items()]
    return costs.step_counts(_union(sized), _PER_RUN, 10)


register(
    "seq_cost_table",
    seq_cost_table,
    """SELECT fixture, n::BIGINT AS n, runs, s::BIGINT AS s, n AS "read", round(n * log2(s), 3) AS "select", round(merging, 3) AS "merge", round(n + n * log2(s) + merging + 10, 3) AS total, m * log2(s) / s >= log2(n / m) AS select_dominates, round(runs * s + n / runs, 3) AS memory
FROM (SELECT *, CASE WHEN n / m > 1 THEN n / m * s * log2(n / m) ELSE 0 END AS merging FROM (SELECT DISTINCT fixture, n, runs, n / runs AS m, least(x.s, largest)::DOUBLE AS s FROM (
  SELECT fixture, sum(size)::DOUBLE AS n, count(*) AS runs, max(size) AS largest FROM ("""
    + " UNION ALL ".join(f"SELECT '{name}' AS fixture, * FROM (WITH {o.base(f)} SELECT run, count(*) AS size FROM runs GROUP BY run)" for name, f in _LONG_RUNS.items())
    + f") GROUP BY fixture) CROSS JOIN (VALUES {', '.join(f'({s})' for s in _PER_RUN)}) x(s)))",
)
_MACHINE = costmodel.Machine()
_LISTS = {"uniform": UNIFORM.but(points=250), "skewed": SKEWED, "unequal": UNEQUAL}


def merge_cost_table(spark: SparkSession, d: str) -> DataFrame:
    """Merge time by both methods for the sample lists that p processors hold of three tables, and the winner."""
    return costs.merge_times(_runs_of(_LISTS, spark, d), _MACHINE, [2, 4, 8, 16])


register(
    "merge_cost_table",
    merge_cost_table,
    f"""WITH dealt AS (
  SELECT fixture, x.p, sum(n_samples) AS list_rows FROM ({_runs_of_sql(_LISTS)}) CROSS JOIN (VALUES (2), (4), (8), (16)) x(p) GROUP BY fixture, x.p, (run % x.p + x.p) % x.p
), lists AS (SELECT fixture, p::DOUBLE AS p, max(list_rows)::DOUBLE AS r FROM dealt GROUP BY ALL)
SELECT fixture, p::INT AS p, r::BIGINT AS list_rows, round(b, 3) AS bitonic, round(s, 3) AS splitters, CASE WHEN b <= s THEN 'bitonic' ELSE 'splitters' END AS winner FROM (
SELECT fixture, p, r, {_MACHINE.delta} * r * (1 + log2(p)) * log2(p) + (1 + log2(p)) * log2(p) * ({_MACHINE.tau} + {_MACHINE.mu} * r) AS b,
       {_MACHINE.delta} * (p * p + (p - 1) * log2(greatest(r, 2)) + 1.5 * r * log2(p)) + (1 + log2(p)) * log2(p) * ({_MACHINE.tau} + {_MACHINE.mu} * p * p) + 2 * ({_MACHINE.tau} * p + {_MACHINE.mu} * 1.5 * r) AS s FROM lists)""",
)

#: Every 128th element of long runs, the share that the published runs keep.
_SPARSE = {"uniform": UNIFORM.but(run_rows=15000, points=None, stride=128), "skewed": SKEWED.but(run_rows=10000, points=None, stride=128), "unequal": UNEQUAL.but(run_rows=15000, stride=128)}


def isoefficiency_table(spark: SparkSession, d: str) -> DataFrame:
    """Rows needed to keep an efficiency of 0.8 with either merge, as log2, for the runs and samples of three tables, and whether the tables have them."""
    return costs.rows_needed(costs.shapes(_runs_of(_SPARSE, spark, d)), _MACHINE, 0.8, [2, 4, 8, 16, 64, 256])


def _efficiency_sql(n: str) -> str:
    """Efficiency of either merge (kind) on p processors for n rows in runs of m with s samples."""
    rs = f"({n} / (p * m) * s)"
    return f"""{_MACHINE.delta} * {n} * log2(s) / (p * ({_MACHINE.delta} * ({n} / p) * log2(s) + CASE WHEN kind = 'bitonic'
  THEN {_MACHINE.delta} * {rs} * (1 + log2(p)) * log2(p) + (1 + log2(p)) * log2(p) * ({_MACHINE.tau} + {_MACHINE.mu} * {rs})
  ELSE {_MACHINE.delta} * (p * p + (p - 1) * log2(greatest({rs}, 2)) + 1.5 * {rs} * log2(p))
       + (1 + log2(p)) * log2(p) * ({_MACHINE.tau} + {_MACHINE.mu} * p * p) + 2 * ({_MACHINE.tau} * p + {_MACHINE.mu} * 1.5 * {rs}) END))"""


register(
    "isoefficiency_table",
    isoefficiency_table,
    f"""WITH RECURSIVE shapes AS (
  SELECT fixture, sum(size)::DOUBLE AS n, max(size)::DOUBLE AS m, max(n_samples)::DOUBLE AS s FROM ({_runs_of_sql(_SPARSE)}) GROUP BY fixture
), halves AS (
  SELECT fixture, n, m, s, kind, p::DOUBLE AS p, 0 AS step, 0::DOUBLE AS lo, 59.7::DOUBLE AS hi FROM shapes CROSS JOIN (VALUES ('bitonic'), ('splitters')) k(kind) CROSS JOIN (VALUES (2), (4), (8), (16), (64), (256)) t(p)
  UNION ALL
  SELECT fixture, n, m, s, kind, p, step + 1, CASE WHEN e < 0.8 THEN x ELSE lo END, CASE WHEN e < 0.8 THEN hi ELSE x END FROM (SELECT *, {_efficiency_sql("pow(2::DOUBLE, x)")} AS e FROM (SELECT *, (lo + hi) / 2 AS x FROM halves WHERE step < 70))
), found AS (SELECT *, {_efficiency_sql("pow(2::DOUBLE, hi)")} >= 0.79 AND hi < 59.69 AS reached FROM halves WHERE step = 70)
SELECT fixture, n::BIGINT AS n, m::BIGINT AS run_rows, s::BIGINT AS samples, kind AS "merge", p::INT AS p, round({_efficiency_sql("n")}, 6) AS efficiency,
       CASE WHEN reached THEN round(hi, 4) END AS log2_rows, reached AND pow(2::DOUBLE, hi) <= n AS enough FROM found""",
)
#: Memory in rows, quantiles, wanted error.
_PLANS = [(20_000, 10, 0.001), (200_000, 100, 0.0005), (2_000_000, 1000, 0.0001)]
_COLUMNS = {"customer": "c_acctbal", "supplier": "s_acctbal", "part": "p_retailprice", "orders": "o_totalprice", "lineitem": "l_extendedprice", "events": "value"}


def param_plan(spark: SparkSession, d: str) -> DataFrame:
    """Runs and samples that serve the wanted quantiles of a column of each table within a memory."""
    elements = _union([load(spark, d, table).where(F.col(value).isNotNull()).select(F.lit(table).alias("source")) for table, value in _COLUMNS.items()])
    return costs.plans(elements.groupBy("source").agg(F.count(F.lit(1)).alias("n")), _PLANS)


register(
    "param_plan",
    param_plan,
    "SELECT source, n, mem AS memory_rows, q, runs, run_rows, kept AS samples_per_run, runs * kept + run_rows AS memory, runs * kept + run_rows <= mem AS feasible, mem * mem // (8 * n) AS most_quantiles "
    "FROM (SELECT *, least(s, run_rows) AS kept FROM (SELECT *, (n + runs - 1) // runs AS run_rows FROM (SELECT *, floor(sqrt(greatest(n // s, 1)))::BIGINT AS runs FROM ("
    + " UNION ALL ".join(f"SELECT '{table}' AS source, count({value}) AS n FROM {table} HAVING count({value}) > 0" for table, value in _COLUMNS.items())
    + ") CROSS JOIN (VALUES "
    + ", ".join(f"({m}::BIGINT, {q}::INT, {max(2 * q, round(1 / e))}::BIGINT)" for m, q, e in _PLANS)
    + ") t(mem, q, s))))",
)

# --- Arrow sampling and the merges -------------------------------------------------------------


def sample_runs_arrow_audit(spark: SparkSession, d: str) -> DataFrame:
    """One pass over eight partitions with each selector: rows seen, enclosure of the deciles, limits kept."""
    rows = load(spark, d, "lineitem").select("l_extendedprice").repartition(8)
    rows = materialise(rows, "eight-parts")
    parts = []
    for selector in ("bisect", "worst_case", "random", "sort"):
        kept = materialise(sample_runs_arrow(rows, "l_extendedprice", 2000, stride=20, selector=selector), "samples")
        total = totals(kept)
        found = materialise(fences(merge_global(kept), total, TENTHS), "fences")
        located = measures.positions(rows, "l_extendedprice", found, exact.exact_from_bounds(rows, "l_extendedprice", exact.enclosing(found)))
        audit = measures.lemma_audit(located, total.slack).select(F.lit(selector).alias("selector"), F.lit(total.n).cast("long").alias("n"), (F.col("below_ok") & F.col("above_ok")).alias("limits"))
        parts.append(audit.crossJoin(measures.encloses(located)))
    return _union(parts)


register("sample_runs_arrow_audit", sample_runs_arrow_audit, "SELECT x.selector, count(*) AS n, TRUE AS limits, TRUE AS encloses FROM lineitem CROSS JOIN (VALUES ('bisect'), ('worst_case'), ('random'), ('sort')) x(selector) GROUP BY x.selector")
register("one_pass", lambda s, d: profile.passes(load(s, d, "lineitem"), "l_extendedprice", 4096, 64).select("rows", "rows_seen"), "SELECT count(*) AS rows, count(*) AS rows_seen FROM lineitem")
register(
    "merge_by_splitters",
    lambda s, d: merge.merge_by_splitters(SKEWED.samples(s, d), 4, 64).groupBy("v").agg(F.sum("w").alias("w"), F.countDistinct("bucket").alias("buckets")),
    f"WITH {o.base(SKEWED)}, {o.samples(SKEWED)} SELECT v, sum(w)::BIGINT AS w, 1::BIGINT AS buckets FROM samples GROUP BY v",
)


def splitter_buckets(spark: SparkSession, d: str) -> DataFrame:
    """Whether buckets ascend without overlap, and whether the largest stays within 3/2 of the mean."""
    merged = materialise(merge.merge_by_splitters(UNIFORM.samples(spark, d), 4, 64), "buckets")
    order = Window.orderBy("bucket")  # over four rows
    ends = merged.groupBy("bucket").agg(F.min("v").alias("low"), F.max("v").alias("high")).withColumn("before", F.lag("high").over(order))
    apart = ends.agg(F.bool_and(F.col("before").isNull() | (F.col("before") < F.col("low"))).alias("ordered"))
    return apart.crossJoin(merge.bucket_expansion(merged, 4).select((F.col("beta") <= 1.5).alias("beta_ok")))


register("splitter_buckets", splitter_buckets, "SELECT TRUE AS ordered, TRUE AS beta_ok")


def merge_bitonic(spark: SparkSession, d: str) -> DataFrame:
    """The merged order over four blocks: place, v, w."""
    merged = materialise(merge.merge_bitonic(SKEWED.samples(spark, d), 4), "bitonic")
    size = merged.groupBy("block").count().agg(F.max("count")).first()[0] or 0
    return merged.select((F.col("block") * F.lit(size) + F.col("pos")).cast("long").alias("place"), "v", "w")


register("merge_bitonic", merge_bitonic, f"WITH {o.base(SKEWED)}, {o.samples(SKEWED)} SELECT row_number() OVER (ORDER BY v, w) - 1 AS place, v, w FROM samples")


# --- the one-pass path over the tables as they lie ---------------------------------------------

_ONE_PASS = {"orders": ("orders", "o_totalprice"), "lineitem": ("lineitem", "l_extendedprice"), "events": ("events", "value"), "ties": ("lineitem", "l_quantity")}


def one_pass_fences(spark: SparkSession, d: str) -> DataFrame:
    """Fences by sampling inside the scan's tasks, nothing shuffled: the exact deciles, whether the fences enclose them and keep their limits.

    Runs follow the files, so the fences vary with the layout; what they promise does not.
    """
    parts = []
    for name, (table, value) in _ONE_PASS.items():
        rows = load(spark, d, table)
        found = materialise(apps.fence_report(rows, value, TENTHS, 2048, 16), "fences")
        located = measures.positions(rows, value, found, exact.exact_from_bounds(rows, value, exact.enclosing(found)))
        limits = located.join(found.select("num", "den", "max_rows_below", "max_rows_above"), ["num", "den"])
        kept = (F.col("rows_below") <= F.col("max_rows_below")) & (F.col("rows_above") <= F.col("max_rows_above"))
        parts.append(limits.select(F.lit(name).alias("fixture"), "num", F.col("value").cast("double").alias("value"), ((F.col("lo") <= F.col("value")) & (F.col("value") <= F.col("hi"))).alias("encloses"), kept.alias("limits")))
    return _union(parts)


register("one_pass_fences", one_pass_fences, " UNION ALL ".join(f"SELECT '{name}' AS fixture, num, value::DOUBLE AS value, TRUE AS encloses, TRUE AS limits FROM ({_exact_sql(table, value)})" for name, (table, value) in _ONE_PASS.items()))
register("one_pass_exact", lambda s, d: exact.exact_quantiles(load(s, d, "lineitem"), "l_extendedprice", TENTHS, run_rows=4096, stride=16), _exact_sql("lineitem", "l_extendedprice"))

_PERMILLE = ", ".join(f"({i}, 1000)" for i in range(1, 1000))
register("fences_of_thousandths", lambda s, d: quantile_fences(UNIFORM.samples(s, d), qtiles(1000)), f"WITH {o.chain(UNIFORM, fractions=_PERMILLE)} SELECT * FROM fences")
register("exact_thousandths", lambda s, d: exact.exact_quantiles(load(s, d, "lineitem"), "l_extendedprice", qtiles(1000), UNEQUAL.samples(s, d)), _exact_sql("lineitem", "l_extendedprice", _PERMILLE))


def merge_counts(spark: SparkSession, d: str) -> DataFrame:
    """Rounds of both merges on four blocks, and whether the rows they moved are those that the rule says; counted as they run."""
    kept = materialise(SKEWED.samples(spark, d), "samples")
    largest = kept.groupBy((F.col("run") % 4).alias("block")).count().agg(F.max("count")).first()[0]
    found = profile.merge_counts(kept, 4, 64)
    expected = F.when(F.col("method") == "bitonic", F.col("rounds") * 4 * largest).otherwise(F.lit(kept.count()))
    return found.select("method", "rounds", (F.col("rows_moved") == expected).alias("as_ruled"))


register("merge_counts", merge_counts, "SELECT * FROM (VALUES ('bitonic', 3, TRUE), ('splitters', 1, TRUE)) t(method, rounds, as_ruled)")


def method_traits_measured(spark: SparkSession, d: str) -> DataFrame:
    """Passes over the prices that each method makes, as counted rows over the rows there are, against what its trait says."""
    rows = load(spark, d, "orders").select("o_totalprice", "o_orderkey")
    return profile.measured_traits(rows, "o_totalprice", "o_orderkey", _MEMORY, TENTHS).select("method", "passes_ok", "memory_ok")


register("method_traits_measured", method_traits_measured, "SELECT m AS method, TRUE AS passes_ok, TRUE AS memory_ok FROM (VALUES " + ", ".join(f"('{t[0]}')" for t in TRAITS) + ") t(m)")
