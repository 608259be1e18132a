"""DuckDB text of the same tables: samples, merged list, fences, and brute-force ranks."""

from __future__ import annotations

from rankfence.plans.fixtures import Fixture

DECILES = ", ".join(f"({i}, 10)" for i in range(1, 10))


def base(f: Fixture, where: str = "TRUE", run: str | None = None, source: str | None = None) -> str:
    """CTE `runs` (run, v)."""
    key = run or f"({f.key}) // {f.run_rows}"
    return f"runs AS (SELECT ({key})::BIGINT AS run, {f.value} AS v FROM {source or f.table} WHERE {f.value} IS NOT NULL AND {where})"


def samples(f: Fixture, prefix: str = "") -> str:
    """CTEs `ranked` and `samples` over `runs`."""
    if f.stride:
        kept = f"rk % {f.stride} = 0 OR rk = size"
    else:
        points = f"least({f.points}, size)"
        kept = f"(rk * {points}) // size > ((rk - 1) * {points}) // size"
    return f"""{prefix}ranked AS (
  SELECT run, v, (row_number() OVER (PARTITION BY run ORDER BY v))::BIGINT AS rk, (count(*) OVER (PARTITION BY run))::BIGINT AS size,
         min(v) OVER (PARTITION BY run) AS vmin FROM {prefix}runs
), {prefix}samples AS (
  SELECT run, (row_number() OVER (PARTITION BY run ORDER BY rk))::INT AS seq, v,
         (rk - lag(rk, 1, 0) OVER (PARTITION BY run ORDER BY rk))::BIGINT AS w, vmin FROM {prefix}ranked WHERE {kept}
)"""


def merged(prefix: str = "") -> str:
    """CTEs `tot` (n, slack, least) and `merged` over `samples`."""
    return f"""{prefix}tot AS (
  SELECT sum(size)::BIGINT AS n, sum(max_w - 1)::BIGINT AS slack, min(vmin) AS least, count(*)::BIGINT AS runs
  FROM (SELECT run, sum(w) AS size, max(w) AS max_w, min(vmin) AS vmin FROM {prefix}samples GROUP BY run)
), {prefix}merged AS (
  SELECT v, w, (sum(w) OVER (ORDER BY v))::BIGINT AS cum_w, (sum(w) OVER (ORDER BY v) - w)::BIGINT AS cum_before, points,
         (sum(points) OVER (ORDER BY v))::BIGINT AS cum_points
  FROM (SELECT v, sum(w)::BIGINT AS w, count(*)::BIGINT AS points FROM {prefix}samples GROUP BY v)
)"""


def fences(prefix: str = "", fractions: str = DECILES) -> str:
    """CTEs `fr` and `fences` over `tot` and `merged`."""
    return f"""{prefix}fr AS (
  SELECT x.num::INT AS num, x.den::INT AS den, least(greatest((x.num * n + x.den - 1) // x.den, 1), n)::BIGINT AS alpha, n, slack, least
  FROM (VALUES {fractions}) x(num, den) CROSS JOIN {prefix}tot
), {prefix}fences AS (
  SELECT num, den, alpha, coalesce(max(v) FILTER (WHERE cum_before + slack + 1 <= alpha), any_value(least)) AS lo,
         min(v) FILTER (WHERE cum_w >= alpha) AS hi, max(v) FILTER (WHERE cum_before + slack + 1 <= alpha) IS NULL AS lo_is_min,
         any_value(slack)::BIGINT AS max_rows_below, greatest(any_value(slack) - 1, 0)::BIGINT AS max_rows_above
  FROM {prefix}fr CROSS JOIN {prefix}merged GROUP BY num, den, alpha
)"""


def chain(f: Fixture, where: str = "TRUE", fractions: str = DECILES) -> str:
    """All CTEs from the base table to `fences`."""
    return ", ".join([base(f, where), samples(f), merged(), fences("", fractions)])


def located() -> str:
    """CTEs `sorted`, `exact` and `located` over `runs` and `fences`: exact elements by row number, and counts around the fences."""
    return """sorted AS (SELECT v, row_number() OVER (ORDER BY v) AS pos FROM runs
), exact AS (
  SELECT num, den, v AS value FROM fences JOIN sorted ON pos = alpha
), located AS (
  SELECT f.num, f.den, f.alpha, f.lo, f.hi, e.value, count(*) AS n,
         count(*) FILTER (WHERE v < f.lo) AS lo_lt, count(*) FILTER (WHERE v <= f.lo) AS lo_le,
         count(*) FILTER (WHERE v < f.hi) AS hi_lt, count(*) FILTER (WHERE v <= f.hi) AS hi_le,
         count(*) FILTER (WHERE v < e.value) AS value_lt, count(*) FILTER (WHERE v <= e.value) AS value_le,
         greatest(f.alpha - count(*) FILTER (WHERE v <= f.lo), 0) AS rows_below,
         greatest(count(*) FILTER (WHERE v < f.hi) - f.alpha, 0) AS rows_above
  FROM fences f JOIN exact e USING (num, den) CROSS JOIN runs GROUP BY f.num, f.den, f.alpha, f.lo, f.hi, e.value
)"""


def span() -> str:
    return """SELECT num, den, round(((hi_le - lo_lt) - (value_le - value_lt))::DOUBLE / n * 100, 6) AS span,
         round((greatest(hi_lt - lo_le, 0) - CASE WHEN value > lo AND value < hi THEN value_le - value_lt ELSE 0 END)::DOUBLE / n * 100, 6) AS open_span
  FROM located"""


def gap(q: int = 10) -> str:
    return """SELECT round(max(greatest(abs(sa - sl)::DOUBLE / sa, abs(sa - sh)::DOUBLE / sa)) * 100, 6) AS gap FROM (
    SELECT lead(alpha) OVER o - alpha AS sa, lead(alpha - rows_below) OVER o - (alpha - rows_below) AS sl,
           lead(alpha + rows_above) OVER o - (alpha + rows_above) AS sh FROM located WINDOW o AS (ORDER BY num)) WHERE sa > 0"""


def shift(q: int = 10) -> str:
    return f"SELECT round(max((greatest(rows_below, rows_above) * {q})::DOUBLE / n * 100), 6) AS shift FROM located WHERE num < {q}"
