"""DuckDB SQL that finds the same numbers by another way: a recursion that appends one chain length a step."""

from __future__ import annotations

from .model import Limits


def chains(points: str, lim: Limits, keys: str = "series_id", reverse: bool = False) -> str:
    """CTE bodies pts, cand, steps, done: per group the lists ts, xs, ps (place among all points) and ls (chain lengths)."""
    sign = "-" if reverse else ""
    way = "DESC" if reverse else "ASC"
    ok = lim.sql_speed("(xs[i] - xs[j])", "(ts[i] - ts[j])") if not reverse else lim.sql_speed("(xs[j] - xs[i])", "(ts[i] - ts[j])")
    return f"""pts AS (SELECT *, row_number() OVER (PARTITION BY {keys} ORDER BY t) AS place, count(*) OVER (PARTITION BY {keys}) AS n FROM ({points})),
cand AS (SELECT {keys}, list({sign}t ORDER BY t {way}) AS ts, list(x ORDER BY t {way}) AS xs, list(place ORDER BY t {way}) AS ps
  FROM pts WHERE {lim.sql_value()} GROUP BY {keys}),
steps AS (SELECT {keys}, ts, xs, ps, CAST([] AS BIGINT[]) AS ls, 1 AS i FROM cand
  UNION ALL SELECT {keys}, ts, xs, ps, list_append(ls, 1 + coalesce(list_max(list_transform(list_filter(range(1, i), lambda j: {ok}), lambda j: ls[j])), 0)), i + 1
  FROM steps WHERE i <= len(ts)),
done AS (SELECT * FROM steps WHERE i > len(ts))"""


def min_changes(points: str, lim: Limits, keys: str = "series_id") -> str:
    """keys, n, min_changes, conformance."""
    on = " AND ".join(f"a.{k.strip()} = d.{k.strip()}" for k in keys.split(","))
    cols = ", ".join(f"a.{k.strip()}" for k in keys.split(","))
    return f"""WITH RECURSIVE {chains(points, lim, keys)},
alln AS (SELECT {keys}, count(*) AS n FROM pts GROUP BY {keys})
SELECT {cols}, a.n, a.n - coalesce(list_max(d.ls), 0) AS min_changes,
  round(coalesce(list_max(d.ls), 0) / CAST(a.n AS DOUBLE), 9) AS conformance FROM alln a LEFT JOIN done d ON {on}"""


def flags(points: str, lim: Limits, keys: str = "series_id") -> str:
    """Points with value_bad, speed_bad_prev, speed_bad_next (a SELECT)."""
    w = f"OVER (PARTITION BY {keys} ORDER BY t)"
    return f"""SELECT {keys}, t, x, NOT {lim.sql_value()} AS value_bad,
  coalesce(NOT {lim.sql_speed(f"(x - lag(x) {w})", f"(t - lag(t) {w})")}, FALSE) AND lag(x) {w} IS NOT NULL AND x IS NOT NULL AS speed_bad_prev,
  coalesce(NOT {lim.sql_speed(f"(lead(x) {w} - x)", f"(lead(t) {w} - t)")}, FALSE) AND lead(x) {w} IS NOT NULL AND x IS NOT NULL AS speed_bad_next
  FROM ({points})"""


def counts(points: str, lim: Limits, keys: str = "series_id") -> str:
    """keys, n, n_out, bad_pairs, violation_count, mi_count (a SELECT)."""
    return f"""SELECT {keys}, count(*) AS n, count(*) FILTER (value_bad) AS n_out, count(*) FILTER (speed_bad_prev) AS bad_pairs,
  count(*) FILTER (value_bad OR speed_bad_prev OR speed_bad_next) AS violation_count,
  count(*) FILTER (value_bad) + count(*) FILTER (speed_bad_prev) AS mi_count FROM ({flags(points, lim, keys)}) GROUP BY {keys}"""


def min_changes_by(points: str, keys: str) -> str:
    """keys, n, min_changes, conformance where each group brings its own x_min, x_max, s_min, s_max and scale in all its rows."""
    names = [k.strip() for k in keys.split(",")]
    on, cols = " AND ".join(f"a.{k} = d.{k}" for k in names), ", ".join(f"a.{k}" for k in names)
    ok = """CAST(xs[i] - xs[j] AS HUGEINT) * scale >= CAST(ts[i] - ts[j] AS HUGEINT) * s_min
      AND CAST(xs[i] - xs[j] AS HUGEINT) * scale <= CAST(ts[i] - ts[j] AS HUGEINT) * s_max"""
    return f"""WITH RECURSIVE pts AS (SELECT * FROM ({points})),
cand AS (SELECT {keys}, any_value(s_min) AS s_min, any_value(s_max) AS s_max, any_value(scale) AS scale, list(t ORDER BY t) AS ts, list(x ORDER BY t) AS xs
  FROM pts WHERE x >= x_min AND x <= x_max GROUP BY {keys}),
steps AS (SELECT {keys}, s_min, s_max, scale, ts, xs, CAST([] AS BIGINT[]) AS ls, 1 AS i FROM cand
  UNION ALL SELECT {keys}, s_min, s_max, scale, ts, xs,
    list_append(ls, 1 + coalesce(list_max(list_transform(list_filter(range(1, i), lambda j: {ok}), lambda j: ls[j])), 0)), i + 1
  FROM steps WHERE i <= len(ts)),
done AS (SELECT * FROM steps WHERE i > len(ts)),
alln AS (SELECT {keys}, count(*) AS n FROM pts GROUP BY {keys})
SELECT {cols}, a.n, a.n - coalesce(list_max(d.ls), 0) AS min_changes,
  round(coalesce(list_max(d.ls), 0) / CAST(a.n AS DOUBLE), 9) AS conformance FROM alln a LEFT JOIN done d ON {on}"""


def least_distance(points: str, lim: Limits) -> str:
    """series_id, n, distance: the least distance of a repair, by going over all whole values in range; for small bands and whole speeds."""
    values = f"range({lim.x_min}, {lim.x_max} + 1)"
    near = f"""list_min(list_slice(f, greatest(1, v - {lim.x_min} + 1 - {lim.s_max} * (ts[i] - ts[i - 1])),
      least({lim.x_max} - {lim.x_min} + 1, v - {lim.x_min} + 1 - ({lim.s_min}) * (ts[i] - ts[i - 1]))))"""
    return f"""WITH RECURSIVE whole AS (SELECT series_id, list(t ORDER BY t) AS ts, list(x ORDER BY t) AS xs FROM ({points}) GROUP BY series_id),
steps AS (SELECT series_id, ts, xs, list_transform({values}, lambda v: CAST(abs(v - xs[1]) AS BIGINT)) AS f, 2 AS i FROM whole
  UNION ALL SELECT series_id, ts, xs, list_transform({values}, lambda v: CAST(abs(v - xs[i]) AS BIGINT) + {near}), i + 1 FROM steps WHERE i <= len(ts))
SELECT series_id, CAST(len(ts) AS BIGINT) AS n, CAST(list_min(f) AS DOUBLE) AS distance FROM steps WHERE i > len(ts)"""
