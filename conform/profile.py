"""Limits from data: mean and three deviations of values and of speeds, from exact sums in one pass."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import Limits
from .operators.preds import with_speed


def _sums(v: Column) -> list[Column]:
    wide = v.cast("decimal(18,0)")
    return [F.count(v).alias("k"), F.sum(wide).cast("decimal(38,0)").alias("s"), F.sum(wide * wide).cast("decimal(38,0)").alias("q")]


def _band(k: float) -> tuple[Column, Column]:
    n, s, q = F.col("k").cast("double"), F.col("s").cast("double"), F.col("q").cast("double")
    mean = s / n
    dev = F.sqrt(F.greatest((q - s * s / n) / F.greatest(n - 1, F.lit(1.0)), F.lit(0.0)))
    return F.floor(mean - k * dev).cast("long"), F.ceil(mean + k * dev).cast("long")


SQL_BAND = """CAST(floor(s / k - {z} * sqrt(greatest((q - s * s / k) / greatest(k - 1, 1.0), 0.0))) AS BIGINT), CAST(ceil(s / k + {z} * sqrt(greatest((q - s * s / k) / greatest(k - 1, 1.0), 0.0))) AS BIGINT)"""


def values(points: DataFrame, k: float = 3.0, keys: tuple[str, ...] = ("series_id",)) -> DataFrame:
    """keys, x_min, x_max."""
    low, high = _band(k)
    return points.groupBy(*keys).agg(*_sums(F.col("x"))).select(*keys, low.alias("x_min"), high.alias("x_max"))


def speed_of(scale: int) -> Column:
    """Speed in whole units, rounded towards zero."""
    size = F.expr(f"(abs(dx) * {int(scale)}L) div dt")
    return F.when(F.col("dx") < 0, -size).otherwise(size)


def speeds(points: DataFrame, scale: int = 1, k: float = 3.0, keys: tuple[str, ...] = ("series_id",)) -> DataFrame:
    """keys, s_min, s_max, widened to hold 0."""
    low, high = _band(k)
    p = with_speed(points, keys).where("dt IS NOT NULL AND dx IS NOT NULL").withColumn("speed", speed_of(scale))
    got = p.groupBy(*keys).agg(*_sums(F.col("speed")))
    return got.select(*keys, F.least(low, F.lit(0)).cast("long").alias("s_min"), F.greatest(high, F.lit(0)).cast("long").alias("s_max"))


def sql_values(points: str, k: float = 3.0, keys: str = "series_id") -> str:
    low, high = SQL_BAND.format(z=k).split("), CAST")
    return f"SELECT {keys}, {low}) AS x_min, CAST{high} AS x_max FROM (SELECT {keys}, CAST(count(x) AS DOUBLE) AS k, CAST(sum(CAST(x AS HUGEINT)) AS DOUBLE) AS s, CAST(sum(CAST(x AS HUGEINT) * x) AS DOUBLE) AS q FROM ({points}) GROUP BY {keys})"


def sql_speeds(points: str, scale: int = 1, k: float = 3.0) -> str:
    low, high = SQL_BAND.format(z=k).split("), CAST")
    return f"""SELECT series_id, least(0, {low})) AS s_min, greatest(0, CAST{high}) AS s_max FROM (SELECT series_id, CAST(count(v) AS DOUBLE) AS k, CAST(sum(CAST(v AS HUGEINT)) AS DOUBLE) AS s, CAST(sum(CAST(v AS HUGEINT) * v) AS DOUBLE) AS q
  FROM (SELECT series_id, sign(dx) * ((abs(dx) * {scale}) // dt) AS v FROM (SELECT series_id, x - lag(x) OVER w AS dx, t - lag(t) OVER w AS dt FROM ({points}) WINDOW w AS (PARTITION BY series_id ORDER BY t))) WHERE v IS NOT NULL GROUP BY series_id)"""


def derived(lim: Limits, dt: int) -> Limits:
    """Speed limits that follow from the value band for a constant interval."""
    if lim.x_min is None or lim.x_max is None:
        raise ValueError("a value band is needed")
    span = (lim.x_max - lim.x_min) * lim.scale
    return Limits(lim.x_min, lim.x_max, -(span // dt) if span % dt == 0 else -(span // dt) - 1, -(-span // dt), lim.scale)


def speed_is_implied(lim: Limits, dt_min: int) -> bool:
    """Whether no two points in range can violate the speed limits at that interval or a longer one."""
    if lim.s_min is None and lim.s_max is None:
        return True
    if lim.x_min is None or lim.x_max is None:
        return False
    span = (lim.x_max - lim.x_min) * lim.scale
    return (lim.s_min is None or lim.s_min * dt_min <= -span) and (lim.s_max is None or lim.s_max * dt_min >= span)


def value_only(points: DataFrame, lim: Limits, keys: tuple[str, ...] = ("series_id",)) -> DataFrame:
    """The score where the speed limits are implied: one hash aggregate, no sort, no kernel."""
    got = points.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), F.count_if(~lim.value_ok()).alias("min_changes"))
    return got.withColumn("conformance", F.round((F.col("n") - F.col("min_changes")) / F.col("n").cast("double"), 9))


def planned(points: DataFrame, lim: Limits, keys: tuple[str, ...] = ("series_id",)) -> DataFrame:
    """The score by the cheapest exact plan: value counts alone if the smallest interval makes the speed limits idle."""
    from .single import conformance

    if lim.s_min is None and lim.s_max is None:
        return value_only(points, lim, keys)
    least = with_speed(points.where(lim.value_ok()), keys).agg(F.min("dt")).first()[0]
    return value_only(points, lim, keys) if least is None or speed_is_implied(lim, least) else conformance(points, lim, keys=keys)


def sql_band(value: str, low: str, high: str, free: bool = False, z: float = 3.0) -> str:
    """Two SQL columns, the band of three deviations of a value over a group; free: widened to hold 0, and 0 where there is no value."""
    k, s, q = f"CAST(count({value}) AS DOUBLE)", f"CAST(sum(CAST({value} AS HUGEINT)) AS DOUBLE)", f"CAST(sum(CAST({value} AS HUGEINT) * {value}) AS DOUBLE)"
    dev = f"{z} * sqrt(greatest(({q} - {s} * {s} / {k}) / greatest({k} - 1, 1.0), 0.0))"
    ends = [f"CAST(floor({s} / {k} - {dev}) AS BIGINT)", f"CAST(ceil({s} / {k} + {dev}) AS BIGINT)"]
    if free:
        ends = [f"CASE WHEN count({value}) > 0 THEN {f}(0, {e}) ELSE 0 END" for f, e in zip(("least", "greatest"), ends, strict=True)]
    return f"{ends[0]} AS {low}, {ends[1]} AS {high}"


def sql_with_speed(points: str, scale: int) -> str:
    """series_id, t, x, dt, v: points with the speed from the point before in whole units."""
    return f"""SELECT series_id, t, x, dt, sign(dx) * ((abs(dx) * {scale}) // dt) AS v FROM (SELECT series_id, t, x,
  x - lag(x) OVER w AS dx, t - lag(t) OVER w AS dt FROM ({points}) WINDOW w AS (PARTITION BY series_id ORDER BY t))"""
