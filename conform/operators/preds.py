"""Point-level tests and speeds as window expressions.

By default one window holds a whole series. With a span (of time), windows hold one chunk of a series each: a chunk is the
points of one stretch of that length, and what crosses its ends travels in a table of one row a chunk. The results are the same.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import Limits

KEYS = ("series_id",)


def in_time(keys: tuple[str, ...] = KEYS):
    return Window.partitionBy(*keys).orderBy("t")


def chunk_of(span: int) -> Column:
    return F.expr(f"(t - pmod(t, {int(span)}L)) div {int(span)}L")


def neighbours(points: DataFrame, keys: tuple[str, ...] = KEYS, span: int | None = None) -> DataFrame:
    """points and p, q: time and value of the point before and the point after (null where there is none)."""
    own = F.struct("t", "x")
    if span is None:
        w = in_time(keys)
        return points.withColumns({"p": F.lag(own).over(w), "q": F.lead(own).over(w)})
    cut = [*keys, "chunk"]
    c = points.withColumn("chunk", chunk_of(span))
    v = Window.partitionBy(*keys).orderBy("chunk")
    ends = c.groupBy(*cut).agg(F.min(own).alias("first"), F.max(own).alias("last"))
    ends = ends.select(*cut, F.lag("last").over(v).alias("p_in"), F.lead("first").over(v).alias("q_in"))
    w = in_time(tuple(cut))
    c = c.withColumns({"p": F.lag(own).over(w), "q": F.lead(own).over(w)}).join(ends, cut)
    return c.select(*points.columns, F.coalesce("p", "p_in").alias("p"), F.coalesce("q", "q_in").alias("q"))


def with_speed(points: DataFrame, keys: tuple[str, ...] = KEYS, span: int | None = None) -> DataFrame:
    """points and dx, dt to the point before (null on the first)."""
    got = neighbours(points, keys, span)
    return got.withColumns({"dx": F.col("x") - F.col("p.x"), "dt": F.col("t") - F.col("p.t")}).drop("p", "q")


def flags(points: DataFrame, lim: Limits, keys: tuple[str, ...] = KEYS, span: int | None = None, more: tuple[str, ...] = ()) -> DataFrame:
    """keys, t, x, more, value_bad, speed_bad_prev, speed_bad_next: one shuffle and one sort."""
    bad = lambda dx, dt: ~F.coalesce(lim.speed_ok(dx, dt), F.lit(True))
    return neighbours(points.select(*keys, "t", "x", *more), keys, span).select(
        *keys, "t", "x", *more, (~lim.value_ok()).alias("value_bad"),
        bad(F.col("x") - F.col("p.x"), F.col("t") - F.col("p.t")).alias("speed_bad_prev"),
        bad(F.col("q.x") - F.col("x"), F.col("q.t") - F.col("t")).alias("speed_bad_next"))


def dominance(points: DataFrame, lim: Limits, keys: tuple[str, ...] = KEYS) -> DataFrame:
    """points and a, b (wide whole numbers): i may go before j exactly if a and b do not fall."""
    x, t = F.col("x").cast("decimal(38,0)") * lim.scale, F.col("t").cast("decimal(38,0)")
    wide = lambda c: c.cast("decimal(38,0)")
    return points.withColumns({"a": wide(x - t * (lim.s_min or 0)), "b": wide(t * (lim.s_max or 0) - x)})


def anchors(points: DataFrame, lim: Limits, keys: tuple[str, ...] = KEYS, span: int | None = None) -> DataFrame:
    """Points in range with a flag: comparable with every other point in range, so every longest chain holds it."""
    p = dominance(points.where(lim.value_ok()), lim, keys)
    sides = [c for c, s in (("a", lim.s_min), ("b", lim.s_max)) if s is not None]
    cut = list(keys) if span is None else [*keys, "chunk"]
    p = p if span is None else p.withColumn("chunk", chunk_of(span))
    w = in_time(tuple(cut))
    before, after = w.rowsBetween(Window.unboundedPreceding, -1), w.rowsBetween(1, Window.unboundedFollowing)
    for c in sides:
        p = p.withColumns({f"{c}_top": F.max(c).over(before), f"{c}_low": F.min(c).over(after)})
    if span is not None:
        v = Window.partitionBy(*keys).orderBy("chunk")
        ends = p.groupBy(*cut).agg(F.lit(0), *[f(c).alias(f"{n}_{c}") for c in sides for f, n in ((F.max, "top"), (F.min, "low"))])
        ends = ends.select(*cut, *[F.max(f"top_{c}").over(v.rowsBetween(Window.unboundedPreceding, -1)).alias(f"{c}_top_in") for c in sides],
                           *[F.min(f"low_{c}").over(v.rowsBetween(1, Window.unboundedFollowing)).alias(f"{c}_low_in") for c in sides])
        p = p.join(ends, cut)
        for c in sides:
            p = p.withColumns({f"{c}_top": F.greatest(f"{c}_top", f"{c}_top_in"), f"{c}_low": F.least(f"{c}_low", f"{c}_low_in")})
    ok = F.lit(True)
    for c in sides:
        ok &= F.coalesce(F.col(f"{c}_top") <= F.col(c), F.lit(True)) & F.coalesce(F.col(f"{c}_low") >= F.col(c), F.lit(True))
    return p.select(*points.columns, "a", "b", ok.alias("anchor"))
