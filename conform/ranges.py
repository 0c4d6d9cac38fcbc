"""Limits that change over time: per range, and per sliding window made into tumbling ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .operators.preds import with_speed
from .profile import _band, _sums, speed_of
from .single import LIMIT_COLUMNS, conformance

LOOPED_ROWS = 32  # limits so few that each point may look at all of them
BROADCAST_ROWS = 100_000


def attach(points: DataFrame, limits: DataFrame, span: int | None = None) -> DataFrame:
    """points with the limits row (t_from <= t < t_to, and of their series if limits have one) that holds for them. A few rows are
    looped over; more are joined on buckets of span time units (default: the longest range), broadcast up to BROADCAST_ROWS."""
    p, q = points.alias("p"), limits.alias("q")
    within = (F.col("p.t") >= F.col("q.t_from")) & (F.col("p.t") < F.col("q.t_to"))
    cols = [F.col(f"p.{c}") for c in points.columns] + [F.col(f"q.{c}") for c in limits.columns if c not in points.columns]
    if "series_id" in limits.columns:
        within &= F.col("p.series_id") == F.col("q.series_id")
    n, longest = limits.agg(F.count(F.lit(1)), F.max(F.col("t_to") - F.col("t_from"))).first()
    if n <= LOOPED_ROWS:
        return p.join(F.broadcast(q), within).select(*cols)
    size = int(span or longest)
    bucket = lambda t: F.expr(f"({t} - pmod({t}, {size}L)) div {size}L")
    q = limits.withColumn("bucket", F.explode(F.sequence(bucket("t_from"), bucket("(t_to - 1)")))).alias("q")
    q = F.broadcast(q) if n <= BROADCAST_ROWS else q
    p = points.withColumn("bucket", bucket("t")).alias("p")
    return p.join(q, within & (F.col("p.bucket") == F.col("q.bucket"))).select(*cols)


def equal(points: DataFrame, k: int) -> DataFrame:
    """t_from, t_to: the time of the points in k equal ranges."""
    low, high = points.agg(F.min("t"), F.max("t")).first()
    spark = points.sparkSession
    if low is None:
        return spark.createDataFrame([], "t_from long, t_to long")
    size = (high - low) // k + 1
    return spark.createDataFrame([(low + i * size, low + (i + 1) * size) for i in range(k)], "t_from long, t_to long")


def profiled(points: DataFrame, where: DataFrame, scale: int = 1, by: str = "t_from") -> DataFrame:
    """where (t_from, t_to, and by, what ranges share a profile by) with LIMIT_COLUMNS: three deviations of the values and of the speeds found
    in them. Speeds are those to the point before, of the range that both points lie in."""
    p = attach(with_speed(points).select("series_id", "t", "x", "dt", speed_of(scale).alias("speed")), where)
    inside = F.when((F.col("dt") > 0) & (F.col("t") - F.col("dt") >= F.col("t_from")), F.col("speed"))
    return where.join(_bands(p, inside, by, scale), by)


def _bands(p: DataFrame, speed: Column, by: str, scale: int) -> DataFrame:
    low, high = _band(3.0)
    sums = lambda v, n: F.struct(*_sums(v)).alias(n)
    got = p.groupBy(by).agg(sums(F.col("x"), "of_x"), sums(speed, "of_s"))
    both = got.select(by, "of_s", "of_x.*").select(by, "of_s", low.alias("x_min"), high.alias("x_max")).select(by, "x_min", "x_max", "of_s.*")
    free = lambda f, c: F.when(F.col("k") > 0, f(c, F.lit(0))).otherwise(F.lit(0)).cast("long")
    safe = [F.when(F.col("k") > 0, c) for c in (low, high)]
    return both.select(by, "x_min", "x_max", free(F.least, safe[0]).alias("s_min"), free(F.greatest, safe[1]).alias("s_max"),
        F.lit(scale).cast("long").alias("scale"))


def scores(points: DataFrame, limits: DataFrame, kernel: str = "chain") -> DataFrame:
    """series_id, t_from, n, min_changes, conformance per range; nothing holds across a border."""
    both = attach(points, limits)
    return conformance(both, None, kernel, ("series_id", "t_from"))


def combined(per_range: DataFrame) -> DataFrame:
    got = per_range.groupBy("series_id").agg(F.sum("n").alias("n"), F.sum("min_changes").alias("min_changes"))
    return got.withColumn("conformance", F.round((F.col("n") - F.col("min_changes")) / F.col("n").cast("double"), 9))


def tumble(windows: DataFrame) -> DataFrame:
    """Elementary ranges of overlapping windows (t_from, t_to and LIMIT_COLUMNS, and series_id if they have one) with the intersection of their
    limits. An elementary range lies in a window exactly if its start does, so the join is that of points and limits."""
    keys = ["series_id"] if "series_id" in windows.columns else []
    edges = windows.select(*keys, F.explode(F.array("t_from", "t_to")).alias("t")).distinct()
    pieces = edges.withColumn("until", F.lead("t").over(Window.partitionBy(*keys).orderBy("t"))).where("until IS NOT NULL")
    both = attach(pieces, windows)
    return both.groupBy(*keys, F.col("t").alias("t_from"), F.col("until").alias("t_to")).agg(
        F.max("x_min").alias("x_min"), F.min("x_max").alias("x_max"), F.max("s_min").alias("s_min"),
            F.min("s_max").alias("s_max"), F.max("scale").alias("scale"))


def sliding(points: DataFrame, size: int, step: int, scale: int = 1) -> DataFrame:
    """t_from, t_to and LIMIT_COLUMNS of all windows that hold points, each with three deviations of its own values and speeds."""
    first = F.explode(F.sequence(F.expr(f"(t - {size} - pmod(t - {size}, {step}L)) div {step}L") + 1, F.expr(f"(t - pmod(t, {step}L)) div {step}L")))
    p = with_speed(points).select("x", "t", "dt", speed_of(scale).alias("speed")).withColumn("turn", first).withColumn("t_from",
        (F.col("turn") * step).cast("long"))
    inside = F.when((F.col("dt") > 0) & (F.col("t") - F.col("dt") >= F.col("t_from")), F.col("speed"))
    return _bands(p, inside, "t_from", scale).select("t_from", (F.col("t_from") + size).alias("t_to"), *LIMIT_COLUMNS)


__all__ = ["LIMIT_COLUMNS", "attach", "combined", "equal", "profiled", "scores", "sliding", "tumble"]
