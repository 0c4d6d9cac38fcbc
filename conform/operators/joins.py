"""As-of and range joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .preds import chunk_of


def asof_limits(points: DataFrame, limits: DataFrame, columns: list[str], span: int | None = None) -> DataFrame:
    """points with the columns of the last limits row (of their series, if limits have a series_id) whose t_from is not after t.

    Limits are merged into the points and carried forward within stretches of span time units; what holds at the start of
    a stretch comes from a table of one row a stretch. Nothing is broadcast, and no task holds more than a stretch. Without a span
    the time of the points is cut in four stretches a shuffle partition. Of rows with equal t_from the largest counts."""
    keys = ["series_id"] if "series_id" in limits.columns else []
    if span is None:
        low, high = points.agg(F.min("t"), F.max("t")).first()
        span = max(1, ((high or 0) - (low or 0)) // (4 * int(points.sparkSession.conf.get("spark.sql.shuffle.partitions"))) + 1)
    row = F.struct(*columns)
    own = limits.groupBy(*keys, F.col("t_from").alias("t")).agg(F.max(row).alias("_l")).withColumns({"chunk": chunk_of(span), "_row": F.lit(0)})
    a = points.withColumns({"chunk": chunk_of(span), "_row": F.lit(1)})
    v = Window.partitionBy(*keys).orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    last = own.groupBy(*keys, "chunk").agg(F.max_by("_l", "t").alias("_l"))
    cells = a.select(*keys, "chunk").distinct().join(last, [*keys, "chunk"], "full_outer")
    cells = cells.select(*keys, "chunk", F.last("_l", True).over(v).alias("_in"))
    w = Window.partitionBy(*keys, "chunk").orderBy("t", "_row").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(own, allowMissingColumns=True).withColumn("_l", F.last("_l", True).over(w)).where("_row = 1")
    both = both.join(cells, [*keys, "chunk"]).withColumn("_l", F.coalesce("_l", "_in"))
    return both.select(*points.columns, *[F.col(f"_l.{c}").alias(c) for c in columns])


def pairs_within(points: DataFrame, span: int) -> DataFrame:
    """series_id, t, x, u, y: pairs of points of a series at most span apart, by an equi-join on time buckets."""
    bucket = chunk_of(span)
    a = points.select("series_id", "t", "x", bucket.alias("bucket"))
    b = points.select("series_id", F.col("t").alias("u"), F.col("x").alias("y"), F.explode(F.array(bucket, bucket - 1)).alias("bucket"))
    return a.join(b, ["series_id", "bucket"]).where((F.col("u") > F.col("t")) & (F.col("u") <= F.col("t") + span)).drop("bucket")
