"""Points from files and columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import POINTS


def read_points(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Points in parquet, JSON or CSV with the declared schema; nothing is inferred."""
    reader = spark.read.schema(POINTS)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)


def series_id(*parts: Column | str) -> Column:
    return F.concat_ws("|", *parts)


def props_series(df: DataFrame, series: Column, t: Column, column: str, path: str) -> DataFrame:
    """A series of a whole number in a JSON column; null where it is absent."""
    return df.select(series.alias("series_id"), t.alias("t"), F.get_json_object(column, path).cast("long").alias("x"))


def limits_map(points: DataFrame) -> DataFrame:
    """series_id, band: map of low, high and width."""
    got = points.groupBy("series_id").agg(F.min("x").alias("low"), F.max("x").alias("high"))
    return got.select("series_id", F.create_map(F.lit("low"), F.col("low"), F.lit("high"), F.col("high"), F.lit("width"), F.col("high") - F.col("low")).alias("band"))


def quarantined(points: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Points with a series and a time, and the rest."""
    ok = F.col("series_id").isNotNull() & F.col("t").isNotNull()
    return points.where(ok), points.where(~ok)
