"""Errors put into clean series by arithmetic on the place of a point: spikes, runs of errors, and shifts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

RUN = (3_000, 6_000, 2_500, 7_000)


def _placed(points: DataFrame) -> DataFrame:
    w = Window.partitionBy("series_id").orderBy("t")
    return points.withColumn("place", F.row_number().over(w) - 1)


def _with(points: DataFrame, kind: str, hit: Column, amount: Column) -> DataFrame:
    p = _placed(points).withColumns({"injected": hit, "kind": F.lit(kind), "x_clean": F.col("x")})
    return p.withColumn("x", F.when(F.col("injected"), F.col("x") + amount).otherwise(F.col("x")).cast("long")).drop("place")


def spikes(points: DataFrame, every: int = 40, at: int = 17, amount: int = 3_000) -> DataFrame:
    return _with(points, "spike", F.col("place") % every == at, F.lit(amount))


def consecutive(points: DataFrame, every: int = 40, at: int = 17, amounts: tuple[int, ...] = RUN) -> DataFrame:
    """Runs of errors to the same side by varied amounts."""
    m = F.col("place") % every
    return _with(points, "consecutive", m.between(at, at + len(amounts) - 1),
        F.element_at(F.array(*[F.lit(a) for a in amounts]), F.greatest(m - at + 1, F.lit(1)) % (len(amounts) + 1)))


def shift(points: DataFrame, every: int = 40, at: int = 17, length: int = 6, amount: int = 3_000) -> DataFrame:
    return _with(points, "shift", (F.col("place") % every).between(at, at + length - 1), F.lit(amount))


KINDS = {"spike": spikes, "consecutive": consecutive, "shift": shift}


def sql(points: str, kind: str, every: int = 40, amount: int = 3_000, length: int = 6) -> str:
    m = f"place % {every}"
    hit = {"spike": f"{m} = 17", "consecutive": f"{m} BETWEEN 17 AND 20", "shift": f"{m} BETWEEN 17 AND {16 + length}"}[kind]
    more = f"CASE {m} WHEN 17 THEN 3000 WHEN 18 THEN 6000 WHEN 19 THEN 2500 ELSE 7000 END" if kind == "consecutive" else str(amount)
    return f"SELECT series_id, t, CAST(CASE WHEN {hit} THEN x + {more} ELSE x END AS BIGINT) AS x, ver, seq, {hit} AS injected, '{kind}' AS kind, x AS x_clean FROM (SELECT *, row_number() OVER (PARTITION BY series_id ORDER BY t) - 1 AS place FROM ({points}))"
