"""Points written more than once: the largest version survives."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def latest(points: DataFrame) -> DataFrame:
    """One row per (series_id, t): the largest ver, then seq, then x. Points go to their series first, so one shuffle serves this and
    the kernel after it (see placed in over_groups)."""
    best = F.max(F.struct("ver", "seq", "x")).alias("best")
    return points.repartition("series_id").groupBy("series_id", "t").agg(best).select("series_id", "t", "best.x", "best.ver", "best.seq")


def sql_latest(points: str) -> str:
    return f"SELECT series_id, t, x, ver, seq FROM (SELECT *, row_number() OVER (PARTITION BY series_id, t ORDER BY ver DESC, seq DESC, x DESC) AS k FROM ({points})) WHERE k = 1"
