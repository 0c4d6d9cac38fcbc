"""Tables of scores that grow: appended, or with each series' latest score alone."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def append_scores(scores: DataFrame, path: str, run: int) -> None:
    """Adds the scores of a run; a run written again replaces itself."""
    scores.write.mode("overwrite").parquet(f"{path}/run={int(run)}")


def all_scores(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def latest_scores(spark: SparkSession, path: str) -> DataFrame:
    """The score of each series from its last run."""
    got = all_scores(spark, path)
    rest = [c for c in got.columns if c not in ("series_id", "run")]
    best = got.groupBy("series_id").agg(F.max_by(F.struct(*rest), "run").alias("s"), F.max("run").alias("run"))
    return best.select("series_id", "s.*", "run")


def compact_scores(spark: SparkSession, path: str, to: str) -> None:
    """The latest scores as a table of their own, one run: the upsert of all runs so far."""
    got = latest_scores(spark, path)
    append_scores(got.drop("run"), to, got.agg(F.coalesce(F.max("run"), F.lit(0))).first()[0])


def scores_to(stream: DataFrame, path: str, checkpoint: str):
    """A stream of score updates, a run per batch; latest_scores then gives what holds."""

    def put(df: DataFrame, batch: int) -> None:
        append_scores(df, path, batch)

    return stream.writeStream.foreachBatch(put).outputMode("update").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
