"""Streams of points: exact scores by series with bounded state, window counts, and pages built from arrivals."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from .. import kernels
from ..functions.ship import ensure
from ..model import POINTS, Limits

PAGES_A_BATCH = 1 << 32


def points(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """A file stream of points in parquet, with an event time column ts."""
    ensure(spark)
    src = spark.readStream.schema(POINTS).option("maxFilesPerTrigger", files).parquet(path)
    return src.withColumn("ts", F.timestamp_micros("t"))


def clean(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Arrivals that can be scored: with a series and a time, each (series, time, version) once while its watermark lasts; later ones are dropped."""
    own = stream.where("series_id IS NOT NULL AND t IS NOT NULL").withWatermark("ts", delay)
    return own.dropDuplicatesWithinWatermark(["series_id", "t", "ver"])


def window_counts(stream: DataFrame, lim: Limits, length: str, slide: str | None = None, delay: str = "1 hour", kind: str = "window") -> DataFrame:
    """Points and points out of range per window of event time: tumbling, sliding (with a slide), or sessions of a series (kind 'session')."""
    keys, w = (["series_id"], F.session_window("ts", length)) if kind == "session" else ([],
        F.window("ts", length, slide) if slide else F.window("ts", length))
    got = stream.withWatermark("ts", delay).groupBy(*keys, w.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.count_if(~lim.value_ok()).alias("n_out"))
    return got.select(*keys, F.unix_micros("w.start").alias("w_from"), "n", "n_out")


def with_limits(stream: DataFrame, limits: DataFrame) -> DataFrame:
    """Points with the limits of their series (a static table)."""
    return stream.join(limits, "series_id", "left")


def joined(a: DataFrame, b: DataFrame, within: str = "1 hour") -> DataFrame:
    """Points of two sensors of one series that are at most that far apart."""
    x = a.withWatermark("ts", within).select("series_id", F.col("ts").alias("ts_a"), F.col("x").alias("x_a"))
    y = b.withWatermark("ts", within).select(F.col("series_id").alias("sid"), F.col("ts").alias("ts_b"), F.col("x").alias("x_b"))
    near = F.expr(f"series_id = sid AND ts_b BETWEEN ts_a - INTERVAL {within} AND ts_a + INTERVAL {within}")
    return x.join(y, near).drop("sid")


class Running:
    """Longest chain of one series, point by point. Points older than the horizon are all compatible with what comes, so one maximum
    stands for them. A point whose chain is no longer than that of another one that is smaller in both coordinates of the order is
    dropped as well: with a limit on one side alone no more points are held than the longest chain has. Limits on both sides
    without a horizon (a side that is 0, or an open value band) hold all points in range; cut such series by time ranges."""

    def __init__(self, lim: Limits, state: tuple | None = None):
        self.lim, self.horizon = lim, kernels.horizon(lim)
        self.n, self.n_out, self.old, self.late, done, active, pending = state or (0, 0, 0, 0, None, b"", b"")
        self.done = None if done is None else int(done)
        self.active = [tuple(r) for r in np.frombuffer(active, np.int64).reshape(-1, 3).tolist()]
        self.pending = {t: (x if there else None, ver) for t, x, there, ver in np.frombuffer(pending, np.int64).reshape(-1, 4).tolist()}

    def state(self) -> tuple:
        held = [(t, 0 if x is None else x, int(x is not None), ver) for t, (x, ver) in self.pending.items()]
        return (self.n, self.n_out, self.old, self.late, self.done, np.array(self.active, np.int64).tobytes(), np.array(held, np.int64).tobytes())

    def hold(self, t: int, x: int | None, ver: int) -> None:
        if self.done is not None and t <= self.done:
            self.late += 1
        elif t not in self.pending or self.pending[t][1] < ver:
            self.pending[t] = (x, ver)

    def advance(self, until: int) -> None:
        for t in sorted(k for k in self.pending if k <= until):
            self._take(t, self.pending.pop(t)[0])
            self.done = t

    def _fits(self, t: int, x: int, u: int, y: int) -> bool:
        """Whether (u, y) may go before (t, x)."""
        dx, dt = (x - y) * self.lim.scale, t - u
        return (self.lim.s_min is None or dx >= self.lim.s_min * dt) and (self.lim.s_max is None or dx <= self.lim.s_max * dt)

    def _take(self, t: int, x: int | None) -> None:
        self.n += 1
        if x is None or (self.lim.x_min is not None and x < self.lim.x_min) or (self.lim.x_max is not None and x > self.lim.x_max):
            self.n_out += 1
            return
        if self.horizon is not None:
            self.old = max([self.old, *(a[2] for a in self.active if t - a[0] >= self.horizon)])
            self.active = [a for a in self.active if t - a[0] < self.horizon]
        size = 1 + max([self.old, *(a[2] for a in self.active if self._fits(t, x, a[0], a[1]))])
        self.active = [a for a in self.active if a[2] > size or not self._fits(a[0], a[1], t, x)]
        self.active.append((t, x, size))

    @property
    def cost(self) -> int:
        return self.n - max([self.old, *(a[2] for a in self.active)])


OUT = "series_id string, n long, n_out long, min_changes long, late long"
STATE = "n long, n_out long, old long, late long, done long, active binary, pending binary"


def scores(stream: DataFrame, lim: Limits, delay: str = "1 hour") -> DataFrame:
    """Updates of each series' score as its watermark moves; points that come after it are counted in late."""
    lim.checked()

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        run = Running(lim, state.get if state.exists else None)
        for pdf in batches:
            for t, x, ver in zip(pdf["t"].tolist(), pdf["x"].tolist(), pdf["ver"].tolist(), strict=True):
                run.hold(int(t), None if pd.isna(x) else int(x), int(ver))
        run.advance(state.getCurrentWatermarkMs() * 1000)
        state.update(run.state())
        if run.pending:
            state.setTimeoutTimestamp(max(state.getCurrentWatermarkMs() + 1, min(run.pending) // 1000 + 1))
        yield pd.DataFrame([{"series_id": key[0], "n": run.n, "n_out": run.n_out, "min_changes": run.cost, "late": run.late}])

    src = stream.withWatermark("ts", delay).select("series_id", "t", "x", "ver", "ts")
    return src.groupBy("series_id").applyInPandasWithState(update, OUT, STATE, "update", GroupStateTimeout.EventTimeTimeout)


def pages_to(stream: DataFrame, path: str, lim: Limits, checkpoint: str, page_size: int = 1024, cut: int | None = None):
    """Writes each batch of arrivals as pages of a later version than those before, with their headers, into one store. A batch that is
    run again replaces its own pages."""
    from ..engine import Store

    def put(df: DataFrame, batch: int) -> None:
        w = Window.partitionBy("series_id").orderBy("t", "ver")
        own = df.select("series_id", "t", "x", "ver").withColumn("seq", F.row_number().over(w).cast("long"))
        own = own.withColumn("page_id", F.lit(batch).cast("long") * PAGES_A_BATCH + F.expr(
            f"(seq - 1) div {int(page_size)}")).withColumn("version", F.col("page_id"))
        Store.write(own.drop("ver"), path, lim, cut, batch)

    return stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
