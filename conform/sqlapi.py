"""Functions for SQL: min_changes and conformance of an array of points, an aggregate, and table functions of a partition's points."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from . import kernels
from .functions.ship import ensure
from .model import Limits


def _none(v):
    return None if v is None or pd.isna(v) else int(v)


def _cost(points, low, high, slow, fast, scale) -> int:
    rows = sorted((p["t"], p["x"]) for p in points if p["x"] is not None)
    t, x = np.array([r[0] for r in rows], np.int64), np.array([r[1] for r in rows], np.int64)
    lim = Limits(_none(low), _none(high), _none(slow), _none(fast), int(scale)).checked()
    return kernels.min_changes(t, x, lim)[1] + len(points) - len(rows)


def register(spark: SparkSession) -> None:
    """min_changes(array of (t, x), x_min, x_max, s_min, s_max, scale) and conformance(the same); and with a table partitioned by series and
    ordered by time: point_flags(TABLE ..., limits), conformance_of(TABLE ..., limits), segment_costs(TABLE ..., limits, run length)."""
    ensure(spark)

    @pandas_udf("long")
    def min_changes(p: pd.Series, a: pd.Series, b: pd.Series, c: pd.Series, e: pd.Series, s: pd.Series) -> pd.Series:
        return pd.Series([_cost(*r) for r in zip(p, a, b, c, e, s, strict=True)])

    @pandas_udf("double")
    def conformance(p: pd.Series, a: pd.Series, b: pd.Series, c: pd.Series, e: pd.Series, s: pd.Series) -> pd.Series:
        return pd.Series([round((len(r[0]) - _cost(*r)) / len(r[0]), 9) if len(r[0]) else None for r in zip(p, a, b, c, e, s, strict=True)])

    spark.udf.register("min_changes", min_changes)
    spark.udf.register("conformance", conformance)
    spark.udtf.register("point_flags", udtf(PointFlags, returnType="series_id string, t long, x long, value_bad boolean, speed_bad_prev boolean"))
    spark.udtf.register("conformance_of", udtf(ConformanceOf, returnType="series_id string, n long, min_changes long, conformance double"))
    spark.udtf.register("segment_costs",
        udtf(SegmentCosts, returnType="series_id string, seg long, t_start long, t_end long, n long, cost long, cost_keep_first long, cost_keep_last long, cost_keep_both long"))


class PointFlags:
    """Rows of one series in time order; one row back for each."""

    def __init__(self):
        self.before = None

    def eval(self, row, low, high, slow, fast, scale) -> Iterator[tuple]:
        t, x = row["t"], row["x"]
        bad = x is None or (low is not None and x < low) or (high is not None and x > high)
        jump = False
        if self.before is not None and x is not None and self.before[1] is not None:
            dt, dx = t - self.before[0], (x - self.before[1]) * scale
            jump = (slow is not None and dx < slow * dt) or (fast is not None and dx > fast * dt)
        self.before = (t, x)
        yield row["series_id"], t, x, bad, jump


class _Gathered:
    """Rows of one series in time order, held until its end."""

    def __init__(self):
        self.series, self.rows, self.lim, self.more = None, [], None, ()

    def eval(self, row, low, high, slow, fast, scale, *more) -> None:
        if self.lim is None:
            self.series, self.lim, self.more = row["series_id"], Limits(low, high, slow, fast, scale).checked(), more
        self.rows.append((row["t"], row["x"]))

    def arrays(self, rows: list) -> tuple[np.ndarray, np.ndarray]:
        own = [r for r in rows if r[1] is not None]
        return np.array([r[0] for r in own], np.int64), np.array([r[1] for r in own], np.int64)


class ConformanceOf(_Gathered):
    """One row a series: points, fewest changes, score."""

    def terminate(self) -> Iterator[tuple]:
        if self.rows:
            t, x = self.arrays(self.rows)
            n, cost = len(self.rows), kernels.min_changes(t, x, self.lim)[1] + len(self.rows) - len(t)
            yield self.series, n, cost, round((n - cost) / n, 9)


class SegmentCosts(_Gathered):
    """One row a segment, cut in the middle of each run of so many points without a violation: its costs, and with its ends kept."""

    def terminate(self) -> Iterator[tuple]:
        if not self.rows:
            return
        run_len = self.more[0]
        t, x = np.array([r[0] for r in self.rows], np.int64), np.array([r[1] or 0 for r in self.rows], np.int64)
        bad = kernels.violating(t, x, np.array([r[1] is not None for r in self.rows]), self.lim)
        cuts, start = [], 0
        for i in range(len(t) + 1):
            if i == len(t) or bad[i]:
                cuts += [start + k * run_len + -(-run_len // 2) for k in range((i - start) // run_len)]
                start = i + 1
        for seg, (i, j) in enumerate(zip([0, *cuts], [*cuts, len(t)])):
            own = self.rows[i:j]
            ts, xs = self.arrays(own)
            _, cost, first, last, both = kernels.border_costs(ts, xs, self.lim) if len(ts) else (0, 0, None, None, None)
            gone = len(own) - len(ts)
            first = None if first is None or own[0][1] is None else first + gone
            last = None if last is None or own[-1][1] is None else last + gone
            both = None if both is None or None in (own[0][1], own[-1][1]) else both + gone
            yield self.series, seg, own[0][0], own[-1][0], len(own), cost + gone, first, last, both


def cost_agg(lim: Limits):
    """A grouped aggregate: fewest changes of the points of a group."""

    @pandas_udf("long")
    def cost(t: pd.Series, x: pd.Series) -> int:
        order = np.argsort(t.to_numpy(), kind="stable")
        own = x.iloc[order].notna().to_numpy()
        return kernels.min_changes(t.to_numpy()[order][own].astype(np.int64), x.to_numpy()[order][own].astype(np.int64), lim)[1] + int((~own).sum())

    return cost


__all__ = ["ConformanceOf", "PointFlags", "SegmentCosts", "cost_agg", "register"]
