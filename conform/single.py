"""Scores of single series, by Arrow kernels over sorted groups or by Spark expressions alone."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import kernels
from .functions.grouped import over_groups
from .model import Limits

LIMIT_COLUMNS = ("x_min", "x_max", "s_min", "s_max", "scale")


def limits_at(t: pa.Table, i: int) -> Limits:
    return Limits(*(t[c][i].as_py() for c in LIMIT_COLUMNS))


def arrays(t: pa.Table, i: int, j: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Times and values of a group without its null values, and how many those are."""
    x = t["x"].slice(i, j - i).combine_chunks()
    bad = x.null_count
    keep = x.is_valid().to_numpy(zero_copy_only=False)
    ts, xs = t["t"].slice(i, j - i).to_numpy()[keep], x.drop_null().to_numpy()
    if len(ts) > 1 and (ts[1:] <= ts[:-1]).any():
        raise ValueError("a series has two points of one time; take the latest versions first")
    return ts, xs, bad


def _key_columns(t: pa.Table, at: np.ndarray, keys: list[str]) -> list:
    return [t[k].combine_chunks().take(pa.array(at[:-1])) for k in keys]


def types(df: DataFrame, keys: list[str]) -> str:
    own = dict(df.dtypes)
    return ", ".join(f"{k} {own[k]}" for k in keys)


def score(n: Column, cost: Column) -> Column:
    return F.round((n - cost) / n.cast("double"), 9)


def min_changes(points: DataFrame, lim: Limits | None, kernel: str = "chain", keys: tuple[str, ...] = ("series_id",),
    placed: bool = False) -> DataFrame:
    """keys, n, n_out, min_changes. lim None: each group brings its own limits in LIMIT_COLUMNS. Null values count and are never kept.
    placed: as for over_groups."""
    if lim is not None:
        lim.checked()
    keys = list(keys)
    need = [*keys, "t", "x", *(LIMIT_COLUMNS if lim is None else ())]

    def costs(t: pa.Table, at: np.ndarray) -> pa.RecordBatch:
        out = []
        for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
            ts, xs, bad = arrays(t, i, j)
            n_out, cost = kernels.min_changes(ts, xs, lim if lim is not None else limits_at(t, i), kernel)
            out.append((j - i, n_out + bad, cost + bad))
        cols = [pa.array([o[k] for o in out], pa.int64()) for k in range(3)]
        return pa.RecordBatch.from_arrays([*_key_columns(t, at, keys), *cols], [*keys, "n", "n_out", "min_changes"])

    return over_groups(points.select(*need), keys, ["t"], costs, f"{types(points, keys)}, n long, n_out long, min_changes long", placed)


def conformance(points: DataFrame, lim: Limits | None, kernel: str = "chain", keys: tuple[str, ...] = ("series_id",),
    placed: bool = False) -> DataFrame:
    """keys, n, min_changes, conformance."""
    if kernel == "native":
        return native(points, lim, keys)
    got = min_changes(points, lim, kernel, keys, placed)
    return got.select(*keys, "n", "min_changes", score(F.col("n"), F.col("min_changes")).alias("conformance"))


def per_point(points: DataFrame, lim: Limits, what: str, kernel: str = "chain") -> DataFrame:
    """series_id, t, cost: for 'prefix' the series up to the point, for 'suffix' from it on, with the point kept; null out of range.
    Points without a value have no row and don't count."""
    fn = kernels.prefix_costs if what == "prefix" else kernels.suffix_costs

    def costs(t: pa.Table, at: np.ndarray) -> pa.RecordBatch:
        out: list = []
        for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
            out.extend(fn(*arrays(t, i, j)[:2], lim, kernel))
        return pa.RecordBatch.from_arrays([t["series_id"].combine_chunks(), t["t"].combine_chunks(), pa.array(out, pa.int64())],
            ["series_id", "t", "cost"])

    return over_groups(points.where("x IS NOT NULL").select("series_id", "t", "x"), ["series_id"], ["t"], costs,
        "series_id string, t long, cost long")


def least_split(points: DataFrame, lim: Limits, kernel: str = "quadratic") -> DataFrame:
    """series_id, n, min_changes by the split: the least sum of a prefix and a suffix cost over all points that may be kept; n where there is none."""

    def costs(t: pa.Table, at: np.ndarray) -> pa.RecordBatch:
        out = []
        for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
            ts, xs, bad = arrays(t, i, j)
            sides = zip(kernels.prefix_costs(ts, xs, lim, kernel), kernels.suffix_costs(ts, xs, lim, kernel), strict=True)
            out.append(bad + min((a + b for a, b in sides if a is not None), default=len(ts)))
        return pa.RecordBatch.from_arrays([*_key_columns(t, at, ["series_id"]), pa.array(np.diff(at)), pa.array(out, pa.int64())],
            ["series_id", "n", "min_changes"])

    return over_groups(points.select("series_id", "t", "x"), ["series_id"], ["t"], costs, "series_id string, n long, min_changes long")


def split_table(points: DataFrame, lim: Limits) -> DataFrame:
    """series_id, t, left_cost, right_cost, total: the series split at each point that may be kept."""
    left = per_point(points, lim, "prefix").withColumnRenamed("cost", "left_cost")
    right = per_point(points, lim, "suffix").withColumnRenamed("cost", "right_cost")
    both = left.join(right, ["series_id", "t"]).where("left_cost IS NOT NULL")
    return both.withColumn("total", F.col("left_cost") + F.col("right_cost"))


def witness(points: DataFrame, lim: Limits) -> DataFrame:
    """series_id, t, x, keep, x_num, x_den: one best solution as exact fractions x_num / x_den. Changed values lie on the line between
    kept neighbours, flat at the ends; with no kept point they take a value in range. A null value is changed like any other.
    Fractions hold while differences of values times differences of times fit in 38 digits."""

    def kept(t: pa.Table, at: np.ndarray) -> pa.RecordBatch:
        out = []
        for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
            keep = np.zeros(j - i, bool)
            keep[t["x"].slice(i, j - i).combine_chunks().is_valid().to_numpy(zero_copy_only=False)] = kernels.witness(*arrays(t, i, j)[:2], lim)
            out.append(keep)
        return pa.RecordBatch.from_arrays([t[c].combine_chunks() for c in ("series_id", "t",
            "x")] + [pa.array(np.concatenate(out))], ["series_id", "t", "x", "keep"])

    flags = over_groups(points.select("series_id", "t", "x"), ["series_id"], ["t"], kept, "series_id string, t long, x long, keep boolean")
    w = Window.partitionBy("series_id").orderBy("t")
    own = F.when(F.col("keep"), F.struct("t", "x"))
    flags = flags.withColumns({"p": F.last(own, True).over(w.rowsBetween(Window.unboundedPreceding, 0)),
        "q": F.first(own, True).over(w.rowsBetween(0, Window.unboundedFollowing))})
    wide, inside = (lambda c: c.cast("decimal(19,0)")), F.col("p").isNotNull() & F.col("q").isNotNull() & ~F.col("keep")
    rise = wide(F.col("q.x") - F.col("p.x")) * wide(F.col("t") - F.col("p.t"))
    dt = F.when(inside, F.col("q.t") - F.col("p.t")).otherwise(F.lit(1))
    free = lim.x_min if lim.x_min is not None else lim.x_max if lim.x_max is not None else 0
    flat = wide(F.coalesce("p.x", "q.x", F.lit(free)))
    num = F.when(inside, wide(F.col("p.x")) * wide(dt) + rise).otherwise(flat)
    return flags.select("series_id", "t", "x", "keep", num.cast("decimal(38,0)").alias("x_num"), dt.cast("long").alias("x_den"))


def native(points: DataFrame, lim: Limits, keys: tuple[str, ...] = ("series_id",)) -> DataFrame:
    """The score by Spark expressions alone: an aggregate over the sorted array of points in range. For groups of up to about 1,000 points."""
    lim.checked()
    own = F.when(lim.value_ok(), F.struct("t", "x"))
    got = points.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), F.sort_array(F.collect_list(own)).alias("p"))
    return got.select(*keys, "n", (F.col("n") - native_chain(F.col("p"), lim)).alias("min_changes")).withColumn("conformance",
        score(F.col("n"), F.col("min_changes")))


def native_chain(p: Column, lim: Limits) -> Column:
    """Length of the longest chain in a sorted array of (t, x)."""
    empty = F.array().cast("array<struct<t:bigint,x:bigint,l:bigint>>")

    def step(done: Column, q: Column) -> Column:
        near = F.filter(done, lambda e: lim.speed_ok(q["x"] - e["x"], q["t"] - e["t"]))
        size = F.coalesce(F.array_max(F.transform(near, lambda e: e["l"])), F.lit(0).cast("long")) + 1
        return F.concat(done, F.array(F.struct(q["t"].alias("t"), q["x"].alias("x"), size.cast("long").alias("l"))))

    return F.coalesce(F.array_max(F.transform(F.aggregate(p, empty, step), lambda e: e["l"])), F.lit(0).cast("long"))
