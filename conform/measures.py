"""Change counts, violation counts and the other inconsistency measures, all as sums over point flags."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import kernels, repair
from .functions.grouped import over_groups
from .model import Limits
from .operators.preds import flags
from .single import _key_columns, types


def change_count(a: DataFrame, b: DataFrame) -> DataFrame:
    """series_id, n, changed: points whose value differs between two versions of a series; one that only one of them has counts as changed."""
    x, y = a.select("series_id", "t", F.struct("x").alias("a")), b.select("series_id", "t", F.struct("x").alias("b"))
    both = x.join(y.hint("merge"), ["series_id", "t"], "full_outer")
    return both.groupBy("series_id").agg(F.count(F.lit(1)).alias("n"), F.count_if(~F.col("a").eqNullSafe(F.col("b"))).alias("changed"))


def counts(points: DataFrame, lim: Limits, keys: tuple[str, ...] = ("series_id",)) -> DataFrame:
    """keys, n, n_out, bad_pairs, violation_count (points in any violation), mi_count (points out of range and bad pairs)."""
    f = flags(points, lim, keys)
    any_bad = F.col("value_bad") | F.col("speed_bad_prev") | F.col("speed_bad_next")
    got = f.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), F.count_if("value_bad").alias("n_out"),
        F.count_if("speed_bad_prev").alias("bad_pairs"), F.count_if(any_bad).alias("violation_count"))
    return got.withColumn("mi_count", F.col("n_out") + F.col("bad_pairs"))


def strict_mi(points: DataFrame, lim: Limits) -> DataFrame:
    """series_id, mi_strict: pairs with a point out of range aren't minimal and don't count."""
    f = flags(points, lim)
    before = F.lag("value_bad").over(Window.partitionBy("series_id").orderBy("t"))
    f = f.withColumn("pair", F.col("speed_bad_prev") & ~F.col("value_bad") & ~F.coalesce(before, F.lit(False)))
    return f.groupBy("series_id").agg((F.count_if("value_bad") + F.count_if("pair")).alias("mi_strict"))


def mi_shares(points: DataFrame, lim: Limits) -> DataFrame:
    """series_id, t, share: 1 for a point out of range and a half for each bad pair that it is in; sums to mi_count."""
    half = lambda c: F.col(c).cast("int") * 0.5
    return flags(points, lim).select("series_id", "t", (F.col("value_bad").cast("int") + half("speed_bad_prev") + half(
        "speed_bad_next")).cast("double").alias("share"))


def all_costs(points: DataFrame, lim: Limits, keys: tuple[str, ...] = ("series_id",), distance: bool = False, placed: bool = False) -> DataFrame:
    """keys, n, min_changes, violation_count, mi_count, and with distance the least distance of a repair (null values left out) and how
    many points it moves: all from one grouped pass."""
    keys = list(keys)
    names = ["n", "min_changes", "violation_count", "mi_count", *(["moved", "distance"] if distance else [])]

    def made(t: pa.Table, at: np.ndarray) -> pa.RecordBatch:
        out = []
        ts, xs = t["t"].to_numpy(), t["x"].combine_chunks()
        there = xs.is_valid().to_numpy(zero_copy_only=False)
        xs = xs.fill_null(0).to_numpy()
        for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
            own, tk, xk = there[i:j], ts[i:j], xs[i:j]
            n_out, pairs, any_ = kernels.violations(tk, xk, own, lim)
            tk, xk = tk[own], xk[own]
            row = [j - i, kernels.min_changes(tk, xk, lim)[1] + int((~own).sum()), any_, n_out + pairs]
            if distance:
                new, far = repair.repaired(tk, xk, lim)
                row += [sum(p != q * lim.scale for p, q in zip(new, xk.tolist(), strict=True)), far / lim.scale]
            out.append(row)
        cols = [pa.array([o[k] for o in out], pa.float64() if c == "distance" else pa.int64()) for k, c in enumerate(names)]
        return pa.RecordBatch.from_arrays([*_key_columns(t, at, keys), *cols], [*keys, *names])

    schema = ", ".join(f"{c} {'double' if c == 'distance' else 'long'}" for c in names)
    return over_groups(points.select(*keys, "t", "x"), keys, ["t"], made, f"{types(points, keys)}, {schema}", placed)


def share_left(n: Column, cost: Column) -> Column:
    """A score from any cost; not under 0."""
    return F.round(F.greatest(n - cost, F.lit(0)) / n.cast("double"), 9)


def claim(measured: Column, injected: Column) -> Column:
    return F.when(measured > injected, "over-claim").when(measured < injected, "under-claim").otherwise("precise")


def places(scores: DataFrame) -> DataFrame:
    """scores (a staged table, one row a series) with place, step, share and quarter: rank, dense rank, percent rank and fourth by
    conformance, the worst first. Series are dealt to ranges of their score; windows hold one range each, and what stands before
    a range comes from a table of one row a range."""
    from .functions.staging import staged

    own = staged(scores.repartitionByRange("conformance", "series_id").withColumn("part", F.spark_partition_id()), "ranges")
    w = Window.partitionBy("part").orderBy("conformance", "series_id")
    v = Window.partitionBy("part", "conformance")
    p = own.withColumn("at", F.row_number().over(w)).withColumn("first", F.min("at").over(v)).withColumn("step",
        F.dense_rank().over(Window.partitionBy("part").orderBy("conformance")))
    r = Window.partitionBy(F.lit(0)).orderBy("part")  # one row a range
    before = r.rowsBetween(Window.unboundedPreceding, -1)
    ends = p.groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.max("step").alias("steps"), F.min("conformance").alias("low"),
        F.max("conformance").alias("high"), F.max_by("first", "at").alias("tail"))
    ends = ends.withColumns({"goes_on": F.coalesce(F.lag("high").over(r) == F.col("low"), F.lit(False)),
        "n_in": F.coalesce(F.sum("n").over(before), F.lit(0)), "all": F.sum("n").over(Window.partitionBy(F.lit(0)))})
    new = F.col("steps") - F.col("goes_on").cast("int")
    ends = ends.withColumn("steps_in", F.coalesce(F.sum(new).over(before), F.lit(0)) - F.col("goes_on").cast("int"))
    # the first place of the score that a range ends with: its own, unless the score goes on from ranges before and fills this one
    begin = F.when(~(F.col("goes_on") & (F.col("low") == F.col("high"))), F.col("n_in") + F.col("tail"))
    ends = ends.withColumn("begin", F.last(begin, True).over(r.rowsBetween(Window.unboundedPreceding, 0)))
    ends = ends.withColumn("begin_in", F.when(F.col("goes_on"), F.lag("begin").over(r)))
    p = p.join(F.broadcast(ends.select("part", "n_in", "all", "steps_in", "begin_in", "low")), "part")
    place = F.when(F.col("begin_in").isNotNull() & (F.col("conformance") == F.col("low")),
        F.col("begin_in")).otherwise(F.col("n_in") + F.col("first"))
    at, small, big = F.col("n_in") + F.col("at") - 1, F.expr("all div 4"), F.expr("all % 4")
    quarter = F.when(at < big * (small + 1), F.floor(at / (small + 1))).otherwise(
        big + F.floor((at - big * (small + 1)) / F.greatest(small, F.lit(1)))) + 1
    return p.select(*scores.columns, place.cast("long").alias("place"), (F.col("steps_in") + F.col("step")).cast("long").alias("step"),
                    F.when(F.col("all") > 1, (place - 1) / (F.col("all") - 1).cast("double")).otherwise(F.lit(0.0)).alias(
                        "share"), quarter.cast("long").alias("quarter"))
