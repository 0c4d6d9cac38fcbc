"""Segments of series: headers with border costs, overlap, cutting, joining and settling.

Costs of neighbouring segments add up if the slope across the border is within the limits and both border points stay in
one best solution of their own segment. A segment between two others must keep both ends in the same solution, so it
is tested on cost_keep_both. What fails is fused and computed again until every border holds.

A null value counts as a point that must change. At the end of a segment it can't be kept, so that border fails and is fused.
"""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .. import kernels
from ..functions.grouped import over_groups
from ..functions.staging import staged
from ..model import Limits
from ..single import arrays, types
from .preds import KEYS, anchors, chunk_of, flags, neighbours

COSTS = ("n", "n_out", "x_first", "x_last", "cost", "cost_keep_first", "cost_keep_last", "cost_keep_both")
WHOLE = 50_000
FEW = 100_000  # headers that are settled on the driver; more are settled by Spark, round by round
HEADER = ("series_id", "seg", "t_start", "t_end", *COSTS)


def headers(points: DataFrame, lim: Limits, keys: tuple[str, ...] = ("series_id", "seg")) -> DataFrame:
    """keys, t_start, t_end and COSTS of each group of points (times without repeats)."""
    keys = list(keys)

    def made(t: pa.Table, at) -> pa.RecordBatch:
        out = []
        for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
            ts, xs, bad = arrays(t, i, j)
            n_out, cost, first, last, both = kernels.border_costs(ts, xs, lim) if len(ts) else (0, 0, None, None, None)
            more = lambda c, ends: None if c is None or None in ends else c + bad  # noqa: B023, E731
            ends = [t["x"][k].as_py() for k in (i, j - 1)]
            out.append((t["t"][i].as_py(), t["t"][j - 1].as_py(), j - i, n_out + bad, *ends, cost + bad, more(first, ends[:1]),
                more(last, ends[1:]), more(both, ends)))
        own = [t[k].combine_chunks().take(pa.array(at[:-1])) for k in keys]
        return pa.RecordBatch.from_arrays([*own, *(pa.array([o[k] for o in out], pa.int64()) for k in range(10))],
            [*keys, "t_start", "t_end", *COSTS])

    rest = ", ".join(f"{c} long" for c in ("t_start", "t_end", *COSTS))
    return over_groups(points.select(*keys, "t", "x"), keys, ["t"], made, f"{types(points, keys)}, {rest}")


def combine(left: Column, right: Column, lim: Limits) -> Column:
    """The header of two neighbouring segments as one, from their headers alone; null where these don't tell its cost.

    A cost with an end kept that can't be told is null, like that of an end out of range: either way the end isn't relied on."""
    slope = lim.speed_ok(right["x_first"] - left["x_last"], right["t_start"] - left["t_end"])
    joins = slope & (left["t_end"] < right["t_start"]) & (left["cost_keep_last"] == left["cost"]) & (right["cost_keep_first"] == right["cost"])
    own, other = left["cost_keep_both"] == left["cost_keep_first"], right["cost_keep_both"] == right["cost_keep_last"]
    fields = {
        "series_id": left["series_id"], "seg": left["seg"], "t_start": left["t_start"], "t_end": right["t_end"],
        "n": left["n"] + right["n"], "n_out": left["n_out"] + right["n_out"], "x_first": left["x_first"], "x_last": right["x_last"],
        "cost": left["cost"] + right["cost"], "cost_keep_first": F.when(own, left["cost_keep_first"] + right["cost"]),
        "cost_keep_last": F.when(other, left["cost"] + right["cost_keep_last"]),
            "cost_keep_both": F.when(own & other, left["cost_keep_first"] + right["cost_keep_last"])}
    return F.when(joins, F.struct(*[v.alias(k) for k, v in fields.items()]))


def combined(heads: DataFrame, lim: Limits, rounds: int = 40) -> DataFrame:
    """Headers joined with their neighbours as a tree, a pair a round, as far as headers alone tell; what doesn't join stays."""
    heads = staged(heads.select(*HEADER), "heads")
    n, side = heads.count(), 0
    own = F.struct(*HEADER)
    for _ in range(rounds):
        w = Window.partitionBy("series_id").orderBy("t_start")
        h = heads.withColumn("turn", F.floor((F.row_number().over(w) - 1 + side) / 2))
        pair = h.groupBy("series_id", "turn").agg(F.count(F.lit(1)).alias("k"), F.min_by(own, "t_start").alias("l"),
            F.max_by(own, "t_start").alias("r"))
        both = F.when(F.col("k") == 2, combine(F.col("l"), F.col("r"), lim))
        kept = F.when(both.isNotNull(), F.array(both)).when(F.col("k") == 2, F.array("l", "r")).otherwise(F.array("l"))
        heads = staged(pair.select(F.explode(kept).alias("h")).select("h.*"), "heads")
        left = heads.count()
        if left == n and side:
            break
        side, n = (0, left) if left < n else (1, n)
    return heads


def overlap_components(headers: DataFrame, order: str = "page_id") -> DataFrame:
    """headers (one row a page) and comp: pages whose time ranges overlap, directly or through others, share one. Compares with the running
    maximum of the ends, so a page within an earlier long one is found."""
    w = Window.partitionBy("series_id").orderBy("t_start", order)
    before = F.max("t_end").over(w.rowsBetween(Window.unboundedPreceding, -1))
    new = F.when(F.col("t_start") <= before, 0).otherwise(1)
    return headers.withColumn("new", new).withColumn("comp", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)).cast("long")).drop("new")


def cut_runs(points: DataFrame, lim: Limits, run_len: int = 100, keys: tuple[str, ...] = KEYS, span: int | None = None,
    more: tuple[str, ...] = ()) -> DataFrame:
    """keys, seg, t, x, more: cut in the middle of every run_len neighbouring points that are part of no violation.

    With a span, windows hold a chunk of a series each; the length of a run that crosses chunks, and the number of cuts
    before a chunk, come from a table of one row a chunk."""
    if run_len < 2:
        raise ValueError("run_len is 2 or more")
    cut = list(keys) if span is None else [*keys, "chunk"]
    p = flags(points, lim, keys, span, more).withColumn("bad", F.col("value_bad") | F.col("speed_bad_prev") | F.col("speed_bad_next"))
    p = p if span is None else p.withColumn("chunk", chunk_of(span))
    w = Window.partitionBy(*cut).orderBy("t")
    good = (~F.col("bad")).cast("int")
    p = p.withColumn("run", F.sum(F.col("bad").cast("int")).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    run = Window.partitionBy(*cut, "run")
    p = p.withColumns({"rank": F.sum(good).over(run.orderBy("t").rowsBetween(Window.unboundedPreceding, 0)), "size": F.sum(good).over(run)})
    if span is not None:
        p = p.withColumn("bads", F.max("run").over(Window.partitionBy(*cut)))
        p = p.join(_carried_runs(p.withColumn("good", good), keys), cut).withColumns({
            "rank": F.col("rank") + F.when(F.col("run") == 0, F.col("run_in")).otherwise(0),
            "size": F.col("size") + F.when(F.col("run") == 0, F.col("run_in")).otherwise(0) + F.when(
                F.col("run") == F.col("bads"), F.col("run_out")).otherwise(0)})
    whole = F.floor((F.col("rank") - 1) / run_len) * run_len + run_len <= F.col("size")
    p = p.withColumn("cut", (~F.col("bad") & (F.col("rank") % run_len == -(-run_len // 2)) & whole).cast("int"))
    seg = F.coalesce(F.sum("cut").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    if span is not None:
        v = Window.partitionBy(*keys).orderBy("chunk")
        cuts = p.groupBy(*cut).agg(F.sum("cut").alias("cuts"))
        cuts = cuts.select(*cut, F.coalesce(F.sum("cuts").over(v.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("cuts_in"))
        return p.withColumn("seg", seg).join(cuts, cut).select(*keys, (F.col("seg") + F.col("cuts_in")).cast("long").alias("seg"), "t", "x", *more)
    return p.withColumn("seg", seg.cast("long")).select(*keys, "seg", "t", "x", *more)


def _carried_runs(p: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    """keys, chunk, run_in, run_out: good points of the run that reaches into a chunk from before, and out of it behind."""
    v = Window.partitionBy(*keys).orderBy("chunk")
    ends = p.groupBy(*keys, "chunk").agg(
        F.max("bads").alias("bads"), F.sum(F.when(F.col("run") == 0, F.col("good")).otherwise(0)).alias("head"),
            F.sum(F.when(F.col("run") == F.col("bads"), F.col("good")).otherwise(0)).alias("tail"))
    some = (F.col("bads") > 0).cast("int")
    ends = ends.withColumns({"a": F.sum(some).over(v.rowsBetween(Window.unboundedPreceding, 0)),
        "b": F.sum(some).over(v.rowsBetween(0, Window.unboundedFollowing))})
    behind = F.sum("tail").over(Window.partitionBy(*keys, "a").orderBy("chunk").rowsBetween(Window.unboundedPreceding, 0))
    ahead = F.sum("head").over(Window.partitionBy(*keys, "b").orderBy("chunk").rowsBetween(0, Window.unboundedFollowing))
    ends = ends.withColumns({"behind": behind, "ahead": ahead})
    return ends.select(*keys, "chunk", F.coalesce(F.lag("behind").over(v), F.lit(0)).alias("run_in"),
        F.coalesce(F.lead("ahead").over(v), F.lit(0)).alias("run_out"))


def _numbered(points: DataFrame, before: Column, span: int | None) -> DataFrame:
    """points with seg: the cuts up to each point; before says that a point is cut off from the one before it."""
    cut = ["series_id"] if span is None else ["series_id", "chunk"]
    p = points.withColumn("cut", F.coalesce(before.cast("int"), F.lit(0)))
    p = p if span is None else p.withColumn("chunk", chunk_of(span))
    seg = F.sum("cut").over(Window.partitionBy(*cut).orderBy("t").rowsBetween(Window.unboundedPreceding, 0))
    if span is None:
        return p.select("series_id", seg.cast("long").alias("seg"), "t", "x")
    v = Window.partitionBy("series_id").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    cuts = p.groupBy(*cut).agg(F.sum("cut").alias("cuts"))
    cuts = cuts.select(*cut, F.coalesce(F.sum("cuts").over(v), F.lit(0)).alias("cuts_in"))
    return p.withColumn("seg", seg).join(cuts, cut).select("series_id", (F.col("seg") + F.col("cuts_in")).cast("long").alias("seg"), "t", "x")


def cut_anchors(points: DataFrame, lim: Limits, span: int | None = None) -> DataFrame:
    """points with seg: cut before points that every longest chain holds; exact without a border test."""
    marks = anchors(points.select("series_id", "t", "x"), lim, span=span).where("anchor").select("series_id", "t", F.lit(True).alias("anchor"))
    return _numbered(points.join(marks, ["series_id", "t"], "left"), F.col("anchor"), span)


def cut_gaps(points: DataFrame, lim: Limits, span: int | None = None) -> DataFrame:
    """points with seg: cut where a gap is so long that all points in range on its sides are compatible; exact."""
    h = kernels.horizon(lim)
    p = neighbours(points.select("series_id", "t", "x"), span=span)
    return _numbered(p, F.lit(False) if h is None else F.col("t") - F.col("p.t") >= h, span)


def borders(heads: DataFrame, lim: Limits, joint: bool = True) -> DataFrame:
    """heads and holds: whether the border to the segment before holds (null on the first). joint=False tests the two ends
    of a middle segment apart, which is wrong where no one solution keeps both; kept to show the difference."""
    w = Window.partitionBy("series_id").orderBy("t_start")
    first, last = F.lag("t_start").over(w).isNull(), F.lead("t_start").over(w).isNull()
    both = F.col("cost_keep_both") == F.col("cost")
    left = F.col("cost_keep_last") == F.col("cost")
    right = F.col("cost_keep_first") == F.col("cost")
    if joint:
        left, right = F.when(first, left).otherwise(both), F.when(last, right).otherwise(both)
    h = heads.withColumns({"left_ok": F.coalesce(left, F.lit(False)), "right_ok": F.coalesce(right, F.lit(False))})
    slope = lim.speed_ok(F.col("x_first") - F.lag("x_last").over(w), F.col("t_start") - F.lag("t_end").over(w))
    holds = slope & (F.lag("t_end").over(w) < F.col("t_start")) & F.lag("left_ok").over(w) & F.col("right_ok")
    return h.withColumn("holds", F.when(~first, holds)).drop("left_ok", "right_ok")


def islands(heads: DataFrame, lim: Limits, joint: bool = True) -> DataFrame:
    """heads with holds and island: the first start of the segments that must be fused."""
    w = Window.partitionBy("series_id").orderBy("t_start")
    starts = F.when(F.coalesce("holds", F.lit(True)), F.col("t_start"))
    return borders(heads, lim, joint).withColumn("island", F.last(starts, True).over(w.rowsBetween(Window.unboundedPreceding, 0)))


def settle(points: DataFrame | Callable[..., DataFrame], heads: DataFrame, lim: Limits, max_rounds: int = 8, trace: list | None = None,
    most: int | None = None) -> DataFrame:
    """Headers of segments whose borders all hold. points: series_id, seg, t, x of every segment that may be fused, or a function
    that reads those of given segments (series_id, seg, now; or these rows as a list as well) and keeps now. most: a bound of the number of
    headers, if one is known.

    All failing borders of a round are fused at once, and only fused segments are computed again. From the second round on a failing
    series of at most WHOLE points is fused whole, which costs less than more rounds; in longer ones a failing island takes in
    a neighbour on each side as well from the third round on, and in the last round the whole series is fused. Up to FEW headers
    are tested on the driver, which leaves one Spark job a round: the costs of what was fused.
    """
    heads = heads.select(*HEADER)
    if most is not None and most <= FEW:
        return _settled_here(points, heads, lim, trace)
    heads = staged(heads, "heads")
    if heads.count() <= FEW:
        return _settled_here(points, heads, lim, trace)
    seg_of = heads.select("series_id", "seg", F.col("seg").alias("now"))
    w, own_w = Window.partitionBy("series_id").orderBy("t_start"), Window.partitionBy("series_id")
    for turn in range(max_rounds):
        h = islands(heads, lim).withColumn("big", F.count(F.lit(1)).over(Window.partitionBy("series_id", "island")) > 1)
        if turn:
            whole = F.lit(True) if turn == max_rounds - 2 else F.sum("n").over(own_w) <= WHOLE
            if 2 <= turn < max_rounds - 2:
                fresh = (F.col("island") != F.lag("island").over(w)) & ~(F.col("big") | F.lag("big").over(w))
                begin = F.when(F.coalesce(fresh, F.lit(True)), F.col("t_start"))
                h = h.withColumn("begin", begin).withColumn("island", F.last("begin", True).over(w.rowsBetween(Window.unboundedPreceding, 0)))
            some = F.max(F.col("big").cast("int")).over(own_w) == 1
            h = h.withColumn("island", F.when(some & whole, F.min("t_start").over(own_w)).otherwise(F.col("island")))
            h = h.withColumn("big", F.count(F.lit(1)).over(Window.partitionBy("series_id", "island")) > 1)
        h = staged(h, "islands")
        failing = h.where("holds = false").count()
        if trace is not None:
            trace.append((turn, failing, h.count()))
        if not failing:
            break
        moved = h.where("big").select("series_id", F.col("seg").alias("now"), "island")
        seg_of = staged(seg_of.join(moved, ["series_id", "now"], "left").select("series_id", "seg",
            F.coalesce("island", "now").alias("now"), F.col("island").isNotNull().alias("again")), "segments")
        again = seg_of.where("again").select("series_id", "seg", "now")
        own = points(again) if callable(points) else points.join(again, ["series_id", "seg"])
        own = own.select("series_id", F.col("now").alias("seg"), "t", "x")
        heads = staged(h.where("NOT big").select(*HEADER).unionByName(headers(own, lim).select(*HEADER)), "heads")
        seg_of = seg_of.drop("again")
    return heads


def slope_ok(lim: Limits, a: dict, b: dict) -> bool:
    dx, dt = (b["x_first"] - a["x_last"]) * lim.scale, b["t_start"] - a["t_end"]
    return (lim.s_min is None or dx >= lim.s_min * dt) and (lim.s_max is None or dx <= lim.s_max * dt)


def border_holds(a: dict, b: dict, lim: Limits, first: bool, last: bool) -> bool:
    """Whether the border between two neighbouring segments holds; first, last: a begins the series, b ends it."""
    left, right = a["cost_keep_last" if first else "cost_keep_both"], b["cost_keep_first" if last else "cost_keep_both"]
    return left == a["cost"] and right == b["cost"] and None not in (a["x_last"], b["x_first"]) and a["t_end"] < b["t_start"] and slope_ok(lim, a, b)


def _settled_here(points: DataFrame | Callable[[DataFrame], DataFrame], heads: DataFrame, lim: Limits, trace: list | None) -> DataFrame:
    """settle() with the headers at hand."""
    spark = heads.sparkSession
    schema = heads.schema
    series: dict[str, list[dict]] = {}
    for h in sorted(heads.toArrow().to_pylist(), key=lambda h: (h["series_id"] or "", h["t_start"])):
        series.setdefault(h["series_id"], []).append(h | {"parts": [h["seg"]]})
    turn, todo = 0, list(series)
    while todo:
        again, fused = [], {}
        failing = 0
        for k in todo:
            own = series[k]
            holds = [border_holds(a, b, lim, i == 0, i == len(own) - 2) for i, (a, b) in enumerate(zip(own, own[1:], strict=False))]
            failing += holds.count(False)
            if all(holds):
                continue
            if turn and sum(h["n"] for h in own) <= WHOLE or turn >= 6:
                holds = [False] * len(holds)
            elif turn >= 2:
                holds = [x and holds[max(0, i - 1)] and holds[min(len(holds) - 1, i + 1)] for i, x in enumerate(holds)]
            groups = [[own[0]]]
            for h, x in zip(own[1:], holds, strict=True):
                if x:
                    groups.append([h])
                else:
                    groups[-1].append(h)
            fused[k] = groups
            again += [(k, seg, g[0]["t_start"]) for g in groups if len(g) > 1 for h in g for seg in h["parts"]]
        if trace is not None:
            trace.append((turn, failing, sum(map(len, series.values()))))
        if not again:
            break
        segs = spark.createDataFrame(again, "series_id string, seg long, now long")
        got = points(segs, again) if callable(points) else points.join(F.broadcast(segs), ["series_id", "seg"])
        got = headers(got.select("series_id", F.col("now").alias("seg"), "t", "x"), lim).toArrow().to_pylist()
        new = {(h["series_id"], h["seg"]): h for h in got}
        for k, groups in fused.items():
            series[k] = [g[0] if len(g) == 1 else new[(k, g[0]["t_start"])] | {"parts": [s for h in g for s in h["parts"]]} for g in groups]
        todo, turn = list(fused), turn + 1
    rows = [tuple(h[c] for c in HEADER) for own in series.values() for h in own]
    return spark.createDataFrame(rows, schema)


def total(heads: DataFrame) -> DataFrame:
    """series_id, n, min_changes, conformance: sums over segments."""
    got = heads.groupBy("series_id").agg(F.sum("n").alias("n"), F.sum("cost").alias("min_changes"))
    return got.withColumn("conformance", F.round((F.col("n") - F.col("min_changes")) / F.col("n").cast("double"), 9))


def named_by_start(points: DataFrame) -> DataFrame:
    """points whose seg is the first time of the segment, unique in the series."""
    return points.withColumn("seg", F.min("t").over(Window.partitionBy("series_id", "seg")))
