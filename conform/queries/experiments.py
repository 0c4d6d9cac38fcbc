"""Queries for limits by range and window, long series, odd pages and values, and the experiments' sweeps."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import engine, inject, measures, oracle, profile, ranges, repair, single
from ..model import Limits
from ..operators import segments
from ..operators.preds import flags
from ..workloads import EV, EV100, HOUR, SETS, SQL_EV, ev_user, nested, versioned
from .base import ORACLE, query
from .methods import _BORDERS, _MIL, _ML, _TIMED, _sql_cut, _timed, sql_headers, stored

DAY = 24 * HOUR
_BAND_X, _BAND_V = profile.sql_band("x", "x_min", "x_max"), profile.sql_band("v", "s_min", "s_max", free=True)
_NAMES = "x_min, x_max, s_min, s_max, scale"


def union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


# --- limits by time range: three deviations of what lies in each

def sql_equal(points: str, k: int) -> str:
    return f"""SELECT low + i * size AS t_from, low + (i + 1) * size AS t_to FROM (SELECT low, (high - low) // {k} + 1 AS size, unnest(range({k})) AS i
  FROM (SELECT min(t) AS low, max(t) AS high FROM ({points})))"""


def sql_profiled(points: str, where: str, scale: int, by: str = "t_from") -> str:
    """The ranges with limits, and points with the limits of the range that they lie in (a SELECT of CTE bodies)."""
    return f"""pts AS (SELECT * FROM ({points})), spans AS (SELECT * FROM ({where})),
fast AS (SELECT p.*, s.* FROM ({profile.sql_with_speed("SELECT * FROM pts", scale)}) p JOIN spans s ON p.t >= s.t_from AND p.t < s.t_to),
bands AS (SELECT {by}, {_BAND_X}, {profile.sql_band("CASE WHEN dt > 0 AND t - dt >= t_from THEN v END", "s_min", "s_max", free=True)}, {scale} AS scale FROM fast GROUP BY {by}),
own AS (SELECT f.series_id, f.t, f.x, f.t_from, {_NAMES} FROM fast f JOIN bands b ON b.{by} = f.{by})"""


def sql_by_range(points: str, where: str, scale: int, by: str = "t_from") -> str:
    """series_id, t_from, n, min_changes, conformance."""
    return oracle.min_changes_by(f"WITH {sql_profiled(points, where, scale, by)} SELECT * FROM own", "series_id, t_from")


_SUMS = "sum(n)::BIGINT AS n, sum(min_changes)::BIGINT AS min_changes, round((sum(n) - sum(min_changes)) / CAST(sum(n) AS DOUBLE), 9) AS conformance"


def by_range(spark: SparkSession, d: str, k: int) -> DataFrame:
    p = ev_user(spark, d)
    return ranges.scores(p, ranges.profiled(p, ranges.equal(p, k), HOUR))


for _k in (1, 2, 4, 8):
    query(f"q_time_ranges_k{_k}", f"SELECT series_id, {_SUMS} FROM ({sql_by_range(SQL_EV, sql_equal(SQL_EV, _k), HOUR)}) GROUP BY series_id")(
        lambda spark, d, k=_k: ranges.combined(by_range(spark, d, k)))


def _total(df: DataFrame) -> DataFrame:
    got = df.agg(F.sum("n").alias("n"), F.sum("min_changes").alias("min_changes"))
    return got.withColumn("conformance", measures.share_left(F.col("n"), F.col("min_changes")))


query("q_ranges_vs_global", " UNION ALL ".join(f"SELECT {k} AS ranges, {_SUMS} "
    f"FROM ({sql_by_range(SQL_EV, sql_equal(SQL_EV, k), HOUR)})" for k in (1, 4, 8)))(
    lambda spark, d: union([_total(by_range(spark, d, k)).select(F.lit(k).alias("ranges"), "*") for k in (1, 4, 8)]))

# working hours of weekdays and all other hours, each kind with limits of its own
_KIND = "CASE WHEN (day + 4) % 7 BETWEEN 1 AND 5 AND i = 1 THEN 'work' ELSE 'idle' END"
_SHIFTS = f"""SELECT day * {DAY} + [0, 8, 18][i + 1] * {HOUR} AS t_from, day * {DAY} + [8, 18, 24][i + 1] * {HOUR} AS t_to, {_KIND} AS kind
  FROM (SELECT unnest(range(low, high + 1)) AS day FROM (SELECT min(t) // {DAY} AS low, max(t) // {DAY} AS high FROM ({SQL_EV}))), (SELECT unnest(range(3)) AS i)"""


def shifts(points: DataFrame) -> DataFrame:
    """t_from, t_to, kind of the stretches of each day of the points."""
    days = points.agg(F.expr(f"min(t) div {DAY}L").alias("low"), F.expr(f"max(t) div {DAY}L").alias("high")).where("low IS NOT NULL")
    days = days.select(F.explode(F.sequence("low", "high")).alias("day"))
    hours = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(a).alias("a"), F.lit(b).alias("b")) for i,
        (a, b) in enumerate(((0, 8), (8, 18), (18, 24)))])
    got = days.select("day", F.explode(hours).alias("h"))
    work = ((F.col("day") + 4) % 7).between(1, 5) & (F.col("h.i") == 1)
    at = lambda c: (F.col("day") * DAY + F.col(c) * HOUR).cast("long")
    return got.select(at("h.a").alias("t_from"), at("h.b").alias("t_to"), F.when(work, "work").otherwise("idle").alias("kind"))


query("q_time_ranges_working", f"SELECT series_id, {_SUMS} FROM ({sql_by_range(SQL_EV, _SHIFTS, HOUR, 'kind')}) "
    f"GROUP BY series_id")(lambda spark, d: working(spark, d))


def working(spark: SparkSession, d: str) -> DataFrame:
    p = ev_user(spark, d)
    return ranges.combined(ranges.scores(p, ranges.profiled(p, shifts(p), HOUR, "kind")))


# --- sliding windows over the whole time: 24 hours every 12, each with its own three deviations

def sql_sliding(points: str, unit: int) -> str:
    size, step = 24 * unit, 12 * unit
    return f"""wide AS (SELECT *, unnest([t // {step} - 1, t // {step}]) * {step} AS t_from FROM ({profile.sql_with_speed(points, unit)})),
windows AS (SELECT t_from, t_from + {size} AS t_to, {_BAND_X}, {profile.sql_band("CASE WHEN dt > 0 AND t - dt >= t_from THEN v END", "s_min", "s_max", free=True)}, {unit} AS scale FROM wide GROUP BY t_from),
edges AS (SELECT DISTINCT unnest([t_from, t_to]) AS a FROM windows), pieces AS (SELECT a, lead(a) OVER (ORDER BY a) AS b FROM edges),
bands AS (SELECT p.a AS t_from, p.b AS t_to, max(x_min) AS x_min, min(x_max) AS x_max, max(s_min) AS s_min, min(s_max) AS s_max, max(scale) AS scale
  FROM pieces p JOIN windows w ON w.t_from <= p.a AND w.t_to >= p.b GROUP BY p.a, p.b)"""


def sliding(p: DataFrame, unit: int) -> DataFrame:
    return ranges.tumble(ranges.sliding(p, 24 * unit, 12 * unit, unit))


def _sql_windows(points: str, unit: int) -> str:
    return oracle.min_changes_by(f"WITH {sql_sliding(points, unit)} SELECT p.series_id, p.t, p.x, b.t_from, {_NAMES} "
        f"FROM ({points}) p JOIN bands b ON p.t >= b.t_from AND p.t < b.t_to", "series_id, t_from")


query("q_sliding_limits", f"WITH {sql_sliding(SQL_EV, HOUR)} SELECT * FROM bands")(lambda spark, d: sliding(ev_user(spark, d), HOUR))
for _name, _set, _unit in (("conformance", "ev_user", HOUR), ("filled", "ev_filled", 1)):
    query(f"q_sliding_{_name}", _sql_windows(SETS[_set].sql, _unit))(
        lambda spark, d, s=SETS[_set], u=_unit: ranges.scores(s(spark, d), sliding(s(spark, d), u)))
_GLOBAL = f"""SELECT p.series_id, p.t, p.x, 0 AS t_from, {_NAMES} FROM ({SQL_EV}) p, (SELECT {_BAND_X}, {_BAND_V}, {HOUR} AS scale FROM ({profile.sql_with_speed(SQL_EV, HOUR)}))"""
query("q_sliding_vs_global", f"""SELECT 'windows' AS limits, {_SUMS} FROM ({_sql_windows(SQL_EV, HOUR)}) UNION ALL
SELECT 'global', {_SUMS} FROM ({oracle.min_changes_by(_GLOBAL, "series_id, t_from")})""")(lambda spark, d: sliding_vs_global(spark, d))


def sliding_vs_global(spark: SparkSession, d: str) -> DataFrame:
    p = ev_user(spark, d)
    one = ranges.scores(p, ranges.profiled(p, ranges.equal(p, 1), HOUR))
    both = {"windows": ranges.scores(p, sliding(p, HOUR)), "global": one}
    return union([_total(v).select(F.lit(k).alias("limits"), "*") for k, v in both.items()])


# two windows whose bands don't meet: every point between is out of range
_APART = ((0, 20, 0, 10, -5, 5, 1), (10, 30, 50, 60, -5, 5, 1))
_APART_ROWS = [("a", t, x) for t, x in ((1, 5), (5, 9), (12, 9), (15, 55), (19, 10), (22, 55), (25, 52))]
query("q_sliding_apart", "SELECT * "
    "FROM (VALUES ('a', CAST(0 AS BIGINT), CAST(2 AS BIGINT), CAST(0 AS BIGINT)), ('a', 10, 3, 3), ('a', 20, 2, 0)) v(series_id, t_from, n, min_changes)")(
    lambda spark, d: ranges.scores(
        spark.createDataFrame(_APART_ROWS, "series_id string, t long, x long"),
        ranges.tumble(spark.createDataFrame(list(_APART),
            "t_from long, t_to long, x_min long, x_max long, s_min long, s_max long, scale long"))).select("series_id", "t_from", "n", "min_changes"))

# --- speed limits that follow from the value band, on regular sets

for _name in ("emb_pos", "ev_filled", "part_price"):
    _set = SETS[_name]
    _band = profile.derived(Limits(_set.limits.x_min, _set.limits.x_max), 1)
    query(f"q_derived_{_name}", f"SELECT a.series_id, a.min_changes AS derived_cost, b.min_changes AS given_cost "
        f"FROM (SELECT series_id, count(*) FILTER (NOT {_band.sql_value()}) AS min_changes FROM ({_set.sql}) GROUP BY series_id) a "
          f"JOIN ({oracle.min_changes(_set.sql, _set.limits)}) b ON a.series_id = b.series_id")(
              lambda spark, d, s=_set, lim=_band: derived_and_given(s(spark, d), lim, s.limits))


def derived_and_given(p: DataFrame, derived: Limits, given: Limits) -> DataFrame:
    a = profile.planned(p, derived).select("series_id", F.col("min_changes").alias("derived_cost"))
    return a.join(single.min_changes(p, given).select("series_id", F.col("min_changes").alias("given_cost")), "series_id")


# --- null values, wide values, odd pages

_HOLES = f"SELECT series_id, t, CASE WHEN ver % 11 = 0 THEN NULL ELSE x END AS x, ver, seq FROM ({SQL_EV})"


def holed(spark: SparkSession, d: str) -> DataFrame:
    return versioned(spark, d).withColumn("x", F.when(F.expr("t div 1000000 % 11 = 0"), None).otherwise(F.col("x")))


def holed_pages(spark: SparkSession, d: str) -> DataFrame:
    return engine.paged(holed(spark, d), 16)


_HOLED = f"SELECT series_id, t, CASE WHEN t // 1000000 % 11 = 0 THEN NULL ELSE x END AS x, ver, seq FROM ({SQL_EV})"
query("q_null_deployments", f"SELECT series_id, n, min_changes AS merged, min_changes AS cut, min_changes AS reused "
    f"FROM ({oracle.min_changes(_HOLED, EV)})")(lambda spark, d: null_deployments(spark, d))


def null_deployments(spark: SparkSession, d: str) -> DataFrame:
    """The same cost from all three deployments where some values are null."""
    pages = holed_pages(spark, d)
    ways = {"merged": engine.merge_all(pages, EV), "cut": engine.merge_all_cut(pages, EV, 10),
        "reused": engine.page_reuse(spark, stored(spark, d, 16, EV, holed_pages), EV, 10)}
    out = None
    for name, got in ways.items():
        got = got.select("series_id", "n", F.col("min_changes").alias(name))
        out = got if out is None else out.join(got.drop("n"), "series_id")
    return out


_FAR = 5_000_000_000
_WIDE = Limits(_FAR, _FAR + 20_000, -10_000, 10_000, HOUR)
_SQL_FAR = f"SELECT series_id, t, x + {_FAR} AS x, ver, seq FROM ({SQL_EV})"
query("q_cut_anchors_wide", oracle.min_changes(_SQL_FAR, _WIDE))(
    lambda spark, d: segments.total(engine.cut_and_settle(ev_user(spark, d).withColumn("x", F.col("x") + _FAR), _WIDE, cut="anchors")))


def nested_pages(spark: SparkSession, d: str) -> DataFrame:
    return nested(ev_user(spark, d))


query("q_multi_segment_nested", oracle.min_changes(SQL_EV, EV100))(
    lambda spark, d: engine.page_reuse(spark, stored(spark, d, 0, EV100, nested_pages), EV100, 10))
query("q_nested_components", f"""SELECT series_id, count(DISTINCT ((r - 1) // 48) - CASE WHEN ((r - 1) // 48) % 3 = 1 THEN 1 ELSE 0 END) AS components
FROM (SELECT series_id, row_number() OVER (PARTITION BY series_id ORDER BY t, ver) AS r FROM ({SQL_EV})) GROUP BY series_id""")(
    lambda spark, d: nested_components(spark, d))


def nested_components(spark: SparkSession, d: str) -> DataFrame:
    """Components of overlapping pages: a block of nested pages each, two where blocks are chained."""
    spans = nested_pages(spark, d).groupBy("series_id", "page_id").agg(F.min("t").alias("t_start"), F.max("t").alias("t_end"))
    return segments.overlap_components(spans).groupBy("series_id").agg(F.countDistinct("comp").alias("components"))


query("q_page_cut_at_write", oracle.min_changes(SQL_EV, EV100))(
    lambda spark, d: engine.page_reuse(spark, stored(spark, d, 32, EV100, cut=4), EV100, 10))
query("q_page_cut_stale", oracle.min_changes(SQL_EV, EV))(lambda spark, d: engine.page_reuse(spark, stored(spark, d, 32, EV100, cut=4), EV, 4))

# --- headers joined from headers alone

_PAIRED = f"SELECT series_id, page_id // 2 AS pair, t, x FROM ({_TIMED.format(_MIL.sql)})"
query("q_combine_headers", f"""{_BORDERS}, j AS ({sql_headers(_PAIRED, _ML, "series_id, pair")}),
p AS (SELECT a.series_id, a.page_id // 2 AS pair FROM h a JOIN h b ON b.series_id = a.series_id AND b.page_id = a.page_id + 1
  WHERE a.page_id % 2 = 0 AND a.cost_keep_last = a.cost AND b.cost_keep_first = b.cost AND {_ML.sql_speed("(b.x_first - a.x_last)", "(b.t_start - a.t_end)")})
SELECT j.series_id, j.pair, j.n, j.n_out, j.cost FROM p JOIN j ON j.series_id = p.series_id AND j.pair = p.pair""")(
    lambda spark, d: combined_pairs(spark, d))


def combined_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of neighbouring pages that can be joined, by their headers; the SQL computes the joined pages from their points."""
    heads = segments.headers(_timed(_MIL(spark, d)), _ML, ("series_id", "page_id")).withColumn("seg", F.col("t_start"))
    own, pair = F.struct("series_id", "seg", "t_start", "t_end", *segments.COSTS), F.expr("page_id div 2").alias("pair")
    got = heads.groupBy("series_id", pair).agg(F.count(F.lit(1)).alias("k"), F.min_by(own, "page_id").alias("l"),
        F.max_by(own, "page_id").alias("r")).where("k = 2")
    return got.select("series_id", "pair", segments.combine(F.col("l"), F.col("r"),
        _ML).alias("h")).where("h IS NOT NULL").select("series_id", "pair", "h.n", "h.n_out", "h.cost")


query("q_combined_costs", f"SELECT sum(n)::BIGINT AS n, sum(n_out)::BIGINT AS n_out, TRUE AS fewer, TRUE AS bound "
    f"FROM (SELECT count(*) AS n, count(*) FILTER (NOT {_ML.sql_value()}) AS n_out FROM ({_MIL.sql}))")(
    lambda spark, d: combined_costs(spark, d))


def combined_costs(spark: SparkSession, d: str) -> DataFrame:
    """Headers joined as a tree: nothing lost, fewer of them, and the sum of costs still a lower bound of the cost."""
    heads = segments.headers(_timed(_MIL(spark, d)), _ML, ("series_id", "page_id")).withColumn("seg", F.col("t_start"))
    got, k = segments.combined(heads, _ML), heads.count()
    least = single.min_changes(_MIL(spark, d), _ML).agg(F.sum("min_changes")).first()[0]
    return got.agg(F.sum("n").alias("n"), F.sum("n_out").alias("n_out"), (F.count(F.lit(1)) < k).alias("fewer"),
        (F.sum("cost") <= least).alias("bound"))


_IO = """SELECT count(*) AS pages, count(*) FILTER (k > 1) AS opened, sum(n)::BIGINT AS points, coalesce(sum(n) FILTER (k > 1), 0)::BIGINT AS points_opened, TRUE AS bytes_saved"""


def _sql_io() -> str:
    from .methods import _COMP, _IN_PAGE

    return f"""{_IO} FROM (SELECT c.series_id, c.page_id, count(*) OVER (PARTITION BY c.series_id, c.comp) AS k, s.n FROM ({_COMP}) c
  JOIN (SELECT series_id, page_id, count(*) AS n FROM ({_IN_PAGE}) GROUP BY series_id, page_id) s ON s.series_id = c.series_id AND s.page_id = c.page_id)"""


query("q_io_saved", _sql_io())(lambda spark, d: engine.io_saved(spark, stored(spark, d, 16), EV).select("pages", "opened",
    "points", "points_opened", (F.col("bytes_opened") <= F.col("bytes")).alias("bytes_saved")))

# --- one long series: windows over chunks of time

SPAN = 6 * HOUR
for _c in ("runs", "anchors", "gaps"):
    query(f"q_long_{_c}", oracle.min_changes(SQL_EV, EV100))(lambda spark, d, c=_c: segments.total(
        engine.cut_and_settle(ev_user(spark, d), EV100, 10, c, span=40 * HOUR)))
query("q_long_cut_runs", f"SELECT series_id, seg, count(*) AS n, min(t) AS t_start FROM ({_sql_cut(_MIL.sql, _ML, 10)}) GROUP BY series_id, seg")(
    lambda spark, d: segments.cut_runs(_MIL(spark, d), _ML, 10, span=40 * HOUR).groupBy("series_id",
        "seg").agg(F.count(F.lit(1)).alias("n"), F.min("t").alias("t_start")))
_ALL = SETS["ev_all"]
query("q_long_flags", f"SELECT count(*) AS n, count(*) FILTER (value_bad) AS value_bad, count(*) FILTER (speed_bad_prev) AS before, count(*) FILTER (speed_bad_next) AS after FROM ({oracle.flags(_ALL.sql, _ALL.limits)})")(
    lambda spark, d: flags(_ALL(spark, d), _ALL.limits, span=SPAN).agg(F.count(F.lit(1)).alias("n"),
        F.count_if("value_bad").alias("value_bad"), F.count_if("speed_bad_prev").alias("before"), F.count_if("speed_bad_next").alias("after")))
query("q_long_score")(lambda spark, d: segments.total(engine.cut_and_settle(_ALL(spark, d), _ALL.limits, 100, span=SPAN)))

# --- sweeps

SHARES = (64, 16, 4, 1)


@query("q_size_sweep")
def size_sweep(spark: SparkSession, d: str) -> DataFrame:
    """Scores of growing beginnings of the series of all events, up to the whole of it; the recursive SQL is too slow for these."""
    p = _ALL(spark, d)
    low, high = p.agg(F.min("t"), F.max("t")).first()
    ends = F.array(*[F.struct(F.lit(k).alias("share"), F.lit(low + (high - low) // k).alias("until")) for k in SHARES])
    p = p.withColumn("e", F.explode(ends)).where("t <= e.until").select(F.concat(F.lit("1/"), "e.share").alias("series_id"), "t", "x")
    return segments.total(engine.cut_and_settle(p, _ALL.limits, 100, span=SPAN)).withColumnRenamed("series_id", "share")


_SWEEP = [("spike", {"amount": a, "every": e}) for a in (100, 3_000) for e in (40, 80)] + [("shift", {"length": n, "every": 60}) for n in (2, 6, 12)]
_PART = SETS["part_price"]
_CLAIM = "CASE WHEN {0} > injected THEN 'over-claim' WHEN {0} < injected THEN 'under-claim' ELSE 'precise' END AS {1}"


def _sql_injected(i: int, kind: str, how: dict) -> str:
    put = inject.sql(_PART.sql, kind, **how)
    return f"""SELECT {i} AS turn, injected, min_changes, violation_count, mi_count, {_CLAIM.format("min_changes", "least_claim")}, {_CLAIM.format("violation_count", "count_claim")}, {_CLAIM.format("mi_count", "mi_claim")}
FROM (SELECT sum(m.min_changes)::BIGINT AS min_changes, sum(c.violation_count)::BIGINT AS violation_count, sum(c.mi_count)::BIGINT AS mi_count FROM ({oracle.counts(put, _PART.limits)}) c
  JOIN ({oracle.min_changes(put, _PART.limits)}) m ON m.series_id = c.series_id), (SELECT count(*) FILTER (injected) AS injected FROM ({put}))"""


@query("q_inject_sweep", " UNION ALL ".join(_sql_injected(i, k, h) for i, (k, h) in enumerate(_SWEEP)))
def inject_sweep(spark: SparkSession, d: str) -> DataFrame:
    """Measures against the number of injected errors by amount, rate and length of the errors."""
    out = []
    for i, (kind, how) in enumerate(_SWEEP):
        p = inject.KINDS[kind](_PART(spark, d), **how).withColumn("bad", F.col("injected").cast("int"))
        n = p.agg(F.sum("bad").alias("injected"))
        s = measures.all_costs(p, _PART.limits).agg(*[F.sum(c).alias(c) for c in ("min_changes", "violation_count", "mi_count")]).join(F.broadcast(n))
        claims = [measures.claim(F.col(c), F.col("injected")).alias(a) for c,
            a in (("min_changes", "least_claim"), ("violation_count", "count_claim"), ("mi_count", "mi_claim"))]
        out.append(s.select(F.lit(i).alias("turn"), "injected", "min_changes", "violation_count", "mi_count", *claims))
    return union(out)


@query("q_distance_against_dense")
def distance_against_dense(spark: SparkSession, d: str) -> DataFrame:
    """Least distances by heaps and by the dense program on the conversations' series: how many differ (none)."""
    import numpy as np
    import pyarrow as pa

    from ..functions.grouped import over_groups

    s = SETS["conv_len"]

    def both(t: pa.Table, at) -> pa.RecordBatch:
        ts, xs, out = t["t"].to_numpy(), t["x"].to_numpy(), []
        for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
            out.append(abs(repair.repaired(ts[i:j], xs[i:j], s.limits)[1] - repair.dense_program(ts[i:j], xs[i:j], s.limits)) > 1e-6)
        return pa.RecordBatch.from_arrays([pa.array(np.diff(at)), pa.array(out)], ["n", "differs"])

    got = over_groups(s(spark, d).select("series_id", "t", "x"), ["series_id"], ["t"], both, "n long, differs boolean")
    return got.agg(F.count(F.lit(1)).alias("series"), F.count_if("differs").alias("different"))


ORACLE["q_distance_against_dense"] = f"SELECT count(DISTINCT series_id) AS series, CAST(0 AS BIGINT) AS different FROM ({SETS['conv_len'].sql})"

# --- pages of single points: the least page there is, each joined by its header or fused

query("q_page_size_1", oracle.min_changes(SETS["conv_len"].sql, SETS["conv_len"].limits))(
    lambda spark, d: segments.total(single_pages(spark, d)))


def single_pages(spark: SparkSession, d: str) -> DataFrame:
    s = SETS["conv_len"]
    w = Window.partitionBy("series_id").orderBy("t")
    p = segments.named_by_start(s(spark, d).withColumn("seg", F.row_number().over(w).cast("long")).select("series_id", "seg", "t", "x"))
    return segments.settle(p, segments.headers(p, s.limits), s.limits)
