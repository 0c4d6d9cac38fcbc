"""Queries for the methods, variants, baselines, measures and workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import engine, inject, measures, oracle, profile, repair, single
from ..functions.staging import shared_dir
from ..model import Limits, check
from ..operators import segments
from ..operators.preds import with_speed
from ..operators.versions import latest
from ..workloads import EV, EV20, EV100, HOUR, SETS, SQL_EV, SQL_VERSIONED, ev_user, versioned
from .base import ORACLE, query

# --- scores of every series set

for _s in SETS.values():
    if _s.name not in ("part_price", "ev_all"):  # the recursive SQL is too slow for one series of all events
        query(f"q_min_changes_{_s.name}", f"SELECT series_id, n, min_changes FROM ({oracle.min_changes(_s.sql, _s.limits)})")(
            lambda spark, d, s=_s: single.min_changes(s(spark, d), s.limits, placed=s.placed).select("series_id", "n", "min_changes"))
        query(f"q_conformance_{_s.name}", oracle.min_changes(_s.sql, _s.limits))(
            lambda spark, d, s=_s: single.conformance(s(spark, d), s.limits, placed=s.placed))

query("q_min_changes_events", f"SELECT series_id, n, min_changes FROM ({oracle.min_changes(SQL_EV, EV)})")(
    lambda spark, d: single.min_changes(ev_user(spark, d), EV).select("series_id", "n", "min_changes"))
query("q_conformance_events", oracle.min_changes(SQL_EV, EV))(lambda spark, d: single.conformance(ev_user(spark, d), EV))
query("q_deletion_cost", f"SELECT series_id, min_changes AS deletion_cost FROM ({oracle.min_changes(SQL_EV, EV20)})")(
    lambda spark, d: single.min_changes(ev_user(spark, d), EV20).select("series_id", F.col("min_changes").alias("deletion_cost")))

for _k, _name in (("quadratic", "q_single_quadratic"), ("chain", "q_kernel_chain"), ("horizon", "q_kernel_horizon"), ("native", "q_kernel_native")):
    query(_name, oracle.min_changes(SQL_EV, EV100))(lambda spark, d, k=_k: single.conformance(ev_user(spark, d), EV100, k))

_BAD = Limits(1_000_000_000, 2_000_000_000, -500, 500, HOUR)
query("q_all_bad", oracle.min_changes(SQL_EV, _BAD))(lambda spark, d: single.conformance(ev_user(spark, d), _BAD))

# one-sided and zero speed limits
for _name, _lim in (("monotone", Limits(0, 20_000, 0, None, HOUR)), ("falling", Limits(0, 20_000, None, 0, HOUR)),
    ("flat", Limits(0, 60, 0, 0)), ("speed_only", Limits(None, None, -500, 500, HOUR)), ("value_only", Limits(0, 20_000))):
    _set = SETS["conv_len"] if _name == "flat" else SETS["ev_user"]
    query(f"q_bounds_{_name}", oracle.min_changes(_set.sql, _lim))(lambda spark, d, s=_set, lim=_lim: single.conformance(s(spark, d), lim))

# --- points, speeds, violations

query("q_value_violations", f"SELECT series_id, count(*) AS n, count(*) FILTER (NOT {EV.sql_value()}) AS n_out FROM ({SQL_EV}) GROUP BY series_id")(
    lambda spark, d: ev_user(spark, d).groupBy("series_id").agg(F.count(F.lit(1)).alias("n"), F.count_if(~EV.value_ok()).alias("n_out")))
query("q_speed", f"SELECT * FROM (SELECT series_id, t, x - lag(x) OVER v AS dx, t - lag(t) OVER v AS dt "
    f"FROM ({SQL_EV}) WINDOW v AS (PARTITION BY series_id ORDER BY t)) WHERE dt IS NOT NULL")(
    lambda spark, d: with_speed(ev_user(spark, d)).select("series_id", "t", "dx", "dt").where("dt IS NOT NULL"))
_COUNTS = oracle.counts(SQL_EV, EV20)
query("q_speed_violations", f"SELECT series_id, bad_pairs FROM ({_COUNTS})")(
    lambda spark, d: measures.counts(ev_user(spark, d), EV20).select("series_id", "bad_pairs"))
query("q_violation_count", f"SELECT series_id, n, violation_count FROM ({_COUNTS})")(
    lambda spark, d: measures.counts(ev_user(spark, d), EV20).select("series_id", "n", "violation_count"))
query("q_mi_count", f"SELECT series_id, n_out, mi_count FROM ({_COUNTS})")(
    lambda spark, d: measures.counts(ev_user(spark, d), EV20).select("series_id", "n_out", "mi_count"))
query("q_mi_strict", f"""SELECT series_id, count(*) FILTER (value_bad) + count(*) FILTER (speed_bad_prev AND NOT value_bad AND NOT before) AS mi_strict
FROM (SELECT *, coalesce(lag(value_bad) OVER (PARTITION BY series_id ORDER BY t), FALSE) AS before FROM ({oracle.flags(SQL_EV, EV20)})) GROUP BY series_id""")(
    lambda spark, d: measures.strict_mi(ev_user(spark, d), EV20))
query("q_mi_shares", f"SELECT series_id, t, CAST(CAST(value_bad AS INT) + 0.5 * CAST(speed_bad_prev AS INT) + 0.5 * CAST(speed_bad_next AS INT) AS DOUBLE) AS share FROM ({oracle.flags(SQL_EV, EV20)})")(
    lambda spark, d: measures.mi_shares(ev_user(spark, d), EV20))

_CONV = Limits(0, 400, -60, 60)

@query("q_pairwise_implied", f"""WITH p AS ({SETS['conv_len'].sql}), good AS (SELECT series_id FROM ({oracle.counts(SETS['conv_len'].sql, _CONV)}) WHERE violation_count = 0)
SELECT a.series_id, count(*) AS pairs, count(*) FILTER (NOT {_CONV.sql_speed('(b.x - a.x)', '(b.t - a.t)')}) AS offending
FROM p a JOIN p b ON a.series_id = b.series_id AND a.t < b.t JOIN good g ON g.series_id = a.series_id GROUP BY a.series_id""")
def pairwise_implied(spark: SparkSession, d: str) -> DataFrame:
    p = SETS["conv_len"](spark, d)
    good = measures.counts(p, _CONV).where("violation_count = 0").select("series_id")
    a = p.join(good, "series_id", "left_semi").select("series_id", "t", "x")
    b = a.select("series_id", F.col("t").alias("u"), F.col("x").alias("y"))
    pairs = a.join(b, "series_id").where("t < u")
    return pairs.groupBy("series_id").agg(F.count(F.lit(1)).alias("pairs"),
        F.count_if(~_CONV.speed_ok(F.col("y") - F.col("x"), F.col("u") - F.col("t"))).alias("offending"))

_MADE_LIMITS = f"""SELECT v.series_id, CASE WHEN u % 7 = 3 THEN x_max + 1 ELSE x_min END AS x_min, x_max, CASE WHEN u % 5 = 2 THEN 1 ELSE s_min END AS s_min,
  CASE WHEN u % 11 = 4 THEN -1 ELSE s_max END AS s_max FROM (SELECT *, CAST(substr(series_id, 2) AS BIGINT) AS u FROM ({profile.sql_values(SQL_EV)})) v
  JOIN ({profile.sql_speeds(SQL_EV, HOUR)}) w ON w.series_id = v.series_id"""

@query("q_limits_check", f"""SELECT *, concat_ws(', ', CASE WHEN x_min > x_max THEN 'x_min > x_max' END, CASE WHEN s_min > 0 THEN 's_min > 0' END,
  CASE WHEN s_max < 0 THEN 's_max < 0' END) AS problems FROM ({_MADE_LIMITS})""")
def limits_check(spark: SparkSession, d: str) -> DataFrame:
    """Limits profiled for each user, some made inconsistent, and what is wrong with them."""
    p = ev_user(spark, d)
    lim = profile.values(p).join(profile.speeds(p, HOUR), "series_id").withColumn("u", F.expr("substr(series_id, 2)").cast("long"))
    lim = lim.withColumns({
        "x_min": F.when(F.col("u") % 7 == 3, F.col("x_max") + 1).otherwise(F.col("x_min")),
        "s_min": F.when(F.col("u") % 5 == 2, 1).otherwise(F.col("s_min")), "s_max": F.when(F.col("u") % 11 == 4, -1).otherwise(F.col("s_max"))})
    return check(lim.withColumn("scale", F.lit(HOUR))).drop("u", "scale")

query("q_change_count", f"SELECT series_id, count(*) AS n, count(*) FILTER (x <> least(greatest(x, 1000), 9000)) AS changed "
    f"FROM ({SQL_EV}) GROUP BY series_id")(
    lambda spark, d: measures.change_count(ev_user(spark, d), ev_user(spark, d).withColumn("x", F.least(F.greatest("x", F.lit(1000)), F.lit(9000)))))

# --- costs with a point kept, split, witness

def _kept(reverse: bool) -> str:
    cost = "ps[k] - ls[k]" if not reverse else "n - ps[k] + 1 - ls[k]"
    t = "ts[k]" if not reverse else "-ts[k]"
    return f"""WITH RECURSIVE {oracle.chains(SQL_EV, EV20, reverse=reverse)},
alln AS (SELECT DISTINCT series_id, n FROM pts),
own AS (SELECT series_id, n, {t} AS t, {cost} AS cost FROM (SELECT d.*, a.n, unnest(range(1, len(ls) + 1)) AS k FROM done d JOIN alln a ON a.series_id = d.series_id))
SELECT p.series_id, p.t, own.cost FROM pts p LEFT JOIN own ON own.series_id = p.series_id AND own.t = p.t"""

query("q_prefix_costs", f"SELECT * FROM ({_kept(False)}) WHERE cost IS NOT NULL")(
    lambda spark, d: single.per_point(ev_user(spark, d), EV20, "prefix").where("cost IS NOT NULL"))
query("q_suffix_costs", f"SELECT * FROM ({_kept(True)}) WHERE cost IS NOT NULL")(
    lambda spark, d: single.per_point(ev_user(spark, d), EV20, "suffix").where("cost IS NOT NULL"))
query("q_split_costs", f"SELECT a.series_id, a.t, a.cost AS left_cost, b.cost AS right_cost, a.cost + b.cost AS total "
    f"FROM ({_kept(False)}) a JOIN ({_kept(True)}) b ON a.series_id = b.series_id AND a.t = b.t WHERE a.cost IS NOT NULL")(
    lambda spark, d: single.split_table(ev_user(spark, d), EV20))

@query("q_witness_valid", f"SELECT series_id, n - min_changes AS kept, CAST(0 AS BIGINT) AS bad_after, CAST(0 AS BIGINT) AS kept_changed FROM ({oracle.min_changes(SQL_EV, EV20)})")
def witness_valid(spark: SparkSession, d: str) -> DataFrame:
    """Points kept by a best solution, and violations left once the others are changed, in exact fractions."""
    p = single.witness(ev_user(spark, d), EV20)
    v = Window.partitionBy("series_id").orderBy("t")
    p = p.withColumns({"num": F.lag("x_num").over(v), "den": F.lag("x_den").over(v), "dt": F.col("t") - F.lag("t").over(v)})
    wide = lambda c: c.cast("decimal(19,0)")
    both = F.greatest("x_den", "den")  # neighbours lie on one line, or one of them is whole
    rise = F.col("x_num") * wide(F.expr("greatest(x_den, den) div x_den")) - F.col("num") * wide(F.expr("greatest(x_den, den) div den"))
    fast = rise * EV20.scale > wide(both) * wide(F.col("dt") * EV20.s_max)
    slow = rise * EV20.scale < wide(both) * wide(F.col("dt") * EV20.s_min)
    out = (F.col("x_num") < F.col("x_den") * EV20.x_min) | (F.col("x_num") > F.col("x_den") * EV20.x_max)
    moved = F.col("keep") & (F.col("x_num") != F.col("x") * F.col("x_den"))
    return p.groupBy("series_id").agg(F.count_if("keep").alias("kept"),
        F.count_if(out | F.coalesce(fast | slow, F.lit(False))).alias("bad_after"), F.count_if(moved).alias("kept_changed"))

query("q_split_minimum", f"SELECT series_id, n, min_changes FROM ({oracle.min_changes(SQL_EV, EV20)})")(
    lambda spark, d: single.least_split(ev_user(spark, d), EV20))

# --- versions and pages

query("q_latest_version", f"SELECT series_id, t, x FROM ({SQL_EV})")(lambda spark, d: engine.merged(engine.paged(versioned(spark, d), 16)))
_FULL = oracle.min_changes(SQL_EV, EV)
query("q_conformance_versioned", _FULL)(lambda spark, d: single.conformance(latest(engine.paged(versioned(spark, d),
    16).select("series_id", "t", "x", F.col("version").alias("ver"), "seq")), EV))
query("q_merge_all", _FULL)(lambda spark, d: engine.merge_all(engine.paged(versioned(spark, d), 16), EV))
query("q_merge_all_cut", _FULL)(lambda spark, d: engine.merge_all_cut(engine.paged(versioned(spark, d), 16), EV, 10))
for _c in (2, 10):
    query(f"q_runlen_{_c}", oracle.min_changes(SETS["ev_mileage"].sql, SETS["ev_mileage"].limits))(
        lambda spark, d, c=_c: segments.total(engine.cut_and_settle(SETS["ev_mileage"](spark, d), SETS["ev_mileage"].limits, c)))
for _c in ("anchors", "gaps", "none"):
    query(f"q_cut_{_c}", oracle.min_changes(SQL_EV, EV100))(lambda spark, d, c=_c: segments.total(
        engine.cut_and_settle(ev_user(spark, d), EV100, cut=c)))

_STORES: dict[tuple, engine.Store] = {}

def stored(spark: SparkSession, d: str, size: int, lim: Limits = EV, pages=None, cut: int | None = None) -> engine.Store:
    """A store of the versioned events in pages of that size (or of other pages, given by a function with a name), written once per application."""
    key = (spark.sparkContext.applicationId, d, size, lim, cut, getattr(pages, "__name__", None))
    if key not in _STORES:
        import uuid

        own = pages(spark, d) if pages else engine.paged(versioned(spark, d), size)
        _STORES[key] = engine.Store.write(own, f"{shared_dir(spark)}/store-{uuid.uuid4().hex}", lim, cut)
    return _STORES[key]

for _n in (16, 32):
    query(f"q_page_size_{_n}", _FULL)(lambda spark, d, n=_n: engine.page_reuse(spark, stored(spark, d, n), EV, 10))
    query(f"q_multi_segment_ps{_n}", oracle.min_changes(SQL_EV, EV100))(
        lambda spark, d, n=_n: engine.page_reuse(spark, stored(spark, d, n, EV100), EV100, 10))
query("q_page_reuse", _FULL)(lambda spark, d: engine.page_reuse(spark, stored(spark, d, 16), EV, 10))
query("q_stale_headers", oracle.min_changes(SQL_EV, EV100))(lambda spark, d: engine.page_reuse(spark, stored(spark, d, 32, EV), EV100, 10))
_FROM = 1_704_844_800_000_000
query("q_time_filter", oracle.min_changes(f"SELECT * FROM ({SQL_EV}) WHERE t >= {_FROM}", EV))(
    lambda spark, d: engine.page_reuse(spark, stored(spark, d, 16), EV, 10, t_from=_FROM))

_PAGED = f"SELECT series_id, t, x, (seq - 1) // 16 AS page_id, seq FROM ({SQL_VERSIONED})"
_IN_PAGE = f"SELECT series_id, page_id, t, x FROM (SELECT *, row_number() OVER (PARTITION BY series_id, page_id, t ORDER BY seq DESC) AS k FROM ({_PAGED})) WHERE k = 1"

def sql_headers(points: str, lim: Limits, keys: str) -> str:
    """Header costs by a recursion of its own: ls counts all chains, ls2 those that begin with the first point."""
    k = keys.split(", ")
    on = lambda a, b: " AND ".join(f"{a}.{c} = {b}.{c}" for c in k)
    ok = lim.sql_speed("(xs[i] - xs[j])", "(ts[i] - ts[j])")
    ok1 = lim.sql_speed("(xs[i] - xs[1])", "(ts[i] - ts[1])")
    return f"""WITH RECURSIVE pts AS (SELECT * FROM ({points})),
alln AS (SELECT {keys}, count(*) AS n, min(t) AS t_start, max(t) AS t_end, arg_min(x, t) AS x_first, arg_max(x, t) AS x_last, count(*) FILTER (NOT {lim.sql_value()}) AS n_out FROM pts GROUP BY {keys}),
cand AS (SELECT {keys}, list(t ORDER BY t) AS ts, list(x ORDER BY t) AS xs FROM pts WHERE {lim.sql_value()} GROUP BY {keys}),
steps AS (SELECT {keys}, ts, xs, CAST([] AS BIGINT[]) AS ls, CAST([] AS BIGINT[]) AS ls2, 1 AS i FROM cand
  UNION ALL SELECT {keys}, ts, xs, list_append(ls, 1 + coalesce(list_max(list_transform(list_filter(range(1, i), lambda j: {ok}), lambda j: ls[j])), 0)),
    list_append(ls2, CASE WHEN i = 1 THEN 1 WHEN {ok1} THEN 1 + list_max(list_transform(list_filter(range(1, i), lambda j: ls2[j] > 0 AND {ok}), lambda j: ls2[j])) ELSE 0 END), i + 1
  FROM steps WHERE i <= len(ts)),
done AS (SELECT * FROM steps WHERE i > len(ts))
SELECT {", ".join("a." + c for c in k)}, a.t_start, a.t_end, a.n, a.n_out, a.x_first, a.x_last, a.n - coalesce(list_max(ls), 0) AS cost,
  CASE WHEN ts[1] = t_start THEN a.n - list_max(ls2) END AS cost_keep_first, CASE WHEN ts[len(ts)] = t_end THEN a.n - ls[len(ts)] END AS cost_keep_last,
  CASE WHEN ts[1] = t_start AND ts[len(ts)] = t_end AND ls2[len(ts)] > 0 THEN a.n - ls2[len(ts)] END AS cost_keep_both
FROM alln a LEFT JOIN done d ON {on("a", "d")}"""

_KEPT = ("cost_keep_first", "cost_keep_last", "cost_keep_both")
query("q_page_headers", "SELECT * REPLACE (" + ", ".join(f"coalesce({c}, -1) AS {c}" for c in _KEPT) + f") "
    f"FROM ({sql_headers(_IN_PAGE, EV, 'series_id, page_id')})")(
    lambda spark, d: segments.headers(engine.within_page(engine.paged(versioned(spark, d), 16)), EV,
        ("series_id", "page_id")).fillna(-1, list(_KEPT)))
query("q_page_cut", f"SELECT series_id, n, min_changes, conformance "
    f"FROM ({oracle.min_changes(f'SELECT series_id || chr(47) || page_id AS series_id, t, x FROM ({_IN_PAGE})', EV100)})")(
    lambda spark, d: segments.total(engine.cut_and_settle(engine.within_page(engine.paged(versioned(spark, d),
        16)).select(F.concat_ws("/", "series_id", "page_id").alias("series_id"), "t", "x"), EV100, 4)))

_SPANS = f"SELECT series_id, page_id, min(t) AS t_start, max(t) AS t_end FROM ({_PAGED}) GROUP BY series_id, page_id"
_COMP = f"""SELECT series_id, page_id, CAST(sum(fresh) OVER (PARTITION BY series_id ORDER BY t_start, page_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS comp FROM (
  SELECT *, CASE WHEN t_start <= max(t_end) OVER (PARTITION BY series_id ORDER BY t_start, page_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) THEN 0 ELSE 1 END AS fresh FROM ({_SPANS}))"""

def _spans(spark: SparkSession, d: str) -> DataFrame:
    return engine.paged(versioned(spark, d), 16).groupBy("series_id", "page_id").agg(F.min("t").alias("t_start"), F.max("t").alias("t_end"))

query("q_overlap_components", _COMP)(lambda spark, d: segments.overlap_components(_spans(spark, d)).select("series_id", "page_id", "comp"))
for _name, _want in (("q_pages_opened", "pages > 1"), ("q_pages_skipped", "pages = 1")):
    query(_name, f"WITH c AS ({_COMP}) SELECT c.series_id, c.page_id FROM c JOIN (SELECT series_id, comp, count(*) AS pages "
        f"FROM c GROUP BY series_id, comp) s ON s.series_id = c.series_id AND s.comp = c.comp WHERE {_want}")(
        lambda spark, d, reuse=_name == "q_pages_skipped": engine.classified(_spans(spark, d).withColumn("limits_id",
            F.lit(EV.limits_id)), EV).where(F.col("reuse") == reuse).select("series_id", "page_id"))

_TIMED = "SELECT series_id, (row_number() OVER (PARTITION BY series_id ORDER BY t) - 1) // 32 AS page_id, t, x FROM ({})"

def _timed(points: DataFrame, size: int = 32) -> DataFrame:
    v = Window.partitionBy("series_id").orderBy("t")
    return points.withColumn("page_id", F.floor((F.row_number().over(v) - 1) / size).cast("long"))

_MIL, _ML = SETS["ev_mileage"], SETS["ev_mileage"].limits
_BORDERS = f"""WITH h AS ({sql_headers(_TIMED.format(_MIL.sql), _ML, "series_id, page_id")}),
b AS (SELECT *, lag(page_id) OVER v IS NULL AS is_first, lead(page_id) OVER v IS NULL AS is_last, lag(x_last) OVER v AS px, lag(t_end) OVER v AS pt FROM h WINDOW v AS (PARTITION BY series_id ORDER BY t_start)),
s AS (SELECT *, coalesce(CASE WHEN is_first THEN cost_keep_last = cost ELSE cost_keep_both = cost END, FALSE) AS left_ok, coalesce(CASE WHEN is_last THEN cost_keep_first = cost ELSE cost_keep_both = cost END, FALSE) AS right_ok FROM b),
r AS (SELECT *, CASE WHEN NOT is_first THEN {_ML.sql_speed("(x_first - px)", "(t_start - pt)")} AND lag(left_ok) OVER (PARTITION BY series_id ORDER BY t_start) AND right_ok END AS holds FROM s)"""

def _timed_borders(spark: SparkSession, d: str) -> DataFrame:
    return segments.borders(segments.headers(_timed(_MIL(spark, d)), _ML, ("series_id", "page_id")), _ML)

query("q_join_conditions", f"{_BORDERS} SELECT series_id, page_id, holds FROM r WHERE holds IS NOT NULL")(
    lambda spark, d: _timed_borders(spark, d).select("series_id", "page_id", "holds").where("holds IS NOT NULL"))
query("q_page_direct", f"{_BORDERS} "
    f"SELECT series_id, sum(n)::BIGINT AS n, sum(cost)::BIGINT AS summed_cost, coalesce(bool_and(holds), TRUE) AS exact FROM r GROUP BY series_id")(
    lambda spark, d: _timed_borders(spark, d).groupBy("series_id").agg(F.sum("n").alias("n"), F.sum("cost").alias("summed_cost"),
        F.coalesce(F.bool_and("holds"), F.lit(True)).alias("exact")))
query("q_direct_share", f"{_BORDERS} "
    f"SELECT count(holds) AS borders, count(*) FILTER (holds) AS direct, round(count(*) FILTER (holds) / CAST(count(holds) AS DOUBLE), 9) AS share FROM r")(
    lambda spark, d: _timed_borders(spark, d).agg(F.count("holds").alias("borders"),
        F.count_if("holds").alias("direct")).withColumn("share", F.round(F.col("direct") / F.col("borders").cast("double"), 9)))
query("q_naive_sum", f"WITH h AS ({sql_headers(_TIMED.format(SQL_EV), EV, 'series_id, page_id')}) "
    f"SELECT series_id, sum(n)::BIGINT AS n, sum(cost)::BIGINT AS naive_cost FROM h GROUP BY series_id")(
    lambda spark, d: segments.headers(_timed(ev_user(spark, d)), EV,
        ("series_id", "page_id")).groupBy("series_id").agg(F.sum("n").alias("n"), F.sum("cost").alias("naive_cost")))

def _sql_cut(points: str, lim: Limits, c: int) -> str:
    return f"""WITH f AS (SELECT series_id, t, x, value_bad OR speed_bad_prev OR speed_bad_next AS bad FROM ({oracle.flags(points, lim)})),
g AS (SELECT *, sum(CAST(bad AS INT)) OVER (PARTITION BY series_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS run FROM f),
k AS (SELECT *, sum(CAST(NOT bad AS INT)) OVER (PARTITION BY series_id, run ORDER BY t ROWS UNBOUNDED PRECEDING) AS place, sum(CAST(NOT bad AS INT)) OVER (PARTITION BY series_id, run) AS size FROM g),
m AS (SELECT *, CAST(NOT bad AND place % {c} = {-(-c // 2)} AND ((place - 1) // {c}) * {c} + {c} <= size AS INT) AS cut FROM k)
SELECT series_id, CAST(coalesce(sum(cut) OVER (PARTITION BY series_id ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS seg, t FROM m"""

for _c in (2, 10):
    query(f"q_cut_runs_c{_c}", f"SELECT series_id, seg, count(*) AS n, min(t) AS t_start FROM ({_sql_cut(_MIL.sql, _ML, _c)}) "
        f"GROUP BY series_id, seg")(
        lambda spark, d, c=_c: segments.cut_runs(_MIL(spark, d), _ML, c).groupBy("series_id",
            "seg").agg(F.count(F.lit(1)).alias("n"), F.min("t").alias("t_start")))
query("q_segment_profile", f"SELECT series_id, count(*) AS segments, max(n) AS longest FROM (SELECT series_id, seg, count(*) AS n "
    f"FROM ({_sql_cut(_MIL.sql, _ML, 10)}) GROUP BY series_id, seg) GROUP BY series_id")(
    lambda spark, d: segments.cut_runs(_MIL(spark, d), _ML, 10).groupBy("series_id",
        "seg").agg(F.count(F.lit(1)).alias("n")).groupBy("series_id").agg(F.count(F.lit(1)).alias("segments"), F.max("n").alias("longest")))

@query("q_settle_rounds")
def settle_rounds(spark: SparkSession, d: str) -> DataFrame:
    """Rounds, failing borders and segments while the pieces of cut series are fused."""
    trace: list = []
    engine.cut_and_settle(_MIL(spark, d), _ML, 2, trace=trace)
    return spark.createDataFrame(trace, "turn int, failing long, segments long")

@query("q_settle_trace", f"SELECT sum(n)::BIGINT AS n, sum(min_changes)::BIGINT AS min_changes, CAST(0 AS BIGINT) AS failing "
    f"FROM ({oracle.min_changes(_MIL.sql, _ML)})")
def settle_trace(spark: SparkSession, d: str) -> DataFrame:
    """What settling ends with: points, cost, and borders that fail (none)."""
    trace: list = []
    got = segments.total(engine.cut_and_settle(_MIL(spark, d), _ML, 2, trace=trace))
    return got.agg(F.sum("n").alias("n"), F.sum("min_changes").alias("min_changes")).withColumn("failing", F.lit(trace[-1][1]).cast("long"))

# --- profiling, derived limits, ranges, windows

query("q_profile_value", profile.sql_values(SQL_EV))(lambda spark, d: profile.values(ev_user(spark, d)))
query("q_profile_speed", profile.sql_speeds(SQL_EV, HOUR))(lambda spark, d: profile.speeds(ev_user(spark, d), HOUR))
_EMB = Limits(-300_000, 300_000)
_DERIVED = profile.derived(_EMB, 1)
query("q_derived_limits", "SELECT * FROM (VALUES (-300000, 300000, -600000, 600000)) v(x_min, x_max, s_min, s_max)")(
    lambda spark, d: spark.createDataFrame([(_DERIVED.x_min, _DERIVED.x_max, _DERIVED.s_min, _DERIVED.s_max)],
        "x_min int, x_max int, s_min int, s_max int"))
query("q_value_only_fast", oracle.min_changes(SETS["emb_pos"].sql, _DERIVED))(lambda spark, d: profile.planned(SETS["emb_pos"](spark, d), _DERIVED))
query("q_derived_vs_given", f"SELECT a.series_id, a.min_changes AS derived_cost, b.min_changes AS given_cost "
    f"FROM ({oracle.min_changes(SETS['emb_pos'].sql, _DERIVED)}) a "
    f"JOIN ({oracle.min_changes(SETS['emb_pos'].sql, SETS['emb_pos'].limits)}) b ON a.series_id = b.series_id")(
    lambda spark, d: profile.value_only(SETS["emb_pos"](spark, d), _DERIVED).select("series_id", F.col("min_changes").alias("derived_cost")).join(
        single.min_changes(SETS["emb_pos"](spark, d), SETS["emb_pos"].limits).select("series_id",
            F.col("min_changes").alias("given_cost")), "series_id"))

# --- other measures, errors, case studies

_PART = SETS["part_price"]

query("q_distance_cost", oracle.least_distance(SETS["conv_len"].sql, SETS["conv_len"].limits))(
    lambda spark, d: repair.distance_cost(SETS["conv_len"](spark, d), SETS["conv_len"].limits).select("series_id", "n", "distance"))
query("q_distance_changed")(lambda spark, d: repair.distance_cost(SETS["conv_len"](spark, d), SETS["conv_len"].limits))

for _kind in inject.KINDS:
    _sql = inject.sql(_PART.sql, _kind)
    query(f"q_inject_{_kind}", f"SELECT c.series_id, i.injected, c.n, m.min_changes, c.violation_count, c.mi_count "
        f"FROM ({oracle.counts(_sql, _PART.limits)}) c "
        f"JOIN ({oracle.min_changes(_sql, _PART.limits)}) m ON m.series_id = c.series_id "
        f"JOIN (SELECT series_id, count(*) FILTER (injected) AS injected FROM ({_sql}) GROUP BY series_id) i ON i.series_id = c.series_id")(
        lambda spark, d, kind=_kind: injected_costs(spark, d, kind))

def injected_costs(spark: SparkSession, d: str, kind: str) -> DataFrame:
    p = inject.KINDS[kind](_PART(spark, d))
    return measures.all_costs(p, _PART.limits).join(p.groupBy("series_id").agg(F.count_if("injected").alias("injected")), "series_id")

def _claims() -> str:
    one = "CASE WHEN {0} > {1} THEN 'over-claim' WHEN {0} < {1} THEN 'under-claim' ELSE 'precise' END AS {2}"
    return " UNION ALL ".join(
        f"SELECT '{k}' AS kind, injected, min_changes, violation_count, mi_count, {one.format('min_changes', 'injected', 'least_claim')}, {one.format('violation_count', 'injected', 'count_claim')}, {one.format('mi_count', 'injected', 'mi_claim')} "
        f"FROM (SELECT sum(injected)::BIGINT AS injected, sum(min_changes)::BIGINT AS min_changes, sum(violation_count)::BIGINT AS violation_count, sum(mi_count)::BIGINT AS mi_count FROM ({ORACLE[f'q_inject_{k}']}))" for k in inject.KINDS)

@query("q_claim_table", _claims())
def claim_table(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for kind in inject.KINDS:
        s = injected_costs(spark, d, kind).agg(*[F.sum(c).alias(c) for c in ("injected", "min_changes", "violation_count", "mi_count")])
        s = s.select(F.lit(kind).alias("kind"), "*", *[measures.claim(F.col(c), F.col("injected")).alias(n) for c,
            n in (("min_changes", "least_claim"), ("violation_count", "count_claim"), ("mi_count", "mi_claim"))])
        out = s if out is None else out.unionByName(s)
    return out

@query("q_claim_distance")
def claim_distance(spark: SparkSession, d: str) -> DataFrame:
    """The same for the repair of least distance; SQL can't express it."""
    out = None
    for kind, put in inject.KINDS.items():
        p = put(_PART(spark, d))
        n = p.agg(F.count_if("injected").alias("injected"))
        s = repair.distance_cost(p, _PART.limits).agg(F.sum("changed").alias("changed"), F.sum("distance").alias("distance")).crossJoin(n)
        s = s.select(F.lit(kind).alias("kind"), "injected", "changed", "distance", measures.claim(F.col("changed"), F.col("injected")).alias("claim"))
        out = s if out is None else out.unionByName(s)
    return out

_SCORED = f"SELECT c.series_id, round((n - violation_count) / CAST(n AS DOUBLE), 9) AS by_violations, round(greatest(n - mi_count, 0) / CAST(n AS DOUBLE), 9) AS by_mi FROM ({_COUNTS}) c"
query("q_score_by_measure", _SCORED)(lambda spark, d: measures.counts(ev_user(spark, d), EV20).select(
    "series_id", measures.share_left(F.col("n"), F.col("violation_count")).alias("by_violations"),
        measures.share_left(F.col("n"), F.col("mi_count")).alias("by_mi")))

_CASES = [SETS[n] for n in ("ev_user", "ev_user_type", "ev_mileage", "ev_hourly", "ord_cust", "li_supp", "li_part", "emb_pos",
    "part_price", "conv_len", "doc_len", "acct")]
_CASE_SQL = " UNION ALL ".join(
    f"SELECT '{s.name}' AS dataset, sum(c.n)::BIGINT AS n, sum(m.min_changes)::BIGINT AS min_changes, sum(violation_count)::BIGINT AS violation_count, sum(mi_count)::BIGINT AS mi_count FROM ({oracle.counts(s.sql, s.limits)}) c JOIN ({oracle.min_changes(s.sql, s.limits)}) m ON m.series_id = c.series_id" for s in _CASES)

@query("q_case_costs", _CASE_SQL)
def case_costs(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for s in _CASES:
        own = measures.all_costs(s(spark, d), s.limits, placed=s.placed).agg(*[F.sum(c).alias(c) for c in ("n", "min_changes",
            "violation_count", "mi_count")]).select(F.lit(s.name).alias("dataset"), "*")
        out = own if out is None else out.unionByName(own)
    return out

query("q_case_scores", f"SELECT dataset, round((n - min_changes) / CAST(n AS DOUBLE), 9) AS by_changes, round((n - violation_count) / CAST(n AS DOUBLE), 9) AS by_violations, round(greatest(n - mi_count, 0) / CAST(n AS DOUBLE), 9) AS by_mi FROM ({_CASE_SQL})")(
    lambda spark, d: case_costs(spark, d).select("dataset", *[measures.share_left(F.col("n"), F.col(c)).alias(a) for c,
        a in (("min_changes", "by_changes"), ("violation_count", "by_violations"), ("mi_count", "by_mi"))]))

@query("q_case_distance")
def case_distance(spark: SparkSession, d: str) -> DataFrame:
    """The repair of least distance beside the fewest changes on all sets: points it moves, distance, and the score by that cost."""
    out = None
    for s in _CASES:
        own = measures.all_costs(s(spark, d), s.limits, distance=True,
            placed=s.placed).agg(*[F.sum(c).alias(c) for c in ("n", "min_changes", "moved", "distance")]).select(F.lit(s.name).alias("dataset"), "*")
        out = own if out is None else out.unionByName(own)
    return out.withColumn("by_distance", measures.share_left(F.col("n"), F.col("moved")))

_PROFILE = " UNION ALL ".join(f"SELECT '{s.name}' AS dataset, count(DISTINCT series_id) AS series, count(*) AS points, coalesce(min(dt) = max(dt), TRUE) AS regular FROM (SELECT series_id, t - lag(t) OVER (PARTITION BY series_id ORDER BY t) AS dt FROM ({s.sql}))" for s in SETS.values())

@query("q_dataset_profile", _PROFILE)
def dataset_profile(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for s in SETS.values():
        own = with_speed(s(spark, d)).agg(F.countDistinct("series_id").alias("series"), F.count(F.lit(1)).alias("points"),
            F.coalesce(F.min("dt") == F.max("dt"), F.lit(True)).alias("regular")).select(F.lit(s.name).alias("dataset"), "*")
        out = own if out is None else out.unionByName(own)
    return out

# --- worked examples; size sweep

F1 = [65, 74, 50, 75, 120, 76, 79, 95, 70, 74, 76]
F2 = [70, 78, 50, 74, 74, 70, 70, 50, 72, 66, 76, 78, 95, 76]
WORKED = Limits(80, 200, -15, 25)  # twice 40..100 and -7.5..12.5
_W1 = "SELECT 'w' AS series_id, t, x FROM (VALUES " + ", ".join(f"({i + 12}, {2 * x})" for i, x in enumerate(F1)) + ") v(t, x)"
_W2 = "SELECT 'w' AS series_id, t, x FROM (VALUES " + ", ".join(f"({i + 12}, {2 * x})" for i, x in enumerate(F2)) + ") v(t, x)"

def worked(spark: SparkSession, values: list[int]) -> DataFrame:
    return spark.createDataFrame([("w", i + 12, 2 * x) for i, x in enumerate(values)], "series_id string, t long, x long")

query("q_worked_example", f"SELECT m.*, c.violation_count, c.mi_count FROM ({oracle.min_changes(_W1, WORKED)}) m "
    f"JOIN ({oracle.counts(_W1, WORKED)}) c ON c.series_id = m.series_id")(
    lambda spark, d: single.conformance(worked(spark, F1), WORKED).join(measures.counts(worked(spark, F1),
        WORKED).select("series_id", "violation_count", "mi_count"), "series_id"))

def worked_pages(spark: SparkSession) -> DataFrame:
    """The second example as two overlapping pages; the first holds stale values at its end."""
    first = [("w", i + 12, 2 * x + (20 if i >= 8 else 0), i + 1, 0) for i, x in enumerate(F2[:10])]
    second = [("w", i + 12, 2 * F2[i], i + 3, 1) for i in range(8, 14)]
    return spark.createDataFrame([*first, *second], "series_id string, t long, x long, seq long, page_id long").withColumn(
        "version", F.col("page_id"))

query("q_worked_pages", oracle.min_changes(_W2, WORKED))(lambda spark, d: segments.total(
    engine.cut_and_settle(engine.merged(worked_pages(spark)), WORKED, 2)))

@query("q_worst_series", f"SELECT series_id, n, min_changes, conformance FROM ({oracle.min_changes(SQL_EV, EV)}) "
    f"ORDER BY conformance, series_id LIMIT 10")
def worst_series(spark: SparkSession, d: str) -> DataFrame:
    return single.conformance(ev_user(spark, d), EV).orderBy("conformance", "series_id").limit(10)

