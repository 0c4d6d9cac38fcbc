"""Queries for the operators, sources, sinks and functions around the methods."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import inject, measures, oracle, ranges, single, sqlapi
from ..functions.staging import shared_dir, staged
from ..operators.joins import asof_limits, pairs_within
from ..operators.preds import anchors, dominance, flags, with_speed
from ..operators.segments import cut_runs, headers, named_by_start
from ..sinks import append_scores, compact_scores, latest_scores
from ..sources.tables import limits_map, props_series, quarantined, read_points, series_id
from ..workloads import EV, EV20, HOUR, SETS, SQL_EV, SQL_VERSIONED, ev_user, micros, table
from .base import query
from .experiments import sql_equal
from .methods import _sql_cut, sql_headers, stored

DAY = 24 * HOUR
_SCORES = oracle.min_changes(SQL_EV, EV)
_NATION = SETS["acct"]

# --- sources and projections

query("q_scan_prune", "SELECT user_id, count(*) AS n, max(event_id) AS last_event FROM events WHERE event_id >= 500 GROUP BY user_id")(
    lambda spark, d: table(spark, d, "events").where("event_id >= 500").groupBy("user_id").agg(F.count(F.lit(1)).alias("n"),
        F.max("event_id").alias("last_event")))
query("q_series_view", SQL_EV)(lambda spark, d: ev_user(spark, d))
query("q_series_ids", "SELECT DISTINCT 'u' || user_id || '|' || lower(event_type) AS series_id FROM events")(
    lambda spark, d: table(spark, d, "events").select(series_id(F.concat(F.lit("u"), "user_id"),
        F.lower("event_type")).alias("series_id")).distinct())
query("q_dominance_coords", f"""SELECT series_id, t, CAST(CAST(x AS HUGEINT) * {EV.scale} - CAST(t AS HUGEINT) * ({EV.s_min}) AS VARCHAR) AS a,
  CAST(CAST(t AS HUGEINT) * {EV.s_max} - CAST(x AS HUGEINT) * {EV.scale} AS VARCHAR) AS b FROM ({SQL_EV})""")(
    lambda spark, d: dominance(ev_user(spark, d), EV).select("series_id", "t", F.col("a").cast("string").alias("a"),
        F.col("b").cast("string").alias("b")))
query("q_props_series", "SELECT 'u' || user_id AS series_id, epoch_us(ts) AS t, CAST(json_extract_string(props, '$.k') AS BIGINT) AS x FROM events")(
    lambda spark, d: props_series(table(spark, d, "events"), F.concat(F.lit("u"), "user_id"), micros("ts"), "props", "$.k"))
query("q_emb_series", f"SELECT series_id, count(*) AS n, min(x) AS low, max(x) AS high FROM ({SETS['emb_pos'].sql}) GROUP BY series_id")(
    lambda spark, d: SETS["emb_pos"](spark, d).groupBy("series_id").agg(F.count(F.lit(1)).alias("n"), F.min("x").alias("low"),
        F.max("x").alias("high")))
query("q_native_kernel", oracle.min_changes(SETS["conv_len"].sql, SETS["conv_len"].limits))(
    lambda spark, d: single.native(SETS["conv_len"](spark, d), SETS["conv_len"].limits))


for _fmt in ("json", "csv"):
    query(f"q_roundtrip_{_fmt}", "SELECT CAST(0 AS BIGINT) AS different")(lambda spark, d, fmt=_fmt: roundtrip(spark, d, fmt))


def roundtrip(spark: SparkSession, d: str, fmt: str) -> DataFrame:
    """Points that come back different from an export; none."""
    import uuid

    p = ev_user(spark, d)
    path = f"{shared_dir(spark)}/points-{uuid.uuid4().hex}"
    p.write.option("header", True).format(fmt).save(path)
    back = read_points(spark, path, fmt)
    return p.exceptAll(back).unionByName(back.exceptAll(p)).agg(F.count(F.lit(1)).alias("different"))


@query("q_score_table", f"SELECT series_id, n, min_changes, CAST(1 AS INT) AS run FROM ({_SCORES})")
def score_table(spark: SparkSession, d: str) -> DataFrame:
    """Scores appended run by run; the last of each series, after the runs were made one table."""
    import uuid

    path = f"{shared_dir(spark)}/scores-{uuid.uuid4().hex}"
    s = single.min_changes(ev_user(spark, d), EV).select("series_id", "n", "min_changes")
    append_scores(s.withColumn("min_changes", F.lit(-1).cast("long")), path, 0)
    append_scores(s, path, 1)
    append_scores(s, path, 1)  # a run written again replaces itself
    compact_scores(spark, path, f"{path}-compact")
    return latest_scores(spark, f"{path}-compact").select("series_id", "n", "min_changes", F.col("run").cast("int").alias("run"))


# --- filters, joins

query("q_out_of_range", f"SELECT series_id, t, x FROM ({SQL_EV}) WHERE NOT {EV.sql_value()}")(
    lambda spark, d: ev_user(spark, d).where(~EV.value_ok()).select("series_id", "t", "x"))
query("q_quarantine", "SELECT count(*) FILTER (value <= 100) AS kept, count(*) FILTER (value > 100) AS put_aside FROM events")(
    lambda spark, d: quarantine(spark, d))


def quarantine(spark: SparkSession, d: str) -> DataFrame:
    """Points with a series, a time and a value in range, and those put aside; the two make up the whole."""
    good, rest = quarantined(ev_user(spark, d).withColumn("t", F.when(F.col("x") <= 10_000, F.col("t"))))
    return good.agg(F.count(F.lit(1)).alias("kept")).join(rest.agg(F.count(F.lit(1)).alias("put_aside")))


_TYPED = (("click", 0, 5_000), ("view", 0, 8_000), ("purchase", 0, 20_000))
query("q_limits_by_type", "SELECT e.event_type, count(*) AS n, count(*) FILTER (round(value * 100) < x_min OR round(value * 100) > x_max) AS n_out FROM events e LEFT JOIN (VALUES "
      + ", ".join(str(r) for r in _TYPED) + ") v(event_type, x_min, x_max) ON v.event_type = e.event_type GROUP BY e.event_type")(
          lambda spark, d: limits_by_type(spark, d))


def limits_by_type(spark: SparkSession, d: str) -> DataFrame:
    """Points out of the limits of their type; types without limits have none."""
    lim = spark.createDataFrame(list(_TYPED), "event_type string, x_min long, x_max long")
    out = ~F.round(F.col("value") * 100).between(F.col("x_min"), F.col("x_max"))
    return table(spark, d, "events").join(F.broadcast(lim), "event_type",
        "left").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.count_if(out).alias("n_out"))


query("q_limits_outer", "SELECT coalesce(e.event_type, v.event_type) AS event_type, e.event_type IS NOT NULL AS has_points, x_max IS NOT NULL AS has_limits FROM (SELECT DISTINCT event_type FROM events) e FULL JOIN (VALUES "
      + ", ".join(str(r) for r in (*_TYPED, ("recall", 0, 9))) + ") v(event_type, x_min, x_max) ON v.event_type = e.event_type")(
    lambda spark, d: table(spark, d, "events").select("event_type", F.lit(True).alias("p")).distinct().join(
        spark.createDataFrame([*_TYPED, ("recall", 0, 9)], "event_type string, x_min long, x_max long"), "event_type", "full_outer").select(
        "event_type", F.col("p").isNotNull().alias("has_points"), F.col("x_max").isNotNull().alias("has_limits")))
query("q_series_with_spikes", f"SELECT DISTINCT series_id FROM ({SQL_EV}) WHERE series_id IN (SELECT series_id FROM ({SQL_EV}) WHERE x > 25000)")(
    lambda spark, d: ev_user(spark, d).select("series_id").distinct().join(ev_user(spark,
        d).where("x > 25000").select("series_id"), "series_id", "left_semi"))
query("q_order_line_series", "SELECT 'c' || o_custkey AS series_id, count(*) AS lines, CAST(sum(round(l_extendedprice * 100)) AS BIGINT) AS total FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey")(
    lambda spark, d: table(spark, d, "orders").select("o_orderkey",
        "o_custkey").hint("shuffle_hash").join(table(spark, d, "lineitem").select("l_orderkey", "l_extendedprice"),
        F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_custkey").agg(
        F.count(F.lit(1)).alias("lines"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("total")).select(
            F.concat(F.lit("c"), "o_custkey").alias("series_id"), "lines", "total"))
_RANGES = f"(SELECT t_from, t_to, 20000 - 1500 * (row_number() OVER (ORDER BY t_from) - 1) AS x_max FROM ({sql_equal(SQL_EV, 4)}))"


def quarters(p: DataFrame) -> DataFrame:
    """The time of the points in four ranges, each with a lower limit than the one before."""
    turn = F.row_number().over(Window.partitionBy(F.lit(0)).orderBy("t_from")) - 1  # four rows
    return ranges.equal(p, 4).withColumn("x_max", (20_000 - 1_500 * turn).cast("long"))


query("q_range_join", f"SELECT p.series_id, p.t, v.t_from, v.x_max FROM ({SQL_EV}) p JOIN {_RANGES} v ON p.t >= v.t_from AND p.t < v.t_to")(
    lambda spark, d: ranges.attach(ev_user(spark, d), quarters(ev_user(spark, d))).select("series_id", "t", "t_from", "x_max"))
_HOURS = f"(SELECT series_id, t + {HOUR} AS t_from, t + {9 * HOUR} AS t_to, x FROM ({SQL_EV}) WHERE ver % 5 = 0)"
query("q_range_join_many", f"SELECT p.series_id, p.t, v.t_from, v.x AS level FROM ({SQL_EV}) p "
    f"JOIN {_HOURS} v ON p.series_id = v.series_id AND p.t >= v.t_from AND p.t < v.t_to")(
    lambda spark, d: ranges.attach(ev_user(spark, d), ev_user(spark, d).where("ver % 5 = 0").select("series_id",
        (F.col("t") + HOUR).alias("t_from"), (F.col("t") + 9 * HOUR).alias("t_to"), F.col("x").alias("level"))).select(
        "series_id", "t", "t_from", "level"))
query("q_asof_limits", f"SELECT p.series_id, p.t, v.x_max FROM ({SQL_EV}) p ASOF JOIN {_RANGES} v ON p.t >= v.t_from")(
    lambda spark, d: asof_limits(ev_user(spark, d), quarters(ev_user(spark, d)),
        ["x_max"]).where("x_max IS NOT NULL").select("series_id", "t", "x_max"))
_LEVELS = f"(SELECT series_id, t + 1 AS t_from, x AS level FROM ({SQL_EV}) WHERE ver % 5 = 0)"
query("q_asof_by_series", f"SELECT p.series_id, p.t, v.level FROM ({SQL_EV}) p ASOF JOIN {_LEVELS} v ON p.series_id = v.series_id "
    f"AND p.t >= v.t_from")(
    lambda spark, d: asof_limits(ev_user(spark, d), ev_user(spark, d).where("ver % 5 = 0").select("series_id",
        (F.col("t") + 1).alias("t_from"), F.col("x").alias("level")), ["level"], 40 * HOUR).where(
        "level IS NOT NULL").select("series_id", "t", "level"))
query("q_compatible_pairs", f"SELECT a.series_id, count(*) AS pairs, count(*) FILTER ({EV.sql_speed('(b.x - a.x)', '(b.t - a.t)')}) AS compatible FROM ({SQL_EV}) a JOIN ({SQL_EV}) b ON a.series_id = b.series_id AND b.t > a.t AND b.t <= a.t + {6 * HOUR} GROUP BY a.series_id")(
    lambda spark, d: pairs_within(ev_user(spark, d), 6 * HOUR).groupBy("series_id").agg(F.count(F.lit(1)).alias("pairs"),
        F.count_if(EV.speed_ok(F.col("y") - F.col("x"), F.col("u") - F.col("t"))).alias("compatible")))
query("q_missing_limits", f"SELECT DISTINCT series_id FROM ({SQL_EV}) WHERE series_id NOT IN (SELECT series_id FROM ({SQL_EV}) WHERE x > 25000)")(
    lambda spark, d: ev_user(spark, d).select("series_id").distinct().join(ev_user(spark,
        d).where("x > 25000").select("series_id"), "series_id", "left_anti"))
query("q_series_by_range", f"SELECT s.series_id, v.t_from, count(p.t) AS n FROM (SELECT DISTINCT series_id "
    f"FROM ({SQL_EV})) s CROSS JOIN {_RANGES} v LEFT JOIN ({SQL_EV}) p ON p.series_id = s.series_id AND p.t >= v.t_from "
    f"AND p.t < v.t_to GROUP BY s.series_id, v.t_from")(
    lambda spark, d: series_by_range(spark, d))


def series_by_range(spark: SparkSession, d: str) -> DataFrame:
    """Points per series and range, empty ones included; the ranges are four rows."""
    p = ev_user(spark, d)
    cells = p.select("series_id").distinct().crossJoin(F.broadcast(quarters(p).select("t_from")))
    n = ranges.attach(p, quarters(p)).groupBy("series_id", "t_from").agg(F.count(F.lit(1)).alias("k"))
    return cells.join(n, ["series_id", "t_from"], "left").select("series_id", "t_from", F.coalesce("k", F.lit(0)).alias("n"))


# --- aggregates

query("q_dataset_score", f"SELECT sum(n)::BIGINT AS n, sum(min_changes)::BIGINT AS min_changes, round((sum(n) - sum(min_changes)) / CAST(sum(n) AS DOUBLE), 9) AS conformance FROM ({_SCORES})")(
    lambda spark, d: single.min_changes(ev_user(spark, d), EV).agg(F.sum("n").alias("n"),
        F.sum("min_changes").alias("min_changes")).withColumn("conformance",
        F.round((F.col("n") - F.col("min_changes")) / F.col("n").cast("double"), 9)))
query("q_series_count", "SELECT count(DISTINCT user_id) AS users, count(DISTINCT user_id || '|' || event_type) AS pairs FROM events")(
    lambda spark, d: table(spark, d, "events").agg(F.countDistinct("user_id").alias("users"),
        F.countDistinct(F.concat_ws("|", "user_id", "event_type")).alias("pairs")))


query("q_approx_within", "SELECT TRUE AS users, TRUE AS middle")(lambda spark, d: approx_within(spark, d))


def approx_within(spark: SparkSession, d: str) -> DataFrame:
    """Whether approximate counts and percentiles are near the exact ones."""
    e = table(spark, d, "events").agg(
        F.approx_count_distinct("user_id", 0.02).alias("a"), F.countDistinct("user_id").alias("b"),
            F.percentile_approx("value", 0.5, 1000).alias("c"),
        F.percentile("value", F.lit(0.49)).alias("low"), F.percentile("value", F.lit(0.51)).alias("high"))
    return e.select((F.abs(F.col("a") - F.col("b")) <= F.col("b") * 0.1).alias("users"),
        F.col("c").between(F.col("low"), F.col("high")).alias("middle"))


query("q_value_stats", f"SELECT series_id, min(x) AS low, max(x) AS high, round(avg(x), 6) AS mean, round(stddev_samp(x), 6) AS dev, median(x) AS middle, round(quantile_cont(x, 0.9), 6) AS tenth FROM ({SQL_EV}) GROUP BY series_id")(
    lambda spark, d: ev_user(spark, d).groupBy("series_id").agg(
        F.min("x").alias("low"), F.max("x").alias("high"), F.round(F.avg("x"), 6).alias("mean"),
            F.round(F.stddev_samp("x"), 6).alias("dev"), F.median("x").alias("middle"), F.round(F.percentile("x", F.lit(0.9)), 6).alias("tenth")))
query("q_value_histogram", f"SELECT bin, count(*) AS n FROM (SELECT least(greatest(x // 2000, 0), 9) AS bin FROM ({SQL_EV})) GROUP BY bin")(
    lambda spark, d: ev_user(spark, d).groupBy((F.least(F.greatest(F.expr("width_bucket(x, 0, 20000, 10)"), F.lit(1)),
        F.lit(10)) - 1).alias("bin")).agg(F.count(F.lit(1)).alias("n")))
query("q_speed_quantiles", f"SELECT series_id, quantile_disc(dx, 0.5) AS middle, min(dx) AS low, max(dx) AS high "
    f"FROM (SELECT series_id, x - lag(x) OVER (PARTITION BY series_id ORDER BY t) AS dx FROM ({SQL_EV})) WHERE dx IS NOT NULL GROUP BY series_id")(
    lambda spark, d: with_speed(ev_user(spark, d)).where("dx IS NOT NULL").groupBy("series_id").agg(
        F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY dx)").cast("long").alias("middle"), F.min("dx").alias("low"), F.max("dx").alias("high")))

_GEO_SQL = f"SELECT r_name, n_name, n, min_changes FROM ({oracle.min_changes(_NATION.sql, _NATION.limits)}) s JOIN nation ON s.series_id = 'n' || n_nationkey JOIN region ON r_regionkey = n_regionkey"


def _geo(spark: SparkSession, d: str) -> DataFrame:
    s = single.min_changes(_NATION(spark, d), _NATION.limits)
    n = table(spark, d, "nation").select(F.concat(F.lit("n"), "n_nationkey").alias("series_id"), "n_name", "n_regionkey")
    r = table(spark, d, "region").select(F.col("r_regionkey").alias("n_regionkey"), "r_name")
    return s.join(F.broadcast(n), "series_id").join(F.broadcast(r), "n_regionkey").select("r_name", "n_name", "n", "min_changes")




def _sums() -> list:
    return [F.sum("n").alias("n"), F.sum("min_changes").alias("min_changes")]


_NAMED = "coalesce({0}, 'all') AS {0}"
query("q_score_rollup", f"SELECT coalesce(r_name, 'all') AS r_name, coalesce(n_name, 'all') AS n_name, sum(n)::BIGINT AS n, sum(min_changes)::BIGINT AS min_changes FROM ({_GEO_SQL}) GROUP BY ROLLUP (r_name, n_name)")(
    lambda spark, d: _geo(spark, d).rollup("r_name", "n_name").agg(*_sums()).fillna("all", ["r_name", "n_name"]))
query("q_score_cube", f"SELECT coalesce(r_name, 'all') AS r_name, coalesce(n_name, 'all') AS n_name, sum(n)::BIGINT AS n, sum(min_changes)::BIGINT AS min_changes FROM ({_GEO_SQL}) GROUP BY CUBE (r_name, n_name)")(
    lambda spark, d: _geo(spark, d).cube("r_name", "n_name").agg(*_sums()).fillna("all", ["r_name", "n_name"]))
query("q_score_grouping_sets", f"SELECT coalesce(r_name, 'all') AS r_name, coalesce(n_name, 'all') AS n_name, sum(n)::BIGINT AS n, sum(min_changes)::BIGINT AS min_changes FROM ({_GEO_SQL}) GROUP BY GROUPING SETS ((r_name), (n_name))")(
    lambda spark, d: _geo(spark, d).groupingSets([[F.col("r_name")], [F.col("n_name")]], "r_name",
        "n_name").agg(*_sums()).fillna("all", ["r_name", "n_name"]))
_LONG = "SELECT series_id, 'out' AS measure, n_out AS v FROM ({0}) UNION ALL SELECT series_id, 'pairs', bad_pairs FROM ({0}) UNION ALL SELECT series_id, 'points', violation_count FROM ({0})".format(oracle.counts(SQL_EV, EV20))
query("q_measure_pivot", f"SELECT series_id, sum(v) FILTER (measure = 'out')::BIGINT AS out, sum(v) FILTER (measure = 'pairs')::BIGINT AS pairs, sum(v) FILTER (measure = 'points')::BIGINT AS points FROM ({_LONG}) GROUP BY series_id")(
    lambda spark, d: measures.counts(ev_user(spark, d), EV20).select("series_id",
        F.expr("stack(3, 'out', n_out, 'pairs', bad_pairs, 'points', violation_count) AS (measure, v)")).groupBy(
        "series_id").pivot("measure", ["out", "pairs", "points"]).sum("v"))
query("q_limits_map", f"SELECT series_id, max(x) - min(x) AS width FROM ({SQL_EV}) GROUP BY series_id")(
    lambda spark, d: limits_map(ev_user(spark, d)).select("series_id", F.element_at("band", "width").alias("width")))

# --- windows, order, sets

query("q_rank_series", f"SELECT series_id, min_changes, rank() OVER (ORDER BY conformance) AS place, dense_rank() OVER (ORDER BY conformance) AS step, percent_rank() OVER (ORDER BY conformance) AS share FROM ({_SCORES})")(
    lambda spark, d: placed(spark, d).select("series_id", "min_changes", "place", "step", "share"))
query("q_ntile_series", f"SELECT series_id, ntile(4) OVER (ORDER BY conformance, series_id) AS quarter FROM ({_SCORES})")(
    lambda spark, d: placed(spark, d).select("series_id", "quarter"))


def placed(spark: SparkSession, d: str) -> DataFrame:
    return measures.places(staged(single.conformance(ev_user(spark, d), EV), "scores"))


query("q_running_band", f"SELECT series_id, t, min(x) OVER v AS low, max(x) OVER v AS high "
    f"FROM ({SQL_EV}) WINDOW v AS (PARTITION BY series_id ORDER BY t ROWS UNBOUNDED PRECEDING)")(
    lambda spark, d: _over(ev_user(spark, d), Window.partitionBy("series_id").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)))
query("q_horizon_frame", f"SELECT series_id, t, min(x) OVER v AS low, max(x) OVER v AS high "
    f"FROM ({SQL_EV}) WINDOW v AS (PARTITION BY series_id ORDER BY t RANGE BETWEEN {40 * HOUR} PRECEDING AND CURRENT ROW)")(
    lambda spark, d: _over(ev_user(spark, d), Window.partitionBy("series_id").orderBy("t").rangeBetween(-40 * HOUR, 0)))


def _over(p: DataFrame, w) -> DataFrame:
    return p.select("series_id", "t", F.min("x").over(w).alias("low"), F.max("x").over(w).alias("high"))


_AB = f"SELECT series_id, t, x * {EV.scale} - (t - t0) * ({EV.s_min}) AS a, (t - t0) * {EV.s_max} - x * {EV.scale} AS b FROM (SELECT series_id, t, x, min(t) OVER (PARTITION BY series_id) AS t0 FROM ({SQL_EV}) WHERE {EV.sql_value()})"
query("q_anchors", f"""SELECT p.series_id, p.t FROM ({_AB}) p WHERE NOT EXISTS (SELECT 1 FROM ({_AB}) q WHERE q.series_id = p.series_id AND ((q.t < p.t AND (q.a > p.a OR q.b > p.b)) OR (q.t > p.t AND (q.a < p.a OR q.b < p.b))))""")(
    lambda spark, d: anchors(ev_user(spark, d), EV).where("anchor").select("series_id", "t"))
query("q_long_anchors", f"""SELECT p.series_id, p.t FROM ({_AB}) p WHERE NOT EXISTS (SELECT 1 FROM ({_AB}) q WHERE q.series_id = p.series_id AND ((q.t < p.t AND (q.a > p.a OR q.b > p.b)) OR (q.t > p.t AND (q.a < p.a OR q.b < p.b))))""")(
    lambda spark, d: anchors(ev_user(spark, d), EV, span=40 * HOUR).where("anchor").select("series_id", "t"))
query("q_top_jump_per_user", f"SELECT series_id, t, dx FROM (SELECT *, row_number() OVER (PARTITION BY series_id "
    f"ORDER BY abs(dx) DESC, t) AS k FROM (SELECT series_id, t, x - lag(x) OVER (PARTITION BY series_id ORDER BY t) AS dx "
    f"FROM ({SQL_EV})) WHERE dx IS NOT NULL) WHERE k <= 3")(
    lambda spark, d: with_speed(ev_user(spark, d)).where("dx IS NOT NULL").withColumn("k",
        F.row_number().over(Window.partitionBy("series_id").orderBy(F.abs("dx").desc(), "t"))).where("k <= 3").select("series_id", "t", "dx"))

_BAD_VALUE = f"SELECT series_id, t FROM ({oracle.flags(SQL_EV, EV20)}) WHERE value_bad"
_BAD_SPEED = f"SELECT series_id, t FROM ({oracle.flags(SQL_EV, EV20)}) WHERE speed_bad_prev OR speed_bad_next"


def _bad(spark: SparkSession, d: str, what: str) -> DataFrame:
    return flags(ev_user(spark, d), EV20).where(what).select("series_id", "t")


query("q_viol_intersect", f"{_BAD_VALUE} INTERSECT {_BAD_SPEED}")(
    lambda spark, d: _bad(spark, d, "value_bad").intersect(_bad(spark, d, "speed_bad_prev OR speed_bad_next")))
query("q_viol_except", f"{_BAD_SPEED} EXCEPT {_BAD_VALUE}")(
    lambda spark, d: _bad(spark, d, "speed_bad_prev OR speed_bad_next").exceptAll(_bad(spark, d, "value_bad")))
_P = SETS["part_price"]
query("q_union_pages", " UNION ALL ".join(f"SELECT kind, injected, count(*) AS n, sum(x)::BIGINT AS total "
    f"FROM ({inject.sql(_P.sql, k)}) GROUP BY kind, injected" for k in inject.KINDS))(lambda spark, d: union_pages(spark, d))


def union_pages(spark: SparkSession, d: str) -> DataFrame:
    parts = [put(_P(spark, d)) for put in inject.KINDS.values()]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).groupBy("kind", "injected").agg(F.count(F.lit(1)).alias("n"),
        F.sum("x").alias("total"))


# --- calendar, windows of time

_DAYS = f"SELECT 'u' || user_id AS series_id, epoch_us(ts) AS t, CAST(round(value * 100) AS BIGINT) AS x, CAST(strftime(ts, '%Y-%m-%d') AS VARCHAR) AS day FROM events"


def by_calendar(spark: SparkSession, d: str) -> DataFrame:
    """Points with the calendar of their time, which carries no zone."""
    e = table(spark, d, "events").select("event_id", F.col("ts").alias("at"))
    cal = e.select(F.col("event_id").alias("ver"), F.date_format("at", "yyyy-MM-dd").alias("day"), F.hour("at").alias("hour"),
        F.dayofweek("at").alias("weekday"), F.date_trunc("week", "at").alias("week"))
    return ev_user(spark, d).join(cal, "ver")


query("q_daily_score", f"SELECT series_id, day, n, min_changes FROM ({oracle.min_changes(_DAYS, EV, 'series_id, day')})")(
    lambda spark, d: single.min_changes(by_calendar(spark, d), EV, keys=("series_id", "day")).select("series_id", "day", "n", "min_changes"))
query("q_calendar_counts", "SELECT CAST(hour(ts) AS INT) AS hour, CAST(dayofweek(ts) + 1 AS INT) AS weekday, strftime(date_trunc('week', ts), '%Y-%m-%d') AS week, count(*) AS n, count(*) FILTER (round(value * 100) > 20000) AS n_out FROM events GROUP BY ALL")(
    lambda spark, d: by_calendar(spark, d).groupBy("hour", "weekday",
        F.date_format("week", "yyyy-MM-dd").alias("week")).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("x") > 20_000).alias("n_out")))
query("q_tumbling_batch", f"SELECT (t // {6 * HOUR}) * {6 * HOUR} AS w_from, count(*) AS n, count(*) FILTER (NOT {EV.sql_value()}) AS n_out FROM ({SQL_EV}) GROUP BY 1")(
    lambda spark, d: _windowed(spark, d, F.window("ts", "6 hours")))
query("q_sliding_batch", f"SELECT w_from, count(*) AS n, count(*) FILTER (NOT {EV.sql_value()}) AS n_out "
    f"FROM (SELECT x, unnest([(t // {12 * HOUR}) * {12 * HOUR}, (t // {12 * HOUR}) * {12 * HOUR} - {12 * HOUR}]) AS w_from "
    f"FROM ({SQL_EV})) GROUP BY w_from")(
    lambda spark, d: _windowed(spark, d, F.window("ts", "24 hours", "12 hours")))


def _windowed(spark: SparkSession, d: str, window) -> DataFrame:
    p = ev_user(spark, d).withColumn("ts", F.timestamp_micros("t"))
    return p.groupBy(window.alias("w")).agg(F.count(F.lit(1)).alias("n"),
        F.count_if(~EV.value_ok()).alias("n_out")).select(F.unix_micros("w.start").alias("w_from"), "n", "n_out")


query("q_session_batch", f"""SELECT series_id, min(t) AS s_from, count(*) AS n FROM (SELECT series_id, t, sum(fresh) OVER (PARTITION BY series_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS s
  FROM (SELECT series_id, t, CASE WHEN t - lag(t) OVER (PARTITION BY series_id ORDER BY t) < {8 * HOUR} THEN 0 ELSE 1 END AS fresh FROM ({SQL_EV}))) GROUP BY series_id, s""")(
    lambda spark, d: ev_user(spark, d).withColumn("ts", F.timestamp_micros("t")).groupBy("series_id",
        F.session_window("ts", "8 hours").alias("w")).agg(F.min("t").alias("s_from"),
        F.count(F.lit(1)).alias("n")).select("series_id", "s_from", "n"))

# --- the SQL surface

_FROM = 1_704_067_200_000_000 + 9 * DAY  # 2024-01-10
query("q_sql_function", f"SELECT series_id, n, min_changes, conformance "
    f"FROM ({oracle.min_changes(f'SELECT * FROM ({SQL_EV}) WHERE t > {_FROM}', EV)})")(lambda spark, d: sql_function(spark, d))


def sql_function(spark: SparkSession, d: str) -> DataFrame:
    sqlapi.register(spark)
    ev_user(spark, d).createOrReplaceTempView("conform_points")
    cost = f"min_changes(collect_list(struct(t, x)), {EV.x_min}L, {EV.x_max}L, {EV.s_min}L, {EV.s_max}L, {EV.scale}L)"
    return spark.sql(f"SELECT series_id, n, cost AS min_changes, round((n - cost) / double(n), 9) AS conformance "
        f"FROM (SELECT series_id, count(*) AS n, {cost} AS cost FROM conform_points WHERE t > {_FROM} GROUP BY series_id)")


query("q_udaf", f"SELECT series_id, min_changes FROM ({_SCORES})")(
    lambda spark, d: ev_user(spark, d).groupBy("series_id").agg(sqlapi.cost_agg(EV)("t", "x").alias("min_changes")))
query("q_udtf", f"SELECT series_id, t, value_bad, speed_bad_prev FROM ({oracle.flags(SQL_EV, EV20)})")(lambda spark, d: udtf(spark, d))


def udtf(spark: SparkSession, d: str) -> DataFrame:
    sqlapi.register(spark)
    ev_user(spark, d).select("series_id", "t", "x").createOrReplaceTempView("conform_points")
    return spark.sql(f"SELECT series_id, t, value_bad, speed_bad_prev "
        f"FROM point_flags(TABLE(conform_points) PARTITION BY series_id "
        f"ORDER BY (t), {EV20.x_min}L, {EV20.x_max}L, {EV20.s_min}L, {EV20.s_max}L, {EV20.scale}L)")


_LIM = f"{EV20.x_min}L, {EV20.x_max}L, {EV20.s_min}L, {EV20.s_max}L, {EV20.scale}L"
query("q_sql_table_function", f"SELECT series_id, n, min_changes, conformance FROM ({oracle.min_changes(SQL_EV, EV20)})")(
    lambda spark, d: _called(spark, ev_user(spark, d), f"SELECT * "
        f"FROM conformance_of(TABLE(conform_points) PARTITION BY series_id ORDER BY (t), {_LIM})"))
_CUT = f"SELECT c.series_id, c.seg, c.t, p.x FROM ({_sql_cut(SQL_EV, EV20, 4)}) c JOIN ({SQL_EV}) p ON p.series_id = c.series_id AND p.t = c.t"
_KEPT = ("cost_keep_first", "cost_keep_last", "cost_keep_both")
query("q_segment_costs", "SELECT series_id, seg, t_start, t_end, n, cost, " + ", ".join(
    f"coalesce({c}, -1) AS {c}" for c in _KEPT) + f" FROM ({sql_headers(_CUT, EV20, 'series_id, seg')})")(
    lambda spark, d: _called(spark, ev_user(spark, d), f"SELECT * FROM segment_costs(TABLE(conform_points) PARTITION BY series_id "
        f"ORDER BY (t), {_LIM}, 4)").fillna(-1, list(_KEPT)))
query("q_segment_headers", "SELECT series_id, t_start, t_end, n, cost, " + ", ".join(
    f"coalesce({c}, -1) AS {c}" for c in _KEPT) + f" FROM ({sql_headers(_CUT, EV20, 'series_id, seg')})")(
    lambda spark, d: headers(named_by_start(cut_runs(ev_user(spark, d), EV20, 4)), EV20).select("series_id", "t_start", "t_end",
        "n", "cost", *_KEPT).fillna(-1, list(_KEPT)))


def _called(spark: SparkSession, points: DataFrame, sql: str) -> DataFrame:
    sqlapi.register(spark)
    points.select("series_id", "t", "x").createOrReplaceTempView("conform_points")
    return spark.sql(sql)


@query("q_page_source", f"SELECT series_id, count(*) AS pages, sum(n)::BIGINT AS n "
    f"FROM (SELECT series_id, page_id, count(DISTINCT t) AS n FROM (SELECT series_id, t, (seq - 1) // 16 AS page_id "
    f"FROM ({SQL_VERSIONED})) GROUP BY series_id, page_id) GROUP BY series_id")
def page_source(spark: SparkSession, d: str) -> DataFrame:
    """Headers alone, read through the data source of page stores."""
    return _headers_of(spark, d).groupBy("series_id").agg(F.count(F.lit(1)).alias("pages"), F.sum("n").alias("n"))


def _headers_of(spark: SparkSession, d: str) -> DataFrame:
    from ..sources.page_source import register

    register(spark)
    return spark.read.format("conform_pages").load(stored(spark, d, 16).path)


_SINCE = 1_704_067_200_000_000 + 9 * DAY
query("q_page_source_filter", f"""SELECT series_id, count(*) AS pages FROM (SELECT series_id, page_id, min(t) AS t_start, max(t) AS t_end FROM (
  SELECT series_id, t, (seq - 1) // 16 AS page_id FROM ({SQL_VERSIONED})) GROUP BY series_id, page_id) WHERE t_end >= {_SINCE} AND t_start <= {_SINCE + 5 * DAY} GROUP BY series_id""")(
    lambda spark, d: _headers_of(spark, d).where(f"t_end >= {_SINCE} "
        f"AND t_start <= {_SINCE + 5 * DAY}").groupBy("series_id").agg(F.count(F.lit(1)).alias("pages")))
