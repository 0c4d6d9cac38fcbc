"""Series on the given tables, each as a Spark DataFrame and as DuckDB SQL: series_id, t, x, ver, seq."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.ship import ensure
from .model import Limits
from .operators.versions import latest, sql_latest

HOUR = 3_600_000_000


TABLES = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table with its declared schema; nothing is inferred."""
    ensure(spark)
    return spark.read.schema(TABLES[name]).parquet(f"{sf_dir}/{name}.parquet")


def micros(c: str) -> Column:
    return F.unix_micros(F.col(c).cast("timestamp"))


def days(c: str) -> Column:
    return F.datediff(F.col(c).cast("date"), F.lit("1970-01-01").cast("date")).cast("long")


def cents(c: str) -> Column:
    """Whole cents; null where there are none (NaN, infinite, too large), which counts as a point that must change."""
    return F.round(F.col(c) * 100).try_cast("long")


def _points(df: DataFrame, series: Column, t: Column, x: Column, ver: Column, seq: Column | None = None) -> DataFrame:
    return df.select(series.alias("series_id"), t.cast("long").alias("t"), x.cast("long").alias("x"),
        ver.cast("long").alias("ver"), (seq if seq is not None else ver).cast("long").alias("seq"))


@dataclass(frozen=True)
class Series:
    name: str
    build: Callable[[SparkSession, str], DataFrame]
    sql: str
    limits: Limits
    regular: bool = False
    placed: bool = False  # built so that a series is in one partition

    def __call__(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return self.build(spark, sf_dir)


EV = Limits(0, 20_000, -500, 500, HOUR)
EV20 = Limits(0, 20_000, -2_000, 2_000, HOUR)
EV100 = Limits(0, 20_000, -10_000, 10_000, HOUR)


def ev_user(spark, d):
    return _points(table(spark, d, "events"), F.concat(F.lit("u"), "user_id"), micros("ts"), cents("value"), F.col("event_id"))


SQL_EV = "SELECT 'u' || user_id AS series_id, epoch_us(ts) AS t, CAST(round(value * 100) AS BIGINT) AS x, event_id AS ver, event_id AS seq FROM events"


def ev_user_type(spark, d):
    return latest(_points(table(spark, d, "events"), F.concat_ws("|", F.concat(F.lit("u"), "user_id"), "event_type"),
        micros("ts"), cents("value"), F.col("event_id")))


SQL_EV_TYPE = sql_latest("SELECT 'u' || user_id || '|' || event_type AS series_id, epoch_us(ts) AS t, CAST(round(value * 100) AS BIGINT) AS x, event_id AS ver, event_id AS seq FROM events")


def ev_mileage(spark, d):
    w = Window.partitionBy("series_id").orderBy("t", "ver")
    return ev_user(spark, d).withColumn("x", F.sum("x").over(w.rowsBetween(Window.unboundedPreceding, 0)))


SQL_MILEAGE = f"SELECT series_id, t, CAST(sum(x) OVER (PARTITION BY series_id ORDER BY t, ver ROWS UNBOUNDED PRECEDING) AS BIGINT) AS x, ver, seq FROM ({SQL_EV})"


def ev_hourly(spark, d):
    p = ev_user(spark, d).withColumn("t", F.floor(F.col("t") / HOUR).cast("long"))
    return p.groupBy("series_id", "t").agg(F.expr("sum(x) div count(x)").cast("long").alias("x"), F.max("ver").alias("ver"),
        F.max("seq").alias("seq"))


SQL_HOURLY = f"SELECT series_id, t // {HOUR} AS t, CAST(sum(x) // count(x) AS BIGINT) AS x, max(ver) AS ver, max(seq) AS seq FROM ({SQL_EV}) GROUP BY series_id, t // {HOUR}"


def ev_filled(spark, d):
    """The hourly series with every hour from its first to its last; an hour without a point holds the value before. Regular."""
    p = ev_hourly(spark, d)
    w = Window.partitionBy("series_id").orderBy("t")
    p = p.withColumn("until", F.coalesce(F.lead("t").over(w), F.col("t") + 1))
    return p.select("series_id", F.explode(F.sequence("t", F.col("until") - 1)).alias("t"), "x", "ver", "seq")


SQL_FILLED = f"""SELECT series_id, unnest(range(t, until)) AS t, x, ver, seq FROM (
  SELECT *, coalesce(lead(t) OVER (PARTITION BY series_id ORDER BY t), t + 1) AS until FROM ({SQL_HOURLY}))"""


def ev_all(spark, d):
    """All events as one series; of those at one time the last counts."""
    return latest(ev_user(spark, d).withColumn("series_id", F.lit("all")))


SQL_ALL = sql_latest(f"SELECT 'all' AS series_id, t, x, ver, seq FROM ({SQL_EV})")


def ord_cust(spark, d):
    return latest(_points(table(spark, d, "orders"), F.concat(F.lit("c"), "o_custkey"), days("o_orderdate"),
        cents("o_totalprice"), F.col("o_orderkey")))


SQL_ORD = sql_latest("SELECT 'c' || o_custkey AS series_id, CAST(date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS t, CAST(round(o_totalprice * 100) AS BIGINT) AS x, o_orderkey AS ver, o_orderkey AS seq FROM orders")


def _line(spark, d, key, x):
    return latest(_points(table(spark, d, "lineitem"), F.concat(F.lit(key[2]), key), days("l_shipdate"), x, F.col("l_orderkey"),
                          F.col("l_linenumber").cast("long") * 1_000_000_000 + F.col("l_partkey")))


def _sql_line(key, x):
    return sql_latest(f"SELECT '{key[2]}' || {key} AS series_id, CAST(date_diff('day', DATE '1970-01-01', CAST(l_shipdate AS DATE)) AS BIGINT) AS t, {x} AS x, l_orderkey AS ver, CAST(l_linenumber AS BIGINT) * 1000000000 + l_partkey AS seq FROM lineitem")


def li_supp(spark, d):
    return _line(spark, d, "l_suppkey", cents("l_extendedprice"))


def li_part(spark, d):
    return _line(spark, d, "l_partkey", F.col("l_quantity"))


def emb_pos(spark, d):
    p = table(spark, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("at", "v"))
    return _points(p, F.concat(F.lit("v"), "vec_id"), F.col("at") + 1, F.round(F.col("v").cast("double") * 1e6).try_cast("long"), F.col("vec_id"))


SQL_EMB = "SELECT 'v' || vec_id AS series_id, CAST(i AS BIGINT) AS t, CAST(round(CAST(embedding[i] AS DOUBLE) * 1e6) AS BIGINT) AS x, vec_id AS ver, vec_id AS seq FROM (SELECT *, unnest(range(1, len(embedding) + 1)) AS i FROM embeddings)"


def part_price(spark, d):
    return _points(table(spark, d, "part"), F.concat(F.lit("r"), F.expr("p_partkey div 1000").cast("string")),
        F.expr("p_partkey % 1000"), cents("p_retailprice"), F.col("p_partkey"))


SQL_PART = "SELECT 'r' || (p_partkey // 1000) AS series_id, p_partkey % 1000 AS t, CAST(round(p_retailprice * 100) AS BIGINT) AS x, p_partkey AS ver, p_partkey AS seq FROM part"


def conv_len(spark, d):
    return latest(_points(table(spark, d, "conversations"), F.concat(F.lit("k"), "conv_id"), F.col("turn"),
        F.length(F.coalesce("text", F.lit(""))), F.col("turn")))


SQL_CONV = sql_latest("SELECT 'k' || conv_id AS series_id, turn AS t, CAST(length(coalesce(text, '')) AS BIGINT) AS x, turn AS ver, turn AS seq FROM conversations")


def doc_len(spark, d):
    w = Window.partitionBy("source").orderBy("doc_id")
    p = table(spark, d, "documents").select("source", "doc_id", "n_chars").withColumn("at", F.row_number().over(w))
    return _points(p, F.concat(F.lit("d"), "source"), F.col("at"), F.col("n_chars"), F.col("doc_id"))


SQL_DOC = "SELECT 'd' || source AS series_id, row_number() OVER (PARTITION BY source ORDER BY doc_id) AS t, n_chars AS x, doc_id AS ver, doc_id AS seq FROM documents"


def acct(spark, d):
    return _points(table(spark, d, "customer"), F.concat(F.lit("n"), "c_nationkey"), F.col("c_custkey"), cents("c_acctbal"), F.col("c_custkey"))


SQL_ACCT = "SELECT 'n' || c_nationkey AS series_id, c_custkey AS t, CAST(round(c_acctbal * 100) AS BIGINT) AS x, c_custkey AS ver, c_custkey AS seq FROM customer"

SETS = {s.name: s for s in (
    Series("ev_user", ev_user, SQL_EV, EV),
    Series("ev_user_type", ev_user_type, SQL_EV_TYPE, EV, placed=True),
    Series("ev_mileage", ev_mileage, SQL_MILEAGE, Limits(None, None, 0, 5_000, HOUR)),
    Series("ev_hourly", ev_hourly, SQL_HOURLY, Limits(0, 20_000, -500, 500)),
    Series("ev_filled", ev_filled, SQL_FILLED, Limits(0, 20_000, -500, 500), True),
    Series("ev_all", ev_all, SQL_ALL, Limits(0, 20_000, -1_000, 1_000, 1_000_000)),
    Series("ord_cust", ord_cust, SQL_ORD, Limits(0, 45_000_000, -100_000, 100_000), placed=True),
    Series("li_supp", li_supp, _sql_line("l_suppkey", "CAST(round(l_extendedprice * 100) AS BIGINT)"),
        Limits(100_000, 9_500_000, -100_000, 100_000), placed=True),
    Series("li_part", li_part, _sql_line("l_partkey", "CAST(l_quantity AS BIGINT)"), Limits(1, 45, -2, 2), placed=True),
    Series("emb_pos", emb_pos, SQL_EMB, Limits(-300_000, 300_000, -150_000, 150_000), True),
    Series("part_price", part_price, SQL_PART, Limits(89_000, 105_000, -12, 12), True),
    Series("conv_len", conv_len, SQL_CONV, Limits(0, 400, -60, 60), True, True),
    Series("doc_len", doc_len, SQL_DOC, Limits(0, 6_000, -1_500, 1_500), True),
    Series("acct", acct, SQL_ACCT, Limits(-50_000, 950_000, -5_000, 5_000)),
)}


def arriving(points: DataFrame, stale: int = 17, late: int = 13) -> DataFrame:
    """Points as they arrive: series_id, t, x, seq; every stale-th first as a placeholder that is overwritten, every late-th late."""
    w = Window.partitionBy("series_id").orderBy("t", "ver")
    r, one = F.col("r"), F.col("x")
    at = F.when(r % stale == 0, F.array(F.struct((2 * r).alias("key"), F.lit(0).cast("long").alias("x")), F.struct((2 * r + 21).alias("key"), one)))
    at = at.when(r % late == 0, F.array(F.struct((2 * r + 15).alias("key"), one))).otherwise(F.array(F.struct((2 * r).alias("key"), one)))
    p = points.withColumn("r", F.row_number().over(w)).select("series_id", "t", "r", F.explode(at).alias("a")).select("series_id",
        "t", "r", "a.key", "a.x")
    return p.withColumn("seq", F.row_number().over(Window.partitionBy("series_id").orderBy("key",
        "r")).cast("long")).select("series_id", "t", "x", "seq")


def versioned(spark: SparkSession, d: str) -> DataFrame:
    return arriving(ev_user(spark, d))


def sql_arriving(points: str, stale: int = 17, late: int = 13) -> str:
    return f"""SELECT series_id, t, x, row_number() OVER (PARTITION BY series_id ORDER BY key, r) AS seq FROM (
  SELECT series_id, t, r, unnest(CASE WHEN r % {stale} = 0 THEN [2 * r, 2 * r + 21] WHEN r % {late} = 0 THEN [2 * r + 15] ELSE [2 * r] END) AS key,
    unnest(CASE WHEN r % {stale} = 0 THEN [0, x] ELSE [x] END) AS x
  FROM (SELECT *, row_number() OVER (PARTITION BY series_id ORDER BY t, ver) AS r FROM ({points})))"""


SQL_VERSIONED = sql_arriving(SQL_EV)


def nested(points: DataFrame, block: int = 48) -> DataFrame:
    """Pages of a block of points each: a long one, one nested in it that overwrites its middle, one that overlaps its end, and one that is
    wholly overwritten; every third block reaches into the next one by a stale point, which chains them. Survivors are the points."""
    w = Window.partitionBy("series_id").orderBy("t", "ver")
    k, m = F.expr(f"(r - 1) div {block}"), F.expr(f"(r - 1) % {block}")

    def page(place: int, version: Column, x: Column) -> Column:
        return F.struct((4 * k + place).cast("long").alias("page_id"), version.cast("long").alias("version"), x.cast("long").alias("x"))

    stale = F.col("x") + 777
    rows = F.array(
        F.when(m < 32, page(1, 4 * k + 1, F.when((m >= 8) & (m < 16) | (m >= 28), stale).otherwise(F.col("x")))),
        F.when((m >= 8) & (m < 16), page(2, 4 * k + 2, F.col("x"))),
        F.when(m >= 28, page(3, 4 * k + 3, F.col("x"))),
        F.when((m >= 36) & (m < 40), page(4, 4 * k, stale)),
        F.when((m == 0) & (k % 3 == 1), F.struct((4 * k - 1).cast("long").alias("page_id"),
            (4 * k - 1).cast("long").alias("version"), stale.cast("long").alias("x"))))
    p = points.withColumn("r", F.row_number().over(w)).select("series_id", "t", "r", F.explode(F.array_compact(rows)).alias("a"))
    return p.select("series_id", "t", F.col("a.x").alias("x"), F.col("r").cast("long").alias("seq"), "a.page_id", "a.version")
