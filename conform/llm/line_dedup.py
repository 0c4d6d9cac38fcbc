"""Line dedup with DataFrame functions only: range-partitioned line hashes, per-document keep bitmaps.

A line's key is the line without white space at its ends and with A-Z lower-cased, hashed to 64 bits.
Partial aggregation per (key, salt) keeps a key that stands in a third of all rows from one task; the
partials are range-partitioned by key, sorted by key, document and position, and streamed, which gives
each key's number of documents and first occurrence. Only marks travel from there, as sparse bitmaps:
(word, bits) for the 64-line words that lose a line; no entry means that all its lines stay.

Rows: null and empty texts are one empty line; empty keys are never dropped by count; each input row is a
document of its own, and rows with equal doc_id and equal text get equal results; extra columns pass
through, whatever their names, but for n_lines and n_dropped, which are replaced. Empty input, empty output.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import LOWER, SPACES, UPPER, read, staged, unused

SALTS = 32
BROADCAST_KEYS = 200_000  # 8 bytes each; beyond it the marks are found by a shuffled join


def lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def line_key(line: Column) -> Column:
    return F.translate(F.btrim(line, F.lit(SPACES)), UPPER, LOWER)


def hashed_lines(docs: DataFrame, text: str) -> DataFrame:
    """doc_id, line_th (hash of the text) and its line hashes in order; 0 stands for an empty key."""
    def one(line: Column) -> Column:
        k = line_key(line)
        return F.when(F.length(k) == 0, F.lit(0).cast("long")).otherwise(F.xxhash64(k))

    return docs.select("doc_id", F.xxhash64(text).alias("line_th"), F.transform(lines_of(F.col(text)), one).alias("keys"))


def repeated_keys(hashed: DataFrame, min_docs: int) -> DataFrame:
    """key, n_docs, first_doc, first_pos (its rank among that document's distinct keys) of keys in at least min_docs documents."""
    each = hashed.select("doc_id", F.posexplode(F.array_distinct("keys")).alias("pos", "key")).where("key <> 0")
    part = each.groupBy("key", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).alias("salt")).agg(
        F.count(F.lit(1)).alias("n"), F.min(F.struct("doc_id", "pos")).alias("first"))
    w = Window.partitionBy("key").orderBy("first.doc_id", "first.pos")
    streamed = part.repartitionByRange("key").withColumn("turn", F.row_number().over(w)).withColumn(
        "n_docs", F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    return streamed.where((F.col("turn") == 1) & (F.col("n_docs") >= min_docs)).select(
        "key", "n_docs", F.col("first.doc_id").alias("first_doc"), F.col("first.pos").alias("first_pos"))


def drop_bitmaps(hashed: DataFrame, keys: DataFrame) -> DataFrame:
    """doc_id, line_th, line_bits: sparse bitmap of the lines whose key is among keys."""
    if keys.count() <= BROADCAST_KEYS:
        keys = F.broadcast(keys)
    marks = hashed.select("doc_id", "line_th", F.posexplode("keys").alias("pos", "key")).join(keys.select("key"), "key")
    words = marks.groupBy("doc_id", "line_th", F.expr("pos div 64").cast("int").alias("word")).agg(
        F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("pos") % 64)).alias("bits"))
    return words.groupBy("doc_id", "line_th").agg(F.map_from_entries(F.collect_list(F.struct("word", "bits"))).alias("line_bits"))


def drop_common_lines(docs: DataFrame, min_docs: int = 10, text: str = "text") -> DataFrame:
    """docs with every line gone whose key is found in at least min_docs documents, plus n_lines and n_dropped."""
    docs = docs.drop("n_lines", "n_dropped")
    th, bits, b_doc, b_th = unused(docs, "line_th", "line_bits", "b_doc", "b_th")
    hashed = staged(hashed_lines(docs, text), "lines")
    keys = staged(repeated_keys(hashed, min_docs), "line-keys")
    b = drop_bitmaps(hashed, keys).withColumnsRenamed({"doc_id": b_doc, "line_th": b_th, "line_bits": bits}).hint("shuffle_hash")
    own = docs.withColumn(th, F.xxhash64(text))
    joined = own.join(b, F.col("doc_id").eqNullSafe(F.col(b_doc)) & (F.col(th) == F.col(b_th)), "left").drop(b_doc, b_th)
    lines = lines_of(F.col(text))

    def stays(_: Column, i: Column) -> Column:
        word = F.coalesce(F.try_element_at(F.col(bits), F.floor(i / 64).cast("int")), F.lit(0).cast("long"))
        return F.call_function("shiftright", word, (i % 64).cast("int")).bitwiseAND(F.lit(1).cast("long")) == 0

    kept = F.filter(lines, stays)
    has = F.col(bits).isNotNull()
    n_dropped = F.when(has, F.aggregate(F.map_values(bits), F.lit(0).cast("long"), lambda n, x: n + F.bit_count(x))).otherwise(F.lit(0).cast("long"))
    return joined.withColumns({
        "n_lines": F.size(lines).cast("long"),
        "n_dropped": n_dropped,
        text: F.when(has, F.array_join(kept, "\n")).otherwise(F.coalesce(F.col(text), F.lit(""))),
    }).drop(th, bits)


def op6_line_dedup(spark, sf_dir: str) -> DataFrame:
    out = drop_common_lines(read(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2(F.encode("text", "UTF-8"), 256).alias("kept_sha256"))


_KEY = f"translate(trim(line, chr(32)||chr(9)||chr(10)||chr(11)||chr(12)||chr(13)), '{UPPER}', '{LOWER}')"
ORACLE = {
    "op6_line_dedup": f"""
WITH d AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT doc_id, unnest(ls) AS line, unnest(range(len(ls))) AS pos FROM d),
k AS (SELECT doc_id, pos, line, {_KEY} AS key FROM l),
hot AS (SELECT key FROM k WHERE key <> '' GROUP BY key HAVING count(DISTINCT doc_id) >= 10),
m AS (SELECT k.*, hot.key IS NOT NULL AS gone FROM k LEFT JOIN hot ON k.key = hot.key)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM m GROUP BY doc_id"""
}
QUERIES = {"op6_line_dedup": op6_line_dedup}
