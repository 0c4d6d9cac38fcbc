"""Five stages from documents to packed sequences; each works on all that its predecessor kept.

1. quality classifier: documents scored under the threshold go.
2. line dedup: lines found in ten documents or more go from all of them.
3. MinHash near-dedup: one document of each group of near copies (0.8 or more of all word shingles shared) stays, the one of the smallest doc_id.
4. substring dedup: sentences of repeated spans go but for their first place.
5. best-fit packing: documents as pieces in sequences of 2048 tokens.

The first four return the columns of documents; where texts change, n_chars is counted anew. A document whose text
is empty after lines or spans went stays as an empty document, so that no stage drops a row without deciding to.
SQL can't express stages 1, 3, 4 and 5; the tests compare run() with a brute-force version.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from conform.llm import common, line_dedup, near_dedup, packing, quality, substring_dedup

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def _documents(df: DataFrame) -> DataFrame:
    return df.withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Learns from the labels of all documents that have one; keeps what scores at or over the threshold."""
    model = quality.fit(docs, common.read(spark, sf_dir, "labels"))
    return quality.scores(docs, model).where(F.col("score") >= quality.THRESHOLD).select(*docs.columns)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return _documents(line_dedup.drop_common_lines(docs))


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    gone = near_dedup.near_duplicates(docs, part=80, whole=100).where("NOT kept").select("doc_id")
    return docs.join(common.staged(gone, "near-copies"), "doc_id", "left_anti").select(*docs.columns)


def substring_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return _documents(substring_dedup.dedup_substrings(docs))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.packed_documents(docs, packing.vocabulary())


STAGES = [
    ("quality classifier", quality_stage),
    ("line dedup", line_stage),
    ("MinHash near-dedup", near_stage),
    ("substring dedup", substring_stage),
    ("best-fit packing", packing_stage),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.read(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = common.staged(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
