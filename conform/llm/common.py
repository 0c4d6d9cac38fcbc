"""Helpers shared by the operators of this folder: input, staging, word and shingle hashing.

Hashing works on the UTF-8 bytes of an Arrow batch with numpy, so no Python object is made per word.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import ship

CHUNK_BYTES = 1 << 20  # text bytes hashed at a time
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
SPACES = " \t\n\x0b\f\r"  # 0x20 and 0x09 to 0x0D

_own_dir: list[str] = []


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where none is set and all run on one machine."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not _own_dir:
        _own_dir.append(tempfile.mkdtemp(prefix="conform-"))
        atexit.register(shutil.rmtree, _own_dir[0], True)
    return f"file://{_own_dir[0]}"


def staged(df: DataFrame, name: str) -> DataFrame:
    """Write once to the shared folder and read back: cuts lineage and outlives lost executors."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def mapped(df: DataFrame, fn, schema) -> DataFrame:
    """mapInArrow with this package at hand in the workers."""
    ship.ensure(df.sparkSession)
    return df.mapInArrow(fn, schema)


def plus(df: DataFrame, **types: str) -> T.StructType:
    """The schema of df with more columns."""
    return T.StructType([*df.schema.fields, *(T.StructField(k, T._parse_datatype_string(v)) for k, v in types.items())])


def unused(df: DataFrame, *names: str) -> list[str]:
    """The names, with underscores before those that are columns of df already."""
    taken, out = {c.lower() for c in df.columns}, []
    for n in names:
        while n.lower() in taken:
            n = "_" + n
        taken.add(n.lower())
        out.append(n)
    return out


def join_once(many: DataFrame, once: DataFrame, keys: list[str], n: str | None = None, heavy: int = 4096) -> DataFrame:
    """many (a staged table) joined with once, which has one row a key. Keys of more than 1 / heavy of all rows, fewer than heavy
    by that, are broadcast; only the others are joined by a shuffle, so that none of them holds more than that share of it.
    n: the column of once that says how many rows of many have the key, if there is one."""
    least = many.count() // heavy
    if n:
        hot, cold = once.where(F.col(n) > least), once.where(F.col(n) <= least)
        often = F.broadcast(hot.select(*keys))
    else:
        often = F.broadcast(staged(many.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > least).select(*keys), "often"))
        hot, cold = once.join(often, keys, "left_semi"), once.join(often, keys, "left_anti")
    return many.join(F.broadcast(hot), keys).unionByName(many.join(often, keys, "left_anti").join(cold, keys))


def tasks(spark: SparkSession, least: int = 1) -> int:
    return max(least, int(spark.conf.get("spark.sql.shuffle.partitions")))


def crc_mod5(doc_id: str = "doc_id") -> Column:
    return F.pmod(F.crc32(F.col(doc_id).cast("string")), F.lit(5))


def crc_mod5_of(ids: list) -> np.ndarray:
    return np.array([zlib.crc32(str(i).encode()) % 5 if i is not None else -1 for i in ids], dtype=np.int64)


def column(batch: pa.RecordBatch, name: str) -> pa.Array:
    return batch.column(batch.schema.get_field_index(name))


def utf8(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets (one more than rows) of a string column; null counts as empty."""
    texts = pc.fill_null(texts, "").cast(pa.large_string())
    _, offsets, data = texts.buffers()
    o = np.frombuffer(offsets, np.int64)[texts.offset : texts.offset + len(texts) + 1] if len(texts) else np.zeros(1, np.int64)
    b = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return b[o[0] : o[-1]], o - o[0]


def chunks(offsets: np.ndarray, most: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of about that many bytes; a longer row stands alone."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + most, "right")) - 1)
        yield i, j
        i = j


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift and multiply)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_rng = np.random.default_rng(20240601)
_BYTE = _rng.integers(0, 1 << 64, 256, dtype=np.uint64)
_BYTE[ord("A") : ord("Z") + 1] = _BYTE[ord("a") : ord("z") + 1]  # A-Z hash as a-z
CASED = _rng.integers(0, 1 << 64, 256, dtype=np.uint64)
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_P = 0x9E3779B97F4A7C15 | 1
_PINV = pow(_P, -1, 1 << 64)
_powers: list[np.ndarray] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers[0]) < n:
        for k, p in enumerate((_P, _PINV)):
            x = np.full(n, p, np.uint64)
            x[0] = 1
            _powers[k] = np.multiply.accumulate(x)
    return _powers[0], _powers[1]


def prefix(b: np.ndarray, values: np.ndarray = _BYTE) -> np.ndarray:
    """Running polynomial sums of the values of the bytes (or codes), for span()."""
    pw, _ = _power(len(b) + 1)
    out = np.zeros(len(b) + 1, np.uint64)
    np.cumsum(values[b] * pw[: len(b)], out=out[1:])
    return out


def span(pre: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of byte spans, equal for equal bytes wherever they stand."""
    _, inv = _power(len(pre))
    return mix((pre[end] - pre[start]) * inv[start] + (end - start).astype(np.uint64))


def word_spans(b: np.ndarray, o: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end bytes of all words, and where each row's words begin (one more than rows)."""
    if not len(b):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(o), np.int64)
    solid = ~_SPACE[b]
    edge = np.zeros(len(b) + 1, bool)
    edge[o] = True
    start, end = solid.copy(), solid.copy()
    start[1:] &= ~solid[:-1] | edge[1:-1]
    end[:-1] &= ~solid[1:] | edge[1:-1]
    s, e = np.flatnonzero(start), np.flatnonzero(end) + 1
    return s, e, np.searchsorted(s, o)


def word_hashes(b: np.ndarray, o: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each word (A-Z lower-cased), and where each row's words begin. Long texts are hashed some words at a time."""
    s, e, at = word_spans(b, o)
    out, i = np.empty(len(s), np.uint64), 0
    while i < len(s):
        j = max(i + 1, int(np.searchsorted(e, s[i] + CHUNK_BYTES, "right")))
        out[i:j] = span(prefix(b[s[i] : e[j - 1]]), s[i:j] - s[i], e[i:j] - s[i])
        i = j
    return out, at


_SHINGLE = _rng.integers(0, 1 << 64, 64, dtype=np.uint64) | np.uint64(1)


def shingles(w: np.ndarray, at: np.ndarray, k: int) -> list[np.ndarray]:
    """Per row the sorted distinct hashes of its k-word shingles; shorter rows give their whole sequence as one."""
    rolled = np.zeros(max(0, len(w) - k + 1), np.uint64)
    for i in range(k):
        rolled += w[i : len(w) - k + 1 + i] * _SHINGLE[i]
    rolled = mix(rolled)
    out = []
    for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        if j - i >= k:
            out.append(np.unique(rolled[i : j - k + 1]))
        elif j > i:
            out.append(mix((w[i:j] * _SHINGLE[: j - i]).sum(dtype=np.uint64, keepdims=True) + np.uint64(j - i)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def batches(it: Iterator[pa.RecordBatch], text: str = "text") -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Slices of about CHUNK_BYTES of text with their bytes and offsets."""
    for batch in it:
        b, o = utf8(column(batch, text))
        for i, j in chunks(o):
            yield batch.slice(i, j - i), b[o[i] : o[j]], o[i : j + 1] - o[i]
