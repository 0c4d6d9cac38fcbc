"""Media columns: payloads kept as content-defined chunks, deduplicated by digest and put together again.

A payload is wrapped in a medium (an 8-bit mono WAV: a header that its length determines, then the payload as unsigned
samples). Samples are cut where a rolling gear hash of the last 32 bytes has its top MASK_BITS bits zero (no chunk under
LEAST bytes but the last, none over MOST), so equal passages of different media meet in equal chunks. Chunks are named by
the first NAME bytes of their SHA-256, a medium by the digest of its ordered chunk list.

A first scan counts the digests. In the second, a chunk found once in all media is stored in place, compressed with its
like in the record of its medium; a chunk found more often goes to the shared store, once per digest, and only its name
stands in the lists that hold it. Media that refer to shared chunks are put together once per distinct list, in a Spark
join of lists and store on the digest; digests and lists of a large share of all rows are broadcast there, as they are few.
A fixed-size bit filter tells which digests are repeated; it may send a single chunk to the store but never keeps a repeated
one in place. Every chunk and every list is verified against its digest when read back; a mismatch raises.

Compression uses a dictionary from a bounded sample (DICTIONARY_ROWS texts of DICTIONARY_CHARS characters at most, chosen by
the hash of the text); it bears on size alone, never on content.

Rows: a null text counts as empty; equal texts get equal values; repeated rows stay; extra columns don't matter.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batches, column, join_once, mapped, read, staged, tasks
from .substring_dedup import bit_filter, passes

UNIT = 64
RATE = 8000
HEAD = 44
LEAST, MOST, MASK_BITS = 256, 4096, 10
NAME = 16  # bytes of SHA-256 that name a chunk or a list
LEVEL = 6
SEEN = 1_000_000  # shared digests that a task remembers to have stored
DICTIONARY_ROWS, DICTIONARY_CHARS, DICTIONARY_BYTES = 500, 20_000, 65536
_GEAR = np.random.default_rng(99).integers(0, 1 << 32, 256, dtype=np.uint32)


def padded(raw: bytes) -> bytes:
    return raw + bytes(max(UNIT, -(-len(raw) // UNIT) * UNIT) - len(raw))


def to_media(payload: bytes) -> bytes:
    """An 8-bit mono WAV file whose samples are the payload."""
    n = len(payload) + len(payload) % 2
    head = struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", HEAD - 8 + n, b"WAVE", b"fmt ", 16, 1, 1, RATE, RATE, 1, 8, b"data", len(payload))
    return head + payload + bytes(n - len(payload))


def from_media(media: bytes) -> bytes:
    riff, _, wave, _, _, kind, channels, _, _, _, bits, data, n = struct.unpack_from("<4sI4s4sIHHIIHH4sI", media)
    if (riff, wave, data, kind, channels, bits) != (b"RIFF", b"WAVE", b"data", 1, 1, 8) or len(media) < HEAD + n:
        raise ValueError("not a medium of this kind")
    return media[HEAD : HEAD + n]


def _name(raw: bytes) -> bytes:
    return hashlib.sha256(raw).digest()[:NAME]


def gear(b: np.ndarray) -> np.ndarray:
    """The rolling hash at each byte: sum of the gear values of the last 32 bytes, shifted by their age."""
    h = _GEAR[b]
    k = 1
    while k < 32:
        h[k:] = h[k:] + (h[:-k] << np.uint32(k))
        k *= 2
    return h


def cut(samples: list[bytes]) -> list[list[bytes]]:
    """The chunks of each payload; what stands before a payload can't bear on its cuts, as LEAST is over the hash's 32 bytes."""
    marks = np.flatnonzero(gear(np.frombuffer(b"".join(samples), np.uint8)) >> np.uint32(32 - MASK_BITS) == 0) + 1
    edges = np.cumsum([0, *map(len, samples)])
    at = np.searchsorted(marks, edges)
    out = []
    for raw, lo, i, j in zip(samples, edges[:-1].tolist(), at[:-1].tolist(), at[1:].tolist(), strict=True):
        own, start = [], 0
        for m in (*(marks[i:j] - lo).tolist(), len(raw)):
            while m - start > MOST:
                own.append(raw[start : start + MOST])
                start += MOST
            if m - start >= LEAST or m == len(raw) > start:
                own.append(raw[start:m])
                start = m
        out.append(own)
    return out


def dictionary(docs: DataFrame) -> bytes:
    """A compression dictionary from a bounded sample; empty where the texts are too few."""
    keyed = docs.where("text <> ''").select(F.xxhash64("text").alias("h"), F.substring("text", 1, DICTIONARY_CHARS).alias("text"))
    picked = [r["h"] for r in keyed.groupBy("h").agg(F.lit(1)).orderBy("h").limit(DICTIONARY_ROWS).select("h").toArrow().to_pylist()]
    rows = keyed.where(F.col("h").isin(picked)).groupBy("h").agg(F.min("text").alias("text")).toArrow().sort_by("h")["text"].to_pylist() if picked else []
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, [t.encode() for t in rows]).as_bytes()
    except (zstandard.ZstdError, ValueError):
        return b""


class Coder:
    """Compression with the dictionary, made ready once."""

    def __init__(self, words: bytes):
        d = zstandard.ZstdCompressionDict(words) if words else None
        if d:
            d.precompute_compress(level=LEVEL)
        self.press, self.open = zstandard.ZstdCompressor(level=LEVEL, dict_data=d), zstandard.ZstdDecompressor(dict_data=d)


def _payloads(b: np.ndarray, o: np.ndarray) -> list[bytes]:
    return [padded(b[i:j].tobytes()) for i, j in zip(o[:-1].tolist(), o[1:].tolist(), strict=True)]


def _low(names: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(n[:8] for n in names), np.uint64)


def digest_counts(docs: DataFrame) -> DataFrame:
    """h (the first 8 bytes of a digest) of chunks found twice or more."""

    def counted(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, b, o in batches(it):
            h, n = np.unique(_low([_name(c) for own in cut(_payloads(b, o)) for c in own]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n)], ["h", "n"])

    return mapped(docs.select("text"), counted, "h long, n long").groupBy("h").agg(F.sum("n").alias("n")).where("n > 1").select("h")


_CHUNK = pa.struct([("digest", pa.binary()), ("size", pa.int32()), ("shared", pa.bool_())])
STORED = "doc_id long, n_bytes long, name binary, chunks array<struct<digest: binary, size: int, shared: boolean>>, packed binary, used boolean"


def stored(docs: DataFrame, words: bytes) -> DataFrame:
    """The records of media (name: of the list, chunks, packed: chunks in place; used: refers to shared ones) and, with no chunks, shared chunks by name."""
    sent = docs.sparkSession.sparkContext.broadcast(bit_filter(staged(digest_counts(docs), "chunk-counts")))
    schema = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("name", pa.binary()), ("chunks", pa.list_(_CHUNK)), ("packed", pa.binary()), ("used", pa.bool_())])

    def put(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        press, often, seen = Coder(words).press, sent.value, set()
        for batch, b, o in batches(it):
            rows = []
            lists = cut(_payloads(b, o))
            names = [_name(c) for own in lists for c in own]
            shared = iter(passes(often, _low(names)).tolist())
            name = iter(names)
            for doc, n, own in zip(column(batch, "doc_id").to_pylist(), np.diff(o).tolist(), lists, strict=True):
                chunks = [{"digest": next(name), "size": len(c), "shared": next(shared)} for c in own]
                here = b"".join(c for c, x in zip(own, chunks, strict=True) if not x["shared"])
                rows.append({"doc_id": doc, "n_bytes": n, "name": _name(b"".join(x["digest"] for x in chunks)), "chunks": chunks,
                             "packed": press.compress(here) if here else b"", "used": any(x["shared"] for x in chunks)})
                for c, x in zip(own, chunks, strict=True):
                    if x["shared"] and x["digest"] not in seen:
                        if len(seen) >= SEEN:
                            seen.clear()
                        seen.add(x["digest"])
                        rows.append({"doc_id": None, "n_bytes": None, "name": x["digest"], "chunks": None, "packed": press.compress(c), "used": False})
            yield pa.RecordBatch.from_pylist(rows, schema)

    return mapped(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), put, STORED)


GOT = "payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
_GOT = pa.schema([(n, pa.string() if t == "string" else pa.int64()) for n, t in (c.split() for c in GOT.split(", "))])


def assembled(name: bytes, chunks: list[dict], here: bytes, shared: dict[bytes, bytes]) -> bytes:
    """The medium of a list, from the bytes in place and the shared chunks by digest; verified."""
    out, at = [], 0
    for x in chunks:
        if x["shared"]:
            out.append(shared[x["digest"]])
        else:
            out.append(here[at : at + x["size"]])
            at += x["size"]
        if _name(out[-1]) != x["digest"] or len(out[-1]) != x["size"]:
            raise ValueError("a chunk read back differs from what was stored")
    if _name(b"".join(x["digest"] for x in chunks)) != name or at != len(here):
        raise ValueError("a list read back differs from what was stored")
    return to_media(b"".join(out))


def read_back(records: DataFrame, words: bytes, each) -> DataFrame:
    """doc_id, n_bytes and what each(payload, media) gives of every medium in stored()'s table."""
    lists, store = records.where("chunks IS NOT NULL"), records.where("chunks IS NULL").groupBy(F.col("name").alias("digest")).agg(F.first("packed").alias("body"))

    def in_place(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        press = Coder(words).open
        for batch in it:
            got = []
            for r in batch.to_pylist():
                media = assembled(r["name"], r["chunks"], press.decompress(r["packed"]) if r["packed"] else b"", {})
                got.append({"doc_id": r["doc_id"], "n_bytes": r["n_bytes"], **each(from_media(media), media)})
            yield pa.RecordBatch.from_pylist(got, pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), *_GOT]))

    def together(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        press = Coder(words).open
        held, shared = None, {}

        def done() -> dict:
            media = assembled(held["name"], held["chunks"], press.decompress(held["packed"]) if held["packed"] else b"", shared)
            return {"name": held["name"], **each(from_media(media), media)}

        for batch in it:
            got = []
            for r in batch.to_pylist():
                if r["chunks"] is not None:
                    if held:
                        got.append(done())
                    held, shared = r, {}
                else:
                    shared[r["digest"]] = press.decompress(r["body"])
            yield pa.RecordBatch.from_pylist(got, pa.schema([("name", pa.binary()), *_GOT]))
        if held:
            yield pa.RecordBatch.from_pylist([done()], pa.schema([("name", pa.binary()), *_GOT]))

    alone = mapped(lists.where("NOT used").select("doc_id", "n_bytes", "name", "chunks", "packed"), in_place, f"doc_id long, n_bytes long, {GOT}")
    once = staged(lists.where("used").groupBy("name").agg(F.first(F.struct("chunks", "packed")).alias("m")).select("name", "m.*"), "media-lists")
    refs = staged(once.select("name", F.explode(F.array_distinct(F.transform(F.filter("chunks", lambda c: c["shared"]), lambda c: c["digest"]))).alias("digest")), "media-refs")
    parts = join_once(refs, store, ["digest"]).unionByName(once, allowMissingColumns=True).select("name", "chunks", "packed", "digest", "body")
    parts = parts.repartition(tasks(records.sparkSession), "name").sortWithinPartitions("name", F.col("chunks").isNull())
    got = staged(mapped(parts, together, f"name binary, {GOT}"), "media-features")
    used = join_once(lists.where("used").select("doc_id", "n_bytes", "name"), got, ["name"]).drop("name")
    return alone.unionByName(used)


def features(payload: bytes, media: bytes) -> dict:
    """Measures of the samples read back: mean, deviation, zero crossings around the middle, entropy of values."""
    x = np.frombuffer(payload, np.uint8)
    share = np.bincount(x, minlength=256) / len(x)
    share = share[share > 0]
    up = x >= 128
    feature = f"mean={x.mean():.4f};dev={x.std():.4f};cross={int((up[1:] != up[:-1]).sum())};entropy={abs(-(share * np.log2(share)).sum()):.4f}"
    return {"payload_bytes": len(payload), "payload_sha256": hashlib.sha256(payload).hexdigest(), "tail_crc32": zlib.crc32(payload[-UNIT:]),
            "media_bytes": len(media), "media_sha256": hashlib.sha256(media).hexdigest(), "feature": feature}


def media_features(docs: DataFrame) -> DataFrame:
    words = dictionary(docs)
    return read_back(staged(stored(docs, words), "media"), words, features)


def op9_media(spark, sf_dir: str) -> DataFrame:
    return media_features(read(spark, sf_dir, "documents").select("doc_id", "text"))


QUERIES = {"op9_media": op9_media}
