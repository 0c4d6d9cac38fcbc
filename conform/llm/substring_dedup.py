"""Substring dedup over sliding sentence spans.

A sentence ends at a word that ends in . ! or ?, at a line end, or after MOST_WORDS words. From every sentence
starts a span: the fewest consecutive sentences, two at least, that hold SPAN_WORDS words. Spans are compared by
a 64-bit hash of their words (A-Z lower-cased). All but the first occurrence of a span (by doc_id, then text
hash, then place) cover their sentences, in other documents and in the same one; covered sentences go, with the
white space after them.

Where a stretch without a sentence end is longer than MOST_WORDS, its cuts depend on what stands before, so a passage is
found by them only at places that agree modulo MOST_WORDS (its phase). In such a stretch spans are therefore laid a second
time, between anchors: words whose hash is the least of some ANCHOR_WORDS neighbours. They go from an anchor to the first
one ANCHOR_SPAN words on; a passage of 51 words or more inside a stretch holds one at least, wherever it stands. Of each
phase, the first occurrence loses its words unless it is the first of all; further ones of its phase are found by sentences.
A span of one word over and over needs no anchors: its cuts give equal sentences anywhere. n_removed counts the sentences
that lost words.

Two scans: the first counts span hashes only, with partial aggregation; a fixed-size bit filter of the hashes found
twice or more then keeps most spans of the second scan from the shuffle, and an exact join on the hash follows.
The filter only ever lets too much through. A hash found in a third of all rows is aggregated before its shuffle.
For its later occurrences, hashes of a large share of all spans, which are few by that, are broadcast; only the others are joined by a shuffle.

Rows: null texts count as empty; rows with equal doc_id and equal text count as one document and get the same
result; a document without a repeated span returns its text unchanged. Extra columns pass through, whatever their
names, but for n_sentences and n_removed, which are replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batches, column, join_once, mapped, mix, plus, prefix, read, span, staged, unused, word_spans

SPAN_WORDS = 20
MOST_WORDS = 16
ANCHOR_WORDS, ANCHOR_SPAN = 5, 38  # a passage of 38 + 13 words holds a span between anchors that depend on it alone
FILTER_BITS = 1 << 27  # 16 MB at most

_Q = np.uint64(0xD6E8FEB86659FD93)
_QINV = np.uint64(pow(0xD6E8FEB86659FD93, -1, 1 << 64))


def _runs(b: np.ndarray, s: np.ndarray, e: np.ndarray, at: np.ndarray) -> np.ndarray:
    """First word of each stretch without a sentence end inside."""
    lines = np.concatenate([[0], np.cumsum(b == 10)])
    new = np.zeros(len(s), bool)
    new[1:] = np.isin(b[e[:-1] - 1], (33, 46, 63)) | (lines[s[1:]] > lines[e[:-1]])
    new[at[:-1][at[:-1] < at[1:]]] = True
    return np.flatnonzero(new)


def sentences(b: np.ndarray, o: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """First word of each sentence; where each row's sentences begin; word starts; where each row's words begin."""
    s, e, at = word_spans(b, o)
    if not len(s):
        return np.zeros(0, np.int64), np.zeros(len(o), np.int64), s, at
    first = _runs(b, s, e, at)
    within = np.arange(len(s)) - np.repeat(first, np.diff(np.append(first, len(s))))
    first = np.flatnonzero(within % MOST_WORDS == 0)
    return first, np.searchsorted(first, at), s, at


def anchors(h: np.ndarray, run: np.ndarray) -> np.ndarray:
    """Words of least mixed hash among ANCHOR_WORDS neighbours of one run, whatever stands before or after these."""
    i = np.arange(max(0, len(h) - ANCHOR_WORDS + 1))
    i = i[run[i] == run[i + ANCHOR_WORDS - 1]]
    if not len(i):
        return i
    return np.unique(np.lib.stride_tricks.sliding_window_view(mix(h), ANCHOR_WORDS)[i].argmin(axis=1) + i)


def spans(b: np.ndarray, o: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Row, first word within the row, number of words, hash and phase (-1: a span of sentences) of every span."""
    first, at, s, begins = sentences(b, o)
    if not len(first):
        z = np.zeros(0, np.int64)
        return z, z, z, np.zeros(0, np.uint64), z
    _, e, _ = word_spans(b, o)
    h = span(prefix(b), s, e)
    row = np.repeat(np.arange(len(o) - 1), np.diff(at))
    edges = np.append(first, len(h))
    stop = np.maximum(np.searchsorted(edges, first + SPAN_WORDS), np.arange(len(first)) + 2)
    own = stop <= at[row + 1]
    i, j = edges[:-1][own], edges[stop[own]]
    runs = _runs(b, s, e, begins)
    run = np.repeat(np.arange(len(runs)), np.diff(np.append(runs, len(h))))
    a, rows = anchors(h, run), np.repeat(np.arange(len(o) - 1), np.diff(begins))
    stop = np.searchsorted(a, a + ANCHOR_SPAN)
    p, q = a[stop < len(a)], a[stop[stop < len(a)]]
    other = np.concatenate([[0], np.cumsum(h[1:] != h[:-1])])
    own = (run[p] == run[q]) & (other[q - 1] > other[p])
    p, q = p[own], q[own]
    phase = np.concatenate([np.full(len(i), -1), (p - runs[run[p]]) % MOST_WORDS])
    power = np.full(len(h) + 1, _Q, np.uint64)
    power[0] = 1
    back = np.full(len(h) + 1, _QINV, np.uint64)
    back[0] = 1
    power, back = np.multiply.accumulate(power), np.multiply.accumulate(back)
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(h * power[:-1])])
    kind = np.repeat(np.array([0, 1 << 40], np.uint64), (len(i), len(p)))
    i, j = np.concatenate([i, p]), np.concatenate([j, q])
    return rows[i], i - begins[rows[i]], j - i, mix((total[j] - total[i]) * back[i] + (j - i).astype(np.uint64) + kind), phase


def _counted(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for _, b, o in batches(it):
        h, n = np.unique(spans(b, o)[3], return_counts=True)
        yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n)], ["h", "n"])


def repeated_hashes(docs: DataFrame) -> DataFrame:
    """h of the spans found twice or more."""
    each = mapped(docs.select("text"), _counted, "h long, n long")
    return each.groupBy("h").agg(F.sum("n").alias("n")).where("n > 1").select("h")


def bit_filter(h: DataFrame, bits: int = FILTER_BITS) -> np.ndarray:
    """Words of a bit set over the low bits of h; its size doesn't depend on the data."""
    low = F.col("h").bitwiseAND(F.lit(bits - 1))
    got = h.groupBy(F.expr(f"(h & {bits - 1}) div 64").cast("int").alias("word")).agg(
        F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), (low % 64).cast("int"))).alias("set")).toArrow()
    out = np.zeros(bits // 64, np.int64)
    out[got["word"].to_numpy()] = got["set"].to_numpy()
    return out.view(np.uint64)


def passes(words: np.ndarray, h: np.ndarray, bits: int = FILTER_BITS) -> np.ndarray:
    low = h & np.uint64(bits - 1)
    return (words[(low >> np.uint64(6)).astype(np.int64)] >> (low & np.uint64(63))) & np.uint64(1) == 1


def covered(docs: DataFrame) -> DataFrame:
    """doc_id, span_th and spans (first word, number) of all non-first repeated spans."""
    keyed = docs.select("doc_id", F.xxhash64("text").alias("span_th"), "text")
    again = staged(repeated_hashes(docs), "span-hashes")
    sent = docs.sparkSession.sparkContext.broadcast(bit_filter(again))

    def found(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = sent.value
        for batch, b, o in batches(it):
            row, at, n, h, phase = spans(b, o)
            keep = passes(words, h)
            row = pa.array(row[keep])
            yield pa.RecordBatch.from_arrays(
                [column(batch, "doc_id").take(row), column(batch, "span_th").take(row), pa.array(at[keep].astype(np.int32)),
                 pa.array(n[keep].astype(np.int32)), pa.array(h[keep].view(np.int64)), pa.array(phase[keep].astype(np.int8))], ["doc_id", "span_th", "at", "n", "h", "phase"])

    types = dict(docs.dtypes)["doc_id"]
    some = staged(mapped(keyed, found, f"doc_id {types}, span_th long, at int, n int, h long, phase byte"), "spans")
    anchored, some = some.where("phase >= 0"), some.where("phase < 0")
    first = staged(some.groupBy("h").agg(F.min(F.struct("doc_id", "span_th", "at")).alias("first"), F.count(F.lit(1)).alias("all")).where("all > 1"), "first-spans")
    later = join_once(some, first, ["h"], "all").where(~F.struct("doc_id", "span_th", "at").eqNullSafe(F.col("first")))
    of_phase = anchored.groupBy("h", "phase").agg(F.min(F.struct("doc_id", "span_th", "at", "n")).alias("own"))
    first = of_phase.groupBy("h").agg(F.min("own").alias("first"), F.count(F.lit(1)).alias("all")).where("all > 1").select("h", "first")
    more = of_phase.join(first, "h").where(~F.col("own").eqNullSafe(F.col("first"))).select("own.*")
    return later.select("doc_id", "span_th", "at", "n").unionByName(more).groupBy("doc_id", "span_th").agg(F.collect_set(F.struct("at", "n")).alias("spans"))


def _cut(it: Iterator[pa.RecordBatch], hash_: str, spans_: str) -> Iterator[pa.RecordBatch]:
    for batch, b, o in batches(it):
        first, at, s, begins = sentences(b, o)
        marks = column(batch, spans_)
        texts, removed = column(batch, "text").to_pylist(), np.zeros(batch.num_rows, np.int64)
        for i in np.flatnonzero(marks.is_valid().to_numpy(zero_copy_only=False)):
            gone = np.zeros(begins[i + 1] - begins[i] + 1, np.int64)
            for m in marks[int(i)].as_py():
                gone[m["at"]] += 1
                gone[m["at"] + m["n"]] -= 1
            gone = np.cumsum(gone)[:-1] > 0
            edge = np.append(s[begins[i] : begins[i + 1]], o[i + 1])
            raw, keep = b[o[i] : o[i + 1]], np.ones(o[i + 1] - o[i], bool)
            turns = np.flatnonzero(np.diff(np.concatenate([[0], gone.astype(np.int8), [0]])))
            for p, q in turns.reshape(-1, 2).tolist():
                keep[edge[p] - o[i] : edge[q] - o[i]] = False
            texts[i] = raw[keep].tobytes().decode("utf-8")
            removed[i] = np.logical_or.reduceat(gone, first[at[i] : at[i + 1]] - begins[i]).sum()
        names = [c for c in batch.schema.names if c not in (hash_, spans_)]
        arrays = [pa.array(texts, pa.string()) if c == "text" else column(batch, c) for c in names]
        yield pa.RecordBatch.from_arrays([*arrays, pa.array(np.diff(at)), pa.array(removed)], [*names, "n_sentences", "n_removed"])


def dedup_substrings(docs: DataFrame) -> DataFrame:
    """docs with the sentences of repeated spans gone but for their first place, plus n_sentences and n_removed."""
    docs = docs.drop("n_sentences", "n_removed")
    hash_, spans_, m_doc, m_th = unused(docs, "span_th", "spans", "m_doc", "m_th")
    marks = covered(docs).withColumnsRenamed({"doc_id": m_doc, "span_th": m_th, "spans": spans_})
    keyed = docs.withColumn(hash_, F.xxhash64("text"))
    both = keyed.join(marks.hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col(m_doc)) & (F.col(hash_) == F.col(m_th)), "left").drop(m_doc, m_th)
    return mapped(both, lambda it: _cut(it, hash_, spans_), plus(docs, n_sentences="long", n_removed="long"))


def op3_substring_dedup(spark, sf_dir: str) -> DataFrame:
    return dedup_substrings(read(spark, sf_dir, "documents").select("doc_id", "text"))


QUERIES = {"op3_substring_dedup": op3_substring_dedup}
