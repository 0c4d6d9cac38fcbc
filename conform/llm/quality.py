"""Quality classifier: a factorisation machine over hashed words, structure statistics and their buckets.

score(x) = sigmoid(w0 + sum w_i x_i + 1/2 sum_f [(sum v_if x_i)^2 - sum v_if^2 x_i^2]), which is linear in the
number of features. Inputs are taken from the whole text alone. The model is fitted on the driver on at most
SAMPLE labelled rows (the smallest by a hash of doc_id, so the choice doesn't depend on partitions); that bound
is the only one, and every row is scored.

Rows: a null text counts as empty and gets the score of an empty text; rows without a label, and labels other
than 0 and 1, aren't learned from; with no label or a single class left, every score is the share of ones
(0.5 without labels). Repeated labels of a doc_id weigh as often as they stand. Extra columns don't matter.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batches, column, crc_mod5, mapped, plus, read, word_hashes, word_spans

WORD_BUCKETS = 1 << 14
RANK = 8
SAMPLE = 8000
THRESHOLD = 0.3
BINS = 16

_CLASS = np.full(256, 4, np.uint8)  # 0 lower, 1 upper, 2 digit, 3 white space, 4 ASCII sign, 5 part of a longer code point
_CLASS[97:123], _CLASS[65:91], _CLASS[48:58], _CLASS[[9, 10, 11, 12, 13, 32]], _CLASS[128:] = 0, 1, 2, 3, 5
STATS = ("log_bytes", "log_words", "upper", "digit", "space", "sign", "wide", "word_length", "long_word", "distinct", "top_word",
         "lines", "distinct_lines", "line_words", "ends", "commas", "sign_words", "upper_words", "repeat_pairs", "entropy")


def _stats(b: np.ndarray, o: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Statistics of each row, and its distinct words: bucket, weight, where they begin."""
    n = len(o) - 1
    out = np.zeros((n, len(STATS)))
    s, e, at = word_spans(b, o)
    h, _ = word_hashes(b, o)
    kinds = _CLASS[b]
    size = (e - s).astype(np.int64)
    up = np.concatenate([[0], np.cumsum(kinds == 1)])
    low = np.concatenate([[0], np.cumsum((kinds == 0) | (kinds == 5))])
    sg = np.concatenate([[0], np.cumsum(kinds == 4)])
    ids, weights, begin = [], [], [0]
    for i in range(n):
        lo, hi, wl, wh = o[i], o[i + 1], at[i], at[i + 1]
        nb, nw = hi - lo, wh - wl
        if nw:
            share = np.bincount(kinds[lo:hi], minlength=6) / nb
            words, counts = np.unique(h[wl:wh], return_counts=True)
            line = np.flatnonzero(b[lo:hi] == 10)
            wlines = np.searchsorted(s[wl:wh] - lo, line)
            pairs = h[wl : wh - 1] * np.uint64(31) + h[wl + 1 : wh]
            edges = np.unique(np.concatenate([[0], wlines, [nw]]))
            heads = h[wl:wh][edges[:-1]]
            p = counts / nw
            raw = b[lo:hi]
            per_up, per_low, per_sg = up[e[wl:wh]] - up[s[wl:wh]], low[e[wl:wh]] - low[s[wl:wh]], sg[e[wl:wh]] - sg[s[wl:wh]]
            out[i] = (np.log1p(nb), np.log1p(nw), share[1], share[2], share[3], share[4], share[5], size[wl:wh].mean(), np.log1p(size[wl:wh].max()),
                      len(words) / nw, p.max(), np.log1p(len(line)), len(np.unique(heads)) / len(heads), np.log1p(nw / len(heads)),
                      np.isin(raw, (33, 46, 63)).sum() / nw, (raw == 44).sum() / nw, (per_sg >= 2).mean(), ((per_up >= 2) & (per_low == 0)).mean(),
                      1 - len(np.unique(pairs)) / max(1, nw - 1), -(p * np.log(p)).sum() / np.log(nw + 1))
            bucket = (words % np.uint64(WORD_BUCKETS)).astype(np.int64)
            ids.append(bucket)
            weights.append(np.log1p(counts) / np.sqrt((np.log1p(counts) ** 2).sum()))
            begin.append(begin[-1] + len(bucket))
        else:
            begin.append(begin[-1])
    cat = lambda x, t: np.concatenate(x) if x else np.zeros(0, t)
    return out, cat(ids, np.int64), cat(weights, np.float64), np.array(begin)


class Machine:
    """The fitted model; features are WORD_BUCKETS words, then BINS buckets of each statistic."""

    def __init__(self, cuts: np.ndarray, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.cuts = cuts
        self.size = WORD_BUCKETS + cuts.shape[0] * BINS
        self.w0, self.w, self.v = 0.0, np.zeros(self.size), rng.normal(0, 0.02, (self.size, RANK))

    def features(self, stats: np.ndarray, ids: np.ndarray, weights: np.ndarray, begin: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        n, k = stats.shape
        binned = np.stack([np.searchsorted(self.cuts[j], stats[:, j], "right") for j in range(k)], 1) + WORD_BUCKETS + np.arange(k) * BINS if n else np.zeros((0, k), np.int64)
        row = np.concatenate([np.repeat(np.arange(n), np.diff(begin)), np.repeat(np.arange(n), k)])
        col = np.concatenate([ids, binned.ravel()])
        val = np.concatenate([weights, np.full(n * k, 1 / np.sqrt(k))])
        return row, col, val

    def raw(self, n: int, row: np.ndarray, col: np.ndarray, val: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        y = self.w0 + np.bincount(row, self.w[col] * val, n)
        sums = np.stack([np.bincount(row, self.v[col, f] * val, n) for f in range(RANK)], 1)
        squares = np.bincount(row, ((self.v[col] ** 2).sum(1)) * val**2, n)
        return y + 0.5 * ((sums**2).sum(1) - squares), sums

    def fit(self, n: int, row, col, val, y: np.ndarray, epochs: int = 30, size: int = 128, rate: float = 0.08, decay: float = 1e-4, seed: int = 3) -> "Machine":
        order = np.argsort(row, kind="stable")
        row, col, val = row[order], col[order], val[order]
        at = np.searchsorted(row, np.arange(n + 1))
        rng = np.random.default_rng(seed)
        gw, gv, g0 = np.full(self.size, 1e-8), np.full((self.size, RANK), 1e-8), 1e-8
        for _ in range(epochs):
            turn = rng.permutation(n)
            for i in range(0, n, size):
                rows = turn[i : i + size]
                pick = np.concatenate([np.arange(at[r], at[r + 1]) for r in rows])
                r, c, x = np.repeat(np.arange(len(rows)), at[rows + 1] - at[rows]), col[pick], val[pick]
                raw, sums = self.raw(len(rows), r, c, x)
                err = (1 / (1 + np.exp(-np.clip(raw, -30, 30))) - y[rows]) / len(rows)
                g0 += err.sum() ** 2
                self.w0 -= rate * err.sum() / np.sqrt(g0)
                used, pos = np.unique(c, return_inverse=True)
                d = np.bincount(pos, err[r] * x, len(used)) + decay * self.w[used]
                gw[used] += d**2
                self.w[used] -= rate * d / np.sqrt(gw[used])
                dv = (err[r] * x)[:, None] * (sums[r] - self.v[c] * x[:, None])
                d = np.stack([np.bincount(pos, dv[:, f], len(used)) for f in range(RANK)], 1) + decay * self.v[used]
                gv[used] += d**2
                self.v[used] -= rate * d / np.sqrt(gv[used])
        return self


def _features(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch, b, o in batches(it):
        stats, ids, weights, begin = _stats(b, o)
        yield pa.RecordBatch.from_arrays([
            column(batch, "label").cast(pa.int32()), pa.array(list(stats), pa.list_(pa.float64())),
            pa.array([ids[i:j] for i, j in zip(begin[:-1], begin[1:], strict=True)], pa.list_(pa.int64())),
            pa.array([weights[i:j] for i, j in zip(begin[:-1], begin[1:], strict=True)], pa.list_(pa.float64()))],
            ["label", "stats", "ids", "weights"])


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", sample: int = SAMPLE) -> Machine | float:
    """The model, or one score for all where the labels are of one kind. labels: doc_id and the label column."""
    picked = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull()).select("doc_id", F.col(label).cast("int").alias("label"))
    picked = picked.orderBy(F.xxhash64("doc_id"), "doc_id", "label").limit(sample)
    found = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("label", "text")
    got = mapped(found, _features, "label int, stats array<double>, ids array<bigint>, weights array<double>").toArrow()
    y = np.asarray(got["label"].to_numpy(), dtype=float)
    if not len(y) or y.min() == y.max():
        return float(y.mean()) if len(y) else 0.5
    stats = np.array(got["stats"].to_pylist())
    ids = [np.asarray(x, np.int64) for x in got["ids"].to_pylist()]
    weights = [np.asarray(x, float) for x in got["weights"].to_pylist()]
    turn = sorted(range(len(y)), key=lambda i: (y[i], stats[i].tolist(), ids[i].tolist()))  # rows come in any order
    y, stats, ids, weights = y[turn], stats[turn], [ids[i] for i in turn], [weights[i] for i in turn]
    cuts = np.quantile(stats, np.linspace(0, 1, BINS + 1)[1:-1], axis=0).T
    m = Machine(np.ascontiguousarray(cuts))
    begin = np.concatenate([[0], np.cumsum([len(x) for x in ids])])
    return m.fit(len(y), *m.features(stats, np.concatenate(ids), np.concatenate(weights), begin), y)


def scores(docs: DataFrame, model: Machine | float, score: str = "score") -> DataFrame:
    """docs and a score between 0 and 1; higher: label 1 is likelier."""
    docs = docs.drop(score)
    if isinstance(model, float):
        return docs.withColumn(score, F.lit(model))
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def scored(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for batch, b, o in batches(it):
            raw, _ = m.raw(batch.num_rows, *m.features(*_stats(b, o)))
            yield batch.append_column(score, pa.array(1 / (1 + np.exp(-np.clip(raw, -30, 30)))))

    return mapped(docs, scored, plus(docs, **{score: "double"}))


def learned(docs: DataFrame, labels: DataFrame, held_out: int = 0) -> Machine | float:
    """Fitted on the rows whose crc32(doc_id) mod 5 is not held_out."""
    return fit(docs, labels.where(crc_mod5() != held_out))


def op7_quality(spark, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    out = scores(docs, learned(docs, read(spark, sf_dir, "labels")))
    return out.select("doc_id", (crc_mod5() == 0).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


QUERIES = {"op7_quality": op7_quality}
