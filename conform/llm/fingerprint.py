"""Improbable-feature digests: rare byte windows of a text in a chain of Bloom filters.

Every window of WINDOW bytes has an entropy, put in ENTROPIES steps. How often each step occurs in the whole corpus
gives its rank: the rarer, the lower. Of each run of RUN neighbouring windows the one of the lowest rank (the leftmost
of equals) gets a vote; windows with VOTES votes are features. Their hashes go, in order, into Bloom filters of
FILTER_BYTES with at most FEATURES features each; the chain of filters is the digest. A text shorter than a window
is its own only feature; an empty text has an empty digest.

Two digests are compared filter by filter: the overlap of set bits over what two unrelated filters of their counts
share by chance, as a share of the most they could have. Each filter of the shorter chain takes its best match in
the other; likeness is the mean over its features. Equal texts have equal digests, and likeness 1.

Entropies are sums of whole numbers, so equal windows have equal entropies wherever they stand.

For the edited text the document that follows by doc_id is needed. Documents are dealt to ranges of doc_id: quantiles, COARSE
at most, each cut into equal steps of doc_id so that a range holds about FINE documents where ids are dense. The first document
of each range goes to the range before it as well, so neighbours meet in a sorted stream with one text held back,
and no text passes the driver.

Rows: a null text counts as empty; repeated doc_ids follow each other by text; null doc_ids stand first; a single row
follows itself.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import CASED, batches, column, mapped, prefix, read, span, tasks

WINDOW = 64
ENTROPIES = 1000
RUN = 64
VOTES = 16
FILTER_BYTES = 256
FEATURES = 160
HASHES = 5
BLOCK = 1 << 15
BATCH_CHARS = 1 << 17
COARSE, FINE = 4096, 20_000
SIDE = 512  # filters compared at a time
UNIT_BITS = 1 << 32

_C = np.arange(WINDOW + 1)
_F = np.zeros(WINDOW + 1, np.int64)  # c * log2 c in fixed point
_F[1:] = np.rint(_C[1:] * np.log2(_C[1:]) * UNIT_BITS)


def entropy_steps(b: np.ndarray) -> np.ndarray:
    """Entropy step (0 to ENTROPIES) of every window, updated from its neighbour by what leaves and enters."""
    n = len(b) - WINDOW + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    ahead, behind = np.ones(len(b), np.uint8), np.ones(len(b), np.uint8)
    for lo in range(0, len(b), BLOCK):  # blocks that stay in the processor's cache
        hi = min(len(b), lo + BLOCK)
        for k in range(1, WINDOW):
            x = b[max(lo, k) : hi] == b[max(lo, k) - k : hi - k]
            y = x.view(np.uint8)
            behind[max(lo, k) : hi] += y
            ahead[max(lo, k) - k : hi - k] += y
    total = np.empty(n, np.int64)
    total[0] = _F[np.bincount(b[:WINDOW], minlength=256)].sum()
    gone, come = ahead[: n - 1], behind[WINDOW:]
    total[1:] = total[0] + np.cumsum((_F[gone - 1] - _F[gone]) + (_F[come] - _F[come - 1]))
    top = int(_F[WINDOW])  # a window of one byte over and over
    return ((top - total) * ENTROPIES + top // 2) // top


def _least(x: np.ndarray, run: int) -> np.ndarray:
    """Minimum of every run of neighbours, by doubling."""
    size = 1
    while size * 2 <= run:
        x = np.minimum(x[:-size], x[size:])
        size *= 2
    return np.minimum(x[: len(x) - (run - size)], x[run - size :]) if run > size else x


def features_at(r: np.ndarray, pre: np.ndarray, start: int, end: int) -> np.ndarray:
    """Hashes of the features of one text in order; r: ranks of its windows, pre: running sums, start and end: its bytes."""
    if end - start < WINDOW:
        return span(pre, np.array([start]), np.array([end])) if end > start else np.zeros(0, np.uint64)
    run = min(RUN, len(r))
    key = (r << 40) + np.arange(len(r))
    won = _least(key, run) & ((1 << 40) - 1)
    at = np.flatnonzero(np.bincount(won, minlength=len(r)) >= min(VOTES, run))
    if not len(at):
        at = np.array([int(np.argmin(key))])
    return span(pre, start + at, start + at + WINDOW)


def digest(h: np.ndarray) -> np.ndarray:
    """Chain of Bloom filters, one row each."""
    n = -(-len(h) // FEATURES)
    bits = np.zeros((n, FILTER_BYTES * 8), np.uint8)
    row = np.arange(len(h)) // FEATURES
    for i in range(HASHES):
        bits[row, ((h >> np.uint64(11 * i)) & np.uint64(FILTER_BYTES * 8 - 1)).astype(np.int64)] = 1
    return np.packbits(bits, axis=1)


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    if len(a) == len(b) and (a == b).all():
        return 1.0
    if not len(a) or not len(b):
        return 0.0
    if len(a) > len(b):
        a, b = b, a
    got = weights = 0.0
    for i in range(0, len(a), SIDE):
        x = np.unpackbits(a[i : i + SIDE], axis=1).astype(np.float32)
        nx, best = x.sum(1), np.zeros(len(x))
        for j in range(0, len(b), SIDE):
            y = np.unpackbits(b[j : j + SIDE], axis=1).astype(np.float32)
            ny = y.sum(1)
            most, chance = np.minimum(nx[:, None], ny[None, :]), nx[:, None] * ny[None, :] / x.shape[1]
            best = np.maximum(best, ((x @ y.T - chance) / np.maximum(most - chance, 1e-9)).max(1))
        weight = np.maximum(nx, 1)
        got += float((np.clip(best, 0, 1) * weight).sum())
        weights += float(weight.sum())
    return got / weights


def entropy_counts(docs: DataFrame) -> np.ndarray:
    """How often each entropy step occurs in all texts."""

    def counted(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(ENTROPIES + 1, np.int64)
        for _, b, o in batches(it):
            steps = entropy_steps(b)
            own = np.ones(len(steps), bool)
            for e in o[1:-1]:  # windows across two texts don't count
                own[max(0, e - WINDOW + 1) : e] = False
            total += np.bincount(steps[own], minlength=ENTROPIES + 1)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(ENTROPIES + 1)), pa.array(total)], ["step", "n"])

    got = mapped(docs.select("text"), counted, "step long, n long").groupBy("step").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(ENTROPIES + 1, np.int64)
    out[got["step"].to_numpy()] = got["n"].to_numpy()
    return out


def ranks_of(counts: np.ndarray) -> np.ndarray:
    """Rank of each entropy step, 0 for the rarest; steps of a single repeated byte rank last."""
    seen = np.where(np.arange(len(counts)) < ENTROPIES // 10, np.iinfo(np.int64).max, counts)
    out = np.empty(len(counts), np.int64)
    out[np.lexsort((np.arange(len(counts)), seen))] = np.arange(len(counts))
    return out


def _range_of(key, cuts: list[int]):
    """Number of cuts at or under the key; two short searches in place of one long one."""
    side = 64
    rows = [cuts[i : i + side] for i in range(0, len(cuts), side)]
    if not rows:
        return F.lit(0)
    heads = F.array(*[F.lit(r[0]).cast("long") for r in rows])
    table = F.array(*[F.array(*[F.lit(c).cast("long") for c in r]) for r in rows])
    coarse = F.size(F.filter(heads, lambda x: x <= key)) - 1
    fine = F.size(F.filter(F.get(table, F.greatest(coarse, F.lit(0))), lambda x: x <= key))
    return F.when(coarse < 0, F.lit(0)).otherwise(coarse * side + fine)


def _ranges(ids: DataFrame, least: int, coarse: int = COARSE, fine: int = FINE):
    """The number of each row's range, by its column low."""
    docs = ids.count()
    n = min(coarse, max(4 * least, docs // 1000))
    found = ids.approxQuantile("low", [i / n for i in range(1, n)], 0.25 / n) if docs and n > 1 else []
    cuts = sorted({int(c) for c in found})
    turn, steps = _range_of(F.col("low"), cuts).cast("long"), -(-docs // (n * fine))
    if steps < 2 or len(cuts) < 2:
        return turn
    width = (cuts[-1] - cuts[0]) // (len(cuts) * steps) + 1  # a step of doc_id, the same everywhere
    step = F.floor((F.col("low").cast("decimal(20,0)") - F.lit(cuts[0])) / F.lit(width)).cast("long")
    return turn * (1 << 40) + F.least(step, F.lit((1 << 40) - 1))


def with_next(docs: DataFrame) -> DataFrame:
    """part, extra, low, doc_id, text, sorted: rows by ranges of doc_id; an extra row (1) only follows the last of its part."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    low = F.coalesce("doc_id", F.lit(-(2**63)).cast("long"))
    ids = docs.select(low.alias("low"))
    part = _ranges(ids, tasks(spark))
    firsts = ids.groupBy(part.alias("before")).agg(F.min("low").alias("first")).toArrow().sort_by("before")  # one row a range
    before = spark.createDataFrame(pa.table({"first": firsts["first"], "before": pa.array(np.roll(firsts["before"].to_numpy(), 1), pa.int64())}))
    rows = docs.withColumn("low", low).withColumn("part", part).join(F.broadcast(before), F.col("low") == F.col("first"), "left")
    own = F.array(F.struct(F.col("part"), F.lit(0).alias("extra")))
    both = F.array(F.struct(F.col("part"), F.lit(0).alias("extra")), F.struct(F.col("before").alias("part"), F.lit(1).alias("extra")))
    rows = rows.withColumn("to", F.explode(F.when(F.col("first").isNull(), own).otherwise(both)))
    rows = rows.select("to.part", "to.extra", "low", "doc_id", "text")
    n = tasks(spark)
    return rows.repartitionById(n, F.pmod("part", F.lit(n)).cast("int")).sortWithinPartitions("part", "extra", "low", "text")  # ranges in turn, so that tasks are even


def digests(texts: list[bytes], ranks: np.ndarray) -> list[np.ndarray]:
    """Digests of several texts; entropies are taken over all of them at once."""
    b = np.frombuffer(b"".join(texts), np.uint8)
    ends = np.cumsum([len(t) for t in texts])
    r = ranks[entropy_steps(b)]
    pre = prefix(b, CASED)
    out = []
    for t, e in zip(texts, ends.tolist(), strict=True):
        out.append(digest(features_at(r[e - len(t) : max(e - len(t), e - WINDOW + 1)], pre, e - len(t), e)))
    return out


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next of every row."""
    sent = docs.sparkSession.sparkContext.broadcast(ranks_of(entropy_counts(docs)))

    def printed(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ranks, held, size = sent.value, [], 0

        def flush(rows: list) -> Iterator[pa.RecordBatch]:
            pairs = [(x, y) for x, y in zip(rows, rows[1:], strict=False) if x[0] == y[0] and not x[1]]
            if not pairs:
                return
            edited = []
            for x, y in pairs:
                half = len(x[3]) // 2
                edited.append((x[3][: len(x[3]) - half] + y[3][:half]).encode())
            plain = {id(r): r[3].encode() for p in pairs for r in p}
            got = digests([*plain.values(), *edited], ranks)
            own = dict(zip(plain, got, strict=False))
            new = got[len(plain) :]
            show = lambda d: base64.b64encode(d.tobytes()).decode()
            yield pa.RecordBatch.from_arrays([
                pa.array([x[2] for x, _ in pairs], pa.int64()), pa.array([len(x[3]) for x, _ in pairs], pa.int64()),
                pa.array([hashlib.sha256(e).hexdigest() for e in edited]), pa.array([show(own[id(x)]) for x, _ in pairs]), pa.array([show(d) for d in new]),
                pa.array([likeness(own[id(x)], d) for (x, _), d in zip(pairs, new, strict=True)], pa.float64()),
                pa.array([likeness(own[id(x)], own[id(y)]) for x, y in pairs], pa.float64())],
                ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"])

        for batch in it:
            for row in zip(*(column(batch, c).to_pylist() for c in ("part", "extra", "doc_id", "text")), strict=True):
                held.append(row)
                size += len(row[3])
                if size > BATCH_CHARS and len(held) > 1:
                    yield from flush(held)
                    held, size = held[-1:], len(held[-1][3])
        yield from flush(held)

    schema = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    return mapped(with_next(docs), printed, schema)


def op10_fingerprint(spark, sf_dir: str) -> DataFrame:
    return fingerprints(read(spark, sf_dir, "documents"))


QUERIES = {"op10_fingerprint": op10_fingerprint}
