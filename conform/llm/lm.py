"""Language-model scoring by deleted interpolation of word n-grams (bigram, unigram, uniform).

Tokens are words (A-Z lower-cased) and one end a text. A token's probability is a mix of maximum-likelihood
estimates, c(context, word) / c(context), c(word) / N and 1 / (V + 1); the weights depend on how often the context
was seen (powers of two make the buckets). They are learned by expectation-maximisation: counts come from one part of
the training rows, the likelihood that is raised from another, held-out part; scores then use the counts of both.

Counts cover all training rows. Word counts are aggregated by Spark. Texts are then cut into words once more and kept by batches:
the distinct words of a batch, their counts, and its tokens as numbers of these words; all later steps read the batches. Up to
BROADCAST_WORDS words the counts come from a broadcast table. Beyond it a batch sends its distinct words, packed, to parts by
their upper bits, where the counts of all words lie, and gets them back. So no word is sent more than once a batch, there is no
hot word, and nothing that grows with the vocabulary is held by a worker or the driver. Both ways give the same result.

Word pairs travel as packed arrays of 40-bit hashes in parts by their upper bits, summed within a batch of texts before they are sent; the number of parts follows the number of tokens
without a bound, so a part fits in a task at any size, and two pairs of one part are taken for each other with a chance of
PART_TOKENS / 2^40 at most. Pairs seen in more than 1 / HEAVY of all tokens are fewer than HEAVY, so they are broadcast and never
sent; that leaves no hot pair. Held-out evidence becomes a histogram of quantised estimates whose size doesn't depend on the
data; it bears on the weights alone. For scoring, a batch of texts sends each of its other pairs once, with the times it trains,
and gets their counts in the whole corpus back, which meet the batch by its number. Probabilities are then computed from whole
counts in double precision.

Rows: null and empty texts hold the end token only; repeated rows count as often as they stand; with no training
rows every word is unknown and each token has probability 1 / (V + 1), V = 0. A null doc_id trains (its crc32 is null, which is not 1).
"""

from __future__ import annotations

import gc
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import column, crc_mod5_of, mapped, mix, read, staged, tasks, utf8, chunks, word_hashes
from .near_dedup import _groups, _in_order, _whole_groups

BROADCAST_WORDS = 5_000_000  # 16 bytes each
HEAVY = 1 << 21
PART_TOKENS = 4_000_000
SEND_BYTES = 4 << 20  # text summed before pairs are sent
BUCKETS = 24
FINE = 8  # steps a factor of two in the held-out histogram
TOLD_ROWS = 1 << 20  # words packed at a time
END = np.uint64(0x51ED270B9F3C8A11)
START = np.uint64(0xA3C59AC2F0D1E7B5)
_M = np.uint64(0x9FB21C651E98DF25)
_LOW = np.uint64((1 << 40) - 1)


def tokens(b: np.ndarray, o: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of all tokens, ends included; the token before each; where each text begins (one more than texts)."""
    w, at = word_hashes(b, o)
    begin = at + np.arange(len(at))
    t = np.empty(begin[-1], np.uint64)
    ends = np.zeros(len(t), bool)
    ends[begin[1:] - 1] = True
    t[ends], t[~ends] = END, w
    before = np.concatenate([[START], t[:-1]]) if len(t) else t
    before[begin[:-1]] = START
    return t, before, begin


def pair_keys(before: np.ndarray, t: np.ndarray) -> np.ndarray:
    return mix(before * _M + t)


def parts_of(keys: np.ndarray, parts: int) -> np.ndarray:
    return ((keys >> np.uint64(32)) * np.uint64(parts)) >> np.uint64(32)


def _full(part, low: np.ndarray) -> np.ndarray:
    return (np.uint64(part) << np.uint64(40)) | low


def _pack(*arrays: np.ndarray) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(b"".join(a.tobytes() for a in arrays))


def _planes(x: np.ndarray, size: int) -> np.ndarray:
    """The low bytes of 64-bit numbers, plane by plane, so that equal high bytes stand together."""
    return np.ascontiguousarray(x.astype(np.uint64).view(np.uint8).reshape(-1, 8)[:, :size].T)


def _unplanes(raw: np.ndarray, size: int) -> np.ndarray:
    out = np.zeros((len(raw) // size, 8), np.uint8)
    out[:, :size] = raw.reshape(size, -1).T
    return out.view(np.uint64).ravel()


def _unpack(blob: bytes) -> np.ndarray:
    return np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8)


class Totals(NamedTuple):
    """Tokens and distinct words of training, tokens of the part that counts are taken from while weights are learned, and texts of both."""

    n: int
    n_part: int
    v: int
    starts: int
    starts_part: int


class Words:
    """Counts of words: of training, and of the part that counts are taken from while weights are learned."""

    def __init__(self, h: np.ndarray, train: np.ndarray, part: np.ndarray):
        order = np.argsort(h)
        small = np.int32 if len(train) and train.max() < 1 << 31 else np.int64
        self.h, self.train, self.part = h[order], train[order].astype(small), part[order].astype(small)

    def of(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Both counts of each word, 0 where it isn't found."""
        if not len(self.h):
            return np.zeros(len(h), np.int64), np.zeros(len(h), np.int64)
        at = np.minimum(np.searchsorted(self.h, h), len(self.h) - 1)
        hit = self.h[at] == h
        return np.where(hit, self.train[at], 0).astype(np.int64), np.where(hit, self.part[at], 0).astype(np.int64)


def word_counts(docs: DataFrame) -> DataFrame:
    """h, part, held: counts of each word in the training rows."""

    def counted(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            b, o = utf8(column(batch, "text"))
            fold = crc_mod5_of(column(batch, "doc_id").to_pylist())
            hs, ks = [], []
            for i, j in chunks(o):
                t, _, begin = tokens(b[o[i] : o[j]], o[i : j + 1] - o[i])
                k = np.repeat(fold[i:j], np.diff(begin))
                hs.append(t[k != 1])
                ks.append(k[k != 1] == 0)
            h, back = np.unique(np.concatenate(hs), return_inverse=True) if hs else (np.zeros(0, np.uint64), np.zeros(0, np.int64))
            held = np.bincount(back, np.concatenate(ks) if ks else None, len(h)).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(np.bincount(back, minlength=len(h)) - held), pa.array(held)], ["h", "part", "held"])

    each = mapped(docs.select("doc_id", "text"), counted, "h long, part long, held long")
    return each.groupBy("h").agg(F.sum("part").alias("part"), F.sum("held").alias("held"))


class Learned:
    """Weights by context bucket: bigram, unigram, uniform."""

    def __init__(self, weights: np.ndarray):
        self.weights = weights

    @staticmethod
    def bucket(c: np.ndarray) -> np.ndarray:
        return np.where(c > 0, np.minimum(1 + np.log2(np.maximum(c, 1)).astype(np.int64), BUCKETS - 1), 0)


def expectation_maximisation(rows: list[tuple], v: int, rounds: int = 60) -> np.ndarray:
    """rows: context bucket, bigram estimate, unigram estimate, held-out count."""
    out = np.tile([0.4, 0.4, 0.2], (BUCKETS, 1))
    out[0] = [0, 0.7, 0.3]
    if not len(rows):
        return out
    b, p2, p1, n = (np.array(x, float) for x in zip(*rows, strict=True))
    p = np.stack([p2, p1, np.full(len(b), 1 / (v + 1))], 1)
    for k in range(BUCKETS):
        own = b == k
        if not own.any():
            continue
        w = out[k]
        for _ in range(rounds):
            share = p[own] * w
            share /= share.sum(1, keepdims=True)
            w = (share * n[own, None]).sum(0) / n[own].sum()
            w = np.maximum(w, [0 if k == 0 else 1e-9, 1e-9, 1e-6])
            w /= w.sum()
        out[k] = w
    return out


class Batch:
    """Some texts: their distinct words (START last), each token's word, and the distinct pairs of a word and the one before it."""

    def __init__(self, u: np.ndarray, at: np.ndarray, size: np.ndarray):
        self.u, self.at, self.size = np.append(u, START), at, size
        before = np.concatenate([[len(u)], at[:-1]]).astype(np.int64)
        begin = np.cumsum(size) - size
        before[begin[begin < len(at)]] = len(u)
        code, self.pair = np.unique(before * len(self.u) + at, return_inverse=True)
        self.first, self.second = code // len(self.u), code % len(self.u)
        self.keys = pair_keys(self.u[self.first], self.u[self.second])

    def asked(self, counts: np.ndarray, weights: np.ndarray, parts: int, heavy: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Pairs whose count matters, as (part, low bits); which of them are heavy and where; and the others in the order they are asked."""
        c, c1 = counts[self.first], counts[self.second]
        open_ = np.flatnonzero((c1 > 0) & (c > 0) & (weights[Learned.bucket(c), 0] > 0))
        full = _full(parts_of(self.keys[open_], parts), self.keys[open_] & _LOW)
        if not len(heavy):
            hit, place = np.zeros(len(full), bool), np.zeros(len(full), np.int64)
        else:
            place = np.minimum(np.searchsorted(heavy, full), len(heavy) - 1)
            hit = heavy[place] == full
        order = np.argsort(full[~hit], kind="stable")
        return open_[hit], place[hit], open_[~hit][order], full[~hit][order]


def _tokenised(it: Iterator[pa.RecordBatch], size: int) -> Iterator[tuple[list, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Of some texts at a time their doc ids, folds and lengths, the distinct words in order, and each token's word."""
    for rows in it:
        b, o = utf8(column(rows, "text"))
        ids = column(rows, "doc_id").to_pylist()
        fold = crc_mod5_of(ids)
        for i, j in chunks(o, size):
            got = [tokens(b[o[x] : o[y]], o[x : y + 1] - o[x]) for x, y in ((i + p, i + q) for p, q in chunks(o[i : j + 1] - o[i]))]
            u, at = np.unique(np.concatenate([g[0] for g in got]), return_inverse=True)
            yield ids[i:j], fold[i:j], np.concatenate([np.diff(g[2]) for g in got]), u, at


def _by_count(train: np.ndarray) -> np.ndarray:
    return np.argsort(-train, kind="stable")


def _pack_texts(ids: list, fold: np.ndarray, lengths: np.ndarray, u: np.ndarray, at: np.ndarray, counts: tuple = ()) -> bytes:
    """What _tokenised gives, and both counts of each word if they are known; tokens are then numbered by their word's count, so that most are small."""
    if counts:
        order = _by_count(counts[0])
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        at = place[at]
    wide = 2 if len(u) <= 1 << 16 else 4
    return _pack(np.array([len(ids), len(u), wide, len(counts)], np.int64), np.array([i if i is not None else 0 for i in ids], np.int64), np.array([i is not None for i in ids], np.int64),
                 fold.astype(np.int64), lengths.astype(np.int64), _planes(np.diff(u, prepend=np.uint64(0)), 8), *(_planes(c, 8) for c in counts), _planes(at, wide))


def _unpack_texts(blob: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, list[np.ndarray]]:
    """Doc ids, which of them are there, folds, lengths, words, each token's word, counts; words by count if there are counts."""
    raw = _unpack(blob)
    docs, n_words, wide, n_counts = raw[:32].view(np.int64).tolist()
    ids, there, fold, lengths = raw[32 : 32 + 32 * docs].view(np.int64).reshape(4, -1)
    raw = raw[32 + 32 * docs :]
    u = np.cumsum(_unplanes(raw[: 8 * n_words], 8), dtype=np.uint64)
    counts = [_unplanes(raw[8 * n_words * k : 8 * n_words * (k + 1)], 8).astype(np.int64) for k in range(1, 1 + n_counts)]
    at = _unplanes(raw[8 * n_words * (1 + n_counts) :], wide).astype(np.int64)
    if counts:
        order = _by_count(counts[0])
        u, counts = u[order], [c[order] for c in counts]
    return ids, there, fold, lengths, u, at, counts


def _split(parts: np.ndarray) -> Iterator[tuple[int, slice]]:
    """Each part and where it stands among parts in order."""
    ps, at = np.unique(parts, return_index=True)
    edge = [*at.tolist(), len(parts)]
    for k, p in enumerate(ps.tolist()):
        yield p, slice(edge[k], edge[k + 1])


def _rows(batch: int, keys: list[int], blobs: list[bytes]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array([batch] * len(keys), pa.int64()), pa.array(blobs, pa.binary())], ["key", "batch", "blob"])


def _turn(turn: int) -> int:
    return (TaskContext.get().partitionId() << 32) + turn


def _by_broadcast(docs: DataFrame, words, size: int) -> DataFrame:
    """batch, blob: the texts with the counts of their words, from a table that each worker holds."""

    def found(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for turn, texts in enumerate(_tokenised(it, size)):
            yield pa.RecordBatch.from_arrays([pa.array([_turn(turn)]), pa.array([_pack_texts(*texts, words.value.of(texts[3]))], pa.binary())], ["batch", "blob"])

    return mapped(docs, found, "batch long, blob binary")


def _by_exchange(docs: DataFrame, counts: DataFrame, parts: int, size: int) -> DataFrame:
    """The same for vocabularies of any size: each batch asks each part once for the counts of its distinct words there."""

    def asked(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for turn, texts in enumerate(_tokenised(it, size)):
            batch, u = _turn(turn), texts[3]
            of = list(_split(parts_of(u, parts)))
            yield _rows(batch, [-1 - batch, *(p for p, _ in of)], [_pack_texts(*texts), *(_pack(_planes(np.diff(u[s], prepend=np.uint64(0)), 8)) for _, s in of)])

    def told(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        some: list[pa.RecordBatch] = []
        for rows in it:
            some.append(rows)
            if sum(r.num_rows for r in some) >= TOLD_ROWS:
                yield packed(some)
                some = []
        if some:
            yield packed(some)

    def packed(some: list[pa.RecordBatch]) -> pa.RecordBatch:
        h, part, held = (np.concatenate([column(r, c).to_numpy() for r in some]) for c in ("h", "part", "held"))
        order = np.argsort(h.view(np.uint64))
        h, part, train = h.view(np.uint64)[order], part[order], (part + held)[order]
        of = list(_split(parts_of(h, parts)))
        return _rows(-1, [p for p, _ in of], [_pack(_planes(np.diff(h[s], prepend=np.uint64(0)), 8), _planes(train[s], 8), _planes(part[s], 8)) for _, s in of])

    def answered(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _whole_groups(it):
            at, rows = _groups(t)
            for i, n in zip(at.tolist(), rows.tolist(), strict=True):
                own = t.slice(i, n)
                part = own["key"][0].as_py()
                if part < 0:
                    yield pa.RecordBatch.from_arrays([own["batch"].combine_chunks(), pa.array([-1] * n, pa.int64()), own["blob"].combine_chunks()], ["key", "part", "blob"])
                    continue
                batch = own["batch"].to_numpy()
                first = int(np.searchsorted(batch, 0))  # the words told to the part come before what batches ask
                raw = [_unpack(x) for x in own["blob"].slice(0, first).to_pylist()]
                known = [[_unplanes(r[k * len(r) // 3 : (k + 1) * len(r) // 3], 8) for k in range(3)] for r in raw]
                h, train, of_part = (np.concatenate([k[x] for k in known]) if known else np.zeros(0, np.uint64) for x in range(3))
                if known:
                    h = np.concatenate([np.cumsum(k[0], dtype=np.uint64) for k in known])
                words = Words(h, train.astype(np.int64), of_part.astype(np.int64))
                blobs = []
                for x in own["blob"].slice(first).to_pylist():
                    blobs.append(_pack(*(_planes(c, 8) for c in words.of(np.cumsum(_unplanes(_unpack(x), 8), dtype=np.uint64)))))
                yield pa.RecordBatch.from_arrays([pa.array(batch[first:]), pa.array([part] * len(blobs), pa.int64()), pa.array(blobs, pa.binary())], ["key", "part", "blob"])

    def gathered(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _whole_groups(it):
            at, rows = _groups(t)
            for i, n in zip(at.tolist(), rows.tolist(), strict=True):
                blobs = t["blob"].slice(i, n).to_pylist()  # the batch itself comes first, then the parts in order
                ids, there, fold, lengths, u, own, _ = _unpack_texts(blobs[0])
                raw = [_unpack(x) for x in blobs[1:]]
                both = tuple(np.concatenate([_unplanes(r[k * len(r) // 2 : (k + 1) * len(r) // 2], 8) for r in raw]).astype(np.int64) for k in range(2))
                blob = _pack_texts([x if y else None for x, y in zip(ids.tolist(), there.tolist(), strict=True)], fold, lengths, u, own, both)
                yield pa.RecordBatch.from_arrays([pa.array([t["key"][i].as_py()]), pa.array([blob], pa.binary())], ["batch", "blob"])

    schema = "key long, batch long, blob binary"
    asks = mapped(docs, asked, schema).unionAll(mapped(counts.select("h", "part", "held"), told, schema))
    answers = mapped(_in_order(asks, "batch"), answered, "key long, part long, blob binary")
    return mapped(_in_order(answers, "part"), gathered, "batch long, blob binary")


def _batches(it: Iterator[pa.RecordBatch], totals: Totals) -> Iterator[tuple[int, np.ndarray, Batch, np.ndarray, np.ndarray]]:
    """The number of each batch of texts, its folds, the batch, and both counts of its words, START included."""
    for rows in it:
        for batch, blob in zip(column(rows, "batch").to_pylist(), column(rows, "blob"), strict=True):
            _, _, fold, lengths, u, at, (train, part) = _unpack_texts(blob.as_py())
            yield batch, fold, Batch(u, at, lengths), np.append(train, totals.starts), np.append(part, totals.starts_part)


def pair_counts(texts: DataFrame, totals: Totals, parts: int) -> DataFrame:
    """part, blob: packed counts of word pairs with what the weights need."""

    def counted(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, fold, own, _, c in _batches(it, totals):
            k = np.repeat(fold, own.size)
            n_held = np.bincount(own.pair, k == 0, len(own.keys)).astype(np.int64)
            n_part = np.bincount(own.pair, (k != 0) & (k != 1), len(own.keys)).astype(np.int64)
            some = np.flatnonzero(n_held + n_part)
            q = np.where(c > 0, np.minimum(1 + np.rint(FINE * np.log2(np.maximum(c, 1))), 255), 0).astype(np.uint8)
            full = _full(parts_of(own.keys[some], parts), own.keys[some] & _LOW)
            order = np.argsort(full, kind="stable")
            some, full = some[order], full[order]
            ps, blobs = [], []
            for p, s in _split(full >> np.uint64(40)):
                ps.append(p)
                x = some[s]
                low = np.diff(full[s] & _LOW, prepend=np.uint64(0))
                blobs.append(_pack(_planes(low, 5), _planes(n_part[x], 4), _planes(n_held[x], 4), q[own.first[x]], q[own.second[x]]))
            yield pa.RecordBatch.from_arrays([pa.array(ps, pa.int64()), pa.array(blobs, pa.binary())], ["key", "blob"])

    return mapped(texts, counted, "key long, blob binary")


def _summed(t: pa.Table) -> tuple[np.ndarray, ...]:
    """Distinct keys of one part with their summed counts."""
    cols: list[list] = [[], [], [], [], []]
    for x in t["blob"].to_pylist():
        r = _unpack(x)
        n = len(r) // 15
        for c, y in zip(cols, (np.cumsum(_unplanes(r[: 5 * n], 5), dtype=np.uint64), _unplanes(r[5 * n : 9 * n], 4), _unplanes(r[9 * n : 13 * n], 4), r[13 * n : 14 * n], r[14 * n :]), strict=True):
            c.append(y)
    keys, a, h, qc, q1 = (np.concatenate(c) for c in cols)
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    at = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    return keys[at], np.add.reduceat(a[order].astype(np.int64), at), np.add.reduceat(h[order].astype(np.int64), at), qc[order][at], q1[order][at]


def learn(texts: DataFrame, totals: Totals, parts: int) -> tuple[Learned, np.ndarray, np.ndarray]:
    """The weights, and keys and counts of the heavy pairs."""
    least = max(16, totals.n // HEAVY)

    def reduced(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _whole_groups(it):
            at, rows = _groups(t)
            for i, n in zip(at.tolist(), rows.tolist(), strict=True):
                part = t["key"][i].as_py()
                keys, a, h, qc, q1 = _summed(t.slice(i, n))
                big = a + h >= least
                some = h > 0
                q2 = np.where(a[some] > 0, 1 + np.rint(FINE * np.log2(np.maximum(a[some], 1))), 0).astype(np.int64)
                code, back = np.unique((qc[some].astype(np.int64) << 20) | (q1[some].astype(np.int64) << 10) | q2, return_inverse=True)
                held = np.bincount(back, h[some], len(code)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([
                    pa.array(np.concatenate([np.zeros(big.sum(), np.int8), np.ones(len(code), np.int8)])),
                    pa.array(np.concatenate([_full(part, keys[big]).view(np.int64), code])), pa.array(np.concatenate([(a + h)[big], held]))], ["kind", "code", "n"])

    got = mapped(_in_order(pair_counts(texts, totals, parts)), reduced, "kind byte, code long, n long").groupBy("kind", "code").agg(F.sum("n").alias("n")).toArrow()
    kind, code, n = (got[c].to_numpy() for c in ("kind", "code", "n"))
    heavy = np.argsort(code[kind == 0].view(np.uint64))
    code1, n1 = code[kind == 1], n[kind == 1]
    back = lambda q: np.where(q > 0, 2.0 ** ((q - 1) / FINE), 0)
    c, c1, c2 = back(code1 >> 20), back((code1 >> 10) & 1023), back(code1 & 1023)
    p2 = np.minimum(1, c2 / np.maximum(c, 1)) * (c > 0)
    rows = list(zip(Learned.bucket(np.rint(c)), p2, c1 / max(1, totals.n_part), n1, strict=True))
    return Learned(expectation_maximisation(rows, totals.v)), code[kind == 0].view(np.uint64)[heavy], n[kind == 0][heavy]


def _sent(texts: DataFrame, totals: Totals, model, parts: int) -> DataFrame:
    """key (part), batch, blob: the pairs that each batch asks each part for."""

    def asked(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        learned, heavy, _ = model.value
        for batch, fold, own, counts, _ in _batches(it, totals):
            _, _, some, full = own.asked(counts, learned.weights, parts, heavy)
            trains = np.bincount(own.pair, np.repeat(fold != 1, own.size), len(own.keys)).astype(np.int64)[some]
            of = list(_split(full >> np.uint64(40)))
            yield _rows(batch, [p for p, _ in of], [_pack(_planes(np.diff(full[s] & _LOW, prepend=np.uint64(0)), 5), _planes(trains[s], 4)) for _, s in of])

    return mapped(texts, asked, "key long, batch long, blob binary")


def _answered(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """key (batch), part, blob: the counts that a part gives to a batch, in the order asked."""
    for t in _whole_groups(it):
        at, size = _groups(t)
        for i, n in zip(at.tolist(), size.tolist(), strict=True):
            own = t.slice(i, n)
            keys, trains = [], []
            for x in own["blob"].to_pylist():
                raw = _unpack(x)
                m = len(raw) // 9
                keys.append(np.cumsum(_unplanes(raw[: 5 * m], 5), dtype=np.uint64))
                trains.append(_unplanes(raw[5 * m :], 4))
            u, back = np.unique(np.concatenate(keys), return_inverse=True)
            counts = np.zeros(len(u), np.int64)
            np.add.at(counts, back, np.concatenate(trains).astype(np.int64))
            counts, edge = counts[back], np.cumsum([0, *map(len, keys)])
            blobs = [_pack(_planes(counts[p:q], 8)) for p, q in zip(edge[:-1], edge[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([own["batch"].combine_chunks(), own["key"].combine_chunks(), pa.array(blobs, pa.binary())], ["key", "part", "blob"])


def mixed(own: Batch, counts: np.ndarray, pairs: np.ndarray, weights: np.ndarray, n: int, v: int) -> np.ndarray:
    """log10 of the mix of estimates for each distinct pair; counts: of words in training, pairs: of pairs."""
    c, c1 = counts[own.first], counts[own.second]
    w = weights[Learned.bucket(c)]
    return np.log10(w[:, 0] * (pairs / np.maximum(c, 1)) + w[:, 1] * (c1 / max(1, n)) + w[:, 2] / (v + 1))


def _gathered(it: Iterator[pa.RecordBatch], totals: Totals, model, parts: int) -> Iterator[pa.RecordBatch]:
    learned, heavy, heavy_n = model.value
    n, v = totals.n, totals.v
    for t in _whole_groups(it):
        at, size = _groups(t)
        for i, k in zip(at.tolist(), size.tolist(), strict=True):
            blobs = t["blob"].slice(i, k).to_pylist()  # the batch itself comes first, then the parts in order
            ids, there, fold, lengths, u, own, (counts, _) = _unpack_texts(blobs[0])
            docs, own, counts = len(ids), Batch(u, own, lengths), np.append(counts, totals.starts)
            hit, place, some, _ = own.asked(counts, learned.weights, parts, heavy)
            pairs = np.zeros(len(own.keys), np.int64)
            pairs[hit] = heavy_n[place]
            if len(some):
                pairs[some] = np.concatenate([_unplanes(_unpack(x), 8) for x in blobs[1:]]).astype(np.int64)
            doc = np.repeat(np.arange(docs), lengths)
            base = np.log10((counts + 0.5) / (n + 0.5 * (v + 1)))
            score = mixed(own, counts, pairs, learned.weights, n, v)
            yield pa.RecordBatch.from_arrays([
                pa.array(ids, mask=there == 0), pa.array(fold == 1), pa.array(lengths), pa.array(np.bincount(doc, counts[own.at] > 0, docs).astype(np.int64)),
                pa.array(np.bincount(doc, base[own.at], docs)), pa.array(np.bincount(doc, score[own.pair], docs))],
                ["doc_id", "held_out", "n_tokens", "n_known", "base_score", "score"])


def _freed(spark) -> None:
    """Spark deletes the shuffle files of finished steps once their plans are garbage; without this they stay beside the next step's."""
    gc.collect()
    spark.range(1).count()  # the scheduler holds its last job
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()  # events hold the plan of the step before
    spark.sparkContext._jvm.System.gc()


def scores(docs: DataFrame, broadcast_words: int = BROADCAST_WORDS) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every row."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    counts = staged(word_counts(docs), "words")
    _freed(spark)
    total = counts.agg(F.count(F.lit(1)), F.coalesce(F.sum("part"), F.lit(0)), F.coalesce(F.sum("held"), F.lit(0))).first()
    v, n_part, n = total[0], total[1], total[1] + total[2]
    ends = counts.where(F.col("h") == int(END.astype(np.int64))).agg(F.coalesce(F.sum(F.col("part") + F.col("held")), F.lit(0)), F.coalesce(F.sum("part"), F.lit(0))).first()
    totals = Totals(n, n_part, v, *ends)
    parts = max(tasks(spark), -(-int(n * 1.25) // PART_TOKENS))
    size = SEND_BYTES * min(16, 1 + parts // 60_000)  # larger batches for many parts, so that what a part is sent stays worth it
    if v <= broadcast_words:
        got = counts.select("h", "part", "held").toArrow()
        h, part, held = (got[c].to_numpy() for c in ("h", "part", "held"))
        words = spark.sparkContext.broadcast(Words(h.view(np.uint64), part + held, part))
        del got, h, part, held
        texts = staged(_by_broadcast(docs, words, size), "counted-texts")
        words.unpersist()
    else:
        texts = staged(_by_exchange(docs, counts, parts, size), "counted-texts")
    _freed(spark)
    model = spark.sparkContext.broadcast(learn(texts, totals, parts))
    _freed(spark)
    told = mapped(_in_order(_sent(texts, totals, model, parts)), _answered, "key long, part long, blob binary")
    told = told.unionAll(texts.select(F.col("batch").alias("key"), F.lit(-1).cast("long").alias("part"), "blob"))
    out = mapped(_in_order(told, "part"), lambda it: _gathered(it, totals, model, parts), "doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double")
    return out.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(n).cast("long").alias("train_tokens"), "base_score", "score")


def op4_lm_scores(spark, sf_dir: str) -> DataFrame:
    return scores(read(spark, sf_dir, "documents"))


QUERIES = {"op4_lm_scores": op4_lm_scores}
