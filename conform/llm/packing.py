"""Best-two-fit packing of tokenised documents into sequences of a fixed length.

Tokens come from a public tokenizer file whose path is a parameter. Texts are cut at white space into segments. A segment of
Latin letters and common signs is split as the tokenizer's own pattern splits it, on arrays of code points; each distinct
word (told apart by 64 bits of a hash) is encoded once by a worker process, which keeps its words from task to task. Any
other segment goes through the tokenizer. Only lengths travel to the packing: pieces are dealt at random to shards of
about SHARD_PIECES, and each shard is packed on its own, which costs at most about one sequence a shard.

Within a shard a sequence takes the longest unpacked piece, then as long a piece as still fits, and so on. If a
gap stays, its smallest piece is swapped for two unpacked pieces that together fill the widened gap better.

Rows: a null text counts as empty and still holds its end token; each row is a document of its own, also with
a repeated or null doc_id; documents longer than a sequence are cut, others never are. Empty input, empty output.
"""

from __future__ import annotations

import os
import re
import unicodedata
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import column, mapped, plus, prefix, read, span, tasks

LENGTH = 2048
END = 0
SHARD_PIECES = 50_000
CACHE = 2_000_000  # distinct words kept by a worker
SEGMENT = 1 << 20  # characters handled at a time


def vocabulary(name: str = "word_bpe_49k.json") -> str:
    from conform import _tokenizer_assets

    return _tokenizer_assets.path(name)


_SPACE, _LETTER, _DIGIT, _SIGN, _ODD = range(5)
_MARK = ord("'")


def _kinds() -> np.ndarray:
    """Kind of each code point of a lower-cased segment; the last entry stands for all that are higher."""
    out = np.full(0x20AE, _ODD, np.uint8)
    for c in (*range(0x21, 0x7F), *range(0xA1, 0x250), *range(0x2010, 0x2028), *range(0x2030, 0x205F), 0x20AC):
        kind = unicodedata.category(chr(c))[0]
        out[c] = _LETTER if kind == "L" else _DIGIT if kind == "N" else _SIGN if kind in "PS" else _ODD
    out[[9, 10, 13, 32]] = _SPACE
    return out


_KINDS = _kinds()
_BREAK = re.compile("[ \t\n\r]")
_HASH = np.random.default_rng(2048).integers(0, 1 << 64, len(_KINDS), dtype=np.uint64)


def _words(cp: np.ndarray, kind: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of each word: runs of letters, single digits, runs of signs; an apostrophe alone takes s, t, re, ve, m, ll or d after it along."""
    new = np.ones(len(cp), bool)
    new[1:] = (kind[1:] != kind[:-1]) | (kind[1:] == _DIGIT)
    start = np.flatnonzero(new)
    end = np.append(start[1:], len(cp))
    solid = kind[start] != _SPACE
    start, end = start[solid], end[solid]
    at = np.flatnonzero((cp[start[:-1]] == _MARK) & (end[:-1] - start[:-1] == 1) & (start[1:] == end[:-1]) & (kind[start[1:]] == _LETTER))
    if len(at):
        first = cp[start[at + 1]]
        second = np.where(end[at + 1] - start[at + 1] > 1, cp[np.minimum(start[at + 1] + 1, len(cp) - 1)], 0)
        two = (second == ord("e")) & ((first == ord("r")) | (first == ord("v"))) | (second == ord("l")) & (first == ord("l"))
        take = np.where(np.isin(first, [ord(c) for c in "stmd"]), 1, np.where(two, 2, 0))
        end[at] += take
        start[at + 1] += take
        left = start < end
        start, end = start[left], end[left]
    return start, end


class Encoder:
    """Token ids of whole texts, the same as the tokenizer's encode without special tokens."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        self.own = Tokenizer.from_file(path)
        self.last = np.zeros(self.own.get_vocab_size(), bool)  # ids that end a word
        for w, i in self.own.get_vocab().items():
            self.last[i] = w.endswith("</w>")
        self.clear()

    def clear(self) -> None:
        self.keys, self.at = np.zeros(1 << 16, np.uint64), np.zeros(1 << 16, np.int32)
        self.flat, self.begin = np.zeros(1 << 16, np.uint32), np.zeros(1 << 14, np.int64)
        self.used, self.n = 0, 0

    def _put(self, keys: np.ndarray, at: np.ndarray) -> None:
        mask = len(self.keys) - 1
        while len(keys):
            slot = (keys & np.uint64(mask)).astype(np.int64)
            while (taken := self.keys[slot] != 0).any():
                slot[taken] = (slot[taken] + 1) & mask
            slot, first = np.unique(slot, return_index=True)
            self.keys[slot], self.at[slot] = keys[first], at[first]
            rest = np.ones(len(keys), bool)
            rest[first] = False
            keys, at = keys[rest], at[rest]

    def _find(self, keys: np.ndarray) -> np.ndarray:
        """Number of each word, or -1."""
        mask = len(self.keys) - 1
        slot, out, todo = (keys & np.uint64(mask)).astype(np.int64), np.full(len(keys), -1, np.int64), np.arange(len(keys))
        while len(todo):
            there = self.keys[slot]
            hit = there == keys[todo]
            out[todo[hit]] = self.at[slot[hit]]
            go = ~hit & (there != 0)
            todo, slot = todo[go], (slot[go] + 1) & mask
        return out

    def _learn(self, keys: np.ndarray, words: list[str]) -> None:
        ids = np.array(self.own.encode_batch_fast([" ".join(words)], add_special_tokens=False)[0].ids, np.uint32)
        size = np.diff(np.concatenate([[0], np.flatnonzero(self.last[ids]) + 1]))
        if len(size) != len(words):
            each = [self.own.encode(w, add_special_tokens=False).ids for w in words]
            ids, size = np.array([i for e in each for i in e], np.uint32), np.array([len(e) for e in each])
        while self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        while self.n + len(words) + 1 > len(self.begin):
            self.begin = np.concatenate([self.begin, np.zeros_like(self.begin)])
        self.flat[self.used : self.used + len(ids)] = ids
        self.begin[self.n + 1 : self.n + len(words) + 1] = self.used + np.cumsum(size)
        at = np.arange(self.n, self.n + len(words))
        self.used, self.n = self.used + len(ids), self.n + len(words)
        if 2 * self.n > len(self.keys):
            have = self.keys != 0
            old = self.keys[have], self.at[have]
            wide = len(self.keys)
            while 2 * self.n > wide:
                wide *= 2
            self.keys, self.at = np.zeros(wide, np.uint64), np.zeros(wide, np.int32)
            self._put(*old)
        self._put(keys, at)

    def _plain(self, text: str, cp: np.ndarray, kind: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of a lower-cased text without odd code points, where each word starts, and its number of ids."""
        start, end = _words(cp, kind)
        keys = span(prefix(cp, _HASH), start, end) | np.uint64(1)
        at = self._find(keys)
        new = np.flatnonzero(at < 0)
        if len(new):
            own, first = np.unique(keys[new], return_index=True)
            if self.n + len(own) > CACHE and self.n:
                self.clear()
                return self._plain(text, cp, kind)
            self._learn(own, [text[i:j] for i, j in zip(start[new[first]].tolist(), end[new[first]].tolist(), strict=True)])
            at[new] = self._find(keys[new])
        first = self.begin[at]
        size = self.begin[at + 1] - first
        ends = np.cumsum(size)
        return self.flat[np.repeat(first - ends + size, size) + np.arange(ends[-1] if len(ends) else 0)], start, size

    def _segments(self, segments: list[str]) -> list[np.ndarray]:
        """Ids of each segment."""
        lower = [s.lower() for s in segments]
        joined = "\n".join([*lower, ""])
        cp = np.minimum(np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32), len(_KINDS) - 1)
        kind = _KINDS[cp]
        edge = np.cumsum([0, *(len(s) + 1 for s in lower)])
        odd = np.add.reduceat(kind == _ODD, edge[:-1]) > 0 if len(lower) else np.zeros(0, bool)
        odd |= np.array(["<|" in s for s in lower], bool)
        if odd.any():
            kind = np.where(np.repeat(odd, np.diff(edge)), _SPACE, kind).astype(np.uint8)
        ids, start, size = self._plain(joined, cp, kind)
        cut = np.concatenate([[0], np.cumsum(size)])[np.searchsorted(start, edge)]
        out = [ids[i:j] for i, j in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)]
        for i in np.flatnonzero(odd).tolist():
            out[i] = np.array(self.own.encode(segments[i], add_special_tokens=False).ids, np.uint32)
        return out

    def encode(self, texts: list[str]) -> Iterator[np.ndarray]:
        """Ids of each text, in turn."""
        held: list[tuple[int, str]] = []
        chars, done = 0, []

        def flush() -> Iterator[np.ndarray]:
            nonlocal done
            for (more, _), ids in zip(held, self._segments([s for _, s in held]), strict=True):
                done.append(ids)
                if not more:
                    yield done[0] if len(done) == 1 else np.concatenate(done)
                    done = []
            held.clear()

        for text in texts:
            i = 0
            while True:
                cut = _BREAK.search(text, i + SEGMENT) if len(text) - i > SEGMENT else None
                j = cut.start() if cut else len(text)
                held.append((j < len(text), text[i:j]))
                chars += j - i
                if chars >= SEGMENT:
                    yield from flush()
                    chars = 0
                if j == len(text):
                    break
                i = j
        yield from flush()


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """The encoder of this process, with the words that earlier tasks have taught it."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def pieces(docs: DataFrame, path: str, length: int = LENGTH, end: int = END) -> DataFrame:
    """row (unique), doc_id, piece, start, length, ids_crc32."""
    names, kinds = ("row", "doc_id", "piece", "start", "length", "ids_crc32"), (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())

    def cut(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, last = encoder(path), np.array([end], "<u4")
        for batch in it:
            sizes, sums = [], []
            for own in enc.encode([t or "" for t in column(batch, "text").to_pylist()]):
                ids = memoryview(np.concatenate([own, last]).astype("<u4", copy=False)).cast("B")
                sizes.append(len(ids) // 4)
                sums.extend(zlib.crc32(ids[i : i + 4 * length]) for i in range(0, len(ids), 4 * length))
            size = np.array(sizes, np.int64)
            n = -(-size // length)
            doc = np.repeat(np.arange(len(size)), n)
            piece = np.arange(len(doc)) - np.repeat(np.cumsum(n) - n, n)
            take = pa.array(doc)
            out = (column(batch, "row").take(take), column(batch, "doc_id").take(take), piece, piece * length, np.minimum(size[doc] - piece * length, length), sums)
            yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x, k) for x, k in zip(out, kinds, strict=True)], names)

    src = docs.select(F.monotonically_increasing_id().alias("row"), F.col("doc_id").cast("long").alias("doc_id"), "text")
    return mapped(src, cut, "row long, doc_id long, piece int, start long, length long, ids_crc32 long")


def _top(mask: int, most: int) -> int:
    """The longest present length up to most, or 0."""
    return (mask & ((1 << (most + 1)) - 1)).bit_length() - 1 if most > 0 else 0


def best_two_fit(lengths: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Sequence number and offset of each piece; lengths are 1 to size."""
    order = np.argsort(lengths, kind="stable")
    bounds = np.searchsorted(lengths[order], np.arange(size + 2))
    left = np.diff(bounds)
    left[0] = 0
    mask = sum(1 << int(k) for k in np.flatnonzero(left))
    count = left.tolist()
    rev = sum(1 << (size - int(k)) for k in np.flatnonzero(left))  # bit size - k for length k

    def take(k: int) -> None:
        nonlocal mask, rev
        count[k] -= 1
        if not count[k]:
            mask &= ~(1 << k)
            rev &= ~(1 << (size - k))

    def give(k: int) -> None:
        nonlocal mask, rev
        count[k] += 1
        mask |= 1 << k
        rev |= 1 << (size - k)

    def pair(total: int) -> tuple[int, int] | None:
        """Two present lengths of that sum."""
        shift = size - total  # size - b = a + shift when a + b = total
        both = mask & (rev >> shift if shift >= 0 else rev << -shift) & ((1 << (total // 2 + 1)) - 1)
        while both:
            a = both.bit_length() - 1
            if a and (2 * a != total or count[a] > 1):
                return a, total - a
            both &= ~(1 << a)
        return None

    bins: list[list[int]] = []
    while mask:
        k = _top(mask, size)
        take(k)
        own, gap = [k], size - k
        while gap and (k := _top(mask, gap)) > 0:
            take(k)
            own.append(k)
            gap -= k
        if gap and mask:
            small = own[-1]
            for total in range(gap + small, small, -1):
                if found := pair(total):
                    give(small)
                    own[-1:] = [found[1], found[0]]
                    take(found[0])
                    take(found[1])
                    break
        bins.append(own)
    seq, off = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    nxt = bounds[:-1].copy()
    for i, own in enumerate(bins):
        at = 0
        for k in own:
            row = order[nxt[k]]
            nxt[k] += 1
            seq[row], off[row] = i, at
            at += k
    return seq, off


def pack(df: DataFrame, size: int = LENGTH, shard: int = SHARD_PIECES) -> DataFrame:
    """df (one row a piece, with a length column) plus sequence_id and offset."""
    n = df.where(F.col("length") < size).count()
    shards = max(1, -(-n // shard))
    key = F.pmod(F.xxhash64("row", "piece"), F.lit(shards)).cast("int")

    def packed(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["length", "row", "piece"], kind="stable")
        seq, off = best_two_fit(pdf["length"].to_numpy(), size)
        return pdf.drop(columns="shard").assign(sequence_id=(pdf["shard"].to_numpy(np.int64) << 32) + seq, offset=off)

    parts = df.withColumn("shard", key)
    return parts.repartition(max(shards, tasks(df.sparkSession)), "shard").groupBy("shard").applyInPandas(packed, plus(df, sequence_id="long", offset="long"))


def packed_documents(docs: DataFrame, path: str, length: int = LENGTH, end: int = END) -> DataFrame:
    from .common import staged

    return pack(staged(pieces(docs, path, length, end), "pieces"), length).drop("row")


def op5_packing(spark, sf_dir: str) -> DataFrame:
    return packed_documents(read(spark, sf_dir, "documents"), vocabulary())


QUERIES = {"op5_packing": op5_packing}
