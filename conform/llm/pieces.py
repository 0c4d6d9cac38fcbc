"""Encoding and decoding with sentence pieces: unigram Viterbi over a double-array trie.

The pieces come from a public model file whose path is a parameter; nothing is trained. A piece's log score is that of
its rank under Zipf's law (a BPE file has ranks in place of likelihoods), or the file's own with zipf=False. A text gets
a leading space, spaces become whitespace markers, and the path of pieces with the highest sum of log scores wins; a
character that no piece covers scores 10 under the lowest piece and is written as its bytes. Decoding joins pieces,
turns markers into spaces, bytes into characters, and takes off the leading space.

No piece holds a marker after another character, so the best path of a text is made of the best paths of its units (a
run of spaces and what follows up to the next). Each worker segments a distinct unit once, many units at a time: all
starts walk the trie together, and the best sums move on place by place over all units. Longer units go one by one.

Rows: null and empty texts have no pieces; a marker character in a text is read as a space (round_trip is then false);
ties between paths are broken by place and length, everywhere alike; repeated rows stay; long texts are read whole.
"""

from __future__ import annotations

import re
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import column, mapped, plus, read

MARK = "▁"
PENALTY = 10.0
LONG = 64  # bytes; longer units are segmented one by one
CACHE = 800_000
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6


def model_path(name: str = "piece_bpe_32k.model") -> str:
    from conform import _tokenizer_assets

    return _tokenizer_assets.path(name)


def fields(raw: bytes) -> Iterator[tuple[int, object]]:
    """Fields of a protocol-buffer message: number and value."""

    def varint(i: int) -> tuple[int, int]:
        x = s = 0
        while True:
            x |= (raw[i] & 127) << s
            s, i = s + 7, i + 1
            if raw[i - 1] < 128:
                return x, i

    i = 0
    while i < len(raw):
        k, i = varint(i)
        kind = k & 7
        if kind == 0:
            v, i = varint(i)
        elif kind == 1:
            v, i = raw[i : i + 8], i + 8
        elif kind == 2:
            n, i = varint(i)
            v, i = raw[i : i + n], i + n
        else:
            v, i = raw[i : i + 4], i + 4
        yield k >> 3, v


def load(path: str, zipf: bool = True) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """Pieces, log scores and kinds of a model file."""
    names, scores, kinds = [], [], []
    with open(path, "rb") as f:
        for number, value in fields(f.read()):
            if number == 1:
                own = dict(fields(value))
                names.append(own.get(1, b""))
                scores.append(struct.unpack("<f", own[2])[0] if 2 in own else 0.0)
                kinds.append(own.get(3, NORMAL))
    kinds = np.array(kinds)
    scores = np.array(scores)
    if zipf:
        own = np.flatnonzero(kinds == NORMAL)
        order = own[np.argsort(-scores[own], kind="stable")]
        scores[order] = -np.log(np.arange(2, len(order) + 2)) - np.log(np.log(len(order) + 2))
    return names, scores, kinds


class Trie:
    """A double-array trie over bytes: the child of s by byte b is base[s] + b + 1 if check says that it belongs to s."""

    def __init__(self, words: list[bytes], values: list[int]):
        tree: list[dict[int, int]] = [{}]
        value = [-1]
        for w, v in zip(words, values, strict=True):
            s = 0
            for b in w:
                if b not in tree[s]:
                    tree[s][b] = len(tree)
                    tree.append({})
                    value.append(-1)
                s = tree[s][b]
            value[s] = v
        size = 1 << 12
        used = np.zeros(size, bool)
        used[0] = True
        base, check, leaf = np.zeros(size, np.int32), np.full(size, -1, np.int32), np.full(size, -1, np.int32)
        leaf[0] = value[0]
        todo, low = [(0, 0)], 1
        while todo:
            node, at = todo.pop()
            kids = sorted(tree[node])
            if not kids:
                continue
            shifts = np.array(kids) + 1
            b = max(0, low - int(shifts[0]))
            while True:
                while b + 258 >= len(used):
                    used = np.concatenate([used, np.zeros(len(used), bool)])
                    base, check, leaf = (np.concatenate([x, np.full(len(x), f, np.int32)]) for x, f in ((base, 0), (check, -1), (leaf, -1)))
                if not used[b + shifts].any():
                    break
                b += 1
            base[at] = b
            used[b + shifts] = True
            for k, s in zip(kids, shifts.tolist(), strict=True):
                check[b + s] = at
                leaf[b + s] = value[tree[node][k]]
                todo.append((tree[node][k], b + s))
            while used[low : low + 64].mean() > 0.9:
                low += 64
        self.base, self.check, self.leaf = base, check, leaf


class Pieces:
    """Everything that encoding and decoding need; made on the driver and sent once."""

    def __init__(self, path: str, zipf: bool = True):
        names, self.score, self.kind = load(path, zipf)
        mark = MARK.encode()
        own = [i for i, k in enumerate(self.kind) if k in (NORMAL, USER) and names[i]]
        for i in own:
            n = names[i].decode()
            if MARK in n.lstrip(MARK) or (len(n) > 1 and "\n" in n):
                raise ValueError("a piece goes on after the end of a unit")
        self.trie = Trie([names[i] for i in own], own)
        self.byte = np.zeros(256, np.int32)
        shown = [n.replace(mark, b" ") if k in (NORMAL, USER) else b"" for n, k in zip(names, self.kind, strict=True)]
        for i in np.flatnonzero(self.kind == BYTE).tolist():
            b = int(names[i][3:5], 16)
            self.byte[b] = i
            shown[i] = bytes([b])
        self.shown = shown
        self.unknown = float(self.score[own].min()) - PENALTY
        self.longest = max(len(names[i]) for i in own)
        self.clear()

    def clear(self) -> None:
        self.at: dict[str, int] = {}
        self.ids: list[np.ndarray] = []
        self.sums: list[float] = []
        self.flat = None

    def matches(self, b: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Start, length and piece of all matches; stop: where the unit of each byte ends."""
        base, check, leaf = self.trie.base, self.trie.check, self.trie.leaf
        start = np.flatnonzero((b & 0xC0) != 0x80)
        state = np.zeros(len(start), np.int32)
        out = []
        wide = np.where(b >= 0xF0, 4, np.where(b >= 0xE0, 3, np.where(b >= 0xC0, 2, 1)))
        alone = np.zeros(len(b), bool)
        for n in range(1, self.longest + 1):
            on = start + n <= stop[start]
            start, state = start[on], state[on]
            if not len(start):
                break
            nxt = base[state] + b[start + n - 1] + 1
            ok = check[nxt] == state
            start, state = start[ok], nxt[ok]
            hit = leaf[state] >= 0
            if hit.any():
                out.append((start[hit], np.full(hit.sum(), n), leaf[state[hit]]))
                alone[start[hit][wide[start[hit]] == n]] = True
        rest = np.flatnonzero(((b & 0xC0) != 0x80) & ~alone)
        out.append((rest, wide[rest], np.full(len(rest), -1)))
        return tuple(np.concatenate(x) for x in zip(*out, strict=True))

    def segment(self, units: list[bytes]) -> tuple[list[np.ndarray], np.ndarray]:
        """Ids and score of the best path of each unit."""
        size = np.array([len(u) for u in units])
        begin = np.concatenate([[0], np.cumsum(size)])
        b = np.frombuffer(b"".join(units), np.uint8)
        s, n, p = self.matches(b, np.repeat(begin[1:], size))
        gain = np.where(p >= 0, self.score[p], self.unknown)
        places = np.arange(len(units)) + begin[:-1]  # one more place than bytes in each unit
        unit = np.repeat(np.arange(len(units)), size)[s]
        rel = s - begin[unit]
        best, how, back = np.full(len(b) + len(units), -np.inf), np.full(len(b) + len(units), -2), np.zeros(len(b) + len(units), np.int64)
        best[places] = 0
        at = s + unit
        order = np.lexsort((n, rel))
        rel, at, n, p, gain = rel[order], at[order], n[order], p[order], gain[order]
        edges = np.flatnonzero(np.concatenate([[True], (rel[1:] != rel[:-1]) | (n[1:] != n[:-1])])) if len(rel) else np.zeros(0, np.int64)
        for i, j in zip(edges.tolist(), [*edges[1:].tolist(), len(rel)], strict=True):  # one start and length: ends differ
            end = at[i:j] + n[i:j]
            total = best[at[i:j]] + gain[i:j]
            up = total > best[end]
            best[end[up]], how[end[up]], back[end[up]] = total[up], p[i:j][up], at[i:j][up]
        out, last = [], places + size
        how, back = how.tolist(), back.tolist()
        for k, (first, x) in enumerate(zip(places.tolist(), last.tolist(), strict=True)):
            ids: list[int] = []
            while x != first:
                y = back[x]
                if how[x] >= 0:
                    ids.append(how[x])
                else:
                    ids.extend(self.byte[list(units[k][y - first : x - first])][::-1].tolist())
                x = y
            out.append(np.array(ids[::-1], np.int32))
        return out, best[last]

    def _learn(self, units: set[str]) -> None:
        turn = sorted(units, key=lambda u: (len(u), u))
        raw = [u.replace(" ", MARK).encode() for u in turn]
        i = 0
        while i < len(turn):
            j = i + 1 if len(raw[i]) > LONG else min(len(turn), i + 20_000)
            while j > i + 1 and len(raw[j - 1]) > LONG:
                j -= 1
            ids, sums = self.segment(raw[i:j])
            for u, x, s in zip(turn[i:j], ids, sums.tolist(), strict=True):
                self.at[u] = len(self.ids)
                self.ids.append(x)
                self.sums.append(s)
            i = j
        self.flat = np.concatenate(self.ids) if self.ids else np.zeros(0, np.int32)
        self.begin = np.concatenate([[0], np.cumsum([len(x) for x in self.ids])])
        self.total = np.array(self.sums)

    def encode(self, texts: list[str]) -> list[tuple[np.ndarray, float]]:
        """Ids and log score of each text."""
        units = [_UNIT.findall(" " + t.replace(MARK, " ")) if t else [] for t in texts]
        if len(self.at) > CACHE:
            self.clear()
        new = {u for own in units for u in own if u not in self.at}
        if new:
            self._learn(new)
        out = []
        for own in units:
            at = np.fromiter(map(self.at.__getitem__, own), np.int64, len(own))
            if not len(at):
                out.append((np.zeros(0, np.int32), 0.0))
                continue
            first = self.begin[at]
            size = self.begin[at + 1] - first
            ends = np.cumsum(size)
            out.append((self.flat[np.repeat(first - ends + size, size) + np.arange(ends[-1])], float(self.total[at].sum())))
        return out

    def decode(self, ids: np.ndarray) -> str:
        raw = b"".join(map(self.shown.__getitem__, ids.tolist()))
        return (raw[1:] if raw[:1] == b" " else raw).decode("utf-8", "replace")


_UNIT = re.compile(r" +[^ \n]*|\n|[^ \n]+")


def encoded(docs: DataFrame, path: str, zipf: bool = True) -> DataFrame:
    """docs with ids, n_pieces, n_byte_pieces, log_score and round_trip (decoding gives the text back)."""
    docs = docs.drop("ids", "n_pieces", "n_byte_pieces", "log_score", "round_trip")
    sent = docs.sparkSession.sparkContext.broadcast(Pieces(path, zipf))

    def coded(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = sent.value
        is_byte = p.kind == BYTE
        for whole in it:
            for i in range(0, whole.num_rows, 500):
                batch = whole.slice(i, 500)
                texts = [t or "" for t in column(batch, "text").to_pylist()]
                got = p.encode(texts)
                at = np.concatenate([[0], np.cumsum([len(x) for x, _ in got])]).astype(np.int32)
                flat = np.concatenate([x for x, _ in got]) if got else np.zeros(0, np.int32)
                yield pa.RecordBatch.from_arrays([
                    *batch.columns, pa.ListArray.from_arrays(pa.array(at), pa.array(flat)), pa.array(np.diff(at).astype(np.int64)),
                    pa.array([int(is_byte[x].sum()) for x, _ in got], pa.int64()), pa.array([s for _, s in got], pa.float64()),
                    pa.array([p.decode(x) == t for (x, _), t in zip(got, texts, strict=True)])],
                    [*batch.schema.names, "ids", "n_pieces", "n_byte_pieces", "log_score", "round_trip"])

    return mapped(docs, coded, plus(docs, ids="array<int>", n_pieces="long", n_byte_pieces="long", log_score="double", round_trip="boolean"))


def decoded(rows: DataFrame, path: str, name: str = "decoded") -> DataFrame:
    """rows (with ids) and the text that the ids stand for; null ids give an empty text."""
    rows = rows.drop(name)
    sent = rows.sparkSession.sparkContext.broadcast(Pieces(path))

    def read_ids(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            texts = [sent.value.decode(np.array(x or [], np.int64)) for x in column(batch, "ids").to_pylist()]
            yield batch.append_column(name, pa.array(texts, pa.string()))

    return mapped(rows, read_ids, plus(rows, **{name: "string"}))


def op2_sentencepiece(spark, sf_dir: str) -> DataFrame:
    out = encoded(read(spark, sf_dir, "documents").select("doc_id", "text"), model_path())
    return out.select("doc_id", "n_pieces", "n_byte_pieces", F.round("log_score", 6).alias("log_score"), "round_trip", "ids")


QUERIES = {"op2_sentencepiece": op2_sentencepiece}
