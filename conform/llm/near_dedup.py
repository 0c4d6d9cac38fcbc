"""Near-duplicate documents by a chosen-path set similarity join over minwise tokens, confirmed on full sets.

Documents are sets of k-word shingles; equal sets are one class, whose smallest doc_id stands for it. Each of TREES
independent trees branches the classes by a minwise token at its root. A node of more than NODE classes chooses one
or two coordinates of a minwise sketch by a hash of its own path (1 / threshold on average, which
keeps the expected number of nodes that a similar pair shares from falling with depth) and branches by their values.
Nodes of at most NODE classes are compared exhaustively on sketches, in place. What is still large after DEPTH levels is a group
that minwise tokens can't tell apart. It is cut into blocks of NODE / 2 that all hold the same PIVOTS as well, so that its
similar classes join one component by way of these; later the classes outside of the group's largest component are compared
with all of it, block by block. So nothing is given up there, and the work is linear in a group that hangs together.

Recall: with threshold 0.85 a pair misses all 16 roots with probability 0.15^16; sketches pass a pair unless they
show it 5 standard deviations under the threshold. Links are confirmed on full sets, first along each node's maximum
spanning forest of sketch similarity; then, where a node still holds similar classes of different components,
inside the node with the sets at hand. So the work is linear in the rows of nodes and not in the pairs of a group.

Rows: null and empty texts and texts without words have no shingles and are linked with nothing; ties go to the
smallest doc_id; rows that share a doc_id are one document; a row with a null doc_id is compared with nothing and
is its own component. Extra columns don't matter.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batches, chunks, column, join_once, mapped, mix, plus, read, shingles, staged, tasks, utf8, word_hashes
from .substring_dedup import bit_filter, passes

SHINGLE = 5
TREES = 16
SKETCH = 128  # bytes, one of each minwise value
NODE = 2048
DEPTH = 12
PIVOTS = 64
TOKENS = 1 << 21  # tokens of a node counted at a time

_r = np.random.default_rng(4711)
_A = _r.integers(0, 1 << 32, TREES + SKETCH, dtype=np.uint32) | np.uint32(1)
_B = _r.integers(0, 1 << 32, TREES + SKETCH, dtype=np.uint32) | np.uint32(1)


def minwise(h: np.ndarray) -> np.ndarray:
    """TREES + SKETCH minwise values of a set of hashes."""
    lo, hi = (h & np.uint64(0xFFFFFFFF)).astype(np.uint32), (h >> np.uint64(32)).astype(np.uint32)
    out = np.full(TREES + SKETCH, 0xFFFFFFFF, np.uint32)
    for i in range(0, len(h), 1024):
        x = lo[i : i + 1024, None] * _A
        x += hi[i : i + 1024, None] * _B
        x ^= x >> np.uint32(15)
        x *= np.uint32(0x2C1B3C6D)
        np.minimum(out, x.min(axis=0), out=out)
    return out


def _signed(it: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    seeds = mix(np.arange(1, TREES + 1, dtype=np.uint64))
    for batch, b, o in batches(it):
        sets = shingles(*word_hashes(b, o), k)
        n = np.array([len(s) for s in sets], np.int64)
        low = np.array([mix(s).sum(dtype=np.uint64) if len(s) else 0 for s in sets], np.uint64)
        high = np.array([np.bitwise_xor.reduce(mix(s + np.uint64(7))) if len(s) else 0 for s in sets], np.uint64)
        m = np.array([minwise(s) for s in sets], np.uint32).reshape(len(sets), -1)
        roots = mix(m[:, :TREES].astype(np.uint64) + seeds).view(np.int64)
        sketch = m[:, TREES:] >> np.uint32(7)
        sketch = sketch.astype(np.uint8)
        yield pa.RecordBatch.from_arrays([
            column(batch, "doc_id").cast(pa.int64()), pa.array(n), pa.array(low.view(np.int64)), pa.array(high.view(np.int64)),
            pa.ListArray.from_arrays(pa.array(np.arange(0, roots.size + 1, TREES, dtype=np.int32)), pa.array(roots.ravel())),
            pa.array([x.tobytes() for x in sketch], pa.binary())], ["doc_id", "n_shingles", "low", "high", "roots", "sketch"])


def signatures(docs: DataFrame, k: int = SHINGLE) -> DataFrame:
    return mapped(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), lambda it: _signed(it, k),
                  "doc_id long, n_shingles long, low long, high long, roots array<bigint>, sketch binary")


def _whole_groups(it: Iterator[pa.RecordBatch], key: str = "key") -> Iterator[pa.Table]:
    """Tables that end where a key ends; rows come sorted by key."""
    rest: list[pa.RecordBatch] = []
    for batch in it:
        if not batch.num_rows:
            continue
        k = column(batch, key).to_numpy(zero_copy_only=False)
        cut = int(np.searchsorted(k, k[-1]))
        if cut or (rest and column(rest[-1], key)[-1].as_py() != k[0]):
            if rest or cut:
                t = pa.Table.from_batches([*rest, *([batch.slice(0, cut)] if cut else [])])
                yield t
            rest = []
        rest.append(batch.slice(cut))
    if rest:
        yield pa.Table.from_batches(rest)


def _groups(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    k = t["key"].to_numpy()
    at = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]]))
    return at, np.diff(np.append(at, len(k)))


def _same(a: np.ndarray) -> np.ndarray:
    """Equal sketch values of all pairs of a node; a few rows at a time."""
    out = np.empty((len(a), len(a)), np.int16)
    for i in range(0, len(a), 32):
        out[i : i + 32] = (a[i : i + 32, None, :] == a[None, :, :]).sum(-1, dtype=np.int16)
    return out


def _forest_edges(same: np.ndarray, least: int) -> list[tuple[int, int]]:
    """Maximum spanning forest of a node, grown from one member to the next."""
    n = len(same)
    best, by, out = np.full(n, -1, np.int32), np.zeros(n, np.int64), []
    left = np.ones(n, bool)
    for _ in range(n):
        u = int(np.argmax(np.where(left, best, -2)))
        if best[u] >= least:
            out.append((int(by[u]), u))
        left[u] = False
        up = left & (same[u] > best)
        best[up], by[up] = same[u][up], u
    return out


class Forest(dict):
    def find(self, x):
        while (p := self.get(x, x)) != x:
            self[x] = self.get(p, p)
            x = p
        return x

    def join(self, x, y) -> bool:
        x, y = self.find(x), self.find(y)
        if x != y:
            self[max(x, y)] = min(x, y)
        return x != y


def _least_same(threshold: float) -> int:
    return int(np.floor(SKETCH * threshold - 5 * np.sqrt(SKETCH * threshold * (1 - threshold))))


def _spanned(it: Iterator[pa.RecordBatch], least: int) -> Iterator[pa.RecordBatch]:
    """Edges of each node's maximum spanning forest over passing sketches."""
    for t in _whole_groups(it):
        at, size = _groups(t)
        rep = t["rep"].to_numpy()
        sk = np.frombuffer(b"".join(t["sketch"].to_pylist()), np.uint8).reshape(-1, SKETCH)
        two = at[size == 2]
        ok = two[(sk[two] == sk[two + 1]).sum(1) >= least]
        a, b = [rep[ok]], [rep[ok + 1]]
        for i, n in zip(at[size > 2].tolist(), size[size > 2].tolist(), strict=True):
            edges = _forest_edges(_same(sk[i : i + n]), least)
            if edges:
                e = np.array(edges) + i
                a.append(rep[e[:, 0]])
                b.append(rep[e[:, 1]])
        a, b = np.concatenate(a), np.concatenate(b)
        yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], ["a", "b"])


def _open(it: Iterator[pa.RecordBatch], least: int) -> Iterator[pa.RecordBatch]:
    """Of each node the members with a passing sketch in another component; node is named by its members."""
    for t in _whole_groups(it):
        at, size = _groups(t)
        rep, comp = t["rep"].to_numpy(), t["comp"].to_numpy()
        sk = np.frombuffer(b"".join(t["sketch"].to_pylist()), np.uint8).reshape(-1, SKETCH)
        keys, reps, comps = [], [], []
        for i, n in zip(at.tolist(), size.tolist(), strict=True):
            c = comp[i : i + n]
            if (c == c[0]).all():
                continue
            hit = ((_same(sk[i : i + n]) >= least) & (c[:, None] != c[None, :])).any(1)
            if hit.any():
                r = np.sort(rep[i : i + n][hit])
                name = mix(mix(r.astype(np.uint64)).sum(keepdims=True, dtype=np.uint64))[0]
                order = np.argsort(rep[i : i + n][hit])
                keys.append(np.full(len(r), name, np.uint64))
                reps.append(r)
                comps.append(c[hit][order])
        if keys:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys).view(np.int64)), pa.array(np.concatenate(reps)), pa.array(np.concatenate(comps))], ["key", "rep", "comp"])


def _linked(x: np.ndarray, y: np.ndarray, part: int, whole: int) -> bool:
    small, big = min(len(x), len(y)), max(len(x), len(y))
    if small * whole < big * part or not small:
        return False
    both = len(x) + len(y) - len(np.unique(np.concatenate([x, y])))
    return both * whole >= part * (len(x) + len(y) - both)


def _common(own: list[np.ndarray]) -> np.ndarray:
    """Common tokens of all pairs of sorted sets, counted over the holders of each token; a range of tokens at a time."""
    n, size = len(own), sum(map(len, own))
    out = np.zeros((n, n), np.int32)
    edges = np.linspace(0, 2.0**64, -(-size // TOKENS) + 1)[1:-1].astype(np.uint64)
    cuts = [np.concatenate([[0], np.searchsorted(x, edges), [len(x)]]) for x in own]
    for r in range(len(edges) + 1):
        some = [x[c[r] : c[r + 1]] for x, c in zip(own, cuts, strict=True)]
        sizes = np.array([len(x) for x in some])
        if not sizes.any():
            continue
        token = np.unique(np.concatenate(some), return_inverse=True)[1].astype(np.int32)
        order = np.argsort(token, kind="stable")
        begin = np.searchsorted(token[order], np.arange(token.max() + 2))
        holders, first = np.repeat(np.arange(n, dtype=np.int32), sizes)[order], np.concatenate([[0], np.cumsum(sizes)])
        for u in range(n):
            for lo in range(first[u], first[u + 1], 4096):
                mine = token[lo : min(lo + 4096, first[u + 1])]
                span_ = begin[mine + 1] - begin[mine]
                ends = np.cumsum(span_)
                out[u] += np.bincount(holders[np.repeat(begin[mine] - ends + span_, span_) + np.arange(ends[-1])], minlength=n).astype(np.int32)
    return out


def _confirmed_inside(it: Iterator[pa.RecordBatch], part: int, whole: int) -> Iterator[pa.RecordBatch]:
    """New links between components inside each node."""
    for t in _whole_groups(it):
        at, rows = _groups(t)
        rep, comp, sets = t["rep"].to_numpy(), t["comp"].to_numpy(), t["hashes"]
        a, b = [], []
        for i, n in zip(at.tolist(), rows.tolist(), strict=True):
            own, f, names = [np.frombuffer(sets[j].as_buffer(), np.uint64) for j in range(i, i + n)], Forest(), comp[i : i + n]
            size = np.array([len(x) for x in own])
            common = _common(own)
            for u in range(n):
                both = common[u].astype(np.int64)
                hit = (whole * both >= part * (size[u] + size - both)) & (names != names[u])
                hit[: u + 1] = False
                for v in np.flatnonzero(hit).tolist():
                    if f.join(int(names[u]), int(names[v])):
                        a.append(rep[i + u])
                        b.append(rep[i + v])
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])


def _in_order(df: DataFrame, *more: str) -> DataFrame:
    return df.repartition(tasks(df.sparkSession), "key").sortWithinPartitions("key", *more)


def nodes(classes: DataFrame, threshold: float) -> tuple[DataFrame, DataFrame | None]:
    """key, rep, sketch: the rows of all nodes to compare, and of those that branching leaves large; classes: rep, roots, sketch.
    1 / threshold - 1 of the nodes branch by a second coordinate."""
    at = staged(classes.select(F.explode("roots").alias("key"), "rep"), "roots")
    size = staged(at.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "node-sizes")
    at = staged(at.join(size, "key").join(classes.select("rep", "sketch"), "rep"), "nodes")
    small, large = [at.where(F.col("n") <= NODE).select("key", "rep", "sketch")], at.where(F.col("n") > NODE)
    for _ in range(DEPTH):
        if large.isEmpty():
            return _union(small), None
        pick = lambda salt: F.pmod(F.xxhash64("key", F.lit(salt)), F.lit(SKETCH)).cast("int")
        value = lambda c: F.expr("substring(sketch, at + 1, 1)")  # noqa: E731, ARG005
        second = F.pmod(F.xxhash64("key", F.lit(3)), F.lit(1000)) < int((1 / threshold - 1) * 1000)
        ways = F.when(second, F.array(pick(1), pick(2))).otherwise(F.array(pick(1)))
        below = large.select("key", "rep", "sketch", F.explode(F.array_distinct(ways)).alias("at"))
        below = staged(below.select(F.xxhash64("key", "at", value("at")).alias("key"), "rep", "sketch"), "branches")
        size = staged(below.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "node-sizes")
        at = staged(below.join(size, "key"), "nodes")
        small.append(at.where(F.col("n") <= NODE).select("key", "rep", "sketch"))
        large = at.where(F.col("n") > NODE)
    return _union(small), None if large.isEmpty() else staged(large, "large-nodes")


def _in_blocks(large: DataFrame) -> DataFrame:
    """key, rep, sketch: blocks of the large nodes, each with the pivots of its node as well."""
    chance = F.pmod(F.xxhash64("rep"), F.lit(1 << 30))
    blocks = F.ceil(F.col("n") / (NODE // 2)).cast("int")
    pivots = large.where(chance * F.col("n") < PIVOTS * (1 << 30)).withColumn("block", F.explode(F.sequence(F.lit(0), blocks - 1)))
    both = large.withColumn("block", F.pmod(F.xxhash64("rep", F.lit(1)), blocks).cast("int")).unionByName(pivots)
    return both.select(F.xxhash64("key", "block").alias("key"), "rep", "sketch").distinct()


def _open_blocks(large: DataFrame, comps: DataFrame) -> DataFrame:
    """key, rep, sketch, comp: pairs of blocks of large nodes, at least one of a pair from outside of its node's largest component."""
    labelled = staged(large.join(comps, "rep", "left").withColumn("comp", F.coalesce("comp", "rep")), "large-nodes")
    main = labelled.groupBy("key", "comp").agg(F.count(F.lit(1)).alias("k")).groupBy("key").agg(F.max(F.struct("k", "comp")).alias("top"), F.sum("k").alias("all"))
    main = main.select("key", F.col("top.comp").alias("main"), (F.col("all") - F.col("top.k")).alias("outside"), "all").where("outside > 0")
    wide = join_once(labelled, staged(main, "large-groups"), ["key"], "all").withColumns({
        "few": F.col("comp") != F.col("main"), "many": F.ceil(F.col("n") / (NODE // 2)).cast("int"), "sides": F.ceil(F.col("outside") / (NODE // 2)).cast("int")})
    own = wide.withColumn("block", F.when(F.col("few"), F.pmod(F.xxhash64("rep"), F.col("sides"))).otherwise(F.col("sides") + F.pmod(F.xxhash64("rep"), F.col("many"))).cast("int"))
    every, outer = F.sequence(F.lit(0), F.col("sides") + F.col("many") - 1), F.sequence(F.lit(0), F.col("sides") - 1)
    own = own.withColumn("other", F.explode(F.when(F.col("few"), every).otherwise(outer)))
    pair = F.xxhash64("key", F.least("block", "other"), F.greatest("block", "other"))
    return own.select(pair.alias("key"), "rep", "sketch", "comp")


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _contracted(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The links of one batch as stars of the same components."""
    for batch in it:
        f = Forest()
        for u, v in zip(column(batch, "u").to_pylist(), column(batch, "v").to_pylist(), strict=True):
            f.join(u, v)
        members = list(f)
        yield pa.RecordBatch.from_arrays([pa.array(members, pa.int64()), pa.array([f.find(m) for m in members], pa.int64())], ["u", "v"])


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """rep, comp: the smallest member of the component of every linked rep (alternating star contraction)."""
    edges = links.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v")
    edges = staged(mapped(edges, _contracted, "u long, v long"), "edges")
    before = None
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        large = staged(large, "stars")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e")).select("e.u", "e.v")
        edges = staged(small.where("u <> v").distinct(), "stars")
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    own = edges.select(F.col("u").alias("rep"), F.col("v").alias("comp"))
    return own.unionByName(edges.select(F.col("v").alias("rep"), F.col("v").alias("comp")).distinct())


def full_sets(docs: DataFrame, reps: DataFrame, k: int) -> DataFrame:
    """rep, hashes of the reps; a bit filter over their ids keeps other texts from being hashed."""
    reps = staged(reps.distinct(), "reps")
    sent = docs.sparkSession.sparkContext.broadcast(bit_filter(reps.select(F.xxhash64("rep").alias("h"))))

    def hashed(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = sent.value
        for batch in it:
            keep = passes(words, column(batch, "h").to_numpy().view(np.uint64))
            batch = batch.filter(pa.array(keep))
            b, o = utf8(column(batch, "text"))
            for i, j in chunks(o):
                sets = shingles(*word_hashes(b[o[i] : o[j]], o[i : j + 1] - o[i]), k)
                yield pa.RecordBatch.from_arrays([column(batch, "doc_id").slice(i, j - i), pa.array([s.tobytes() for s in sets], pa.binary())], ["rep", "hashes"])

    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where("doc_id IS NOT NULL").withColumn("h", F.xxhash64("doc_id"))
    own = mapped(src, hashed, "rep long, hashes binary").join(reps, "rep", "left_semi")
    return staged(own.groupBy("rep").agg(F.min("hashes").alias("hashes")), "sets")


def _confirm(it: Iterator[pa.RecordBatch], part: int, whole: int) -> Iterator[pa.RecordBatch]:
    for batch in it:
        x, y = column(batch, "x"), column(batch, "y")
        ok = [_linked(np.frombuffer(p.as_py(), np.uint64), np.frombuffer(q.as_py(), np.uint64), part, whole) for p, q in zip(x, y, strict=True)]
        yield pa.RecordBatch.from_arrays([column(batch, "a"), column(batch, "b")], ["a", "b"]).filter(pa.array(ok, pa.bool_()))


def near_duplicates(docs: DataFrame, k: int = SHINGLE, part: int = 85, whole: int = 100) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row; links hold whole * common >= part * union shingles."""
    least = _least_same(part / whole)
    signed = staged(signatures(docs, k), "signatures")
    there = signed.where("n_shingles > 0 AND doc_id IS NOT NULL")
    same = staged(there.groupBy("low", "high", "n_shingles").agg(F.min("doc_id").alias("rep")), "classes")
    classes = there.join(same.select(F.col("rep").alias("doc_id"), "low", "high", "n_shingles"), ["doc_id", "low", "high", "n_shingles"], "left_semi")
    classes = classes.select(F.col("doc_id").alias("rep"), "roots", "sketch").dropDuplicates(["rep"])
    at, large = nodes(classes, part / whole)
    blocks = at if large is None else at.unionByName(_in_blocks(large))
    pairs = staged(mapped(_in_order(blocks, "rep"), lambda it: _spanned(it, least), "a long, b long").distinct(), "pairs")
    sets = full_sets(docs, pairs.select(F.explode(F.array("a", "b")).alias("rep")), k)
    side = lambda old, key, name: old.join(sets.withColumnsRenamed({"rep": key, "hashes": name}), key)
    links = staged(mapped(side(side(pairs, "a", "x"), "b", "y"), lambda it: _confirm(it, part, whole), "a long, b long"), "links")
    comps = staged(components(links), "components")
    labelled = at.join(comps, "rep", "left").select("key", "rep", "sketch", F.coalesce("comp", "rep").alias("comp"))
    if large is not None:
        labelled = labelled.unionByName(_open_blocks(large, comps))
    still = staged(mapped(_in_order(labelled, "rep"), lambda it: _open(it, least), "key long, rep long, comp long").distinct(), "open")
    more = mapped(_in_order(still.join(sets, "rep"), "rep"), lambda it: _confirmed_inside(it, part, whole), "a long, b long")
    more = staged(more, "links")
    if not more.isEmpty():
        named = lambda df, c: df.join(comps.withColumnsRenamed({"rep": c, "comp": f"{c}_comp"}), c, "left").withColumn(c, F.coalesce(f"{c}_comp", c)).drop(f"{c}_comp")
        upper = staged(components(named(named(more, "a"), "b")).select(F.col("rep").alias("comp"), F.col("comp").alias("top")), "components")
        low = comps.join(upper, "comp", "left").select("rep", F.coalesce("top", "comp").alias("comp"))
        alone = upper.join(comps.select(F.col("rep").alias("comp")), "comp", "left_anti").select(F.col("comp").alias("rep"), F.col("top").alias("comp"))
        comps = staged(low.unionByName(alone), "components")
    final = staged(same.join(comps, "rep", "left").select("low", "high", "n_shingles", F.coalesce("comp", "rep").alias("comp")), "labels")
    alone = signed.where("n_shingles = 0 OR doc_id IS NULL").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    out = join_once(there.select("doc_id", "low", "high", "n_shingles"), final, ["low", "high", "n_shingles"])
    out = out.select("doc_id", "n_shingles", F.col("comp").alias("component_id")).unionByName(alone)
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def op1_near_dedup(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(read(spark, sf_dir, "documents").select("doc_id", "text"))


QUERIES = {"op1_near_dedup": op1_near_dedup}
