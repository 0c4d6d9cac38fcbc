import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest

from conform.llm import fingerprint, html_text, line_dedup, lm, media, near_dedup, packing, pieces, quality, registry, substring_dedup

SCHEMA = "doc_id long, text string, n_lines long, score double, at int"  # with names that clash
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(LOWER))


@pytest.fixture(scope="module")
def odd(spark):
    r = random.Random(5)
    long = " ".join(r.choice("alpha beta gamma delta omega sigma kappa").capitalize() + str(r.randint(0, 999)) + r.choice(["", ".", "\n"]) for _ in range(30_000))
    rows = [(1, None), (2, ""), (3, " \n\t "), (4, long), (5, "one two. three"), (5, "one two. three"), (6, "one two. three"), (7, "Ünïcödé 日本 🙂\n\nx"), (None, "no id here"), (8, "a" * 5000)]
    return spark.createDataFrame([(i, t, 7, 0.5, 1) for i, t in rows], SCHEMA)


@pytest.fixture(scope="module")
def empty(odd):
    return odd.where("false")


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def test_registry_names():
    assert sorted(re.match(r"op(\d+)_", q)[1] for q in registry.queries()) == sorted(str(i) for i in range(1, 11))


def test_lines_equal_sql(spark, sf):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS FROM '{sf}/documents.parquet'")
    got = line_dedup.op6_line_dedup(spark, sf).toPandas().sort_values("doc_id").reset_index(drop=True)
    want = con.sql(line_dedup.ORACLE["op6_line_dedup"]).df().sort_values("doc_id").reset_index(drop=True)
    assert got[want.columns].astype(str).equals(want.astype(str))


def test_lines_odd_rows(spark, odd, empty):
    got = {(r["doc_id"], r["text"]): r for r in line_dedup.drop_common_lines(odd, 3).collect()}
    assert got[(1, "")]["n_lines"] == 1 and got[(3, " \n\t ")]["n_lines"] == 2
    assert sum(r["n_dropped"] for r in got.values()) >= 1 and (6, "") in got
    assert line_dedup.drop_common_lines(empty).count() == 0
    many = spark.createDataFrame([(i, "\n".join(["Same line", f"own {i}"] + [f"x{i}-{j}" for j in range(150)] + [" same LINE\t"])) for i in range(12)], "doc_id long, text string")
    for r in line_dedup.drop_common_lines(many).collect():
        assert r["n_dropped"] == 2 and r["text"].split("\n")[0] == f"own {r['doc_id']}" and r["text"].count("\n") == 150


def test_extra_columns_keep_their_names_and_values(spark):
    names = ["doc_id", "text", "b_doc", "b_th", "m_doc", "m_th", "h", "key", "row", "span_th", "line_th", "line_bits", "spans", "host", "at", "n", "first", "rep", "comp", "name", "chunks", "part", "low", "label", "stats"]
    line = "a line that many share without an end of its own but with quite enough words to make one span of twenty words or so\n"
    rows = [(i, line + f"own {i}.", *(f"{c}{i}" for c in names[2:])) for i in range(12)]
    df = spark.createDataFrame(rows, ", ".join(f"{c} {'long' if c == 'doc_id' else 'string'}" for c in names))
    for got in (line_dedup.drop_common_lines(df), substring_dedup.dedup_substrings(df), quality.scores(df, quality.fit(df, df.selectExpr("doc_id", "int(doc_id % 2) AS quality")))):
        kept = got.collect()
        assert len(kept) == 12 and set(names) <= set(got.columns)
        assert all(r[c] == f"{c}{r['doc_id']}" for r in kept for c in names[2:])
    assert near_dedup.near_duplicates(df).count() == media.media_features(df).count() == fingerprint.fingerprints(df).count() == 12
    assert lm.scores(df).count() == packing.packed_documents(df, packing.vocabulary()).count() == 12
    assert pieces.encoded(df, pieces.model_path()).count() == 12


def brute_components(rows, share=85):
    sets, comp = {}, {}
    for i, t in rows:
        w = words(t)
        if i is not None:
            sets[i] = {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} if w else set()
            comp[i] = i
    ids = sorted(sets)

    def find(x):
        while comp[x] != x:
            x = comp[x]
        return x

    holders = defaultdict(list)
    for i in ids:
        for s in sets[i]:
            holders[s].append(i)
    for i in ids:
        shared = Counter(j for s in sets[i] for j in holders[s] if j < i)
        for j, n in shared.items():
            if 100 * n >= share * (len(sets[i]) + len(sets[j]) - n):
                a, b = find(i), find(j)
                comp[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), find(i)) for i in ids}


def test_near_copies_equal_brute_force(spark, docs):
    r = random.Random(2)
    base = [f"w{r.randint(0, 400)}" for _ in range(120)]
    rows = [(x["doc_id"], x["text"]) for x in docs.collect()]
    for k in range(400):  # a group of near copies, some linked through others only
        w = list(base)
        for _ in range(r.randint(0, 4)):
            w[r.randrange(len(w))] = f"n{r.randint(0, 10**6)}"
        rows.append((10_000 + k, " ".join(w)))
    want = brute_components(rows)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    keep = near_dedup.NODE, near_dedup.DEPTH, near_dedup.PIVOTS
    try:
        for near_dedup.NODE, near_dedup.DEPTH, near_dedup.PIVOTS in (keep, (48, 12, 4), (48, 0, 4), (32, 1, 0)):  # branches, then blocks, with and without pivots
            got = {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in near_dedup.near_duplicates(df).collect()}
            assert got == want
    finally:
        near_dedup.NODE, near_dedup.DEPTH, near_dedup.PIVOTS = keep


def test_common_tokens_are_counted_in_ranges():
    r = np.random.default_rng(2)
    pool = r.integers(0, 1 << 64, 300, dtype=np.uint64)
    own = [np.unique(r.choice(pool, k)) for k in (5, 80, 200, 1, 150)]
    want = [[len(np.intersect1d(x, y)) for y in own] for x in own]
    keep = near_dedup.TOKENS
    try:
        for near_dedup.TOKENS in (keep, 37):
            assert near_dedup._common(own).tolist() == want
    finally:
        near_dedup.TOKENS = keep


def test_near_copies_odd_rows(odd, empty):
    got = near_dedup.near_duplicates(odd).collect()
    assert len(got) == 10 and all(r["kept"] for r in got if r["doc_id"] != 6)
    assert {r["component_id"] for r in got if r["doc_id"] in (5, 6)} == {5} and {r["n_shingles"] for r in got if r["doc_id"] in (1, 2, 3)} == {0}
    assert near_dedup.near_duplicates(empty).count() == 0


def test_sentence_pieces(spark, odd, empty, docs):
    own = pieces.Pieces(pieces.model_path())
    texts = [r["text"] for r in docs.limit(60).collect()] + ["", "a", "  two  spaces ", "日本語 テスト\nx", "🙂 é"]
    names, score, kind = pieces.load(pieces.model_path())
    table = {n: s for n, s, k in zip(names, score, kind) if k == pieces.NORMAL}
    for t, (ids, total) in zip(texts, own.encode(texts)):
        assert own.decode(ids) == t
        raw = (" " + t if t else "").replace(" ", pieces.MARK)
        best = [0.0] + [-1e18] * len(raw)  # plain Viterbi over characters
        for j in range(1, len(raw) + 1):
            for i in range(max(0, j - 48), j):
                s = table.get(raw[i:j].encode(), own.unknown if j - i == 1 else None)
                if s is not None and best[i] + s > best[j]:
                    best[j] = best[i] + s
        assert abs(best[-1] - total) < 1e-6
    got = pieces.encoded(odd, pieces.model_path()).collect()
    assert all(r["round_trip"] for r in got) and [r["n_pieces"] for r in got if r["doc_id"] in (1, 2)] == [0, 0]
    back = pieces.decoded(pieces.encoded(odd.where("doc_id > 2"), pieces.model_path()), pieces.model_path())
    assert back.where("decoded <> text").count() == 0
    assert pieces.encoded(empty, pieces.model_path()).count() == 0


def brute_spans(rows):
    """The same rule word by word: sentences, spans, first places."""
    parsed, seen = {}, defaultdict(list)
    for i, t in rows:
        sent, cur, last = [], [], None
        for m in re.finditer(r"[^\x20\x09-\x0D]+", t or ""):
            new = last is not None and (last[0][-1] in ".!?" or "\n" in t[last[1] : m.start()])
            if cur and (new or len(cur) == substring_dedup.MOST_WORDS):
                sent.append(cur)
                cur = []
            cur.append((m.group().translate(LOWER), m.start()))
            last = (m.group(), m.end())
        if cur:
            sent.append(cur)
        parsed[i] = sent
        for a in range(len(sent)):
            b, n = a, 0
            while b < len(sent) and (n < substring_dedup.SPAN_WORDS or b < a + 2):
                n += len(sent[b])
                b += 1
            if n >= substring_dedup.SPAN_WORDS and b >= a + 2:
                seen[tuple(w for s in sent[a:b] for w, _ in s)].append((i, a, b))
    gone = defaultdict(set)
    for places in seen.values():
        first = min(places)
        for i, a, b in places:
            if (i, a, b) != first:
                gone[i].update(range(a, b))
    out = {}
    for i, t in rows:
        t, sent = t or "", parsed[i]
        cut = [s[0][1] for s in sent] + [len(t)]
        drop = [(cut[k], cut[k + 1]) for k in sorted(gone[i])]
        for a, b in reversed(drop):
            t = t[:a] + t[b:]
        out[i] = (len(sent), len(gone[i]), t)
    return out


def test_substrings_equal_brute_force(docs):
    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]
    got = {r["doc_id"]: (r["n_sentences"], r["n_removed"], r["text"]) for r in substring_dedup.dedup_substrings(docs.select("doc_id", "text")).collect()}
    assert got == brute_spans(rows)


def test_substrings_odd_rows(spark, odd, empty):
    got = substring_dedup.dedup_substrings(odd).collect()
    assert len(got) == 10 and all(r["n_removed"] == 0 for r in got)
    passage = "The quick brown fox jumps over the lazy dog again. It never stops to look around at all. Nobody knows why it does so."
    two = spark.createDataFrame([(1, f"Own start here. {passage} Own end."), (2, f"Another one. {passage} Other end."), (3, f"{passage} {passage}")], "doc_id long, text string")
    text = {r["doc_id"]: r["text"] for r in substring_dedup.dedup_substrings(two).collect()}
    assert text[1].count("fox") == 1 and text[2] == "Another one. Other end." and "fox" not in text[3]
    assert substring_dedup.dedup_substrings(empty).count() == 0


def test_substrings_without_sentence_ends(spark):
    r = random.Random(8)
    new = lambda n: " ".join(f"w{r.randrange(10**9)}" for _ in range(n))
    passage = new(51)
    rows = [(k, f"{new(k)} {passage} {new(k)}") for k in range(1, 18)] + [(90, f'{new(9)}." {new(7)}.) {passage[:0]}{passage} {new(3)}')]
    got = {x["doc_id"]: x["text"] for x in substring_dedup.dedup_substrings(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1] == rows[0][1]
    for k, t in rows[1:]:
        own, left = t.split(passage), passage.split()
        assert got[k].startswith(own[0]) and got[k].endswith(own[1]) and sum(w in got[k].split() for w in left) <= 31


def test_language_model(spark, docs, odd, empty):
    a = {r["doc_id"]: r for r in lm.scores(docs).collect()}
    b = {r["doc_id"]: r for r in lm.scores(docs, 0).collect()}  # counts by a shuffled join
    assert all(abs(a[i]["score"] - b[i]["score"]) < 1e-9 and a[i]["base_score"] == b[i]["base_score"] for i in a)
    toks = {r["doc_id"]: words(r["text"]) + [None] for r in docs.collect()}
    c = Counter(w for i, t in toks.items() if zlib.crc32(str(i).encode()) % 5 != 1 for w in t)
    n, v = sum(c.values()), len(c)
    for i, t in toks.items():
        r = a[i]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(t), sum(c[w] > 0 for w in t), n)
        assert abs(r["base_score"] - sum(np.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in t)) < 1e-6
    # the mix of estimates, word by word, with the weights that were learned
    w = {}
    keep = lm.learn
    try:
        lm.learn = lambda *x: w.setdefault("model", keep(*x))
        lm.scores(docs).count()
    finally:
        lm.learn = keep
    weights = w["model"][0].weights
    trained = {i: t for i, t in toks.items() if zlib.crc32(str(i).encode()) % 5 != 1}
    pairs, first = Counter(p for t in trained.values() for p in zip(["<"] + t, t)), Counter({"<": len(trained)})
    for k, x in c.items():
        first[k] = x  # an end is no context, and no word stands after one
    for i, t in toks.items():
        want = 0
        for before, word in zip(["<"] + t, t):
            m = weights[lm.Learned.bucket(np.array([first[before]]))[0]]
            want += np.log10((m[0] * pairs[before, word] / first[before] if first[before] else 0) + m[1] * c[word] / n + m[2] / (v + 1))
        assert abs(a[i]["score"] - want) < 1e-9 * max(1, abs(want))
    held = [r for r in a.values() if r["held_out"]]
    assert sum(r["score"] for r in held) > sum(r["base_score"] for r in held)
    assert len(lm.scores(odd).collect()) == 10 and lm.scores(empty).count() == 0


def test_large_vocabulary_is_looked_up_by_batches(spark, monkeypatch):
    r = random.Random(11)
    rows = [(i if i % 50 else None, " ".join(["the"] * r.randrange(3) + [f"w{int(r.paretovariate(0.3)) % 10**7}" for _ in range(r.randrange(12))])) for i in range(4000)]
    df, kept = spark.createDataFrame([*rows, (7, None), (8, "")], "doc_id long, text string").repartition(3), {}
    keep = lm.staged
    monkeypatch.setattr(lm, "staged", lambda x, name: kept.setdefault(name, keep(x, name)))
    order = lambda got: sorted(((-1 if x["doc_id"] is None else x["doc_id"], x["n_tokens"], x["n_known"], x["base_score"], x["score"]) for x in got.collect()))
    large = order(lm.scores(df, 0))
    assert max(kept[k].count() for k in kept if k != "words") <= 12  # a row a batch of texts, not a row a text
    kept.clear()
    small = order(lm.scores(df))
    assert len(small) == len(large) == 4002 and [x[:3] for x in small] == [x[:3] for x in large]
    assert np.allclose([x[3:] for x in small], [x[3:] for x in large], rtol=1e-12)


def test_em_raises_likelihood():
    r = random.Random(4)
    rows = [(r.randint(1, 3), r.random(), r.random() / 50, r.randint(1, 9)) for _ in range(200)]
    like = lambda w: sum(n * np.log(w[b] @ np.array([p2, p1, 1e-3])) for b, p2, p1, n in rows)
    one, many = lm.expectation_maximisation(rows, 999, 1), lm.expectation_maximisation(rows, 999, 40)
    assert like(many) >= like(one) and np.allclose(many.sum(1), 1)


def test_packing(spark, docs, odd, empty):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.vocabulary())
    got = packing.packed_documents(docs, packing.vocabulary()).toPandas()
    text = {r["doc_id"]: r["text"] for r in docs.collect()}
    for i, own in got.groupby("doc_id"):
        ids = np.array(tok.encode(text[i] or "", add_special_tokens=False).ids + [0], "<u4")
        own = own.sort_values("piece")
        assert own["length"].sum() == len(ids) and own["start"].tolist() == list(range(0, len(ids), 2048))
        assert [zlib.crc32(ids[s : s + n].tobytes()) for s, n in zip(own["start"], own["length"])] == own["ids_crc32"].tolist()
    for _, s in got.groupby("sequence_id"):
        s = s.sort_values("offset")
        assert s["offset"].tolist() == [0, *np.cumsum(s["length"])[:-1]] and s["length"].sum() <= 2048
    assert got["sequence_id"].nunique() <= -(-got["length"].sum() // 2048) * 1.02 + 4
    assert packing.packed_documents(odd, packing.vocabulary()).where("piece = 0").count() == 10 and packing.packed_documents(empty, packing.vocabulary()).count() == 0


def test_ids_equal_the_tokenizers():
    from tokenizers import Tokenizer

    tok, enc, r = Tokenizer.from_file(packing.vocabulary()), packing.Encoder(packing.vocabulary()), random.Random(3)
    common = [chr(c) for c in (9, 10, 13, *range(32, 127), *range(0xA1, 0x250), *range(0x2010, 0x2028), *range(0x2030, 0x205F), 0x20AC)]
    few = list("'''  strevmld SRE 12.,\"\u0130\u03a3\u0301\u017f\u65e5<|\u0181\u0244\u2028\x0b")
    texts = ["".join(r.choices((common, few + common[:90], few)[k % 3], k=r.randint(0, 60))) for k in range(3000)]
    for packing.SEGMENT in (packing.SEGMENT, 23):  # whole texts, then texts cut at white space
        try:
            got = list(enc.encode(texts))
        finally:
            packing.SEGMENT = 1 << 20
        assert [g.tolist() for g in got] == [tok.encode(t, add_special_tokens=False).ids for t in texts]


def test_best_two_fit_swaps():
    seq, off = packing.best_two_fit(np.array([60, 30, 25, 14, 11]), 100)  # greedy 60+30 leaves 10; 25+14 fills it better
    assert len(set(seq.tolist())) == 2 and sorted(off[seq == seq[0]].tolist()) == [0, 60, 85]
    r = random.Random(1)
    for _ in range(30):
        size = np.array([r.randint(1, 50) for _ in range(r.randint(1, 60))])
        seq, off = packing.best_two_fit(size, 50)
        for s in set(seq.tolist()):
            own = np.flatnonzero(seq == s)
            own = own[np.argsort(off[own])]
            assert off[own].tolist() == [0, *np.cumsum(size[own])[:-1]] and size[own].sum() <= 50


def test_quality(spark, odd, empty):
    d = "/root/testdata/sf0.01"
    got = quality.op7_quality(spark, d).toPandas().merge(spark.read.parquet(f"{d}/labels.parquet").toPandas(), on="doc_id")
    held = got[got["held_out"]]
    assert (held["predicted"] == held["quality"]).mean() > 0.93 and got["score"].between(0, 1).all()
    labels = spark.createDataFrame([(4, 1), (5, 0), (7, 1), (99, 1)], "doc_id long, quality int")
    out = quality.scores(odd, quality.fit(odd, labels)).collect()
    assert len(out) == 10 and len({r["score"] for r in out if r["doc_id"] in (1, 2)}) == 1
    assert quality.fit(odd, labels.where("false")) == 0.5 and quality.scores(empty, 0.5).count() == 0


def plain_stats(text):
    """Distinct words with counts and the statistics of a text, word by word."""
    raw, w = (text or "").encode(), re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode())
    if not w:
        return {}, [0.0] * len(quality.STATS)
    low = [x.lower() for x in w]
    kind = Counter("u" if 65 <= c <= 90 else "l" if 97 <= c <= 122 else "d" if 48 <= c <= 57 else "s" if c in b" \t\n\x0b\x0c\r" else "w" if c >= 128 else "g" for c in raw)
    count = Counter(low)
    lines = raw.split(b"\n")
    heads, sizes = [], []
    for line in lines:
        own = re.findall(rb"[^\x20\x09-\x0D]+", line)
        if own:
            heads.append(own[0].lower())
            sizes.append(len(own))
    sign = lambda x: sum(33 <= c <= 126 and not (48 <= c <= 57 or 65 <= c <= 90 or 97 <= c <= 122) or c < 9 or 14 <= c < 32 or c == 127 for c in x)
    upper = lambda x: sum(65 <= c <= 90 for c in x)
    lower = lambda x: sum(97 <= c <= 122 or c >= 128 for c in x)
    n, p = len(w), np.array(list(count.values())) / len(w)
    pairs = set(zip(low, low[1:]))
    return count, [np.log1p(len(raw)), np.log1p(n), *(kind[k] / len(raw) for k in "udsgw"), sum(map(len, w)) / n, np.log1p(max(map(len, w))), len(count) / n, p.max(),
                   np.log1p(len(lines) - 1), len(set(heads)) / len(heads), np.log1p(n / len(heads)), sum(c in b"!.?" for c in raw) / n, raw.count(b",") / n,
                   sum(sign(x) >= 2 for x in w) / n, sum(upper(x) >= 2 and not lower(x) for x in w) / n, 1 - len(pairs) / max(1, n - 1), -(p * np.log(p)).sum() / np.log(n + 1)]


def plain_score(m, text):
    """The score with every pair of features multiplied out."""
    count, stats = plain_stats(text)
    x = Counter()
    norm = np.sqrt(sum(np.log1p(k) ** 2 for k in count.values()))
    for w, k in count.items():
        b = np.frombuffer(w, np.uint8)
        h = int(quality.word_hashes(b, np.array([0, len(b)]))[0][0])
        x[(h % quality.WORD_BUCKETS, w)] += np.log1p(k) / norm
    for j, v in enumerate(stats):
        x[(quality.WORD_BUCKETS + j * quality.BINS + int((m.cuts[j] <= v).sum()), None)] += 1 / np.sqrt(len(stats))
    col, val = np.array([c for c, _ in x]), np.array(list(x.values()))
    y, pair = m.w0 + (m.w[col] * val).sum(), (m.v[col] @ m.v[col].T) * np.outer(val, val)
    y += np.triu(pair, 1).sum()
    return 1 / (1 + np.exp(-np.clip(y, -30, 30)))


def test_quality_equals_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    m = quality.learned(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    rows = [r for r in docs.collect() if len(r["text"] or "") < 6000][:120]
    got = {r["doc_id"]: r["score"] for r in quality.scores(docs, m).collect()}
    assert all(abs(got[r["doc_id"]] - plain_score(m, r["text"])) < 1e-9 for r in rows) and len(rows) > 50


def test_machine_sum_of_squares():
    m = quality.Machine(np.zeros((2, quality.BINS - 1)))
    row, col, val = np.array([0, 0, 0]), np.array([3, 9, 20]), np.array([0.5, 2.0, 1.0])
    pairs = sum((m.v[col[i]] @ m.v[col[j]]) * val[i] * val[j] for i in range(3) for j in range(i))
    assert abs(m.raw(1, row, col, val)[0][0] - pairs - (m.w[col] * val).sum()) < 1e-12


PAGE = "<html><head><title>t</title><script>var a='<p>no</p>'</script></head><body><nav><ul>{nav}</ul></nav><div class='ad'>buy</div><article><h1>H {i}</h1>{body}<section id='comments'>bad</section></article><footer>&copy; x</footer></body></html>"


def test_html(spark, odd):
    def page(i, n):
        return PAGE.format(i=i, nav="<li><a>x</a></li>" * (2 + i), body="".join(f"<p>text {i} {j} &amp; a <b>bold</b>  word<br>next" for j in range(n)))

    rows = [(i, f"http://host/{i}", page(i, i + 1)) for i in range(6)] + [(7, None, None), (8, "odd", ""), (9, "http://b/", "<p>cut <b"), (10, "http://c/", "<article>x &am y</article><!-- open")]
    got = {r["page_id"]: r["text"] for r in html_text.extracted(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[2] == " ".join(["H 2", *(f"text 2 {j} & a bold word next" for j in range(3))])
    assert (got[7], got[8], got[9], got[10]) == ("", "", "cut", "x &am y")
    streams = [html_text.symbols(html_text.tokens(page(i, i + 1))) for i in range(6)]
    w = html_text.Wrapper(html_text.infer(streams[:4]), 4)
    assert all(w.matches(s) for s in streams) and not w.matches(streams[0][:-3])
    assert html_text.extracted(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_fixed_texts_are_left_out_without_an_article(spark):
    rows = [(i, "http://h/", f"<body><h2>Site name</h2><div>story number {i} is told here</div></body>") for i in range(5)]
    got = [r["text"] for r in html_text.extracted(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()]
    assert sorted(got) == [f"story number {i} is told here" for i in range(5)]


def _texts(spark, pages):
    rows = [(i, "http://h/", p) for i, p in enumerate(pages)]
    return [r["text"] for r in sorted(html_text.extracted(spark.createDataFrame(rows, "page_id long, url string, html string")).collect(), key=lambda r: r["page_id"])]


def test_template_of_all_pages_is_left_out_in_articles_too(spark):
    pages = [f"<article><h2>Our motto</h2><p>story {i} is told <b>here</b></p></article>" for i in range(40)]
    assert _texts(spark, pages) == [f"story {i} is told here" for i in range(40)]
    pages[33] = pages[33].replace("Our motto", "Another one")  # one page of forty makes it a slot
    assert _texts(spark, pages) == [f"{'Another one' if i == 33 else 'Our motto'} story {i} is told here" for i in range(40)]


def test_the_wrapper_finds_the_region_where_no_tag_tells_it(spark, sf):
    """The pages with all telling tags and marks made plain: only the slots of a host's wrapper say where the article is."""
    pages = spark.read.parquet(f"{sf}/pages.parquet").select("page_id", "url", "html")
    want = {r["page_id"]: r["text"] for r in html_text.extracted(pages).collect()}
    rows, plain = [], {"article": "c7", "nav": "n1", "footer": "f1"}
    for r in pages.collect():
        page = r["html"].replace('class="ad"', 'class="b2"')
        for tag, mark in plain.items():
            page = page.replace(f"<{tag}>", f'<div class="{mark}">').replace(f"</{tag}>", "</div>")
        rows.append((r["page_id"], r["url"], page))
    got = {r["page_id"]: r["text"] for r in html_text.extracted(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    alone = {i: html_text.main_text(page) for i, _, page in rows}
    same = lambda x: sum(x[i] == want[i] for i in want) / len(want)
    assert same(got) > 0.9 and same(alone) < 0.1


def test_region_is_the_deepest_element_with_most_of_the_slots():
    page = "<html><body><div id='a1'>Our site</div><div class='x9'><div><p>%s</p><p>%s</p></div></div><div class='y'>read %s <a href='/'>more and much more of it all</a></div></body></html>"
    pages = [page % (f"story {i} told at length " * 5, f"and its end {i} " * 5, i) for i in range(5)]
    toks = [html_text.tokens(p) for p in pages]
    mass = Counter()
    for t in toks:
        mass.update(html_text.masses(t))
    nodes = html_text.infer([html_text.symbols(t) for t in toks])
    path = html_text.region(nodes, dict(mass), 5, False)
    assert path == ["html", "body", "div.x0", "div"]  # digits in marks count as one
    assert html_text.main_text(pages[2], html_text.Wrapper(nodes, 2, path)) == " ".join((f"story 2 told at length " * 5 + f"and its end 2 " * 5).split())
    assert html_text.region(nodes, {}, 5, False) == []


def test_html_rows_that_repeat_clash_or_are_null(spark):
    rows = [(1, "http://h/a", "<article><p>one text</p></article>", "x", "y")] * 3 + [(None, None, "<article>two</article>", "p", "q"), (2, "http://h/b", None, None, None)]
    got = html_text.extracted(spark.createDataFrame(rows, "page_id long, url string, html string, text string, host string")).collect()
    assert sorted(r["text"] for r in got) == ["", "one text", "one text", "one text", "two"] and len(got) == 5
    assert {r["host"] for r in got} == {"y", "q", None}


def test_copies_extras_and_long_pages_keep_their_text(spark):
    assert _texts(spark, ["<body><h2>Head</h2><div>one story told by all copies</div></body>"] * 4) == ["Head one story told by all copies"] * 4
    near = ["<body><h2>Head</h2><div>one story told by all copies</div><i>%d</i></body>" % i for i in range(4)]
    assert _texts(spark, near) == [f"Head one story told by all copies {i}" for i in range(4)]
    one = [f"<body><h2>Site</h2>{'<h3>Extra heading</h3>' if i == 2 else ''}<div>story number {i} is told here</div></body>" for i in range(5)]
    assert _texts(spark, one) == [("Extra heading " if i == 2 else "") + f"story number {i} is told here" for i in range(5)]
    tags = "h1 h2 h3 h4 h5 div pre dl dt dd table".split()
    r = random.Random(9)
    wide = ["<body>" + "".join(f"<{t}>{i} text {j}</{t}>" for j, t in enumerate(r.choices(tags, k=300))) + "</body>" for i in range(3)]
    assert len(html_text.fold(html_text.symbols(html_text.tokens(wide[0])))) > 400
    assert _texts(spark, wide) == [" ".join(f"{i} text {j}" for j in range(300)) for i in range(3)]
    assert _texts(spark, ["<body><div>short page alone</div></body>", wide[0]]) == ["short page alone", " ".join(f"0 text {j}" for j in range(300))]


def test_merged_wrappers_hold_for_all_pages():
    streams = [html_text.symbols(html_text.tokens(PAGE.format(i=i, nav="", body="".join(f"<p>{i} {j}</p>" for j in range(i % 4)) + "<hr>" * (i % 3)))) for i in range(24)]
    w = html_text.align(html_text.infer(streams[:12]), html_text.infer(streams[12:]))
    assert all(html_text.Wrapper(w, 2).matches(s) for s in streams)
    r = random.Random(3)
    a, b = (np.array([r.randrange(5) for _ in range(n)]) for n in (60, 45))
    whole, html_text.TABLE = html_text._common(a, b), 50
    try:
        parts = html_text._common(a, b)
    finally:
        html_text.TABLE = 1 << 22
    assert len(parts) == len(whole) and all(a[i] == b[j] for i, j in parts) and parts == sorted(parts)


def test_media(spark, odd, empty, docs):
    for src in (odd, docs):
        got = media.media_features(src).collect()
        want = Counter((r["doc_id"], media.padded((r["text"] or "").encode())) for r in src.collect())
        assert sum(want.values()) == len(got)
        by = {(i, hashlib.sha256(p).hexdigest()): p for i, p in want}
        for r in got:
            p = by[(r["doc_id"], r["payload_sha256"])]
            m = media.to_media(p)
            assert (r["payload_bytes"], r["tail_crc32"], r["media_bytes"], r["media_sha256"]) == (len(p), zlib.crc32(p[-64:]), len(m), hashlib.sha256(m).hexdigest())
    assert media.media_features(empty).count() == 0


def test_small_media_share_chunks():
    r = np.random.default_rng(5)
    a = r.integers(0, 256, 6_000, dtype=np.uint8).tobytes()
    one, two, three = media.cut([a, a[:3000] + b"x" + a[3001:], a[:1000] + b"longer" + a[1000:]])
    assert len(one) >= 4 and len(set(one) & set(two)) >= len(one) - 2 and len(set(one) & set(three)) >= len(one) - 2


def test_single_chunks_stay_in_place_and_others_are_stored_once(spark):
    r = random.Random(6)
    new = lambda n: " ".join(f"w{r.randrange(10**9)}" for _ in range(n))
    passage = new(1500)
    rows = [(k, f"{new(300)} {passage} {new(300)}") for k in range(6)] + [(9, "same"), (10, "same"), (11, None), (12, ""), (None, new(40))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    kept = media.stored(df, b"").collect()
    lists, store = [x for x in kept if x["chunks"] is not None], {x["name"]: x["packed"] for x in kept if x["chunks"] is None}
    uses = Counter(c["digest"] for x in lists for c in x["chunks"])
    assert len(lists) == len(rows) and set(store) == {d for d, n in uses.items() if n > 1}
    assert all(c["shared"] == (uses[c["digest"]] > 1) for x in lists for c in x["chunks"])
    assert sum(n for n in uses.values() if n >= 6) >= 6 * 5  # the passage is mostly shared
    got = {(x["doc_id"], x["payload_sha256"]) for x in media.media_features(df).collect()}
    assert got == {(i, hashlib.sha256(media.padded((t or "").encode())).hexdigest()) for i, t in rows}
    broken = spark.createDataFrame([x.asDict() | {"packed": bytes(len(x["packed"]))} for x in kept], media.STORED)
    with pytest.raises(Exception):  # noqa: B017, PT011
        media.read_back(broken, b"", media.features).collect()


def test_chunks_follow_content():
    r = np.random.default_rng(3)
    a = r.integers(0, 256, 400_000, dtype=np.uint8).tobytes()
    one, two = media.cut([a])[0], media.cut([a[:1000] + b"new" + a[1000:]])[0]
    assert b"".join(one) == a and len(set(one) & set(two)) >= len(one) - 3 and max(map(len, one)) <= media.MOST and min(map(len, one[:-1])) >= media.LEAST
    assert media.cut([bytes(10_000)])[0] == media.cut([b"x" * 64, bytes(10_000)])[1] and media.cut([b""]) == [[]]
    b = np.frombuffer(a[:300], np.uint8)
    slow = [sum(int(media._GEAR[b[i - k]]) << k for k in range(min(32, i + 1))) & 0xFFFFFFFF for i in range(300)]
    assert media.gear(b).tolist() == slow


def test_fingerprints(spark, odd, empty, docs):
    rows = sorted(((r["doc_id"], r["text"] or "") for r in docs.collect()))
    got = {r["doc_id"]: r for r in fingerprint.fingerprints(docs).collect()}
    for (i, t), (_, u) in zip(rows, rows[1:] + rows[:1]):
        half = len(t) // 2
        e = t[: len(t) - half] + u[:half]
        assert (got[i]["n_chars"], got[i]["edited_sha256"]) == (len(t), hashlib.sha256(e.encode()).hexdigest())
    same = defaultdict(set)
    for i, t in rows:
        same[t].add(got[i]["fingerprint"])
    assert all(len(s) == 1 for s in same.values())
    mean = lambda c: np.mean([r[c] for r in got.values()])
    assert mean("near_edited") > 0.4 > 0.1 > mean("near_next")
    out = fingerprint.fingerprints(odd).collect()
    assert len(out) == 10 and fingerprint.fingerprints(empty).count() == 0
    assert fingerprint.fingerprints(odd.where("doc_id = 7")).first()["near_next"] == 1.0


def plain_steps(t):
    out = []
    for i in range(len(t) - 63):
        c = np.array(list(Counter(t[i : i + 64]).values())) / 64
        out.append(-(c * np.log2(c)).sum() * 1000 / 6)
    return out


def test_entropy_steps_equal_plain_counts():
    t = (b"abc def " * 30 + bytes(range(200)) + b"a" * 90)
    got = fingerprint.entropy_steps(np.frombuffer(t, np.uint8))
    assert np.abs(got - plain_steps(t)).max() <= 0.51
    twice = fingerprint.entropy_steps(np.frombuffer(b"x" * 1000 + t + t, np.uint8))
    assert (twice[1000 : 1000 + len(got)] == got).all() and (twice[1000 + len(t) :] == got).all()  # equal windows, wherever they stand


def test_fingerprints_equal_brute_force(spark, docs):
    import base64

    rows = sorted((r["doc_id"], (r["text"] or "").encode()) for r in docs.orderBy("doc_id").limit(40).collect())
    df = spark.createDataFrame([(i, t.decode()) for i, t in rows], "doc_id long, text string")
    texts = [t for _, t in rows]
    steps = {t: [int(x) for x in fingerprint.entropy_steps(np.frombuffer(t, np.uint8))] for t in texts}  # held against plain counts above
    count = Counter(s for t in texts for s in steps[t])
    order = sorted(range(1001), key=lambda s: (s < 100, count[s] if s >= 100 else 0, s))
    rank = {s: k for k, s in enumerate(order)}

    def features(t):
        if len(t) < 64:
            return [(0, len(t))] if t else []
        r = [rank[s] for s in [int(x) for x in fingerprint.entropy_steps(np.frombuffer(t, np.uint8))]]
        run = min(64, len(r))
        votes = Counter(min(range(i, i + run), key=lambda j: (r[j], j)) for i in range(len(r) - run + 1))
        at = sorted(j for j, n in votes.items() if n >= min(16, run)) or [min(range(len(r)), key=lambda j: (r[j], j))]
        return [(j, j + 64) for j in at]

    def filters(t):
        out = []
        for k, (i, j) in enumerate(features(t)):
            h = int(fingerprint.span(fingerprint.prefix(np.frombuffer(t[i:j], np.uint8), fingerprint.CASED), np.array([0]), np.array([j - i]))[0])
            if k % 160 == 0:
                out.append(set())
            out[-1].update((h >> (11 * x)) & 2047 for x in range(5))
        return out

    def like(a, b):
        if a == b:
            return 1.0
        if not a or not b:
            return 0.0
        if len(a) > len(b):
            a, b = b, a
        best = [max(min(1, max(0, (len(x & y) - len(x) * len(y) / 2048) / (min(len(x), len(y)) - len(x) * len(y) / 2048))) for y in b) for x in a]
        return sum(v * len(x) for v, x in zip(best, a)) / sum(map(len, a))

    def shown(f):
        bits = np.zeros((len(f), 2048), np.uint8)
        for k, x in enumerate(f):
            bits[k, list(x)] = 1
        return base64.b64encode(np.packbits(bits, axis=1).tobytes()).decode()

    got = {r["doc_id"]: r for r in fingerprint.fingerprints(df).collect()}
    for (i, t), (_, u) in zip(rows, rows[1:] + rows[:1]):
        t, u = t.decode(), u.decode()
        e = (t[: len(t) - len(t) // 2] + u[: len(t) // 2]).encode()
        own, new, other = filters(t.encode()), filters(e), filters(u.encode())
        assert (got[i]["fingerprint"], got[i]["edited_fingerprint"]) == (shown(own), shown(new))
        assert abs(got[i]["near_edited"] - like(own, new)) < 1e-5 and abs(got[i]["near_next"] - like(own, other)) < 1e-5


def test_long_chains_are_compared_in_blocks():
    r = np.random.default_rng(4)
    a, b = r.integers(0, 256, (37, 256), dtype=np.uint8), r.integers(0, 256, (41, 256), dtype=np.uint8)
    b[5:20] = a[3:18]
    whole, fingerprint.SIDE = fingerprint.likeness(a, b), 8
    try:
        assert abs(fingerprint.likeness(a, b) - whole) < 1e-6 and whole > 0.4
    finally:
        fingerprint.SIDE = 512


def test_ranges_grow_with_the_documents(spark):
    ids = spark.range(5000).selectExpr("IF(id % 50 = 0, -9223372036854775808, id * 7 - 900) AS low")
    few, many = (ids.select(fingerprint._ranges(ids, 1, 4, n).alias("part"), "low").groupBy("part").agg({"low": "min", "*": "count"}).collect() for n in (5000, 100))
    assert len(few) <= 4 and len(many) > 30 and max(r["count(1)"] for r in many if r["min(low)"] > -(2**63)) <= 400
    for got in (few, many):
        assert sorted(got, key=lambda r: r["part"]) == sorted(got, key=lambda r: r["min(low)"])  # ranges stand in order


def test_near_stage_takes_similarity_of_four_fifths(spark):
    import corpus_pipeline as cp

    w = [f"w{i}" for i in range(204)]
    rows = [(1, " ".join(w)), (2, " ".join(w[:178])), (3, " ".join(w[:163])), (4, " ".join(f"o{i}" for i in range(90)))]  # 174 / 200, 159 / 200 and 159 / 174 of the shingles
    rows += [(5, " ".join(f"p{i}" for i in range(204))), (6, " ".join(f"p{i}" for i in range(168)))]  # 164 / 200 = 0.82
    rows += [(7, " ".join(f"q{i}" for i in range(204))), (8, " ".join(f"q{i}" for i in range(162)))]  # 158 / 200 = 0.79
    docs = cp._documents(spark.createDataFrame([(i, t, "en", "s") for i, t in rows], "doc_id long, text string, lang string, source string"))
    assert {r["doc_id"] for r in cp.near_stage(spark, docs, "").collect()} == {1, 4, 5, 7, 8}


def brute_lines(rows):
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").translate(LOWER)
    count = Counter(k for _, t in rows for k in {key(x) for x in (t or "").split("\n")} if k)
    return {i: "\n".join(x for x in (t or "").split("\n") if count[key(x)] < 10) for i, t in rows}


def test_pipeline(spark, sf):
    import corpus_pipeline as cp
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = {}
    for name, stage in cp.STAGES[:-1]:
        before = docs
        docs = cp.common.staged(stage(spark, docs, sf), "test")
        assert docs.columns == list(cp.COLUMNS)
        kept[name] = docs.count()
        rows = [(r["doc_id"], r["text"]) for r in before.collect()]
        got = {r["doc_id"]: r["text"] for r in docs.collect()}
        if name == "quality classifier":
            m = quality.fit(before, spark.read.parquet(f"{sf}/labels.parquet"))
            assert set(got) == {i for i, t in rows if plain_score(m, t) >= quality.THRESHOLD}
        if name == "line dedup":
            assert got == brute_lines(rows)
        if name == "MinHash near-dedup":
            assert set(got) == {i for i, (_, c) in brute_components(rows, 80).items() if c == i}
        if name == "substring dedup":
            want = brute_spans(rows)
            assert all(t == want[i][2] for i, t in got.items())
    assert kept["quality classifier"] == kept["line dedup"] >= kept["MinHash near-dedup"] == kept["substring dedup"]
    out = cp.run(spark, sf).toPandas()
    tok = Tokenizer.from_file(packing.vocabulary())
    sizes = {r["doc_id"]: len(tok.encode(r["text"] or "", add_special_tokens=False).ids) + 1 for r in docs.collect()}
    assert {i: int(n) for i, n in out.groupby("doc_id")["length"].sum().items()} == sizes
    seqs = out.sort_values(["sequence_id", "offset"]).groupby("sequence_id")
    assert seqs["length"].sum().max() <= 2048 and (out["offset"] == seqs["length"].cumsum() - out["length"]).all()
    least = -(-sum(sizes.values()) // 2048)
    assert least <= out["sequence_id"].nunique() <= least * 1.03 + 1
