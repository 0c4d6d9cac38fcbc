"""Main text of web pages with wrappers inferred from pages of the same host.

A page is a stream of tags (with their class and id) and texts. A wrapper is a union-free regular expression over
such streams: neighbouring repeats of a group are folded into a repeated group, then the folded stream of one page
after the other is aligned with the wrapper; a text mismatch makes a slot, a tag mismatch makes what only one
side has optional. A wrapper is inferred from all pages of its host: salted groups of pages give a wrapper each, and
these are aligned with each other; no page and no length of a stream is left out.

Every page is read by the wrapper of its host, which decides two things. First, texts that it holds fixed on all pages (outside of
optional parts) are template; what stands in slots, repeated and optional groups is the pages' own, and a block all of whose
texts are template is left out. Pages whose longest text is the same are copies and count as one: a host with one such
page has no fixed texts. Second, the wrapper's region: the deepest element that holds at least REGION of the characters in its
slots, links not counted. Main text is what stands in that element, or, where it lies in an article or main element, in such an
element; a page of the host that has none of it is read like one without a region: in its article or main element, or else
whole, but for blocks that are mostly links. What the contract names is never counted nor kept: menus, headers, footers,
sidebars, forms, and elements whose class, id or role says advert, notice, comments or the like.

Rows: null and empty pages and pages without main text give an empty text; a null or odd url counts as one host;
unclosed elements end with their parent; cut-off tags and comments at the end are markup. Repeated rows stay.
"""

from __future__ import annotations

import html
import json
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import column, mapped, plus, read, staged, tasks, unused

GROUP = 20_000  # pages of a salted group, if all were of one host
BROADCAST_BYTES = 16 << 20
REGION = 0.7
TABLE = 1 << 22  # cells of an alignment's table; larger alignments are halved

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<(script|style|textarea|title|noscript|template|iframe|svg)\b[^>]*+>.*?(?:</\1\s*>|\Z)|"
    r"<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>|<[!?][^>]*>|<[!?/a-zA-Z][^<>]*\Z|</?[a-zA-Z][^>]*>", re.S | re.I)
_MARK = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
_HINT = re.compile(r"(?:^|[\s_-])(ad|ads|advert\w*|adv|banner|cookies?|consent|notices?|alert|nav\w*|menu\w*|sidebar|aside|footer|header|masthead|comments?|replies|"
                   r"respond|disqus|share|sharing|social|related|recommended|promo\w*|sponsor\w*|breadcrumbs?|newsletter|subscribe|signup|popup|modal|overlay|widget|"
                   r"contentinfo|complementary|navigation|search|form|login)(?=$|[\s_-])", re.I)
_OUT = frozenset("nav header footer aside form menu dialog button select option label input script style noscript template iframe svg head title".split())
_MAIN = frozenset(("article", "main"))
_INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd mark q s samp small span strike strong sub sup time tt u var wbr".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = "raw"


def tokens(page: str) -> list[tuple[str, str, str]]:
    """(kind, name, more): ('<', tag, class and id), ('>', tag, ''), ('#', '', text)."""
    out, at = [], 0
    for m in _TOKEN.finditer(page):
        if m.start() > at:
            out.append(("#", "", page[at : m.start()]))
        at = m.end()
        name = m[3]
        if name:
            name = name.lower()
            if m[2]:
                out.append((">", name, ""))
            else:
                marks = " ".join(" ".join(x or y or z for x, y, z in _MARK.findall(m[4])).split()) if "=" in m[4] else ""
                out.append(("<", name, marks))
    if at < len(page):
        out.append(("#", "", page[at:]))
    return out


def symbols(toks: list[tuple[str, str, str]]) -> list[str]:
    """The stream that is aligned: tags with their marks, texts by checksum and length; white space between tags is left out."""
    return [k + n + ("." + more if more else "") if k != "#" else f"#{zlib.crc32(more.strip().encode('utf-8', 'replace')):x};{len(more.strip())}" for k, n, more in toks if k != "#" or not more.isspace()]


def places(toks: list[tuple[str, str, str]]) -> list[int]:
    """The token of each symbol."""
    return [i for i, (k, _, more) in enumerate(toks) if k != "#" or not more.isspace()]


def _key(node) -> str:
    return "#" if isinstance(node, str) and node[0] == "#" else node if isinstance(node, str) else json.dumps(_shape(node))


def _shape(node):
    return "#" if isinstance(node, str) and node[0] == "#" else node if isinstance(node, str) else [node[0], [_shape(x) for x in node[1]]]


def _folded(stream: list, widest: int = 12) -> tuple[list, list[int]]:
    """Neighbouring repeats of a group become one repeated group ['+', group], inner groups first; and where each node ends in the stream."""
    ends = list(range(1, len(stream) + 1))
    known: dict[str, int] = {}
    ids = np.array([known.setdefault(_key(x), len(known)) for x in stream], np.int64)
    for width in range(1, widest + 1):
        if len(stream) < 2 * width:
            break
        same = np.concatenate([[0], np.cumsum(ids[:-width] == ids[width:])])
        if not (same[width:] - same[:-width] == width).any():
            continue
        out, stops, keys, i = [], [], ids.tolist(), 0
        text = known.get("#", -1)
        while i < len(stream):
            n = 1
            group = keys[i : i + width]
            if len(group) == width and group != [text]:
                while keys[i + n * width : i + (n + 1) * width] == group:
                    n += 1
            if n > 1:
                first = stream[i : i + width]
                for k in range(1, n):
                    first = [_slot(x, y) for x, y in zip(first, stream[i + k * width : i + (k + 1) * width], strict=True)]
                out.append(first[0] if width == 1 and isinstance(first[0], list) and first[0][0] == "+" else ["+", first])
                i += n * width
            else:
                out.append(stream[i])
                i += 1
            stops.append(ends[i - 1])
        if len(out) < len(stream):
            stream, ends = out, stops
            ids = np.array([known.setdefault(_key(x), len(known)) for x in stream], np.int64)
    return stream, ends


def fold(stream: list, widest: int = 12) -> list:
    return _folded(stream, widest)[0]


def _slot(x, y):
    """Two nodes of one shape: differing texts become an open slot."""
    if isinstance(x, str):
        return x if x == y else "#"
    return [x[0], [_slot(p, q) for p, q in zip(x[1], y[1], strict=True)]]


def _bare(x):
    return x[1][0] if isinstance(x, list) and x[0] == "?" else x


def _tails(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Longest common subsequence of a with every tail of b."""
    row = np.zeros(len(b) + 1, np.int32)
    for x in a[::-1]:
        row[:-1] = np.maximum(row[:-1], np.where(b == x, row[1:] + 1, 0))
        row = np.maximum.accumulate(row[::-1])[::-1]
    return row


def _common(a: np.ndarray, b: np.ndarray, i: int = 0, j: int = 0) -> list[tuple[int, int]]:
    """Places of a longest common subsequence. What would need too large a table is halved first."""
    out, end = [], []
    while len(a) and len(b) and a[0] == b[0]:
        out.append((i, j))
        a, b, i, j = a[1:], b[1:], i + 1, j + 1
    while len(a) and len(b) and a[-1] == b[-1]:
        end.append((i + len(a) - 1, j + len(b) - 1))
        a, b = a[:-1], b[:-1]
    if len(a) and len(b):
        if len(a) * len(b) > TABLE and len(a) > 1:
            half = len(a) // 2
            cut = int(np.argmax(_tails(a[:half][::-1], b[::-1])[::-1] + _tails(a[half:], b)))
            out += _common(a[:half], b[:cut], i, j) + _common(a[half:], b[cut:], i + half, j + cut)
        else:
            best = np.zeros((len(a) + 1, len(b) + 1), np.int32)
            for k in range(len(a) - 1, -1, -1):
                row = np.maximum(best[k + 1, :-1], np.where(b == a[k], best[k + 1, 1:] + 1, 0))
                best[k, :-1] = np.maximum.accumulate(row[::-1])[::-1]
            p = q = 0
            while p < len(a) and q < len(b):
                if a[p] == b[q] and best[p, q] == best[p + 1, q + 1] + 1:
                    out.append((i + p, j + q))
                    p, q = p + 1, q + 1
                elif best[p, q] == best[p, q + 1]:
                    q += 1
                else:
                    p += 1
    return out + end[::-1]


def _pairs(wrapper: list, page: list) -> list[tuple[int, int]]:
    known: dict[str, int] = {}
    a, b = (np.array([known.setdefault(_key(_bare(x)), len(known)) for x in s], np.int64) for s in (wrapper, page))
    return _common(a, b)


def align(wrapper: list, other: list) -> list:
    """The wrapper made to match the pages of the other wrapper (or a folded page) as well: what only one has becomes optional."""
    out, i, j = [], 0, 0
    free = lambda x: x if isinstance(x, list) and x[0] == "?" else ["?", [x]]
    for p, q in [*_pairs(wrapper, other), (len(wrapper), len(other))]:
        out += map(free, other[j:q])
        out += map(free, wrapper[i:p])
        if p < len(wrapper):
            x, y = wrapper[p], other[q]
            both = _slot(_bare(x), _bare(y))
            out.append(both if _bare(x) is x and _bare(y) is y else ["?", [both]])
        i, j = p + 1, q + 1
    return out


def infer(streams: list[list[str]]) -> list:
    """One wrapper for the streams of several pages."""
    wrapper: list | None = None
    for f in sorted((fold(s) for s in streams), key=lambda s: (len(s), json.dumps(s))):
        wrapper = f if wrapper is None else align(wrapper, f)
    return wrapper or []


class Wrapper:
    """Reads streams by the wrapper of a host; pages counts the distinct ones it was inferred from; region: path of the element that holds the main text."""

    def __init__(self, nodes: list, pages: int, region: list[str] | None = None):
        self.nodes, self.some = nodes, pages > 1 and any(self._literal(x) for x in nodes)
        self.region = tuple(region or ())

    def _literal(self, node) -> bool:
        return node[0] == "#" and len(node) > 1 if isinstance(node, str) else node[0] != "?" and any(map(self._literal, node[1]))

    def _read(self, node, s: list[str], i: int, stop: int, found: set[int]) -> int:
        """Where the stream stands after a node without optional parts; found takes the places of its fixed texts."""
        if isinstance(node, str):
            if len(node) > 1 and node == s[i] and node[0] == "#":
                found.add(i)
            return i + 1
        while True:
            for x in node[1]:
                i = self._read(x, s, i, stop, found)
            if i >= stop or not self._fits(node[1], s, i, stop):
                return i

    def _fits(self, nodes: list, s: list[str], i: int, stop: int) -> bool:
        while not isinstance(nodes[0], str):
            nodes = nodes[0][1]
        return i < stop and (s[i] == nodes[0] or s[i][0] == "#" == nodes[0][0])

    def fixed(self, stream: list[str]) -> set[int]:
        """Places of the texts that all pages of the host have there; all other texts stand in slots, repeated or optional groups."""
        found: set[int] = set()
        if self.some:
            page, ends = _folded(stream)
            for p, q in _pairs(self.nodes, page):
                x = self.nodes[p]
                if _bare(x) is x:
                    self._read(x, stream, ends[q - 1] if q else 0, ends[q], found)
        return found

    def matches(self, stream: list[str]) -> bool:
        page = fold(stream)
        got = _pairs(self.nodes, page)
        own = {p for p, _ in got}
        return len(got) == len(page) and all(p in own or _bare(x) is not x for p, x in enumerate(self.nodes))


_DIGITS = re.compile(r"\d+")


def _element(name: str, more: str) -> str:
    return name + ("." + _DIGITS.sub("0", more) if more else "")


def _blocks(toks: list[tuple[str, str, str]]) -> Iterator[tuple[tuple[str, ...], list[tuple[int, str]], int]]:
    """The blocks of a page that aren't left out by their tags and marks: path of their elements, texts with their tokens, characters in links."""
    stack: list[tuple[str, bool, tuple[str, ...]]] = [("", False, ())]  # tag, left out, path
    words: list[tuple[int, str]] = []
    linked = in_link = 0
    p: tuple[str, ...] = ()  # a paragraph, which has no place on the stack as it may stay open
    for i, (kind, name, more) in enumerate(toks):
        if kind == "#":
            if not stack[-1][1]:
                text = html.unescape(more) if "&" in more else more
                words.append((i, text))
                linked += len(text) if in_link else 0
            continue
        if name in _INLINE:
            if name == "a":
                in_link = int(kind == "<")
            if kind == "<" and name not in _VOID and name != "a" and more and _HINT.search(more):
                stack.append((name, True, stack[-1][2]))
            elif kind == ">" and stack[-1][0] == name:
                stack.pop()
            continue
        if name == "br":
            words.append((-1, " "))
            continue
        if words:
            yield (*stack[-1][2], *p), words, linked
            words, linked = [], 0
        p = ("p",) if kind == "<" and name == "p" else ()
        if kind == "<":
            if name not in _VOID and name != "p":
                _, out, path = stack[-1]
                out = out or name in _OUT or (name not in ("html", "body", *_MAIN) and bool(more) and bool(_HINT.search(more)))
                stack.append((name, out, (*path, _element(name, more))))
            elif name == "p" and more and _HINT.search(more):
                stack.append((name, True, stack[-1][2]))
        else:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k][0] == name:
                    del stack[k:]
                    break
    if words:
        yield (*stack[-1][2], *p), words, linked


def _tag(element: str) -> str:
    return element.split(".", 1)[0]


def masses(toks: list[tuple[str, str, str]]) -> dict[str, int]:
    """Characters outside of links by the path of elements that they stand in."""
    out: dict[str, int] = {}
    for path, words, linked in _blocks(toks):
        size = sum(len(t.strip()) for _, t in words) - linked
        if size > 0:
            key = "\t".join(path)
            out[key] = out.get(key, 0) + size
    return out


def _template(nodes: list) -> dict[str, int]:
    """Characters of the wrapper's fixed texts by path, as masses() counts them."""
    out: dict[str, int] = {}
    stack: list[str] = []
    p: list[str] = []

    def walk(node) -> None:
        nonlocal p
        if not isinstance(node, str):
            if node[0] != "?":
                for x in node[1]:
                    walk(x)
            return
        kind, name = node[0], node[1:].split(".", 1)[0]
        if kind == "#":
            if len(node) > 1:
                key = "\t".join([*stack, *p])
                out[key] = out.get(key, 0) + int(node.rsplit(";", 1)[1])
        elif name not in _INLINE and name not in _VOID:
            p = ["p"] if kind == "<" and name == "p" else []
            if name == "p":
                return
            if kind == "<":
                stack.append(_element(name, node[1:].split(".", 1)[1] if "." in node else ""))
            else:
                for k in range(len(stack) - 1, -1, -1):
                    if _tag(stack[k]) == name:
                        del stack[k:]
                        break

    for x in nodes:
        walk(x)
    return out


def region(nodes: list, mass: dict[str, int], pages: int, copies: bool) -> list[str]:
    """Path of the deepest element that holds REGION of the characters in the wrapper's slots; cut after an article or main element."""
    fixed = {} if copies else _template(nodes)
    own = {k: max(0, n - pages * fixed.get(k, 0)) for k, n in mass.items()}
    total, sums = sum(own.values()), {}
    for key, n in own.items():
        path = key.split("\t") if key else []
        leaf = path[-1:] and _tag(path[-1]) not in ("html", "body", *_MAIN)  # the block itself is no region, but what holds it
        for k in range(1, len(path) + (0 if leaf else 1)):
            head = tuple(path[:k])
            sums[head] = sums.get(head, 0) + n
    best = max((h for h, n in sums.items() if total and n >= REGION * total), key=lambda h: (len(h), h), default=())
    for k, e in enumerate(best):
        if _tag(e) in _MAIN:
            return list(best[: k + 1])
    return list(best)


def main_text(page: str, wrapper: Wrapper | None = None) -> str:
    toks = tokens(page)
    at = places(toks) if wrapper else []
    fixed = {at[i] for i in wrapper.fixed(symbols(toks))} if wrapper else set()
    blocks = list(_blocks(toks))
    here = wrapper.region if wrapper else ()
    if here and _tag(here[-1]) not in _MAIN and any(path[: len(here)] == here for path, _, _ in blocks):
        blocks, whole = [b for b in blocks if b[0][: len(here)] == here], False
    else:
        whole = not any(k == "<" and n in _MAIN for k, n, _ in toks)
        blocks = blocks if whole else [b for b in blocks if any(_tag(e) in _MAIN for e in b[0])]
    out = []
    for _, words, linked in blocks:
        text = " ".join("".join(t for _, t in words).split())
        own = any(i not in fixed and i >= 0 and not toks[i][2].isspace() for i, _ in words)
        if text and own and (not whole or linked * 2 < len(text)):
            out.append(text)
    return " ".join(out)


def _host():
    return F.coalesce(F.lower(F.regexp_extract(F.coalesce("url", F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1)), F.lit(""))


def _streams(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in it:
        got, story, mass = [], [], []
        for p in column(batch, "html").to_pylist():
            toks = tokens(p or "")
            mass.append(json.dumps(masses(toks)))
            got.append(zlib.compress("\n".join(symbols(toks)).replace("\r", " ").encode("utf-8", "replace"), 6))
            story.append(zlib.crc32(max((m.strip() for k, _, m in toks if k == "#"), key=lambda x: (len(x), x), default="").encode("utf-8", "replace")))
        yield pa.RecordBatch.from_arrays([column(batch, "host"), column(batch, "turn"), pa.array(story, pa.int64()), pa.array(mass, pa.string()), pa.array(got, pa.binary())], ["host", "turn", "story", "mass", "stream"])


def _packed(stories: set[int], nodes: list, mass: dict[str, int], pages: int) -> bytes:
    return zlib.compress(json.dumps([sorted(stories)[:2], nodes, mass, pages]).encode(), 6)


def _merged(it: Iterator[pa.RecordBatch], keys: tuple[str, ...], last: bool) -> Iterator[pa.RecordBatch]:
    """One wrapper a group of rows with equal keys, which come sorted; a row holds a stream, or a wrapper of many."""
    held, stories, nodes, mass, pages, seen, done = None, set(), None, {}, 0, set(), []

    def close() -> None:
        if held is not None:
            made = json.dumps([len(stories), nodes, region(nodes, mass, pages, len(stories) < 2)]) if last else _packed(stories, nodes, mass, pages)
            done.append({**dict(zip(keys, held, strict=True)), "wrapper": made})

    for batch in it:
        for r in batch.to_pylist():
            key = tuple(r[k] for k in keys)
            if key != held:
                close()
                held, stories, nodes, mass, pages, seen = key, set(), None, {}, 0, set()
            if "stream" in r:
                own, more, count = {r["story"]}, json.loads(r["mass"]), 1
                new = r["stream"] not in seen
                if new and len(seen) < 1000:
                    seen.add(r["stream"])
                nodes_ = fold([x for x in zlib.decompress(r["stream"]).decode().split("\n") if x]) if new else None
            else:
                own, nodes_, more, count = json.loads(zlib.decompress(r["wrapper"]))
            stories = set(sorted(stories.union(own))[:2])
            pages += count
            for k, n in more.items():
                mass[k] = mass.get(k, 0) + n
            if nodes_ is not None:
                nodes = nodes_ if nodes is None else align(nodes, nodes_)
        if done:
            yield pa.RecordBatch.from_pylist(done)
            done = []
    close()
    if done:
        yield pa.RecordBatch.from_pylist(done)


def wrappers(pages: DataFrame) -> DataFrame:
    """host, wrapper (JSON: number of distinct pages, two at most, nodes, and the path of the region), from all pages of the host.

    Salted groups of a host are merged page by page, then wrapper by wrapper."""
    salts = max(8, -(-pages.count() // GROUP))
    n = tasks(pages.sparkSession)
    picked = mapped(pages.select(_host().alias("host"), F.xxhash64("page_id", "url").alias("turn"), "html"), _streams, "host string, turn long, story long, mass string, stream binary")
    some = picked.withColumn("salt", F.pmod("turn", F.lit(salts)).cast("long")).repartition(n, "host", "salt").sortWithinPartitions("host", "salt", "turn", "stream")
    some = mapped(some.select("host", "salt", "story", "mass", "stream"), lambda it: _merged(it, ("host", "salt"), False), "host string, salt long, wrapper binary")
    some = some.repartition(n, "host").sortWithinPartitions("host", "salt")
    return mapped(some.select("host", "wrapper"), lambda it: _merged(it, ("host",), True), "host string, wrapper string")


def extracted(pages: DataFrame) -> DataFrame:
    """pages without html, plus text and n_chars, which replace columns of their name."""
    found = staged(wrappers(pages), "wrappers")
    kept = pages.drop("text", "n_chars")
    host, wrapper = unused(kept, "host", "wrapper")
    keyed = kept.withColumn(host, _host())
    names, sent = [c for c in kept.columns if c != "html"], None
    size = found.agg(F.coalesce(F.sum(F.length("wrapper") + F.length("host")), F.lit(0))).first()[0]
    if size <= BROADCAST_BYTES:
        sent = pages.sparkSession.sparkContext.broadcast({r["host"]: r["wrapper"] for r in found.toArrow().to_pylist()})
    else:
        keyed = keyed.join(found.withColumnsRenamed({"host": host, "wrapper": wrapper}), host, "left")

    def read_pages(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[str, Wrapper] = {}
        for batch in it:
            hosts = column(batch, host).to_pylist()
            given = [sent.value.get(h) for h in hosts] if sent else column(batch, wrapper).to_pylist()
            texts = []
            for page, w in zip(column(batch, "html").to_pylist(), given, strict=True):
                if w and w not in known:
                    if len(known) > 5000:
                        known.clear()
                    n, nodes, path = json.loads(w)
                    known[w] = Wrapper(nodes, n, path)
                texts.append(main_text(page or "", known.get(w)))
            cols = [column(batch, c) for c in names]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], [*names, "text", "n_chars"])

    return mapped(keyed, read_pages, plus(kept.drop("html"), text="string", n_chars="long"))


def op8_html_text(spark, sf_dir: str) -> DataFrame:
    return extracted(read(spark, sf_dir, "pages").select("page_id", "url", "html"))


QUERIES = {"op8_html_text": op8_html_text}
