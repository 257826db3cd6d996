"""Main text of web pages, with each host's boilerplate found by a suffix array.

A page is cut into blocks of text: markup, scripts and styles go, everything else stays, with a note of where it stood (inside a declared
article or main part; inside an element that says by tag, role, class or id that it is a menu, form, advert, notice, comment and so on; or
neither). Then the pages of a host are read together. Their token streams, blocks parted by a separator and short ones
filled up to the depth, are concatenated, suffixes are sorted by prefix doubling to DEPTH tokens, and equal neighbours give the
windows that distinct pages repeat. Tokens that such windows cover in at least LEAST_PAGES of the host's pages are boilerplate and go; unique
runs stay. Text that no element marks and no article is declared beside must recur in LOOSE of the host's pages too. Inside declared articles only
blocks that are covered wholly go, copies of an article count once, and most articles must have them. What the array leaves is unique to its page, so only the page itself can say what it is: where it declares an article, what stands
outside goes, and so do marked elements (an advert shown once, readers' comments).

Pages are parsed where they are read; a shuffle by host carries their text alone. A large host is dealt by hash of its pages to groups of about
GROUP_BYTES of html, but judged as one: its windows, by 64-bit hashes, are counted over all its pages first, dealt by hash, and each group gets those
that recur; where these are few, they go to all tasks and a large host's text is not shuffled. So no page's text depends on how large its host is or how it is dealt.

Defined cases: a null or empty html has an empty text; a null url is a host of its own; a page without any block gives ""; repeated rows
get equal texts; a host with fewer than LEAST_PAGES different pages has no boilerplate; a tag that never ends is markup to the
page's end, a quote that never ends is a character like others; a reference to no character is U+FFFD; an empty table gives
no rows; other columns are not touched.
"""

from __future__ import annotations

import hashlib
import html
import re
from collections import Counter
from collections.abc import Iterator
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .session import bounded_batches, cut

GROUP_BYTES = 8 << 20
DEPTH = 8
LEAST_PAGES = 4
LOOSE, DECLARED = 0.2, 0.6  # of a host's pages: text that may be an article's, text that is
HOT_HOSTS = 1_000_000
MOST_FLAG_BYTES = 64 << 20  # of recurring windows that go to all tasks; more go to the groups of their hosts
MOST_KEPT, LONGEST_KEPT = 1 << 17, 64  # token hashes that a worker keeps: about 30 MB
PLAIN, MAIN, MARKED = 0, 1, 2  # where a block stood
SEPARATOR, FILL = 0, 1  # codes in the token stream

#: Elements whose text is never read, and elements that are not part of an article.
RAW = {"script", "style", "textarea", "title", "noscript", "template", "iframe", "xmp", "noembed", "noframes"}
OUTSIDE = {"head", "nav", "footer", "aside", "form", "button", "select", "svg", "math", "dialog", "menu", "object", "audio", "video", "canvas", "map", "datalist", "label", "fieldset", "input"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
INLINE = {"a", "abbr", "acronym", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "img", "ins", "kbd", "mark", "q", "rp", "rt", "ruby", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr"}
#: Words of class and id that name what is not part of an article, and roles that do.
MARKS = {"ad", "ads", "adbox", "advert", "adverts", "advertisement", "advertising", "banner", "sponsor", "sponsored", "promo", "promotion", "nav", "navbar", "navigation", "menu", "breadcrumb", "breadcrumbs", "sidebar", "widget", "footer", "masthead", "cookie", "cookies", "consent", "gdpr", "notice", "popup", "modal", "overlay", "newsletter", "subscribe", "signup", "login", "social", "share", "sharing", "related", "recommended", "recommendations", "comment", "comments", "disqus", "respond", "replies", "pagination", "pager", "toolbar", "hidden", "skip", "searchbox"}
ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "form", "dialog", "alert", "alertdialog", "menu", "menubar", "toolbar"}

_OPEN = re.compile(r"<(?:!--|!\[CDATA\[|[!?]|(/?)([a-zA-Z][^\s/>]*+))")
_INSIDE = re.compile(r"(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+")
_ATTR = re.compile(r"([a-zA-Z-]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_WORD = re.compile(r"[a-z0-9]+")
_HIDE = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden")
_LONG_REFERENCE = re.compile(r"&#(?:0*[0-9]{8,}|[xX]0*[0-9a-fA-F]{8,});?")
_RAW_END = {name: re.compile(rf"</{name}(?=[\s/>])", re.I) for name in RAW}


def _marked(name: str, attributes: str, inside: bool) -> bool:
    """Does the element say that it isn't part of an article?"""
    if name in OUTSIDE or (name == "header" and not inside):
        return True
    if not attributes or attributes.isspace() or name in ("html", "body", "main"):
        return False
    for m in _ATTR.finditer(attributes):
        key, value = m[1].lower(), (m[2] or m[3] or m[4] or "").lower()
        if key in ("class", "id"):
            if any(w in MARKS or (w == "header" and not inside) for w in _WORD.findall(value)):
                return True
        elif key == "role" and value in ROLES or key == "hidden" or key == "aria-hidden" and value == "true" or key == "style" and _HIDE.search(value):
            return True
    return False


def _is_main(name: str, attributes: str) -> bool:
    return name in ("article", "main") or ("role" in attributes and bool(re.search(r"role\s*=\s*[\"']?main\b", attributes)))


def _tag_end(page: str, at: int) -> int:
    """The position of the > that ends a tag whose attributes begin at `at`, or -1. Each character is read once."""
    while True:
        at = _INSIDE.match(page, at).end()
        if at >= len(page):
            return -1
        if page[at] == ">":
            return at
        at += 1  # a quote without a partner


def _unescape(text: str) -> str:
    if "&" not in text:
        return text
    return html.unescape(_LONG_REFERENCE.sub(lambda m: "\ufffd" if len(m[0].strip("&#xX;").lstrip("0")) > 7 else f"&#{'x' if m[0][2] in 'xX' else ''}{m[0].strip('&#xX;').lstrip('0') or '0'};", text))


def blocks(page: str | None) -> list[tuple[int, list[str]]]:
    """(where it stood, tokens) of each block of a page, in one pass over it."""
    page = page or ""
    out: list[tuple[int, list[str]]] = []
    text: list[str] = []
    stack: list[tuple[str, bool, bool]] = []  # name, marked, main
    names: Counter[str] = Counter()  # of the open elements
    marks = mains = 0
    at, end = 0, len(page)

    def flush() -> None:
        if text:
            tokens = _unescape("".join(text)).split()
            if tokens:
                out.append((MARKED if marks else MAIN if mains else PLAIN, tokens))
            text.clear()

    while at < end:
        m = _OPEN.search(page, at)
        stop = m.start() if m else end
        if stop > at:
            text.append(page[at:stop])
        if not m:
            break
        name = m[2]
        if name is None:
            close = {"<!--": "-->", "<![CDATA[": "]]>"}.get(m[0], ">")
            found = page.find(close, m.end())
            at = found + len(close) if found >= 0 else end
            continue
        found = _tag_end(page, m.end())
        if found < 0:
            break
        attributes, at = page[m.end() : found], found + 1
        name = name.lower()
        if name not in INLINE:
            flush()
        if m[1]:
            while names[name]:
                gone, mark, is_main = stack.pop()
                if mark or is_main:
                    flush()
                names[gone] -= 1
                marks -= mark
                mains -= is_main
                if gone == name:
                    break
            continue
        if name in RAW:
            shut = _RAW_END[name].search(page, at)
            shut = page.find(">", shut.end()) if shut else -1
            at = shut + 1 if shut >= 0 else end
            continue
        if name in VOID or attributes.endswith("/"):
            continue
        mark = _marked(name, attributes, mains > 0)
        is_main = not mark and not marks and _is_main(name, attributes)
        if mark or is_main:
            flush()
        stack.append((name, mark, is_main))
        names[name] += 1
        marks += mark
        mains += is_main
    flush()
    return out


def suffix_classes(stream: np.ndarray, page: np.ndarray, depth: int) -> np.ndarray:
    """Suffix order by prefix doubling, to `depth` (a power of two) tokens: each suffix's class among equal prefixes; -1 for those that
    leave their page."""
    rank = np.unique(stream, return_inverse=True)[1].astype(np.int64)
    n, width = len(stream), 1
    while width < depth:
        nxt = np.full(n, -1, np.int64)
        nxt[: max(n - width, 0)] = rank[width:]
        rank = np.unique(rank * (n + 2) + nxt + 1, return_inverse=True)[1].astype(np.int64)
        width *= 2
    whole = np.zeros(n, bool)
    if n >= depth:
        whole[: n - depth + 1] = page[: n - depth + 1] == page[depth - 1 :]
    return np.where(whole, rank, -1)


def _pages_of_classes(class_: np.ndarray, page: np.ndarray) -> np.ndarray:
    """In how many distinct pages each class occurs."""
    own = class_ >= 0
    wide = int(page.max(initial=0)) + 1
    seen = np.unique(class_[own] * wide + page[own])
    return np.bincount(seen // wide, minlength=int(class_.max(initial=-1)) + 1)


class _Streams:
    """Token streams of a host, each distinct one once."""

    def __init__(self, depth: int):
        self.depth, self.code = depth, {}
        self.flat: list[int] = []
        self.known: dict[tuple, int] = {}
        self.starts: list[int] = []

    def add(self, blocks_: list[list[str]], mark: object = None) -> int:
        """Where the stream of these blocks starts."""
        own: list[int] = []
        for tokens in blocks_:
            own.append(SEPARATOR)
            own.extend(self.code.setdefault(t, len(self.code) + 2) for t in tokens)
            own.extend([FILL] * (self.depth - 1 - len(tokens)))
        key = (mark, *own)
        if key not in self.known:
            self.known[key] = len(self.flat)
            self.starts.append(len(self.flat))
            self.flat.extend(own)
        return self.known[key]

    def covered(self, shares: tuple[float, ...], least: int) -> list[np.ndarray]:
        """For each share and position of the streams whether a window that so many of them have, and `least` at least, covers it."""
        n = len(self.starts)
        if n < least or not self.flat:
            return [np.zeros(len(self.flat), bool)] * len(shares)
        page = np.zeros(len(self.flat), np.int64)
        np.add.at(page, [s for s in self.starts[1:] if s < len(page)], 1)
        page = np.cumsum(page)
        class_ = suffix_classes(np.array(self.flat, np.int64), page, self.depth)
        often = np.where(class_ >= 0, _pages_of_classes(class_, page)[class_], 0)
        out = []
        for share in shares:
            hit = np.flatnonzero(often >= max(least, share * n))
            step = np.zeros(len(self.flat) + 1, np.int64)
            np.add.at(step, hit, 1)
            np.add.at(step, hit + self.depth, -1)
            out.append(np.cumsum(step)[:-1] > 0)
        return out


class _Counted:
    """The same for pages of a large host, whose recurring windows were counted over all of them: _Streams' codes are hashes here."""

    def __init__(self, depth: int, n: int, windows: np.ndarray, counts: np.ndarray):
        order = np.argsort(windows)
        self.depth, self.n, self.windows, self.counts = depth, n, windows[order], counts[order]
        self.often: dict[float, np.ndarray] = {}
        self.clear()

    def clear(self) -> _Counted:
        """Without streams."""
        self.flat: list[np.ndarray] = []
        self.size = 0
        return self

    def add(self, blocks_: list[list[str]], mark: object = None) -> int:
        own = hashed_stream(blocks_, self.depth)
        self.flat.append(own)
        self.size += len(own)
        return self.size - len(own)

    def covered(self, shares: tuple[float, ...], least: int) -> list[np.ndarray]:
        hashes = [window_hashes(own, self.depth) for own in self.flat]
        out = []
        for share in shares:
            least_pages = max(least, share * self.n)
            if least_pages not in self.often:
                self.often[least_pages] = self.windows[self.counts >= least_pages] if self.n >= least else self.windows[:0]
            often = self.often[least_pages]
            hit = [often[np.minimum(np.searchsorted(often, h), len(often) - 1)] == h if len(often) else np.zeros(len(h), bool) for h in hashes]
            out.append(np.concatenate([_cover(m, len(own), self.depth) for m, own in zip(hit, self.flat, strict=True)] or [np.zeros(0, bool)]))
        return out


def _counted(rows: list[tuple[int, int, bytes, bytes]]) -> tuple[_Counted, _Counted]:
    """Of one host's counted buckets (area, n, windows, counts): articles, around."""
    out = []
    for area in (0, 1):
        own = [r for r in rows if r[0] == area]
        out.append(_Counted(DEPTH, sum(r[1] for r in own), np.frombuffer(b"".join(r[2] for r in own), np.uint64), np.frombuffer(b"".join(r[3] for r in own), np.int64)))
    return out[0], out[1]


def _cover(hit: np.ndarray, n: int, depth: int) -> np.ndarray:
    step = np.zeros(n + 1, np.int64)
    at = np.flatnonzero(hit)
    np.add.at(step, at, 1)
    np.add.at(step, at + depth, -1)
    return np.cumsum(step)[:-1] > 0


class _TokenHashes(dict):
    """64-bit hashes of tokens, each made when it is first asked for; tokens of up to LONGEST_KEPT characters are kept, MOST_KEPT of them at most."""

    def __missing__(self, token: str) -> int:
        code = int.from_bytes(hashlib.blake2b(token.encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little")
        if len(token) <= LONGEST_KEPT:
            if len(self) >= MOST_KEPT:
                self.clear()
            self[token] = code
        return code


_token_hashes = _TokenHashes()


def hashed_stream(blocks_: list[list[str]], depth: int) -> np.ndarray:
    """The stream of _Streams.add() with 64-bit hashes of tokens for codes."""
    own: list[int] = []
    code = _token_hashes.__getitem__
    for tokens in blocks_:
        own.append(SEPARATOR)
        own.extend(map(code, tokens))
        own.extend([FILL] * (depth - 1 - len(tokens)))
    return np.array(own, np.uint64)


def window_hashes(stream: np.ndarray, depth: int) -> np.ndarray:
    """A hash of each window of `depth` codes."""
    n = max(len(stream) - depth + 1, 0)
    h = np.full(n, 0x9E3779B97F4A7C15, np.uint64)
    for k in range(depth):
        h = (h ^ stream[k : k + n]) * np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(29)
        h *= np.uint64(0x94D049BB133111EB)
        h ^= h >> np.uint64(32)
    return h


def _windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """For each page of a large host its distinct windows, dealt by hash to as many buckets as the host has groups, with a digest of the stream they
    are of. The bucket that the digest itself falls in counts the stream (own)."""
    names = ["host", "area", "bucket", "stream", "own", "windows"]
    for b in batches:
        for i in range(0, b.num_rows, 64):
            rows: list[tuple] = []
            for page, host, parts in zip(*(b.slice(i, 64).column(c).to_pylist() for c in ("html", "host", "parts")), strict=True):
                got = blocks(page)
                main = hashed_stream([t for kind, t in got if kind == MAIN], DEPTH)
                for area, own in enumerate((main, hashed_stream([t for kind, t in got if kind != MAIN], DEPTH))):
                    if not len(own):
                        continue
                    digest = hashlib.blake2b((len(main).to_bytes(8, "little") + main.tobytes() if area else b"") + own.tobytes(), digest_size=16).digest()
                    w = np.unique(window_hashes(own, DEPTH))
                    bucket, home = (w % np.uint64(parts)).astype(np.int64), int.from_bytes(digest[:8], "little") % parts
                    order = np.argsort(bucket, kind="stable")
                    bucket, dealt = bucket[order], w[order].tobytes()
                    starts = np.flatnonzero(np.diff(bucket, prepend=-1))
                    found = bucket[starts].tolist()
                    rows.extend((host, area, k, digest, k == home, dealt[8 * lo : 8 * hi]) for k, (lo, hi) in zip(found, pairwise([*starts.tolist(), len(w)]), strict=True))
                    if home not in found:
                        rows.append((host, area, home, digest, True, b""))
            columns = list(zip(*rows, strict=True)) or [()] * len(names)
            types = (pa.string(), pa.int32(), pa.int64(), pa.binary(), pa.bool_(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=names)


def _count_windows(table: pa.Table) -> pa.Table:
    """One bucket of one host's windows: those that LEAST_PAGES distinct streams have, with the number of them; each stream counts once."""
    seen = {d: (own, w) for d, own, w in zip(table["stream"].to_pylist(), table["own"].to_pylist(), table["windows"].to_pylist(), strict=True)}
    w, n = np.unique(np.frombuffer(b"".join(w for _, w in seen.values()), np.uint64), return_counts=True)
    w, n = w[n >= LEAST_PAGES], n[n >= LEAST_PAGES]
    first = table.slice(0, 1)
    return pa.table({"host": first["host"], "area": first["area"], "n": pa.array([sum(own for own, _ in seen.values())], pa.int64()), "windows": pa.array([w.tobytes()], pa.binary()), "counts": pa.array([n.astype(np.int64).tobytes()], pa.binary())})


def host_boilerplate(pages: list[list[tuple[int, list[str]]]], depth: int = DEPTH, least: int = LEAST_PAGES, counted: tuple[_Counted, _Counted] | None = None) -> list[list[np.ndarray]]:
    """For each block of each page of one host a mask of its tokens that are boilerplate; `counted`, if these are not all its pages."""
    articles, around = counted or (_Streams(depth), _Streams(depth))
    where = []
    for page in pages:
        main = [t for kind, t in page if kind == MAIN]
        other = [t for kind, t in page if kind != MAIN]
        where.append((articles.add(main) if main else 0, around.add(other, None if counted else hash(tuple(map(tuple, main)))) if other else 0))
    (in_articles,), (outside, undeclared) = articles.covered((DECLARED,), least), around.covered((0.0, LOOSE), least)
    out = []
    for page, at in zip(pages, where, strict=True):
        at = list(at)
        own = []
        declared = any(kind == MAIN for kind, _ in page)
        for kind, tokens in page:
            k = 0 if kind == MAIN else 1
            masks = in_articles if kind == MAIN else outside if declared or kind == MARKED else undeclared
            mask = masks[at[k] + 1 : at[k] + 1 + len(tokens)]
            at[k] += 1 + max(len(tokens), depth - 1)
            own.append(mask if kind != MAIN else np.full(len(tokens), bool(mask.all())))
        out.append(own)
    return out


def main_text(page: list[tuple[int, list[str]]], boilerplate: list[np.ndarray]) -> tuple[str, int, int]:
    """(text, tokens that the host's array removed, tokens that the page's own declarations removed after it)."""
    declared = any(kind == MAIN for kind, _ in page)
    kept, repeated, outside = [], 0, 0
    for (kind, tokens), gone in zip(page, boilerplate, strict=True):
        n = int(gone.sum())
        repeated += n
        if kind == MARKED or (declared and kind != MAIN):
            outside += len(tokens) - n
        elif n < len(tokens):
            kept.append(" ".join(t for t, g in zip(tokens, gone, strict=True) if not g) if n else " ".join(tokens))
    return " ".join(kept), repeated, outside


_PARSED = "page_id long, url string, host string, part long, text string, kinds binary"


def _parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pages as lines of tokens, a line a block, and a byte a block for where it stood."""
    for b in batches:
        for i in range(0, b.num_rows, 64):
            part = b.slice(i, 64)
            got = [blocks(x) for x in part.column("html").to_pylist()]
            text = pa.array(["\n".join(" ".join(t) for _, t in page) for page in got], pa.string())
            kinds = pa.array([bytes(k for k, _ in page) for page in got], pa.binary())
            yield pa.RecordBatch.from_arrays([*(part.column(c) for c in ("page_id", "url", "host", "part")), text, kinds], names=["page_id", "url", "host", "part", "text", "kinds"])


def extract(pages: DataFrame, group_bytes: int = GROUP_BYTES) -> DataFrame:
    """page_id, url, text, n_chars, n_repeated (tokens that the host's array removed), n_outside (tokens that the page's own
    declarations removed after it), one row for each row of pages."""
    bounded_batches(pages.sparkSession)
    host = F.lower(F.coalesce(F.regexp_extract("url", r"^[^?#]*?://([^/?#]*)", 1), F.lit("")))
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", host.alias("host"))
    size = F.sum(F.coalesce(F.octet_length("html"), F.lit(0)))
    hot = rows.groupBy("host").agg(F.ceil(size / group_bytes).alias("parts")).where("parts > 1")
    few = hot.count() <= HOT_HOSTS
    dealt = rows.join(F.broadcast(hot) if few else hot, "host", "left").withColumn("part", F.pmod(F.xxhash64("page_id", "url", "html"), F.coalesce("parts", F.lit(1))))

    def read(key: tuple, table: pa.Table, flags: pa.Table | None = None) -> pa.Table:
        if not table.num_rows:
            return pa.table({n: pa.array([], t) for n, t in (("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64()), ("n_repeated", pa.int64()), ("n_outside", pa.int64()))})
        counted = _counted(list(zip(*(flags[c].to_pylist() for c in ("area", "n", "windows", "counts")), strict=True))) if flags is not None and flags.num_rows else None
        got = [[(k, line.split(" ")) for k, line in zip(kinds, text.split("\n"), strict=True)] if kinds else [] for text, kinds in zip(table["text"].to_pylist(), table["kinds"].to_pylist(), strict=True)]
        text, repeated, outside = zip(*(main_text(*x) for x in zip(got, host_boilerplate(got, counted=counted), strict=True)), strict=True)
        whole = pa.array([len(t) for t in text], pa.int64())
        return pa.table({"page_id": table["page_id"], "url": table["url"], "text": pa.array(text, pa.string()), "n_chars": whole, "n_repeated": pa.array(repeated, pa.int64()), "n_outside": pa.array(outside, pa.int64())})

    parsed = lambda of: of.select("page_id", "url", "host", "part", "html").mapInArrow(_parse, _PARSED).groupBy("host", "part")
    out = "page_id long, url string, text string, n_chars long, n_repeated long, n_outside long"
    grouped = lambda key, table: read(key, table)
    if not hot.head(1):
        return parsed(dealt).applyInArrow(grouped, out)
    large = rows.join(F.broadcast(hot) if few else hot, "host").select("host", "parts", "html").mapInArrow(_windows, "host string, area int, bucket long, stream binary, own boolean, windows binary")
    flags = cut(large.groupBy("host", "area", "bucket").applyInArrow(_count_windows, "host string, area int, n long, windows binary, counts binary"))
    if (flags.agg(F.sum(F.octet_length("windows") + 100)).head()[0] or 0) > MOST_FLAG_BYTES:
        every = flags.join(F.broadcast(hot) if few else hot, "host").select("host", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part"), "area", "n", "windows", "counts")
        return parsed(dealt).cogroup(every.groupBy("host", "part")).applyInArrow(lambda key, table, found: read(key, table, found), out)
    sent = pages.sparkSession.sparkContext.broadcast([tuple(r) for r in flags.collect()])

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[str, tuple[_Counted, _Counted]] = {}
        for b in batches:
            for i in range(0, b.num_rows, 64):
                part, rest = b.slice(i, 64), []
                for host_, page in zip(part.column("host").to_pylist(), part.column("html").to_pylist(), strict=True):
                    if host_ not in known:
                        known[host_] = _counted([r[1:] for r in sent.value if r[0] == host_])
                    got = blocks(page)
                    rest.append(main_text(got, host_boilerplate([got], counted=tuple(c.clear() for c in known[host_]))[0]))
                text, repeated, outside = zip(*rest, strict=True)
                columns = (pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64()), pa.array(repeated, pa.int64()), pa.array(outside, pa.int64()))
                yield pa.RecordBatch.from_arrays([part.column("page_id"), part.column("url"), *columns], names=["page_id", "url", "text", "n_chars", "n_repeated", "n_outside"])

    alone = dealt.where(F.col("parts").isNotNull()).select("page_id", "url", "host", "html").mapInArrow(judge, out)
    return alone.unionByName(parsed(dealt.where(F.col("parts").isNull())).applyInArrow(grouped, out))
