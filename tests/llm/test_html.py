"""HTML extraction against a plain parser and counted windows, and on broken markup."""

import collections
import time
from html.parser import HTMLParser

import numpy as np
import pytest

from setscout.llm import html_text

SCHEMA = "page_id long, url string, html string, host string, part string, text string, kinds string, parts int"


class Plain(HTMLParser):
    """Blocks of (kind, tokens) of well-formed pages that use only the elements below."""

    def __init__(self):
        super().__init__()
        self.stack, self.out, self.buffer = [], [], []

    def flush(self):
        tokens = "".join(self.buffer).split()
        self.buffer = []
        if tokens:
            open_ = [t for t, _ in self.stack]
            kind = 2 if any(t in ("nav", "footer", "aside", "head") or "ad" in c for t, c in self.stack) else 1 if "article" in open_ else 0
            self.out.append((kind, tokens))

    def handle_starttag(self, tag, attrs):
        self.flush()
        self.stack.append((tag, (dict(attrs).get("class") or "").split()))

    def handle_endtag(self, tag):
        self.flush()
        self.stack.pop()

    def handle_data(self, data):
        if not any(t in ("script", "style") for t, _ in self.stack):
            self.buffer.append(data)


def brute(pages):
    """Texts of one host's pages by counting every window of every page."""
    parsed = []
    for p in pages:
        q = Plain()
        q.feed(p)
        q.flush()
        parsed.append(q.out)
    depth, least = html_text.DEPTH, html_text.LEAST_PAGES

    def stream(blocks):
        out, places = [], []
        for tokens in blocks:
            places.append(len(out) + 1)
            out += ["<sep>", *tokens] + ["<fill>"] * max(0, depth - 1 - len(tokens))
        return tuple(out), places

    main = [stream([t for k, t in b if k == 1]) for b in parsed]
    other = [stream([t for k, t in b if k != 1]) for b in parsed]
    windows = lambda s: {s[i : i + depth] for i in range(len(s) - depth + 1)}
    articles = {s for s, _ in main if s}
    around = {(m[0], o[0]) for m, o in zip(main, other) if o[0]}
    count_main = collections.Counter(w for s in articles for w in windows(s))
    count_other = collections.Counter(w for _, s in around for w in windows(s))
    out = []
    for b, m, o in zip(parsed, main, other):
        declared = any(k == 1 for k, _ in b)
        seen, text = [0, 0], []
        for k, tokens in b:
            (s, places), count, n, share = (m, count_main, len(articles), html_text.DECLARED) if k == 1 else (o, count_other, len(around), 0 if declared or k == 2 else html_text.LOOSE)
            at = places[seen[k != 1]]
            seen[k != 1] += 1
            gone = [n >= least and any(0 <= i and len(s[i : i + depth]) == depth and count[s[i : i + depth]] >= max(least, share * n) for i in range(p - depth + 1, p + 1)) for p in range(at, at + len(tokens))]
            if k == 2 or (declared and k != 1):
                continue
            kept = ([] if all(gone) else tokens) if k == 1 else [t for t, g in zip(tokens, gone) if not g]
            if kept:
                text.append(" ".join(kept))
        out.append(" ".join(text))
    return out


def host_pages():
    rng = np.random.default_rng(4)
    word = lambda n: " ".join("w%d" % x for x in rng.integers(0, 5000, n))
    menu, notice, footer, quote = word(9), word(14), word(3), word(20)
    plain, declared = [], []
    for i in range(24):
        body = "".join(f"<p>{word(int(rng.integers(1, 30)))}</p>" for _ in range(4))
        shared = f"<p>{quote}</p>" if i % 3 else ""
        tail = f"<p>{notice} {word(4)}</p>" if i % 4 else ""
        plain.append(f"<html><head><title>t</title><style>a{{}}</style></head><body><div>{menu}</div><div><p>{footer}</p></div>{body}{shared}{tail}<div class='ad'>{word(5)}</div><script>x</script></body></html>")
        declared.append(f"<body><nav>{menu}</nav><div>{word(3)}</div><article>{body}{shared}<p>{footer}</p></article><footer>{footer}</footer></body>")
    return plain + plain[:3], declared + declared[:2]


def test_extract_equals_counted_windows(spark):
    plain, declared = host_pages()
    rows = [(i, "http://A.example/%d" % i, p, "h", "p", "t", "k", 7) for i, p in enumerate(plain)] + [(100 + i, "http://b.example/%d" % i, p, "h", "p", "t", "k", 7) for i, p in enumerate(declared)]
    rows += [(200, None, None, None, None, None, None, None), (201, None, "", "", "", "", "", 0), (None, "http://a.example/x", "<p>lone</p>", "h", "p", "t", "k", 7), rows[0]]
    got = collections.defaultdict(list)
    for r in html_text.extract(spark.createDataFrame(rows, SCHEMA)).collect():
        assert r.n_chars == len(r.text)
        got[r.page_id].append(r)
    want = brute([*plain, "<p>lone</p>"]), brute(declared)
    assert [got[i][0].text for i in range(len(plain))] == want[0][: len(plain)] and [got[100 + i][0].text for i in range(len(declared))] == want[1]
    assert [r.text for r in got[0]] == [want[0][0]] * 2 and got[None][0].text == "lone"
    assert got[200][0].text == got[201][0].text == ""
    assert all(got[i][0].n_repeated > 0 for i in range(len(plain))) and sum(r.n_repeated for r in (got[100 + i][0] for i in range(24))) > 0
    assert html_text.extract(spark.createDataFrame([], SCHEMA)).count() == 0


def test_groups_of_a_large_host_lose_no_page(spark):
    plain, _ = host_pages()
    df = spark.createDataFrame([(i, "http://a.example/%d" % i, p) for i, p in enumerate(plain)], "page_id long, url string, html string")
    assert sorted(r.page_id for r in html_text.extract(df, group_bytes=4000).collect()) == list(range(len(plain)))


def test_blocks():
    page = "<html><head><title>t</title></head><body><nav>menu</nav><div class='cookie notice'>c</div><article><h1>H &amp; h</h1><p>One<b>two</b>\n  three<script>x</script></p><div id=comments><p>c</p></div><!-- n --></article><footer>f</footer></body></html>"
    assert [t for k, t in html_text.blocks(page) if k == html_text.MAIN] == [["H", "&", "h"], ["Onetwo", "three"]]
    assert html_text.blocks(None) == [] and html_text.blocks("<p>a<p>b") == [(0, ["a"]), (0, ["b"])]
    assert html_text.blocks("a < b &#0000065; &#99999999999; <p title='x>y'>c</p> <p it's>d") == [(0, ["a", "<", "b", "A", "\ufffd"]), (0, ["c"]), (0, ["d"])]
    assert html_text.blocks("kept <a href='unfinished") == [(0, ["kept"])]


@pytest.mark.parametrize("page", ["<a " * 300_000, '<p x="' * 200_000, "<!x" * 300_000, "<script>" + "</script " * 200_000, "<!--" * 200_000, "<" * 300_000, "<p a='" * 100_001 + ">", "<div>" * 60_000 + "</p>" * 60_000, "&#" + "9" * 100_000])
def test_malformed_pages_take_linear_time(page):
    begin = time.perf_counter()
    html_text.blocks(page)
    assert time.perf_counter() - begin < 3


def test_results_do_not_depend_on_how_a_host_is_dealt(spark, monkeypatch):
    """a host judged in one group and the same host dealt to many groups give the same texts and counts."""
    line = lambda k: " ".join(f"w{k}x{j}" for j in range(12))
    rows = []
    for i in range(60):
        body = f"<div>{line('same')}</div><div>{line(f'rare{i % 12}')}</div><div>{line(i)} and <b>more</b></div><div>{line(f'own{i}')}</div>"
        page = f"<article>{body}</article><p>{line(f'foot{i % 10}')}</p>" if i % 3 else body
        rows.append((i, f"http://one.example/{i}", page))
    rows += [(60, "http://one.example/60", rows[0][2]), (61, "http://one.example/61", None), (62, "http://two.example/", rows[1][2])]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    whole, dealt = ({tuple(r) for r in html_text.extract(pages, size).collect()} for size in (8 << 20, 2000))
    assert whole == dealt and len(whole) == 63 and any(r[4] for r in whole)
    monkeypatch.setattr(html_text, "MOST_FLAG_BYTES", 0)
    assert {tuple(r) for r in html_text.extract(pages, 2000).collect()} == whole


def test_a_token_is_hashed_once_in_a_worker(monkeypatch):
    """op5_html_extraction of round 2: a hash for each place of a token took most of a large host's time."""
    made, make = [], html_text.hashlib.blake2b
    monkeypatch.setattr(html_text.hashlib, "blake2b", lambda *a, **k: made.append(a) or make(*a, **k))
    tokens = [f"once{k % 50}" for k in range(1000)]
    stream = html_text.hashed_stream([tokens[:997], tokens[997:]], 8)
    assert len(made) == 50
    monkeypatch.setattr(html_text, "MOST_KEPT", 7)
    html_text._token_hashes.clear()
    assert (html_text.hashed_stream([tokens[:997], tokens[997:]], 8) == stream).all() and len(html_text._token_hashes) <= 7
    html_text.hashed_stream([["x" * 65]], 8)
    assert len(html_text._token_hashes) <= 7 and "x" * 65 not in html_text._token_hashes
