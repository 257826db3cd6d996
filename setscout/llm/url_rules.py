"""URL filtering with many pattern rules of which only a few run on each URL.

Each pattern rule is indexed under its rarest required literal token: of the tokens that every
match must contain, the one that the fewest URLs of the table contain (Spark counts the rules' tokens over all of them), and among equals
the one that the fewest rules contain. A URL is cut into tokens, each token fetches its rules, and only those
run their regular expressions, which are compiled when first fetched; rules without a required token form
a short list that runs always. Host rules (host, path prefix) are looked up by the host's suffixes and
the longest rule that fits wins; pattern rules decide the rest.

Defined cases: a null URL has an empty host and path, no rule and the default verdict; one without "://" has an empty host and path and no host rule,
and pattern rules read it as it is; tokens and patterns are matched on the whole URL without regard to A-Z case, and the first rule that
fits decides; equal rows are judged alike; an empty table gives no rows; other columns are not touched.
"""

from __future__ import annotations

import re
import string
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .session import bounded_batches

_TOKEN = re.compile(r"[a-z0-9]+")
#: Host of a URL, and its path, by the rule of the contract.
_URL = re.compile(r".*?://([^/?#]*)([^?#]*)", re.S)
_UPPER = {c: c + 32 for c in range(65, 91)}


@dataclass(frozen=True)
class PatternRule:
    """pattern: a regular expression, searched in the lower-cased URL. tokens: maximal runs of [a-z0-9] that
    every match must contain as whole tokens of the URL (none: the rule runs on every URL)."""

    pattern: str
    verdict: str
    tokens: tuple[str, ...] = ()


@dataclass(frozen=True)
class HostRule:
    verdict: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return f"{self.host}{self.path}" if self.path.startswith("/") else f"{self.host}/{self.path}"


#: The host rules of the contract.
HOST_RULES = (
    HostRule("block", "com", "/en/"),
    HostRule("allow", "example.com", "/en/7"),
    HostRule("allow", "net", "/de/"),
    HostRule("block", "example.net", "/de/8"),
    HostRule("block", "org", "/es/"),
)

#: What unwanted sites deal in, and the words they put before or after it.
TOPICS = "casino poker roulette slots betting bingo lottery porn xxx sex escort escorts webcam dating hookup viagra cialis pills pharmacy steroids replica counterfeit torrent torrents warez crack keygen serials loans payday forex spam".split()
QUALIFIERS = "adult best bet bonus buy cheap club discount download farm fast free girls hot instant king live local market money online order real secure shop store top vip win world zone".split()
TRACKERS = (("ads", "track"), ("ad", "server"), ("ads", "server"), ("click", "track"), ("pixel", "track"), ("pop", "ads"), ("banner", "exchange"))


def pattern_rules() -> tuple[PatternRule, ...]:
    """The default rules, all of which block: topics as labels of the host; topics joined with qualifiers, in either order, in the host or
    in the path; advert and tracking hosts; downloads of torrents."""
    joined = [p for t in TOPICS for q in QUALIFIERS for p in ((q, t), (t, q))]
    return (
        *(PatternRule(rf"://([^/?#]*\.)?{t}\.", "block", (t,)) for t in TOPICS),
        *(PatternRule(rf"://[^/?#]*\b{x}-{y}\b", "block", (x, y)) for x, y in (*joined, *TRACKERS)),
        *(PatternRule(rf"://[^/?#]*/[^?#]*\b{x}-{y}\b", "block", (x, y)) for x, y in joined),
        PatternRule(r"[/?&]torrent(=|/|$)", "block", ("torrent",)),
    )


PATTERN_RULES = pattern_rules()


@dataclass
class RuleIndex:
    rules: tuple[PatternRule, ...]
    counts: dict[str, int] = field(default_factory=dict)

    def __post_init__(self):
        shared = Counter(t for r in self.rules for t in set(r.tokens))
        self.compiled: dict[int, re.Pattern] = {}
        self.by_token: dict[str, list[int]] = defaultdict(list)
        self.always: list[int] = []
        for k, r in enumerate(self.rules):
            if r.tokens:
                self.by_token[min(r.tokens, key=lambda t: (self.counts.get(t, 0), shared[t], -len(t), t))].append(k)
            else:
                self.always.append(k)

    def candidates(self, url: str) -> list[int]:
        found = set(self.always)
        for t in set(_TOKEN.findall(url)):
            found.update(self.by_token.get(t, ()))
        return sorted(found)

    def verdict(self, url: str) -> tuple[str | None, int]:
        """The first fitting rule's verdict, and how many expressions ran."""
        low = url.translate(_UPPER)
        ran = 0
        for k in self.candidates(low):
            ran += 1
            if k not in self.compiled:
                self.compiled[k] = re.compile(self.rules[k].pattern)
            if self.compiled[k].search(low):
                return self.rules[k].verdict, ran
        return None, ran


class HostRules:
    def __init__(self, rules: tuple[HostRule, ...]):
        self.by_host: dict[str, list[HostRule]] = defaultdict(list)
        for r in rules:
            self.by_host[r.host].append(r)

    def find(self, host: str, path: str) -> HostRule | None:
        """The longest rule (host and path together) whose host is the URL's or a parent of it."""
        labels = host.split(".")
        fits = [r for k in range(len(labels)) for r in self.by_host.get(".".join(labels[k:]), ()) if path.startswith(r.path)]
        return max(fits, key=lambda r: (len(r.host) + len(r.path), r.name), default=None)


def split_url(url: str | None) -> tuple[str, str]:
    m = _URL.match(url or "")
    return (m[1].translate(_UPPER), m[2]) if m else ("", "")


def token_counts(pages: DataFrame, rules: tuple[PatternRule, ...]) -> dict[str, int]:
    """In how many URLs each token of the rules occurs; at most one number for each token of the rules leaves the cluster."""
    wanted = sorted({t for r in rules for t in r.tokens})
    if not wanted:
        return {}
    low = F.translate("url", string.ascii_uppercase, string.ascii_lowercase)
    found = F.array_intersect(F.regexp_extract_all(low, F.lit("([a-z0-9]+)")), F.lit(wanted))
    return {r.token: r.n for r in pages.select(F.explode(found).alias("token")).groupBy("token").agg(F.count("*").alias("n")).collect()}


def filter_urls(pages: DataFrame, host_rules: tuple[HostRule, ...] = HOST_RULES, pattern_rules: tuple[PatternRule, ...] = PATTERN_RULES, default: str = "allow") -> DataFrame:
    """page_id, host, path, rule, verdict, n_patterns_run, one row for each row of pages. The rules travel with the function;
    they are configuration, not data."""
    bounded_batches(pages.sparkSession)
    counts = token_counts(pages, pattern_rules)

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index, hosts = RuleIndex(pattern_rules, counts), HostRules(host_rules)
        for b in batches:
            out: list[list] = [[], [], [], [], []]
            for url in b.column("url").to_pylist():
                host, path = split_url(url)
                rule = hosts.find(host, path) if host or path else None
                verdict, ran = (rule.verdict, 0) if rule else index.verdict(url or "")
                for column, value in zip(out, (host, path, rule and rule.name, verdict or default, ran), strict=True):
                    column.append(value)
            kinds = (pa.string(), pa.string(), pa.string(), pa.string(), pa.int64())
            yield pa.RecordBatch.from_arrays([b.column("page_id"), *(pa.array(c, t) for c, t in zip(out, kinds, strict=True))], names=["page_id", "host", "path", "rule", "verdict", "n_patterns_run"])

    return pages.select("page_id", "url").mapInArrow(judge, "page_id long, host string, path string, rule string, verdict string, n_patterns_run long")
