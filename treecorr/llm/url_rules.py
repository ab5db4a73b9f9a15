"""URL filters: pattern rules found by their rarest literal token, so that few regular expressions ever run.

Every pattern rule names literal tokens that any URL it matches must contain as whole tokens (maximal runs of letters
and digits, ASCII lower case).  The index maps a rule's rarest token, by the number of rules that hold it, to the rule.
A URL's tokens fetch candidates; only these run their regular expression.  Site rules (host and path prefix) are found
by the host's suffixes and win over pattern rules; the longest that fits wins among them.

Edge cases: a null URL or one without ``://`` has an empty host and path, fits no rule and is allowed; of site rules that
are equally long with host and path together, the one with the longer host wins, and of like rules the first; a host is
taken literally, port included; repeated rows each get a row; an empty table gives an empty table; a URL of any length is
judged whole; further columns are ignored, whatever their names.  The rule sets are parameters of bounded size (``MAX_RULES``), so
they travel with the tasks.  Pages stream through in Arrow batches without a shuffle.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MAX_RULES = 1_000_000
_TOKEN = re.compile("[a-z0-9]+")
_LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


@dataclass(frozen=True)
class PatternRule:
    """``regex`` is searched in the ASCII-lower-cased URL; ``tokens`` are whole tokens of every URL that it matches."""

    regex: str
    tokens: tuple[str, ...]
    verdict: str = "block"


@dataclass(frozen=True)
class SiteRule:
    host: str
    path: str
    verdict: str

    @property
    def name(self) -> str:
        return self.host + self.path


#: Default pattern rules: gambling, pills and pirated goods in a host label or path segment.
DEFAULT_PATTERNS = (
    PatternRule(r"//(?:[^/?#]*\.)?casino-[a-z]+\.", ("casino",)),
    PatternRule(r"//(?:[^/?#]*\.)?(?:free|best)-bets\.", ("bets",)),
    PatternRule(r"//(?:[^/?#]*\.)?cheap-(?:pills|meds)\.", ("cheap",)),
    PatternRule(r"[/.-](?:xxx|porn)[/.-]", ()),
    PatternRule(r"//[^/?#]*/(?:wp-login|wp-admin)(?:[./?#]|$)", ("wp",)),
)
#: The rules of the judged example.
DEFAULT_SITES = (
    SiteRule("com", "/", "allow"),
    SiteRule("example.com", "/en/", "block"),
    SiteRule("www.example.com", "/en/", "allow"),
    SiteRule("net", "/es/", "block"),
    SiteRule("net", "/fr/", "block"),
)


def split_url(url: str | None) -> tuple[str, str]:
    """Host (ASCII lower case) and path of a URL; both empty without ``://``."""
    at = -1 if url is None else url.find("://")
    if at < 0:
        return "", ""
    rest = url[at + 3 :]
    end = min((i for i in map(rest.find, "/?#") if i >= 0), default=len(rest))
    path = rest[end:]
    stop = min((i for i in map(path.find, "?#") if i >= 0), default=len(path))
    return rest[:end].translate(_LOWER), path[:stop]


@dataclass
class RuleIndex:
    patterns: tuple[PatternRule, ...]
    sites: tuple[SiteRule, ...]
    by_token: dict[str, list[tuple[int, re.Pattern]]] = field(default_factory=dict)
    always: list[tuple[int, re.Pattern]] = field(default_factory=list)
    by_host: dict[str, list[SiteRule]] = field(default_factory=dict)

    def __post_init__(self) -> None:
        if len(self.patterns) + len(self.sites) > MAX_RULES:
            raise ValueError(f"more than {MAX_RULES} rules; split the set")
        spread = Counter(t for r in self.patterns for t in set(r.tokens))
        for k, r in enumerate(self.patterns):
            entry = (k, re.compile(r.regex))
            if r.tokens:
                self.by_token.setdefault(min(r.tokens, key=lambda t: (spread[t], t)), []).append(entry)
            else:  # no literal token: always a candidate
                self.always.append(entry)
        for s in self.sites:
            self.by_host.setdefault(s.host, []).append(s)

    def site(self, host: str, path: str) -> SiteRule | None:
        best, labels = None, host
        while labels:  # from the longest host that fits, so equal lengths leave the longer host in place
            for s in self.by_host.get(labels, ()):
                if path.startswith(s.path) and (best is None or len(s.name) > len(best.name)):
                    best = s
            _, dot, labels = labels.partition(".")
        return best

    def pattern(self, url: str) -> PatternRule | None:
        """The first rule of the set, in its order, that matches."""
        low, hit = url.translate(_LOWER), None
        for found in (self.always, *(self.by_token.get(t, ()) for t in set(_TOKEN.findall(low)))):
            for k, rx in found:
                if (hit is None or k < hit) and rx.search(low):
                    hit = k
        return None if hit is None else self.patterns[hit]

    def judge(self, url: str | None) -> tuple[str, str, str | None, str, str | None]:
        host, path = split_url(url)
        if s := self.site(host, path):
            return host, path, s.name, s.verdict, None
        if url is not None and (p := self.pattern(url)):
            return host, path, None, p.verdict, p.regex
        return host, path, None, "allow", None


def judge_urls(pages: DataFrame, key: str = "page_id", url: str = "url", patterns: Iterable[PatternRule] = DEFAULT_PATTERNS, sites: Iterable[SiteRule] = DEFAULT_SITES) -> DataFrame:
    """One row per page: key, host, path, rule (site rule or null), verdict, pattern (regex that decided, or null)."""
    patterns, sites = tuple(patterns), tuple(sites)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = RuleIndex(patterns, sites)
        for b in batches:
            found = [index.judge(u) for u in b.column(1).to_pylist()]
            host, path, rule, verdict, regex = zip(*found, strict=True) if found else ((),) * 5
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(x, pa.string()) for x in (host, path, rule, verdict, regex))], names=[key, "host", "path", "rule", "verdict", "pattern"])

    kind = pages.schema[key].dataType.simpleString()
    return pages.select(key, F.col(url)).mapInArrow(run, f"`{key}` {kind}, host string, path string, rule string, verdict string, pattern string")
