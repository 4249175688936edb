"""URL filters: pattern rules indexed by their rarest literal token.

Rules are of two sorts and all lie in one index:

* host rules ``(host, path, verdict)``: fit the host and its subdomains where the URL's
  path starts with the rule's; the longest rule wins and its verdict is final;
* pattern rules, which block: ``||`` begins the URL's own host or a label in it, ``^`` is a
  separator or the end, ``*`` anything; the rest is literal, in lower case.  They judge what
  no host rule fits.

Each rule is compiled to a regular expression and filed under the literal token that fewest
rules hold.  A URL's tokens fetch the candidate rules and only those run; rules without a
literal token run on every URL.  A URL that no rule blocks is allowed.

Defined results: null URLs and URLs without ``://`` have an empty host and path and no host
rule; they are judged by the pattern rules without ``||`` on whatever text there is (null:
allow).  Only A-Z are lower-cased.  A URL costs its length and its candidates.  Repeated rows
give repeated results; other columns are not read; an empty table gives an empty result.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame

#: Production host rules: host, path, verdict (fixed values of the contract).
HOST_RULES = (("org", "/", "allow"), ("example.org", "/es/", "block"), ("example.org", "/en/1", "block"), ("com", "/fr/", "allow"), ("com", "/de/", "block"))
#: Production pattern rules, by subject: advertising, gambling, adult, accounts and shops, files, sessions.
PATTERN_RULES = (
    "||doubleclick.", "||adserver.", "||ads.", "||ads-", "||adservice.", "||banners.", "||tracker.", "||tracking.", "-track.", "/ads/", "/adserver/", "/banner/", "/banners/", "/popunder/", "/clicktrack/",
    "||casino^", "||casino-", "-casino.", "||poker^", "||poker-", "||bets.", "-bets.", "||betting.", "-betting.", "||slots.", "-slots.", "||lottery.", "/casino/", "/poker/", "/betting/", "utm_source=*casino",
    "||adult^", "||adult-", "-adult.", "||porn.", "||porn-", "-porn.", "||xxx.", "||sex.", "||escort.", "/porn/", "/porn^", "/xxx^", "/adult^", "/escorts/",
    "/login^", "/login.", "/signin^", "/signup^", "/register^", "/logout^", "/cart^", "/checkout^", "/basket^", "/wp-admin/", "/wp-login.", "/cgi-bin/", "/xmlrpc.",
    ".exe^", ".zip^", ".rar^", ".iso^", ".apk^", ".dmg^", ".msi^", ".jar^", ".torrent^",
    "sessionid=", "phpsessid=", "jsessionid=", "replytocom=", "?share=", "?print=",
)
TOKEN = re.compile(r"[a-z0-9]+")
_UPPER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def lower(text: str) -> str:
    """A-Z alone in lower case."""
    return text.translate(_UPPER)


def to_regex(pattern: str) -> tuple[str, bool]:
    """The regular expression of a pattern rule, and whether it is searched for from the host on (else in the whole URL)."""
    head, anchored = "", pattern.startswith("||")
    if anchored:
        head, pattern = r"^(?:[^/?#]*\.)?", pattern[2:]
    parts = {"*": ".*", "^": r"(?:[^a-z0-9_.%-]|$)"}
    return head + "".join(parts.get(c, re.escape(c)) for c in pattern), anchored


def host_regex(host: str, path: str) -> str:
    """The regular expression of a host rule, on host and path set one after the other: a host holds no slash and a path begins with one."""
    return rf"^(?:[^/]*\.)?{re.escape(host)}{re.escape(path) or '(?:/|$)'}"


def whole_tokens(text: str, begins: bool, ends: bool) -> list[str]:
    """Tokens that are whole wherever the text occurs; ``begins`` and ``ends``: nothing of a token can lie just outside."""
    out = []
    for m in TOKEN.finditer(text):
        before, after = text[: m.start()][-1:], text[m.end() :][:1]
        if (before or begins) and before != "*" and (after or ends) and after != "*":
            out.append(m[0])
    return out


@dataclass(frozen=True)
class Rule:
    """A rule as the index holds it; ``verdict`` only of host rules, whose text is host and path."""

    text: str
    tokens: tuple[str, ...]
    regex: re.Pattern
    on: str
    verdict: str | None = None


def host_rule(host: str, path: str, verdict: str) -> Rule:
    return Rule(host + path, (*whole_tokens(lower(host), True, True), *whole_tokens(lower(path), False, False)), re.compile(host_regex(host, path), re.DOTALL), "place", verdict)


def pattern_rule(pattern: str) -> Rule:
    regex, anchored = to_regex(pattern)
    return Rule(pattern, tuple(whole_tokens(pattern[2 * anchored :], anchored, False)), re.compile(regex, re.DOTALL), "rest" if anchored else "url")


class RuleIndex:
    """Rules by their rarest literal token."""

    def __init__(self, rules: Sequence[Rule]) -> None:
        self.rules = list(rules)
        often = Counter(t for r in rules for t in set(r.tokens))
        self.by_token: dict[str, list[int]] = {}
        self.always: list[int] = []
        for i, r in enumerate(self.rules):
            if r.tokens:
                self.by_token.setdefault(min(r.tokens, key=lambda t: (often[t], -len(t), t)), []).append(i)
            else:
                self.always.append(i)

    def candidates(self, url: str) -> list[Rule]:
        """Rules that the URL's tokens fetch, in order."""
        found = set(self.always)
        for t in set(TOKEN.findall(lower(url))):
            found.update(self.by_token.get(t, ()))
        return [self.rules[i] for i in sorted(found)]

    def judge(self, url: str | None) -> tuple[str, str, str | None, str, str | None]:
        """host, path, host rule, verdict, pattern of a URL."""
        host, path = split_url(url)
        if url is None:
            return host, path, None, "allow", None
        low = lower(url)
        on = {"url": low, "rest": low.partition("://")[2] if "://" in low else None, "place": host + path}
        fits = [r for r in self.candidates(url) if on[r.on] is not None and r.regex.search(on[r.on])]
        # the host rule of the longest text; a host rule's text tells host and path apart by their lengths alone
        best = max((r for r in fits if r.verdict), key=lambda r: len(r.text), default=None)
        if best:
            return host, path, best.text, best.verdict, None
        blocked = next((r.text for r in fits if not r.verdict), None)
        return host, path, None, "block" if blocked else "allow", blocked


def split_url(url: str | None) -> tuple[str, str]:
    """Host (A-Z lower-cased) and path."""
    _, mark, rest = (url or "").partition("://")
    if not mark:
        return "", ""
    m = re.match(r"([^/?#]*)([^?#]*)", rest, re.DOTALL)
    return lower(m[1]), m[2]


def judge_urls(pages: DataFrame, host_rules: Sequence[tuple[str, str, str]] = HOST_RULES, patterns: Sequence[str] = PATTERN_RULES, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """Per row: id, host, path, the host rule that decided (else null), verdict, and the pattern that blocked."""
    given = [*(tuple(r) for r in host_rules)], list(patterns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = RuleIndex([*(host_rule(*r) for r in given[0]), *(pattern_rule(p) for p in given[1])])
        for batch in batches:
            rows = [index.judge(url) for url in batch.column(1).to_pylist()]
            cols = [pa.array(c, pa.string()) for c in zip(*rows, strict=True)] if rows else [pa.array([], pa.string())] * 5
            yield pa.RecordBatch.from_arrays([batch.column(0), *cols], ["page_id", "host", "path", "rule", "verdict", "pattern"])

    kind = dict(pages.dtypes)[id_col]
    return pages.select(pages[id_col], pages[url_col]).mapInArrow(run, f"page_id {kind}, host string, path string, rule string, verdict string, pattern string")
