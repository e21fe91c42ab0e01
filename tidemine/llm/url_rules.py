"""URL filtering by pattern rules that are indexed by their rarest literal token.

Each rule is a regular expression with literal tokens that every URL it fits must have. How often
the rules' tokens occur is counted over all URLs; a rule is filed under its rarest. A URL's own tokens
fetch its candidate rules, and only their expressions run.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

_TOKEN = re.compile(r"[a-z0-9]+")
_UPPER = {c: c + 32 for c in range(65, 91)}


@dataclass(frozen=True)
class UrlRule:
    """A rule that is searched for in host + path; ``tokens`` stand whole, between other characters, in every text that it fits. Of the rules that fit, that of the highest rank decides."""

    name: str
    pattern: str
    tokens: tuple[str, ...]
    verdict: str
    rank: int = 0
    named: bool = False


def host_rule(host: str, path: str, verdict: str) -> UrlRule:
    """A rule for a host, its subdomains and the paths that start with ``path``; the longest such rule wins."""
    name = f"{host}{path}"
    tokens = _TOKEN.findall(name.translate(_UPPER))
    if name[-1:].isalnum():
        tokens = tokens[:-1]  # a longer token may begin with the last one
    return UrlRule(name, rf"^(?:[^/]*\.)?{re.escape(name)}", tuple(tokens), verdict, 1 + len(name), True)


def spam_rule(words: str, verdict: str = "block") -> UrlRule:
    """A rule for hosts in which these words, hyphenated, are a label or part of one."""
    return UrlRule(f"host word {words}", rf"^[^/]*(?<![a-z0-9]){re.escape(words)}(?![a-z0-9])", tuple(_TOKEN.findall(words)), verdict)


def path_rule(words: tuple[str, ...], verdict: str = "block") -> UrlRule:
    """A rule for paths in which these words follow each other as folders."""
    return UrlRule(f"path {'/'.join(words)}", rf"^[^/]*(?:/[^/]+)*/{'/'.join(map(re.escape, words))}(?![A-Za-z0-9])", words, verdict)


HOST_RULES = (host_rule("net", "/", "block"), host_rule("example.net", "/en/", "allow"), host_rule("example.com", "/de/", "block"), host_rule("org", "/fr/", "allow"))
#: Words of hosts that are blocked if no host rule decides.
SPAM_WORDS = ("casino", "pills", "bets", "ads", "spam", "poker", "viagra", "porn", "xxx", "warez", "lottery", "payday", "torrent", "adserver", "doubleclick", "clickbait", "replica", "escort")
#: Words that are blocked where they stand together, in a host and, after the slash, a path.
SPAM_PHRASES = ("online-slots", "free-spins", "adult-dating", "weight-loss", "work-from-home", "hot-singles", "payday-loans", "crack-keygen")
SPAM_PATHS = (("click", "track"), ("ads", "banner"), ("affiliate", "redirect"), ("popup", "promo"))
SPAM_RULES = (*(spam_rule(w) for w in (*SPAM_WORDS, *SPAM_PHRASES)), *(path_rule(w) for w in SPAM_PATHS))


class RuleIndex:
    def __init__(self, rules: list[UrlRule], counts: dict[str, int]):
        self.by_token: dict[str, list[tuple[re.Pattern, UrlRule]]] = {}
        self.always: list[tuple[re.Pattern, UrlRule]] = []
        for rule in rules:
            entry = re.compile(rule.pattern, re.DOTALL), rule
            if rule.tokens:
                self.by_token.setdefault(min(rule.tokens, key=lambda t: (counts.get(t, 0), t)), []).append(entry)
            else:
                self.always.append(entry)

    def best(self, subject: str) -> UrlRule | None:
        found, entries = None, list(self.always)
        for token in set(_TOKEN.findall(subject.translate(_UPPER))):  # A-Z only, as in the patterns: other letters may become a-z in lower case
            entries += self.by_token.get(token, ())
        for pattern, rule in entries:
            if (found is None or (rule.rank, rule.name) > (found.rank, found.name)) and pattern.search(subject):
                found = rule
        return found


def parts_of(url: str | None) -> tuple[str, str]:
    """Host, A-Z lower-cased, and path; both empty without ``://``."""
    _, found, rest = (url or "").partition("://")
    if not found:
        return "", ""
    host = re.split(r"[/?#]", rest, maxsplit=1)[0]
    path = re.split(r"[?#]", rest[len(host) :], maxsplit=1)[0]
    return host.translate(_UPPER), path


def token_counts(urls: DataFrame, url_col: str, rules: list[UrlRule]) -> dict[str, int]:
    """In how many URLs each token of the rules stands; as many rows as the rules have tokens at most."""
    wanted = sorted({t for r in rules for t in r.tokens})
    lowered = F.translate(F.coalesce(F.col(url_col), F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    tokens = F.array_distinct(F.split(lowered, "[^a-z0-9]+"))
    rows = urls.select(F.explode(F.array_intersect(tokens, F.array(*map(F.lit, wanted)))).alias("t")).groupBy("t").count().collect() if wanted else []
    return {r["t"]: r["count"] for r in rows}


def judge(urls: DataFrame, rules: list[UrlRule], url_col: str = "url", keep: tuple[str, ...] = ("page_id",), otherwise: str = "allow") -> DataFrame:
    """``keep``, host, path, rule and verdict for every row.

    A null URL, or one without ``://``, has empty host and path and gets ``otherwise``, unless a rule
    without tokens fits. rule is the name of the host rule that decides, else null. Columns of these names in the input are replaced,
    repeated rows give repeated rows, and an empty table gives an empty one. Of rules with the same rank the last by name decides.
    """
    kept = [c for c in keep if c not in ("host", "path", "rule", "verdict")]
    counts = token_counts(urls, url_col, rules)

    def kernel(batches):
        index, memo = RuleIndex(rules, counts), {}
        for b in batches:
            out = []
            for url in b["_url"].to_pylist():
                host, path = parts_of(url)
                subject = host + path
                if subject not in memo:
                    if len(memo) > 100_000:
                        memo.clear()
                    memo[subject] = index.best(subject)
                rule = memo[subject]
                out.append((host, path, rule.name if rule and rule.named else None, rule.verdict if rule else otherwise))
            columns = list(zip(*out, strict=True)) if out else [(), (), (), ()]
            yield pa.RecordBatch.from_arrays([*(b[c] for c in kept), *(pa.array(c, pa.string()) for c in columns)], [*kept, "host", "path", "rule", "verdict"])

    schema = T.StructType([*(urls.schema[c] for c in kept), *(T.StructField(c, T.StringType()) for c in ("host", "path", "rule", "verdict"))])
    return urls.select(*kept, F.col(url_col).alias("_url")).mapInArrow(kernel, schema)
