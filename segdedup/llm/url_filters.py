"""URL filters: pattern rules found through their rarest literal token."""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# The place rules, (verdict, host, path).
PLACE_RULES = (
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
)
#: Pattern rules of the method: (verdict, regular expression over the whole lower-cased url).
PATTERN_RULES = (
    ("block", r"^https?://(www\.)?[a-z0-9.-]+/(de|es)/\d+\.html$"),
    ("block", r"[?&]page=\d+&ref=[a-z]+"),
    ("block", r"^http://blog\.[a-z0-9.-]+/en/"),
    ("allow", r"^https://(www\.)?[a-z0-9-]+\.example\.net/fr/"),
    ("block", r"/wp-(admin|login|includes)/"),
    ("block", r"(^|[./-])(casino|viagra|porn)[./-]"),
    ("block", r"[?&]utm_(source|medium|campaign)="),
    ("allow", r"^https?://[a-z0-9.-]+/robots\.txt$"),
)
#: The index is sent to every task, so its size has a bound; more rules must be joined in parts.
MOST_RULES = 200_000
_TOKEN = re.compile(r"[a-z0-9]+")


def literal_tokens(pattern: str) -> list[str]:
    """Tokens that every url matched by the pattern holds as whole tokens.

    Taken from literal text outside groups, classes and optional parts; a token counts only
    if the characters on both sides of it are literals too (or the pattern's end by ^ or $),
    since else the url's token could be longer.
    """
    out: list[tuple[str, bool]] = []  # character, literal
    depth = i = 0
    while i < len(pattern):
        c = pattern[i]
        if c == "\\":
            i += 1
            item = (pattern[i], not pattern[i].isalnum())
        elif c == "[":
            i = pattern.index("]", i + 2)
            item = ("", False)
        elif c == "(":
            depth += 1
            item = ("", False)
        elif c == ")":
            depth -= 1
            item = ("", False)
        elif c in "?*+{":
            if out:
                out[-1] = ("", False)
            if c == "{":
                i = pattern.index("}", i)
            item = ("", False)
        elif c == "|":
            if depth == 0:
                return []
            item = ("", False)
        elif c in "^$":
            item = (" ", True)
        else:
            item = (c, c != ".")
        out.append(item if depth == 0 else ("", False))
        i += 1
    text = "".join(c if literal else "\0" for c, literal in out)
    padded = f"\0{text}\0"
    return [m[0] for m in re.finditer(r"[a-z0-9]+", padded) if padded[m.start() - 1] != "\0" and padded[m.end()] != "\0"]


#: Expansions of a rule's groups beyond which the rule counts as one without a token.
MOST_EXPANSIONS = 64


def _members(pattern: str, start: int) -> int:
    """Where the class that opens at ``start`` ends."""
    i = start + 2 if pattern[start + 1 : start + 2] == "^" else start + 1
    i += pattern[i] == "]"
    while pattern[i] != "]":
        i += 1 + (pattern[i] == "\\")
    return i


def expansions(pattern: str) -> list[str]:
    """The pattern with one alternative of each of its outer groups chosen, in all ways.

    Groups that may be left out or repeated stay as they are. A class without letters and
    digits stands for one of its members, since it parts tokens whichever it is.
    """
    heads, i = [""], 0
    while i < len(pattern):
        c, end, own = pattern[i], i + 1, None
        if c == "\\":
            end = i + 2
        elif c == "[":
            end = _members(pattern, i) + 1
            inside = pattern[i + 1 : end - 1]
            if not re.search(r"[A-Za-z0-9^\\]", inside) and pattern[end : end + 1] not in tuple("?*+{"):
                own = ["\\" + inside[0]]
        elif c == "(":
            depth, at, cuts = 1, i + 1, []
            while depth:
                d = pattern[at]
                if d == "\\":
                    at += 1
                elif d == "[":
                    at = _members(pattern, at)
                elif d == "|" and depth == 1:
                    cuts.append(at)
                depth += (d == "(") - (d == ")")
                at += 1
            end = at
            if pattern[end : end + 1] not in tuple("?*+{") and pattern[i + 1] != "?":
                edges = [i, *cuts, end - 1]
                own = [e for a, b in zip(edges, edges[1:]) for e in expansions(pattern[a + 1 : b])]
        heads = [h + e for h in heads for e in (own if own is not None else [pattern[i:end]])]
        if len(heads) > MOST_EXPANSIONS:
            return [""]
        i = end
    return heads


def token_choices(pattern: str) -> list[list[str]]:
    """For each expansion of the pattern the whole tokens that every url matched by it holds."""
    return [literal_tokens(e) for e in expansions(pattern)]


@dataclass(frozen=True)
class RuleIndex:
    """by_token: each rule under the rarest token of each of its expansions; rest: rules with an expansion without one."""

    by_token: dict[str, tuple[int, ...]]
    rest: tuple[int, ...]
    rules: tuple[tuple[str, str], ...]

    @classmethod
    def build(cls, rules=PATTERN_RULES, seen: dict[str, int] | None = None) -> RuleIndex:
        """seen: how often urls hold a token; without it, rules that share a token make it common."""
        rules = tuple(rules)
        if len(rules) > MOST_RULES:
            raise ValueError(f"more than {MOST_RULES} rules")
        tokens = [token_choices(p) for _, p in rules]
        shared = Counter(t for ways in tokens for t in {t for own in ways for t in own})
        index, rest = defaultdict(list), []
        for i, ways in enumerate(tokens):
            if all(ways):
                for t in {min(own, key=lambda t: ((seen or {}).get(t, 0), shared[t], -len(t), t)) for own in ways}:
                    index[t].append(i)
            else:
                rest.append(i)
        return cls({t: tuple(v) for t, v in index.items()}, tuple(rest), rules)

    def candidates(self, url: str) -> list[int]:
        found = set(self.rest)
        for token in set(_TOKEN.findall(url)):
            found.update(self.by_token.get(token, ()))
        return sorted(found)


def url_parts(url: str | None) -> tuple[str, str]:
    """Host (A-Z lower-cased) and path; both empty without ://."""
    if url is None or "://" not in url:
        return "", ""
    rest = re.split(r"[?#]", url.split("://", 1)[1], maxsplit=1)[0]
    host, slash, path = rest.partition("/")
    return _lower(host), slash + path


def _lower(s: str) -> str:
    return s.translate(_LOWER)


_LOWER = {c: c + 32 for c in range(65, 91)}


def place_rule(host: str, path: str, rules=PLACE_RULES) -> tuple[str, str] | None:
    """The longest rule that fits: (rule as text, verdict)."""
    fits = [(h + p, v) for v, h, p in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return max(fits, key=lambda r: len(r[0]), default=None)


def token_counts(pages: DataFrame, wanted: list[str]) -> dict[str, int]:
    """How many urls hold each of the rules' tokens; at most one row per token reaches the driver."""
    own = F.array_distinct(F.regexp_extract_all(F.lower("url"), F.lit("([a-z0-9]+)"), F.lit(1)))
    found = pages.where("url is not null").select(F.explode(F.array_intersect(own, F.lit(wanted))).alias("token"))
    return {r.token: r["count"] for r in found.groupBy("token").count().collect()}


def filter_urls(pages: DataFrame, places=PLACE_RULES, patterns=PATTERN_RULES) -> DataFrame:
    """Judge every url: page_id, host, path, rule, verdict and the pattern that decided, if any.

    A place rule decides if one fits (the longest); else the first pattern rule that matches
    the lower-cased url; else the url is allowed. Only patterns fetched by one of the url's
    tokens run. Reads two columns, shuffles only counts of the rules' own tokens.

    Defined results: a null url has empty host and path and is allowed; page ids may be null
    or repeat; other columns are ignored.
    """
    wanted = sorted({t for _, p in patterns for own in token_choices(p) for t in own})
    index = RuleIndex.build(patterns, token_counts(pages, wanted) if wanted else {})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        compiled = [(v, re.compile(p)) for v, p in index.rules]
        for batch in batches:
            rows = []
            for url in batch.column("url").to_pylist():
                host, path = url_parts(url)
                rule, verdict, by = None, "allow", None
                if fit := place_rule(host, path, places):
                    rule, verdict = fit
                elif url:
                    low = _lower(url)
                    for i in index.candidates(low):
                        if compiled[i][1].search(low):
                            verdict, by = compiled[i][0], i
                            break
                rows.append((host, path, rule, verdict, by))
            columns = list(zip(*rows)) or [()] * 5
            kinds = (pa.string(), pa.string(), pa.string(), pa.string(), pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), *(pa.array(c, k) for c, k in zip(columns, kinds))], names=["page_id", "host", "path", "rule", "verdict", "pattern"])

    return pages.select(F.col("page_id").cast("long"), F.col("url").cast("string")).mapInArrow(run, "page_id long, host string, path string, rule string, verdict string, pattern int")
