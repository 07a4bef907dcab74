"""URL filters: pattern rules indexed by their rarest literal token.

A rule is a verdict and a pattern. `||host^` at the start means the host and all its subdomains, a path may follow; otherwise
the pattern stands anywhere in the URL, bounded by other than letters, digits and %; `*` matches anything. A rule's literal
tokens are the runs of letters, digits and % that must stand in the URL as whole tokens. Their frequencies over all URLs are
counted (only tokens of rules, so the table is as small as the rule list), each rule is filed under its rarest one, and a
URL's tokens fetch its candidate rules: regular expressions run on those alone. Rules without a token are candidates always.

Order of verdicts: host rules come first, the longest wins; then allowing patterns, then blocking ones; else allow.

Defined results: a null URL, or one without `://`, has an empty host and path, fits no host rule, and is still tried against
the patterns; a URL of any length is judged whole; rules of one length, or patterns of one verdict, go by their order in the
list; an empty list allows everything; a null id is kept; repeated rows give repeated rows; an empty table gives none; further
columns are ignored, whatever their names. A list of over PART_RULES rules is applied in parts, one after the other on the same rows, with
the same result.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rules that are sent to the workers at once; longer lists are applied in parts of this size.
PART_RULES = 200_000
_TOKEN = re.compile("[a-z0-9%]+")
_LOWER = {i: i + 32 for i in range(65, 91)}


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str | None
    text: str

    @property
    def name(self) -> str:
        return (self.host or "") + self.text

    @property
    def regex(self) -> str:
        body = ".*".join(map(re.escape, self.text.split("*")))
        if self.host is not None:
            return rf"(?:.*\.)?{re.escape(self.host)}\n{body}"
        return f"(?<![a-z0-9%]){body}(?![a-z0-9%])"

    @property
    def tokens(self) -> list[str]:
        """Whole tokens of every URL that the rule fits: a token beside * or at an open end may be part of a longer one."""
        text = "." + self.host + self.text if self.host is not None else f" {self.text} "
        last = len(text) if self.host is not None else -1
        return [m[0] for m in _TOKEN.finditer(text) if text[m.start() - 1] != "*" and m.end() != last and text[m.end() : m.end() + 1] != "*"]


def parse_rule(verdict: str, pattern: str) -> Rule:
    if pattern.startswith("||"):
        host, _, path = pattern[2:].partition("^")
        return Rule(verdict, host.translate(_LOWER), path)
    return Rule(verdict, None, pattern.translate(_LOWER))


#: The host rules of the query's contract, then patterns of our own.
HOST_RULES = [("block", "||net^/"), ("allow", "||example.net^/en/"), ("block", "||example.com^/de/"), ("allow", "||org^/fr/")]
PATTERN_RULES = [("block", "spam-farm"), ("block", "casino"), ("block", "/ads/"), ("block", "adult-*-video"), ("block", "free-download")]


def split_url(url: str | None) -> tuple[str, str]:
    _, found, rest = (url or "").partition("://")
    if not found:
        return "", ""
    end = min((i for i in map(rest.find, "/?#") if i >= 0), default=len(rest))
    host, tail = rest[:end].translate(_LOWER), rest[end:]
    cut = min((i for i in map(tail.find, "?#") if i >= 0), default=len(tail))
    return host, tail[:cut]


def token_frequencies(pages: DataFrame, url_col: str, tokens: list[str]) -> dict[str, int]:
    """URLs that hold each of the given tokens; at most one row for each token of the rules comes to the driver."""
    low = F.translate(url_col, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    wanted = F.array(*map(F.lit, sorted(set(tokens)))) if len(set(tokens)) <= 500 else None
    found = F.array_distinct(F.split(low, "[^a-z0-9%]+"))
    rows = pages.select(F.explode(F.array_intersect(found, wanted) if wanted is not None else found).alias("token"))
    if wanted is None:
        rows = rows.join(F.broadcast(pages.sparkSession.createDataFrame([(t,) for t in sorted(set(tokens))], "token string")), "token")
    return {r[0]: r[1] for r in rows.groupBy("token").count().collect()}


def build_index(rules: list[Rule], frequency: dict[str, int]) -> tuple[dict[str, list[int]], list[int]]:
    """token -> rules filed under it, and the rules without a token."""
    index, always = defaultdict(list), []
    for i, rule in enumerate(rules):
        if rule.tokens:
            index[min(rule.tokens, key=lambda t: (frequency.get(t, 0), t))].append(i)
        else:
            always.append(i)
    return dict(index), always


def judge(url: str | None, rules: list[Rule], compiled: dict, index: dict, always: list[int]) -> tuple[Rule | None, Rule | None, Rule | None, int]:
    """Longest host rule, first allowing and first blocking pattern that fit, and the number of candidates tried."""
    host, path = split_url(url)
    low, site = (url or "").translate(_LOWER), f"{host}\n{path}"
    tried = dict.fromkeys(always)
    for token in set(_TOKEN.findall(low)):
        tried.update(dict.fromkeys(index.get(token, ())))
    best, allowed, blocked = None, None, None
    for i in sorted(tried):
        rule = rules[i]
        if i not in compiled:
            compiled[i] = re.compile(rule.regex, re.S)
        if rule.host is not None:
            if compiled[i].match(site) and (best is None or len(rule.name) > len(best.name)):
                best = rule
        elif compiled[i].search(low):
            allowed, blocked = (allowed or rule, blocked) if rule.verdict == "allow" else (allowed, blocked or rule)
    return best, allowed, blocked, len(tried)


def judged(rows: DataFrame, rules: list[Rule], frequency: dict[str, int]) -> DataFrame:
    """rows (id, url, rule, rule_verdict, allowed, blocked, tried) after one more part of the rules."""
    sent = rows.sparkSession.sparkContext.broadcast((rules, *build_index(rules, frequency)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, index, always = sent.value
        compiled: dict = {}
        for batch in batches:
            out = []
            for url, rule, said, allowed, blocked, tried in zip(*(batch.column(i).to_pylist() for i in range(1, 7))):
                best, allow, block, n = judge(url, part, compiled, index, always)
                if best and (rule is None or len(best.name) > len(rule)):
                    rule, said = best.name, best.verdict
                out.append((rule, said, allowed or (allow and allow.name), blocked or (block and block.name), tried + n))
            cols = list(zip(*out)) if out else [()] * 5
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:2], *(pa.array(c, pa.string()) for c in cols[:4]), pa.array(cols[4], pa.int32())],
                ["id", "url", "rule", "rule_verdict", "allowed", "blocked", "tried"],
            )

    return rows.mapInArrow(run, rows.schema)


def filter_urls(pages: DataFrame, rules: list[tuple[str, str]] | None = None, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """(id, host, path, rule, verdict, pattern, tried) of every row."""
    parsed = [parse_rule(*r) for r in (HOST_RULES + PATTERN_RULES if rules is None else rules)]
    none = F.lit(None).cast("string")
    out = pages.select(
        F.col(id_col).alias("id"), F.col(url_col).alias("url"), *(none.alias(c) for c in ("rule", "rule_verdict", "allowed", "blocked")),
        F.lit(0).alias("tried"),
    )
    for at in range(0, len(parsed), PART_RULES):
        part = parsed[at : at + PART_RULES]
        tokens = [t for r in part for t in r.tokens]
        out = judged(out, part, token_frequencies(pages, url_col, tokens) if tokens else {})

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts = [split_url(u) for u in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *(pa.array([x[i] for x in parts], pa.string()) for i in (0, 1)), *batch.columns[2:]],
                ["id", "host", "path", "rule", "rule_verdict", "allowed", "blocked", "tried"],
            )

    kind = pages.schema[id_col].dataType.simpleString()
    out = out.mapInArrow(place, f"id {kind}, host string, path string, rule string, rule_verdict string, allowed string, blocked string, tried int")
    pattern_verdict = F.when(F.col("allowed").isNotNull(), "allow").when(F.col("blocked").isNotNull(), "block")
    return out.select(
        F.col("id").alias(id_col), "host", "path", "rule", F.coalesce("rule_verdict", pattern_verdict, F.lit("allow")).alias("verdict"),
        F.coalesce("allowed", "blocked").alias("pattern"), "tried",
    )
