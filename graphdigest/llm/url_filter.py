"""URL filtering by pattern rules that are indexed under their rarest literal token.

Every rule is a regular expression with the literal tokens that any URL it matches must contain as whole tokens. One
grouped count over all URLs tells how common each of these tokens is; a rule is filed under its rarest one. Judging is
then a narrow map: the tokens of a URL fetch candidate rules, and only these run their regular expression. A rule with
alternatives is filed as one rule for each; a host in the form of an address has the token ADDRESS. Rules without any
token are candidates for every URL; none of the standard rules is. Precedence: site rules (host suffix and path prefix),
the longest first; then pattern rules in the order given; else ``allow``.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Sequence
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphdigest.llm import common

TOKEN = re.compile(r"[a-z0-9]+")
URL = re.compile(r"^.*?://([^/?#]*)([^?#]*)", re.S)
ASCII_LOWER = {c: c + 32 for c in range(65, 91)}
#: Token of URLs whose host begins like a numeric address; no literal token has a mark in it.
ADDRESS, ADDRESS_HOST = "#address", r"^[a-z]+://[0-9]+[.][0-9]+[.]"
#: Rules are held by every task; this bounds them.
MOST_RULES = 1_000_000


@dataclass(frozen=True)
class Rule:
    name: str
    verdict: str  # "allow" or "block"
    pattern: str
    tokens: tuple[str, ...]  # lower-case tokens found whole in every URL that matches
    site: bool = False


def site_rule(verdict: str, host_path: str) -> Rule:
    """``host/path-prefix``: that host and its subdomains, paths that start so."""
    host, slash, path = host_path.partition("/")
    host, prefix = host.translate(ASCII_LOWER), slash + path
    pieces = [m for m in TOKEN.finditer(prefix.translate(ASCII_LOWER))]
    whole = [m[0] for m in pieces if m.end() < len(prefix)]  # the last token may go on in the URL
    return Rule(host_path, verdict, rf"\A(?:[^/]*\.)?{re.escape(host)}\n{re.escape(prefix)}", tuple(TOKEN.findall(host) + whole), True)


def pattern_rule(verdict: str, name: str, pattern: str, tokens: Sequence[str] = ()) -> Rule:
    """A regular expression searched in the lower-cased URL."""
    return Rule(name, verdict, pattern, tuple(tokens))


def word_rules(verdict: str, name: str, pattern: str, words: Sequence[str]) -> tuple[Rule, ...]:
    """A pattern with one of the words in place of ``{}``, as a rule of the same name for each word."""
    return tuple(pattern_rule(verdict, name, pattern.replace("{}", w), (w,)) for w in words)


#: fixed values: the site rules of the query's contract
SITE_RULES = (
    site_rule("block", "com/en/"),
    site_rule("allow", "example.com/en/7"),
    site_rule("allow", "net/de/"),
    site_rule("block", "example.net/de/8"),
    site_rule("block", "org/es/"),
)
#: Rules for what site rules leave open.
PATTERN_RULES = (
    pattern_rule("block", "feed-tracking", r"[?&]utm_source=feed\b", ("utm", "source", "feed")),
    pattern_rule("block", "paged-referral", r"[?&]page=\d+&ref=\w+", ("page", "ref")),
    *word_rules("block", "login-page", r"/{}(?:[/?#]|$)", ("login", "signin", "logout")),
    pattern_rule("block", "bare-address", r"^[a-z]+://\d{1,3}(?:\.\d{1,3}){3}(?=[:/?#]|$)", (ADDRESS,)),
    *word_rules("block", "archive-file", r"\.{}(?:[?#]|$)", ("zip", "exe", "iso", "apk")),
)


def host_and_path(url: str | None) -> tuple[str, str]:
    """Host (A-Z lower-cased) and path; both empty without a ``://``."""
    m = URL.match(url) if url else None
    return (m[1].translate(ASCII_LOWER), m[2]) if m else ("", "")


def token_counts(urls: DataFrame, url: str, rules: Iterable[Rule]) -> dict[str, int]:
    """How many URLs hold each literal token of the rules, over the whole table."""
    wanted = sorted({t for r in rules for t in r.tokens})
    if not wanted:
        return {}
    lower = F.translate(F.col(url), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    words = F.concat(F.split(lower, "[^a-z0-9]+"), F.when(lower.rlike(ADDRESS_HOST), F.array(F.lit(ADDRESS))).otherwise(F.array().cast("array<string>")))
    found = F.explode(F.array_distinct(words))
    held = urls.sparkSession.createDataFrame([(t,) for t in wanted], "wanted string")
    counted = urls.select(found.alias("token")).join(F.broadcast(held), F.col("token") == F.col("wanted"), "left_semi").groupBy("token").agg(F.count("*").alias("n"))
    return dict.fromkeys(wanted, 0) | {r["token"]: r["n"] for r in counted.collect()}  # at most a row a wanted token


def build_index(rules: Sequence[Rule], counts: dict[str, int]) -> dict[str, list[int]]:
    """Rule numbers under the rule's rarest token; "" holds those without one."""
    if len(rules) > MOST_RULES:
        raise ValueError(f"{len(rules)} rules; at most {MOST_RULES} are held by a task")
    index: dict[str, list[int]] = {}
    for i, r in enumerate(rules):
        index.setdefault(min(r.tokens, key=lambda t: (counts.get(t, 0), t), default=""), []).append(i)
    return index


class Judge:
    """Judges URLs with the indexed rules; ``tried`` counts regular expressions run."""

    def __init__(self, rules: Sequence[Rule], index: dict[str, list[int]]):
        self.rules, self.index, self.tried = rules, index, 0
        self.compiled = common.Memo(lambda i: re.compile(self.rules[i].pattern), 100_000)
        self.address = re.compile(ADDRESS_HOST)

    def __call__(self, url: str | None) -> tuple[str, str, str | None, str | None, str]:
        host, path = host_and_path(url)
        lower = (url or "").translate(ASCII_LOWER)
        site, best = f"{host}\n{path}", None
        for token in {"", *TOKEN.findall(lower), *((ADDRESS,) if self.address.match(lower) else ())}:
            for i in self.index.get(token, ()):
                r = self.rules[i]
                rank = (0, -len(r.name), i) if r.site else (1, 0, i)
                if best is None or rank < best:
                    self.tried += 1
                    if self.compiled[i].search(site if r.site else lower):
                        best = rank
        if best is None:
            return host, path, None, None, "allow"
        r = self.rules[best[2]]
        return host, path, r.name if r.site else None, None if r.site else r.name, r.verdict


def judge_urls(urls: DataFrame, key: str = "page_id", url: str = "url", rules: Sequence[Rule] = SITE_RULES + PATTERN_RULES) -> DataFrame:
    """One row a row of ``urls``: key, host, path, rule (site rule or null), pattern (pattern rule or null), verdict.

    Null or malformed URLs get an empty host and path and are judged by pattern rules alone; ties between rules of one
    length go to the earlier rule; repeated rows are judged alike; an empty table gives no rows; other columns aren't
    read, so their names can't clash.
    """
    rules = tuple(rules)
    index = build_index(rules, token_counts(urls, url, rules))
    kind = urls.schema[key].dataType.simpleString()

    def judged(batches):
        judge = Judge(rules, index)
        for b in batches:
            rows = [judge(u) for u in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, pa.string()) for c in (zip(*rows) if rows else [()] * 5))], names=["k", "host", "path", "rule", "pattern", "verdict"])

    out = urls.select(F.col(key).alias("k"), F.col(url).alias("u")).mapInArrow(judged, f"k {kind}, host string, path string, rule string, pattern string, verdict string")
    return out.withColumnRenamed("k", key)


def _pattern_sql(r: Rule) -> str:
    return f"WHEN regexp_matches(u, '{r.pattern}') THEN '{r.verdict}'"


#: DuckDB SQL for judge_urls over pages with the standard rules.
ORACLE_SQL = f"""
WITH cut AS (
  SELECT page_id, translate(coalesce(url, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') u,
         CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END rest
  FROM pages),
parts AS (
  SELECT page_id, u, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path
  FROM cut),
rules(verdict, h, p, rule) AS (VALUES ('block', 'com', '/en/', 'com/en/'), ('allow', 'example.com', '/en/7', 'example.com/en/7'),
  ('allow', 'net', '/de/', 'net/de/'), ('block', 'example.net', '/de/8', 'example.net/de/8'), ('block', 'org', '/es/', 'org/es/')),
hit AS (
  SELECT parts.*, (SELECT max_by(struct_pack(rule := rule, verdict := verdict), length(rule)) FROM rules
    WHERE (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p)) best
  FROM parts)
SELECT page_id, host, path, best.rule AS rule,
  CASE WHEN best IS NOT NULL THEN NULL {" ".join(f"WHEN regexp_matches(u, '{r.pattern}') THEN '{r.name}'" for r in PATTERN_RULES)} END AS pattern,
  CASE WHEN best IS NOT NULL THEN best.verdict {" ".join(map(_pattern_sql, PATTERN_RULES))} ELSE 'allow' END AS verdict
FROM hit
""".replace("(?=[:/?#]|$)", "([:/?#]|$)")
