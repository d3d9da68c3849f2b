"""URL filter: pattern rules behind a token index, in DataFrame expressions only.

Each rule is stored once, under the literal token of its pattern that is rarest in the corpus
(token counts come from one grouped aggregation).  The index is a hash table of constant arrays:
a url's tokens fetch the rules stored under them, and only those run their regular expression.
A row is judged where it is read: no shuffle, no join, so no hot host can gather.

Rules are configuration; an index part holds at most ``RULES_A_PART`` of them, and longer lists
make more parts, applied one after the other.  A rule whose pattern has no literal token stands
in a list that every url tries.

Defined results: a null url or one without ``://`` has empty host and path; the longest rule
that fits wins, ties go to the smaller rule string; without a fitting rule the verdict is the
method's, ``block`` if a spam pattern fits and else ``allow``.  Extra columns pass through, and a
column whose name clashes with a result column is replaced.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, fresh

RULES_A_PART = 2000


@dataclass(frozen=True)
class Rule:
    name: str  # what the result shows
    pattern: str  # Java and RE2 syntax, searched in host + path
    tokens: tuple[str, ...]  # literal tokens that every match contains whole
    verdict: str
    weight: int  # length; the longest rule wins


def site_rule(host: str, path: str, verdict: str) -> Rule:
    """A rule for a host with its subdomains and all paths below ``path``."""
    whole = path if path.endswith("/") else path[: path.rfind("/") + 1]  # the last token of an open path may go on
    tokens = tuple(dict.fromkeys(re.findall("[A-Za-z0-9]+", f"{host}/{whole}")))
    return Rule(host + path, rf"^(?:[^/]*\.)?{re.escape(host)}{re.escape(path)}", tokens, verdict, len(host + path))


def spam_rule(word: str) -> Rule:
    """Blocks hosts with this hyphenated word as a label, as link farms use them."""
    return Rule(f"spam:{word}", rf"^(?:[^/]*\.)?{re.escape(word)}\.[^/]*(?:/|\z)", tuple(re.findall("[a-z0-9]+", word)), "block", 0)


SITE_RULES = (
    site_rule("com", "/", "allow"), site_rule("example.com", "/en/", "block"), site_rule("www.example.com", "/en/", "allow"),
    site_rule("net", "/es/", "block"), site_rule("net", "/fr/", "block"),
)
SPAM_RULES = tuple(spam_rule(w) for w in ("spam-farm", "casino-win", "adult-x", "free-bets"))


def split_url(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path; both empty without ``://``."""
    rest = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + 3, F.length(url)))
    host = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.coalesce(ascii_lower(host), F.lit("")), F.coalesce(path, F.lit(""))


def token_counts(urls: DataFrame, column: str, tokens: set[str]) -> dict[str, int]:
    """Rows of ``urls`` whose token array holds each of the given tokens; at most one entry a token."""
    wanted = F.array(*[F.lit(t) for t in sorted(tokens)])
    found = urls.select(F.explode(F.array_intersect(column, wanted)).alias("t")).groupBy("t").count()
    return {r["t"]: r["count"] for r in found.collect()}


def index_part(rules: list[Rule], counts: dict[str, int]) -> tuple[list[list[tuple[str, Rule]]], list[Rule]]:
    """Hash buckets of (token, rule), and the rules without a token."""
    buckets: list[list[tuple[str, Rule]]] = [[] for _ in range(1 << max(4, (2 * len(rules)).bit_length()))]
    bare = []
    for rule in rules:
        if rule.tokens:
            token = min(rule.tokens, key=lambda t: (counts.get(t, 0), t))
            buckets[bucket_of(token, len(buckets))].append((token, rule))
        else:
            bare.append(rule)
    return buckets, bare


def bucket_of(token: str, n: int) -> int:
    import zlib

    return zlib.crc32(token.encode()) % n


def matched(tokens: Column, address: Column, rules: list[Rule], counts: dict[str, int]) -> Column:
    """Array of the rules that fit, from one index part."""
    buckets, bare = index_part(rules, counts)

    def entry(token: str, r: Rule) -> Column:
        return F.struct(
            F.lit(token).alias("token"), F.lit(r.pattern).alias("pattern"), F.lit(r.weight).alias("weight"), F.lit(r.name).alias("name"), F.lit(r.verdict).alias("verdict")
        )

    kind = "array<struct<token:string,pattern:string,weight:int,name:string,verdict:string>>"
    table = F.array(*[F.array(*[entry(t, r) for t, r in b]).cast(kind) for b in buckets])
    fetched = F.flatten(F.transform(tokens, lambda t: F.filter(F.get(table, F.pmod(F.crc32(t.cast("binary")), F.lit(len(buckets))).cast("int")), lambda e: e["token"] == t)))
    tried = F.concat(fetched, F.array(*[entry("", r) for r in bare]).cast(kind)) if bare else fetched
    return F.filter(tried, lambda e: F.regexp_like(address, e["pattern"]))


def judge_urls(pages: DataFrame, url_col: str = "url", site_rules: tuple[Rule, ...] = SITE_RULES, spam_rules: tuple[Rule, ...] = SPAM_RULES) -> DataFrame:
    """``pages`` with host, path, rule and verdict added."""
    keep = [c for c in pages.columns if c not in ("host", "path", "rule", "verdict")]
    url, tokens, fits, best = fresh([*pages.columns, "host", "path", "rule", "verdict"], "__url", "__tokens", "__fits", "__best")
    rows = pages.select(*[F.col(f"`{c}`") for c in keep], F.col(f"`{url_col}`").cast("string").alias(url))
    host, path = split_url(F.col(url))
    rows = rows.withColumn("host", host).withColumn("path", path).drop(url)
    rows = rows.withColumn(tokens, F.array_distinct(F.split(F.concat("host", F.lit("/"), "path"), "[^A-Za-z0-9]+")))
    rules = [*site_rules, *spam_rules]
    counts = token_counts(rows, tokens, {t for r in rules for t in r.tokens}) if rules else {}
    address = F.concat("host", "path")
    found = [matched(F.col(tokens), address, rules[i : i + RULES_A_PART], counts) for i in range(0, len(rules), RULES_A_PART)]
    rows = rows.withColumn(fits, F.concat(*found) if found else F.expr("cast(array() as array<struct<token:string,pattern:string,weight:int,name:string,verdict:string>>)"))
    sites = F.filter(fits, lambda e: ~e["name"].startswith("spam:"))
    longest = F.array_min(F.transform(sites, lambda e: F.struct((-e["weight"]).alias("w"), e["name"].alias("name"), e["verdict"].alias("verdict"))))
    rows = rows.withColumn(best, longest)
    method = F.when(F.size(F.filter(fits, lambda e: e["name"].startswith("spam:"))) > 0, "block").otherwise("allow")
    rows = rows.withColumn("rule", F.col(f"{best}.name")).withColumn("verdict", F.coalesce(F.col(f"{best}.verdict"), method))
    return rows.drop(tokens, fits, best)
