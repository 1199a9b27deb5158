"""Operator 6: URL rules found by their rarest literal token (DataFrame functions only).

A rule is a regular expression over ``host + path``.  Its literal tokens are the runs of letters and digits that any
match must hold whole; of those the one that is rarest in the corpus indexes it.  A URL's tokens fetch their rules
from a hash-addressed array that is a constant of the plan, and only fetched rules run.  Rules without a literal token
run on every URL.  The plan is one projection: no shuffle, no join, whatever host or URL is frequent.

Token counts are one aggregation over all URLs, restricted to the rules' own tokens, so what reaches the driver is
bounded by the rules.

Defined cases: a null URL, or one without ``://``, has empty host and path and no rule; repeated rows stay; of rules of
equal weight the smallest name decides; an empty table gives no rows; other columns stay, those named like a result
column come back with ``_input`` added to their names.
"""

from __future__ import annotations

import json
import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from uncertain_patterns.llm.storage import set_aside

BLOCK, ALLOW = "block", "allow"


@dataclass(frozen=True)
class Rule:
    """``pattern``: regular expression (Java's, found anywhere in host + path); ``tokens``: words every match holds whole;
    ``weight``: of the rules that match, the largest weight decides, then the smallest name."""

    name: str
    pattern: str
    tokens: tuple[str, ...]
    verdict: str
    weight: int


def host_rule(rule: str, verdict: str) -> Rule:
    """``example.com/en/7``: the host and its subdomains, at paths that start so.  Longer rules outweigh shorter ones."""
    host, _, path = rule.partition("/")
    # the last word of the path may go on in the URL, so it is no whole token
    words = re.findall(r"[0-9A-Za-z]+", host) + re.findall(r"[0-9A-Za-z]+(?=[^0-9A-Za-z])", "/" + path)
    return Rule(rule, r"^(?:[^/]*\.)?" + re.escape(host) + "/" + re.escape(path).replace("/", "/"), tuple(words), verdict, len(rule))


#: Fixed values of the query's contract.
CONTRACT_RULES = (
    host_rule("com/en/", BLOCK),
    host_rule("example.com/en/7", ALLOW),
    host_rule("net/de/", ALLOW),
    host_rule("example.net/de/8", BLOCK),
    host_rule("org/es/", BLOCK),
)
#: The operator's own rules, for URLs without a host rule.
GENERIC_RULES = tuple(
    Rule(name, pattern, tokens, BLOCK, 0)
    for name, pattern, tokens in (
        ("casino", r"(?:^|[./_-])casino(?:[./_-]|$)", ("casino",)),
        ("porn", r"(?:^|[./_-])porn(?:[./_-]|$)", ("porn",)),
        ("xxx", r"(?:^|[./_-])xxx(?:[./_-]|$)", ("xxx",)),
        ("login", r"/(?:user/)?login(?:[./_-]|$)", ("login",)),
        ("cart", r"/cart(?:[./_-]|$)", ("cart",)),
        ("ad server", r"^(?:[^/]*\.)?(?:ads|adserver|doubleclick)\.", ()),
        ("tag page", r"/(?:tag|tags)/[^/]+/page/[0-9]+", ("page",)),
        ("address", r"^[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?:/|$|:)", ()),
    )
)


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path, both empty without ``://``."""
    rest = F.when(F.instr(url, "://") > 0, F.regexp_extract(url, r"(?s)^.*?://(.*)$", 1)).otherwise("")
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(F.substring(rest, F.length(host) + 1, F.length(rest)), r"^[^?#]*", 0)
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), path


def url_tokens(text: Column) -> Column:
    return F.array_distinct(F.regexp_extract_all(text, F.lit("[0-9A-Za-z]+"), F.lit(0)))


def token_frequencies(pages: DataFrame, rules: tuple[Rule, ...], url_col: str) -> dict[str, int]:
    """URLs that hold each literal token of the rules."""
    words = sorted({t for r in rules for t in r.tokens})
    if not words:
        return {}
    host, path = url_parts(F.col(url_col))
    tokens = F.array_intersect(url_tokens(F.concat(host, path)), F.array(*map(F.lit, words)))
    counted = pages.select(F.explode(tokens).alias("token")).groupBy("token").count()
    return {r["token"]: r["count"] for r in counted.collect()}


def rule_index(rules: tuple[Rule, ...], frequencies: dict[str, int]) -> tuple[Column, int, list[Rule]]:
    """An array with the rules of each slot of token hashes, as a constant; its size; and the rules without a token."""
    keyed = [(min(r.tokens, key=lambda t: (frequencies.get(t, 0), -len(t), t)), r) for r in rules if r.tokens]
    size = 1 << max(4, (2 * len(keyed)).bit_length())
    table: list[list[dict]] = [[] for _ in range(size)]
    for token, r in keyed:
        table[slot_of(token, size)].append({"token": token, "name": r.name, "pattern": r.pattern, "verdict": r.verdict, "weight": r.weight})
    kind = "array<array<struct<token:string,name:string,pattern:string,verdict:string,weight:int>>>"
    return F.from_json(F.lit(json.dumps(table)), kind), size, [r for r in rules if not r.tokens]


def slot_of(token: str, size: int) -> int:
    """As ``token_slot`` does it: the first and last two bytes and the length."""
    b = token.encode()
    return (b[0] * 7919 + b[-1] * 263 + b[len(b) // 2] * 31 + len(b)) % size


def token_slot(token: Column, size: int) -> Column:
    n = F.length(token)
    return (F.ascii(token) * 7919 + F.ascii(F.substring(token, -1, 1)) * 263 + F.ascii(F.substr(token, F.floor(n / 2).cast("int") + 1, F.lit(1))) * 31 + n) % size


def judge_urls(pages: DataFrame, rules: tuple[Rule, ...], url_col: str = "url", default: str = ALLOW) -> DataFrame:
    """``pages`` with host, path, rule (the name, or null), verdict and n_rules_run."""
    pages = set_aside(pages, ("host", "path", "rule", "verdict", "n_rules_run", "_text", "_fetched", "_hit"), but=url_col)
    frequencies = token_frequencies(pages, rules, url_col)
    index, size, always = rule_index(rules, frequencies)
    host, path = url_parts(F.col(url_col))
    out = pages.withColumns({"host": host, "path": path}).withColumn("_text", F.concat("host", "path"))
    fetched = F.flatten(F.transform(url_tokens(F.col("_text")), lambda t: F.filter(F.get(index, token_slot(t, size)), lambda r: r["token"] == t)))
    out = out.withColumn("_fetched", F.array_distinct(fetched))
    free = F.array_compact(F.array(*(F.when(F.col("_text").rlike(r.pattern), F.struct(F.lit(r.weight).alias("weight"), F.lit(r.name).alias("name"), F.lit(r.verdict).alias("verdict"))) for r in always))) if always else None
    matching = F.transform(
        F.filter("_fetched", lambda r: F.rlike(F.col("_text"), r["pattern"])),
        lambda r: F.struct(r["weight"].alias("weight"), r["name"].alias("name"), r["verdict"].alias("verdict")),
    )
    hits = F.concat(matching, free) if free is not None else matching
    # the largest weight, then the smallest name
    out = out.withColumn("_hit", F.get(F.array_sort(hits, lambda a, b: F.when(a["weight"] != b["weight"], b["weight"] - a["weight"]).when(a["name"] < b["name"], -1).when(a["name"] > b["name"], 1).otherwise(0)), F.lit(0)))
    named = out.withColumns({"rule": F.col("_hit.name"), "verdict": F.coalesce("_hit.verdict", F.lit(default)), "n_rules_run": F.size("_fetched") + len(always)})
    return named.drop("_text", "_fetched", "_hit")


def judge_sql(rules: tuple[Rule, ...], default: str = ALLOW) -> str:
    """DuckDB's SQL for the same verdicts: every rule on every URL."""
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    listed = ", ".join(f"({quote(r.name)}, {quote(r.pattern)}, {quote(r.verdict)}, {r.weight})" for r in rules)
    return f"""
        WITH rules(name, pattern, verdict, weight) AS (VALUES {listed}),
        rest AS (SELECT page_id, row_number() OVER () AS n, CASE WHEN url LIKE '%://%' THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
        parts AS (SELECT page_id, n, regexp_extract(rest, '^[^/?#]*') AS raw, rest FROM rest),
        cut AS (SELECT page_id, n, translate(raw, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, regexp_extract(substr(rest, length(raw) + 1), '^[^?#]*') AS path FROM parts),
        hits AS (SELECT n, arg_min(name, (-weight, name)) AS rule, arg_min(verdict, (-weight, name)) AS verdict
                 FROM cut JOIN rules ON regexp_matches(host || path, pattern) GROUP BY n)
        SELECT page_id, host, path, CASE WHEN rule IN ({", ".join(quote(r.name) for r in CONTRACT_RULES)}) THEN rule END AS rule, coalesce(verdict, {quote(default)}) AS verdict
        FROM cut LEFT JOIN hits USING (n)"""
