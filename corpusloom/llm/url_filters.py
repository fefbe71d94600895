"""URL filters: pattern rules looked up by their rarest literal token.

A rule is ``host/path``: it fits the host and every subdomain of it when the
URL's path starts with the rule's path (``*`` in a path stands for any run of
characters).  Each rule is filed under one token only, the one that the fewest
URLs of the table hold, so that a URL with common tokens does not fetch rules
it cannot match.  URL tokens fetch the rules filed under them, and only those
run their regular expression.

The index is a hashed table of buckets held as one constant of the plan: a
look-up costs the same for ten rules or a hundred thousand, needs no shuffle,
and keeps every input row, null or repeated, exactly once.
"""

from __future__ import annotations

import json
import re
from dataclasses import dataclass

import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpusloom.llm.common import ascii_lower

TOKEN_BREAK = "[^A-Za-z0-9]+"
ENTRY = "array<array<struct<token:string,regex:string,size:int,blocks:int,rule:string,verdict:string>>>"
#: Rules in one constant; more rules make further blocks, each applied to every URL.
RULES_A_BLOCK = 100_000


@dataclass(frozen=True)
class Rule:
    verdict: str
    pattern: str

    def __post_init__(self) -> None:
        if self.verdict not in ("allow", "block"):
            raise ValueError(f"verdict must be allow or block: {self.verdict!r}")
        if "/" not in self.pattern or self.pattern.startswith("/"):
            raise ValueError(f"a rule is host/path: {self.pattern!r}")

    @property
    def host(self) -> str:
        return self.pattern.split("/", 1)[0].lower()

    @property
    def path(self) -> str:
        return "/" + self.pattern.split("/", 1)[1]

    def regex(self) -> str:
        quoted = lambda s: re.sub(r"([^A-Za-z0-9_])", r"\\\1", s)
        path = ".*".join(quoted(part) for part in self.path.split("*"))
        return rf"(?s)^(?:[^/]*\.)?{quoted(self.host)}{path}"

    def tokens(self) -> list[str]:
        """Tokens that every URL the rule fits holds whole: all of the host's, and the path's between two breaks."""
        inner = re.findall(r"(?<=[^A-Za-z0-9*])[A-Za-z0-9]+(?=[^A-Za-z0-9*])", self.path)
        return list(dict.fromkeys([*filter(None, re.split(TOKEN_BREAK, self.host)), *inner]))


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host and path; both empty for null or a text without ``://``."""
    whole = F.coalesce(url, F.lit(""))
    host = ascii_lower(F.regexp_extract(whole, r"(?s)^.*?://([^/?#]*)", 1))
    path = F.regexp_extract(whole, r"(?s)^.*?://[^/?#]*([^?#]*)", 1)
    return host, path


def _url_tokens(host: Column, path: Column) -> Column:
    return F.array_distinct(F.filter(F.split(F.concat(host, path), TOKEN_BREAK), lambda t: t != ""))


def token_counts(urls: DataFrame, url_col: str, wanted: list[str]) -> dict[str, int]:
    """How many URLs hold each token of the rules: one pass over the url column, one row a token to the driver."""
    spark = urls.sparkSession
    asked = spark.createDataFrame([(t,) for t in wanted], "token string")
    host, path = url_parts(F.col(url_col))
    seen = urls.select(F.explode(_url_tokens(host, path)).alias("token"))
    rows = seen.join(F.broadcast(asked), "token").groupBy("token").count().collect()
    return {r["token"]: r["count"] for r in rows}


def _bucket_index(rules: list[Rule], counts: dict[str, int]) -> tuple[list[list[dict]], list[dict]]:
    """Buckets of filed rules, and the rules without a whole literal token, which every URL has to try."""
    n = 1 << max(3, len(rules).bit_length() + 1)
    buckets: list[list[dict]] = [[] for _ in range(n)]
    unfiled = []
    for rule in rules:
        entry = {"regex": rule.regex(), "size": len(rule.pattern), "blocks": int(rule.verdict == "block"), "rule": rule.pattern, "verdict": rule.verdict}
        own = rule.tokens()
        if own:
            token = min(own, key=lambda t: (counts.get(t, 0), -len(t), t))
            at = xxhash.xxh64_intdigest(token.encode(), seed=42) % n
            buckets[at].append(entry | {"token": token})
        else:
            unfiled.append(entry | {"token": ""})
    return buckets, unfiled


def _fetch(index: Column, n: int) -> Column:
    """The rules filed under any of the URL's tokens."""

    def under(token: Column) -> Column:
        slot = (F.pmod(F.xxhash64(token), F.lit(n)) + 1).cast("int")
        return F.filter(F.element_at(index, slot), lambda r: r["token"] == token)

    return F.flatten(F.transform("__tokens", under))


def judge_urls(urls: DataFrame, rules: list[Rule], url_col: str = "url", default: str = "allow") -> DataFrame:
    """Add host, path, rule and verdict to every row.

    The longest fitting rule wins; of two equally long ones a block wins, then
    the greater text.  No fitting rule: rule is null and the verdict is
    ``default``.  Null, empty and malformed URLs have an empty host and path
    and so fit no rule.  Columns of the input named host, path, rule or
    verdict are replaced.
    """
    keep = [c for c in urls.columns if c not in ("host", "path", "rule", "verdict")]
    host, path = url_parts(F.col(url_col))
    out = urls.select(*keep, host.alias("host"), path.alias("path")).withColumns({"__tokens": _url_tokens(F.col("host"), F.col("path")), "__best": F.lit(None).cast("struct<size:int,blocks:int,rule:string,verdict:string>")})
    whole = F.concat("host", "path")
    counts = token_counts(urls, url_col, sorted({t for r in rules for t in r.tokens()})) if rules else {}
    for start in range(0, len(rules), RULES_A_BLOCK):
        buckets, unfiled = _bucket_index(rules[start : start + RULES_A_BLOCK], counts)
        index = F.from_json(F.lit(json.dumps(buckets)), ENTRY)
        fetched = _fetch(index, len(buckets))
        if unfiled:
            fetched = F.concat(F.element_at(F.from_json(F.lit(json.dumps([unfiled])), ENTRY), 1), fetched)
        fitting = F.filter(fetched, lambda r: F.call_function("rlike", whole, r["regex"]))
        best = F.array_max(F.transform(fitting, lambda r: F.struct(r["size"].alias("size"), r["blocks"].alias("blocks"), r["rule"].alias("rule"), r["verdict"].alias("verdict"))))
        out = out.withColumn("__best", F.greatest("__best", best))
    return out.select(*keep, "host", "path", F.col("__best.rule").alias("rule"), F.coalesce(F.col("__best.verdict"), F.lit(default)).alias("verdict"))
