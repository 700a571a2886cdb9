"""URL rules found by their rarest literal token; DataFrame functions only.

A rule names a host and a path prefix; it fits the host and all subdomains.  Its literal tokens are
its host labels and whole path segments, all of which a fitting URL must hold.  Each rule
is filed under the one of its tokens that fewest URLs of the table have, counted over the whole table.
A URL's own tokens look up rules in a hash table that is a literal of the plan (its size is that of the rule
list, which is checked), and only the rules found run their regular expression.  The longest fitting rule wins.

Defined results: a null URL or one without ``://`` has empty host and path, no rule, and the default
verdict; repeated rows stay; rules without any token are refused.
"""

from __future__ import annotations

import re
from collections.abc import Sequence
from dataclasses import dataclass

import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MOST_RULES = 20_000  # the rule table is a literal of the plan
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_PARTS = r"(?s)^.*?://([^/?#]*)([^?#]*)"


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path

    @property
    def tokens(self) -> list[str]:
        # The segment after the last slash may go on in the URL, so it is no whole token.
        return sorted({t for t in [*self.host.split("."), *self.path.split("/")[:-1]] if t})

    @property
    def pattern(self) -> str:
        """Fits host and path written together: the host is whole or follows a dot, the path is a prefix."""
        return rf"^(?:[^/?#]*\.)?{_quoted(self.host)}(?:$|(?=/)){_quoted(self.path)}"


def _quoted(literal: str) -> str:
    return re.sub(r"([^A-Za-z0-9_/])", r"\\\1", literal)


def host_and_path(url: Column) -> tuple[Column, Column]:
    text = F.coalesce(url, F.lit(""))
    return F.translate(F.regexp_extract(text, _PARTS, 1), UPPER, LOWER), F.regexp_extract(text, _PARTS, 2)


def url_tokens(host: Column, path: Column) -> Column:
    return F.array_distinct(F.concat(F.split(host, r"\."), F.split(path, "/")))


def rarest_tokens(pages: DataFrame, rules: Sequence[Rule], url_col: str = "url") -> dict[Rule, str]:
    """For each rule its token in fewest URLs; at most one row for each token of the rules comes back."""
    wanted = sorted({t for r in rules for t in r.tokens})
    host, path = host_and_path(F.col(url_col))
    tokens = pages.select(F.explode(F.filter(url_tokens(host, path), lambda t: t.isin(wanted))).alias("token"))
    count = {r["token"]: r["count"] for r in tokens.groupBy("token").count().collect()}
    return {r: min(r.tokens, key=lambda t: (count.get(t, 0), t)) for r in rules}


def judge_urls(pages: DataFrame, rules: Sequence[Rule], *, default: str = "allow", id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """(page_id, host, path, rule, verdict) for each row of ``pages``."""
    if len(rules) > MOST_RULES:
        raise ValueError(f"more than {MOST_RULES} rules")
    if any(not r.tokens for r in rules):
        raise ValueError("a rule without a literal token")
    filed = rarest_tokens(pages, rules, url_col) if rules else {}
    size = 1
    while size < 2 * len(rules):
        size *= 2
    slots: list[list[tuple[str, Rule]]] = [[] for _ in range(size)]
    for rule, token in filed.items():
        slots[xxhash.xxh64_intdigest(token.encode(), 42) % size].append((token, rule))
    entry = "array<struct<token:string,name:string,verdict:string,pattern:string>>"
    table = F.array(
        *[
            F.array(*[F.struct(F.lit(t).alias("token"), F.lit(r.name).alias("name"), F.lit(r.verdict).alias("verdict"), F.lit(r.pattern).alias("pattern")) for t, r in slot]).cast(entry)
            for slot in slots
        ]
    )
    host, path = host_and_path(F.col(url_col))
    parts = pages.select(F.col(id_col), host.alias("host"), path.alias("path"))
    # ``size`` is a power of two, so the low bits of the signed hash are those of the unsigned one.
    found = F.flatten(
        F.transform(
            url_tokens(F.col("host"), F.col("path")),
            lambda t: F.filter(F.get(table, F.xxhash64(t).bitwiseAND(F.lit(size - 1)).cast("int")), lambda e: e["token"] == t),
        )
    )
    whole = F.concat("host", "path")
    fits = F.filter(found, lambda e: F.rlike(whole, e["pattern"]))
    best = F.array_max(F.transform(fits, lambda e: F.struct(F.length(e["name"]).alias("size"), e["name"].alias("name"), e["verdict"].alias("verdict"))))
    return parts.withColumn("best", best).select(
        id_col, "host", "path", F.col("best.name").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict")
    )
