"""URL filtering: host and path rules, then a list of URLs behind a blocked Bloom filter.

All of it is DataFrame expressions. A listed URL sets four bits in the 64-bit block that its
hash selects; a page's URL passes as a possible hit if its four bits are set, and an exact
hash join of the possible hits with the list removes the false positives.
"""

from __future__ import annotations

import math
import string

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tablesolve.llm._session import BROADCAST_ROWS

#: Bits of the filter for each listed URL.
BITS_PER_URL = 16

# The rules that the query's contract states, as (host, path, verdict).
RULES = [
    ("com", "/en/", "block"),
    ("example.com", "/en/7", "allow"),
    ("net", "/de/", "allow"),
    ("example.net", "/de/8", "block"),
    ("org", "/es/", "block"),
]
# Labels of hosts whose pages make up the query's list.
LISTED_LABELS = ["ads-track", "adult-x", "casino-win", "cheap-pills", "free-bets", "spam-farm"]


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path; both empty for a null URL or one without ``://``."""
    pattern, url = r"(?s)^.*?://([^/?#]*)([^?#]*)", F.coalesce(url, F.lit(""))
    host = F.translate(F.regexp_extract(url, pattern, 1), string.ascii_uppercase, string.ascii_lowercase)
    return host, F.regexp_extract(url, pattern, 2)


def canonical(host: Column, path: Column) -> Column:
    """Host without a leading ``www.`` and path without trailing slashes or ``.html``."""
    return F.concat(F.regexp_replace(host, r"^www\.", ""), F.regexp_replace(path, r"(\.html)?/*$", ""))


def rule_columns(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> tuple[Column, Column]:
    """The longest rule that fits and its verdict, null if none does."""
    name = verdict = F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: len(r[0] + r[1])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        name, verdict = F.when(fits, F.lit(h + p)).otherwise(name), F.when(fits, F.lit(v)).otherwise(verdict)
    return name, verdict


def _block(url: Column, blocks: int) -> Column:
    return F.pmod(F.xxhash64(url), F.lit(blocks))


def _mask(url: Column) -> Column:
    seed = F.xxhash64(url, F.lit(1))
    one = F.lit(1).cast("long")
    out = F.lit(0).cast("long")
    for k in range(4):
        at = F.shiftrightunsigned(seed, 6 * k).bitwiseAND(F.lit(63)).cast("int")
        out = out.bitwiseOR(F.call_function("shiftleft", one, at))
    return out


def bloom_table(listed: DataFrame, blocks: int) -> DataFrame:
    """The non-empty blocks of the filter: block, bits."""
    return listed.groupBy(_block(F.col("canonical"), blocks).alias("block")).agg(F.bit_or(_mask(F.col("canonical"))).alias("bits"))


def filter_urls(pages: DataFrame, listed: DataFrame, spark: SparkSession, rules: list[tuple[str, str, str]]) -> DataFrame:
    """page_id, host, path, rule, verdict, listed and possible for each page.

    listed has a column canonical. A URL that no rule fits is blocked if it is listed, else
    allowed. Null and malformed URLs have an empty host and are allowed; empty tables are fine.
    """
    host, path = host_and_path(F.col("url"))
    pages = pages.select("page_id", host.alias("host"), path.alias("path"))
    rule, verdict = rule_columns(F.col("host"), F.col("path"), rules)
    pages = pages.select("*", rule.alias("rule"), verdict.alias("by_rule"), canonical(F.col("host"), F.col("path")).alias("canonical"))
    listed = listed.filter(F.coalesce("canonical", F.lit("")) != "").select("canonical").distinct()
    n = listed.count()
    blocks = 1 << max(0, math.ceil(math.log2(max(1, n * BITS_PER_URL / 64))))
    small = n <= BROADCAST_ROWS
    bits = bloom_table(listed, blocks)
    pages = pages.withColumn("block", _block(F.col("canonical"), blocks)).join(F.broadcast(bits) if small else bits, "block", "left")
    mask = _mask(F.col("canonical"))
    pages = pages.withColumn("possible", F.coalesce(F.col("bits").bitwiseAND(mask) == mask, F.lit(False))).drop("block", "bits")
    known = listed.withColumn("listed", F.lit(True))
    hits = pages.filter("possible").join(F.broadcast(known) if small else known, "canonical", "left")
    out = pages.filter("not possible").withColumn("listed", F.lit(False)).unionByName(hits)
    found = F.coalesce("listed", F.lit(False))
    return out.select("page_id", "host", "path", "rule", F.coalesce("by_rule", F.when(found, "block").otherwise("allow")).alias("verdict"), found.alias("listed"))


def listed_urls(pages: DataFrame, labels: list[str]) -> DataFrame:
    """Canonical URLs of pages on hosts that have one of the labels."""
    host, path = host_and_path(F.col("url"))
    spots = pages.select(host.alias("host"), path.alias("path")).filter(F.arrays_overlap(F.split("host", r"\."), F.array(*map(F.lit, labels))))
    return spots.select(canonical(F.col("host"), F.col("path")).alias("canonical")).distinct()


_HOST = "translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
ORACLE = rf"""
WITH p AS (
  SELECT page_id, {_HOST} AS host, regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 2) AS path FROM pages),
c AS (SELECT *, regexp_replace(host, '^www\.', '') || regexp_replace(path, '(\.html)?/*$', '') AS canonical FROM p),
l AS (SELECT DISTINCT canonical FROM c WHERE list_has_any(string_split(host, '.'), {LISTED_LABELS})),
r AS (SELECT * FROM (VALUES {", ".join(map(str, RULES))}) AS t(h, p, v)),
f AS (
  SELECT c.page_id, arg_max(h || r.p, length(h || r.p)) AS rule, arg_max(v, length(h || r.p)) AS v
  FROM c JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, r.p) GROUP BY c.page_id)
SELECT c.page_id, host, path, f.rule AS rule,
       coalesce(f.v, CASE WHEN l.canonical IS NOT NULL THEN 'block' ELSE 'allow' END) AS verdict,
       l.canonical IS NOT NULL AS listed
FROM c LEFT JOIN f ON c.page_id = f.page_id LEFT JOIN l ON c.canonical = l.canonical
"""
