"""URL filters: prefix rules on hosts, and a list of canonical URLs behind a blocked Bloom filter.

A URL that no rule fits is blocked if its canonical form is listed. The list becomes a Bloom
filter of 256-bit blocks, one row each; a URL looks into the single block that its hash names,
and only URLs whose eight bits are set go on to the exact join, which removes the filter's false
positives. All of it is DataFrame expressions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twigstat.llm import common

#: (host, path prefix, verdict).
RULES = (("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block"))
BITS_PER_URL, BLOCK_BITS, PROBES = 16, 256, 8
#: Blocks of 32 bytes that may be broadcast; a longer filter is joined by a shuffle.
BROADCAST_BLOCKS = 1 << 20
MAX_RULES = 500

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _rest(url: Column) -> Column:
    at = F.locate("://", url)
    return F.when(at > 0, F.substr(url, at + 3)).otherwise("")


def host(url: Column) -> Column:
    return F.coalesce(F.translate(F.regexp_extract(_rest(url), r"\A[^/?#]*", 0), _UPPER, _LOWER), F.lit(""))


def path(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(_rest(url), r"\A[^/?#]*([^?#]*)", 1), F.lit(""))


def canonical(url: Column) -> Column:
    """Host and path without scheme, ``www.`` or ``m.``, a last slash or ``.html``; the query without
    tracking parameters; no fragment."""
    query = F.regexp_replace(F.regexp_extract(_rest(url), r"\A[^?#]*\?([^#]*)", 1), r"(\A|&)(?:utm_[a-z]+|ref)=[^&]*", "")
    return F.concat(F.regexp_replace(host(url), r"\A(?:www|m)\.", ""), F.regexp_replace(path(url), r"(?:\.html|/+)\z", ""), F.when(query != "", F.concat(F.lit("?"), query)).otherwise(""))


def rule(host_of: Column, path_of: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest rule that fits, as (text like ``net/de/``, verdict); nulls where none does."""
    if len(rules) > MAX_RULES:
        raise ValueError(f"{len(rules)} rules; at most {MAX_RULES} are one expression")
    text, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for name, prefix, says in sorted(rules, key=lambda r: (len(r[0] + r[1]), r)):
        fits = ((host_of == name) | F.endswith(host_of, F.lit("." + name))) & F.startswith(path_of, F.lit(prefix))
        text, verdict = F.when(fits, name + prefix).otherwise(text), F.when(fits, says).otherwise(verdict)
    return text, verdict


def _block(value: Column, n_blocks: int) -> Column:
    return F.pmod(F.xxhash64(value), F.lit(n_blocks))


def _masks(value: Column) -> list[Column]:
    """The bits of a value within its block, as four 64-bit words."""
    second = F.xxhash64(F.lit("bits"), value)
    places = [F.shiftrightunsigned(second, 8 * i).bitwiseAND(F.lit(BLOCK_BITS - 1)).cast("int") for i in range(PROBES)]
    one = F.lit(1).cast("long")
    words = []
    for w in range(BLOCK_BITS // 64):
        word = F.lit(0).cast("long")
        for p in places:
            word = word.bitwiseOR(F.when(F.floor(p / 64) == w, F.call_function("shiftleft", one, p % 64)).otherwise(F.lit(0).cast("long")))
        words.append(word)
    return words


def bloom(listed: DataFrame, n_blocks: int) -> DataFrame:
    """(block, w0..w3) of the blocks in use; ``listed``: (canonical)."""
    words = [m.alias(f"m{i}") for i, m in enumerate(_masks(F.col("canonical")))]
    return listed.select(_block(F.col("canonical"), n_blocks).alias("block"), *words).groupBy("block").agg(*(F.bit_or(f"m{i}").alias(f"w{i}") for i in range(len(words))))


def blocks_for(n_urls: int) -> int:
    return max(1, -(-n_urls * BITS_PER_URL // BLOCK_BITS))


def judge(pages: DataFrame, listed_urls: DataFrame, rules=RULES) -> DataFrame:
    """page_id, host, path, rule, verdict (the rule's, else block if the URL is listed, else allow)
    and listed of every row; ``listed_urls``: (url).

    A null URL and one without ``://`` have an empty host and path, are never listed and are
    allowed. Rows that repeat are each judged; extra columns are ignored.
    """
    listed = common.stored(listed_urls.select(canonical(F.col("url")).alias("canonical")).where("canonical <> ''").distinct(), "listed")
    n_blocks = blocks_for(listed.count())
    table = bloom(listed, n_blocks)
    if n_blocks <= BROADCAST_BLOCKS:
        table = F.broadcast(table)
    url = F.col("url")
    seen = pages.select("page_id", host(url).alias("host"), path(url).alias("path"), canonical(url).alias("canonical"))
    masks = _masks(F.col("canonical"))
    hit = F.lit(True)
    for i, m in enumerate(masks):
        hit = hit & (F.col(f"w{i}").bitwiseAND(m) == m)
    probed = seen.withColumn("block", _block(F.col("canonical"), n_blocks)).join(table, "block", "left")
    probed = probed.withColumn("possible", F.coalesce(hit, F.lit(False)) & (F.col("canonical") != "")).select("page_id", "host", "path", "canonical", "possible")
    kept = [F.col(c) for c in ("page_id", "host", "path")]
    exact = probed.where("possible").join(listed.withColumn("listed", F.lit(True)), "canonical", "left").select(*kept, F.coalesce("listed", F.lit(False)).alias("listed"))
    every = exact.unionByName(probed.where("not possible").select(*kept, F.lit(False).alias("listed")))
    text, says = rule(F.col("host"), F.col("path"), rules)
    return every.select("page_id", "host", "path", text.alias("rule"), F.coalesce(says, F.when(F.col("listed"), "block").otherwise("allow")).alias("verdict"), "listed")


def query(spark, sf_dir: str) -> DataFrame:
    """The listed URLs are those of the pages whose id 20 divides."""
    pages = common.table(spark, sf_dir, "pages")
    return judge(pages, pages.where("page_id % 20 = 0").select("url"))


ORACLE = r"""
WITH parts AS (
  SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages
), split AS (
  SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path,
    regexp_replace(regexp_extract(rest, '^[^?#]*\?([^#]*)', 1), '(^|&)(utm_[a-z]+|ref)=[^&]*', '', 'g') AS query
  FROM parts
), named AS (
  SELECT *, regexp_replace(host, '^(www|m)\.', '') || regexp_replace(path, '(\.html|/+)$', '') || CASE WHEN query <> '' THEN '?' || query ELSE '' END AS canonical FROM split
), listed AS (SELECT DISTINCT canonical FROM named WHERE page_id % 20 = 0 AND canonical <> ''
), rules(r_host, r_path, says) AS (VALUES ('com', '/en/', 'block'), ('example.com', '/en/7', 'allow'), ('net', '/de/', 'allow'), ('example.net', '/de/8', 'block'), ('org', '/es/', 'block')
), judged AS (
  SELECT page_id, host, path, canonical,
    (SELECT max_by(r_host || r_path, length(r_host || r_path)) FROM rules WHERE (host = r_host OR ends_with(host, '.' || r_host)) AND starts_with(path, r_path)) AS rule
  FROM named
)
SELECT page_id, host, path, rule, coalesce((SELECT says FROM rules WHERE r_host || r_path = rule), CASE WHEN listed.canonical IS NULL THEN 'allow' ELSE 'block' END) AS verdict,
  listed.canonical IS NOT NULL AS listed
FROM judged LEFT JOIN listed USING (canonical)
"""
