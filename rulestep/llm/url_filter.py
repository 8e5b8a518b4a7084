"""URL allow/block lists: a blocked Bloom filter in front of an exact hash join.

Every listed key is ``host + path prefix``.  A url offers as candidates each
pair of one of its host suffixes (cut at dots) and one prefix of its path, for
the label counts and path lengths that occur in the list.  A candidate reads
one 64-bit block of the Bloom filter; only those whose bits are all set reach
the exact join, which removes false positives.  Everything is DataFrame code.

Defined results: a null url or one without ``://`` has empty host and path and
gets the default verdict; repeated rows are judged alike; of several fitting
rules the one with the longest key wins, ties go to the smaller key and then
to ``allow``; an empty list leaves the default everywhere.  Columns of the input stay,
except those named like a result column.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulestep.llm.common import ascii_lower

#: Bits of the filter per listed key and bits set by each key.
BITS_PER_KEY, BITS_SET = 16, 4
#: The list and its filter are broadcast up to this many bytes, by count of rules.
BROADCAST_BYTES, RULE_BYTES = 32 << 20, 256

_URL = r"^(?s)(.*?)://([^/?#]*)([^?#]*)"


def url_host(url: Column) -> Column:
    return F.coalesce(ascii_lower(F.regexp_extract(url, _URL, 2)), F.lit(""))


def url_path(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, _URL, 3), F.lit(""))


def _bits(key: Column) -> Column:
    """Word with the bits that ``key`` sets in its block."""
    h, word = F.xxhash64(key, F.lit(7)), F.lit(0).cast("bigint")
    for i in range(BITS_SET):
        at = F.shiftrightunsigned(h, 6 * i).bitwiseAND(F.lit(63)).cast("int")
        word = word.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), at))
    return word


def _block(key: Column, n_blocks: int) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(n_blocks).cast("bigint"))


def bloom_blocks(keys: DataFrame, key: str, n_blocks: int) -> DataFrame:
    """Non-empty blocks of the filter: (block, word)."""
    return keys.groupBy(_block(F.col(key), n_blocks).alias("block")).agg(F.bit_or(_bits(F.col(key))).alias("word"))


def judge_urls(pages: DataFrame, rules: DataFrame, *, url_col: str = "url", default: str = "allow") -> DataFrame:
    """``pages`` with host, path, rule (the winning key or null) and verdict.

    ``rules`` has host, path and verdict; hosts are compared without case of
    A-Z, paths by prefix.
    """
    listed = rules.select(ascii_lower(F.coalesce(F.col("host"), F.lit(""))).alias("_rh"), F.coalesce(F.col("path"), F.lit("")).alias("_rp"), F.col("verdict").alias("_rv")).where("_rh <> ''")
    listed = listed.groupBy("_rh", "_rp").agg(F.min("_rv").alias("_rv")).withColumn("_key", F.concat("_rh", F.lit("\x00"), "_rp"))
    # the distinct label counts and prefix lengths are bounded by the longest key, not by the rows
    shape = listed.agg(F.count(F.lit(1)).alias("n"), F.collect_set(F.size(F.split("_rh", r"\."))).alias("labels"), F.collect_set(F.length("_rp")).alias("lengths")).first()
    pages = pages.drop(*[c for c in ("host", "path", "rule", "verdict") if c in pages.columns])
    parsed = pages.withColumns({"host": url_host(F.col(url_col)), "path": url_path(F.col(url_col))})
    if not shape["n"]:
        return parsed.withColumns({"rule": F.lit(None).cast("string"), "verdict": F.lit(default)})

    small = shape["n"] * RULE_BYTES <= BROADCAST_BYTES
    held = F.broadcast if small else (lambda df: df)
    n_blocks = max(1, -(-shape["n"] * BITS_PER_KEY // 64))
    labels, lengths = sorted(shape["labels"]), sorted(shape["lengths"])
    places = parsed.select("host", "path").where("host <> ''").distinct()
    suffixes = F.filter(F.array(*[F.when(F.size(F.split("host", r"\.")) >= k, F.substring_index("host", ".", -k)) for k in labels]), lambda x: x.isNotNull())
    prefixes = F.filter(F.array(*[F.when(F.length("path") >= n, F.substring("path", 1, n)) for n in lengths]), lambda x: x.isNotNull())
    tried = places.withColumn("_sfx", F.explode(suffixes)).withColumn("_pfx", F.explode(prefixes)).withColumn("_key", F.concat("_sfx", F.lit("\x00"), "_pfx"))
    possible = (
        tried.withColumn("block", _block(F.col("_key"), n_blocks))
        .join(held(bloom_blocks(listed, "_key", n_blocks)), "block")
        .where(F.col("word").bitwiseAND(_bits(F.col("_key"))) == _bits(F.col("_key")))
    )
    exact = possible.join(held(listed), "_key")
    order = F.struct((-F.length("_sfx") - F.length("_pfx")).alias("n"), F.concat("_sfx", "_pfx").alias("k"), "_rv")
    best = exact.groupBy("host", "path").agg(F.min_by(F.struct(F.concat("_sfx", "_pfx").alias("rule"), F.col("_rv").alias("verdict")), order).alias("_w"))
    return parsed.join(best, ["host", "path"], "left").select(*[F.col(c) for c in pages.columns], "host", "path", F.col("_w.rule").alias("rule"), F.coalesce("_w.verdict", F.lit(default)).alias("verdict"))


#: Fixed values of the query: (host, path, verdict).
RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]


def query(spark, sf_dir: str) -> DataFrame:
    from rulestep.llm.common import table

    rules = spark.createDataFrame(RULES, "host string, path string, verdict string")
    return judge_urls(table(spark, sf_dir, "pages").select("page_id", "url"), rules).select("page_id", "host", "path", "rule", "verdict")


ORACLE = r"""
WITH rules(rh, rp, rv) AS (VALUES ('net', '/', 'block'), ('example.net', '/en/', 'allow'), ('example.com', '/de/', 'block'), ('org', '/fr/', 'allow')),
cut AS (SELECT page_id, CASE WHEN position('://' IN coalesce(url, '')) > 0 THEN substr(url, position('://' IN url) + 3) ELSE '' END AS rest FROM pages),
parts AS (SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)([^?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, regexp_extract(rest, '^([^/?#]*)([^?#]*)', 2) AS path FROM cut)
SELECT page_id, host, path,
  (SELECT arg_max(rh || rp, length(rh || rp)) FROM rules WHERE (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp)) AS rule,
  coalesce((SELECT arg_max(rv, length(rh || rp)) FROM rules WHERE (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp)), 'allow') AS verdict
FROM parts
"""
