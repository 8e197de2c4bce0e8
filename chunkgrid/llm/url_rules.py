"""URL rules: a blocked Bloom filter of the listed keys, then an exact hash join. JVM expressions only.

A listed key is a canonical URL without scheme, query and fragment: lower-case host, then a path
prefix. A rule fits its host and all subdomains if the path starts with the rule's; the longest
rule wins, at equal length ``block`` before ``allow``, then the later key in code point order.

A URL asks for the suffixes of its host, and for those that are listed for the path prefixes of the
lengths that the suffix has rules of; both kinds of keys are in the filter. The lengths are data of the
join, so the plan is the same for every list.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chunkgrid.llm import bloom
from chunkgrid.llm.store import small

#: Lists up to so many bytes of blocks, and so many keys, are broadcast; longer ones are joined by shuffle.
BROADCAST_BYTES = 64 << 20
BROADCAST_KEYS = 500_000
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Both are empty if the URL is null or has no ``://``."""
    url = F.coalesce(url, F.lit(""))
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise("")
    host = F.regexp_extract(rest, "^[^/?#]*", 0)
    path = F.regexp_extract(F.substring(rest, F.length(host) + 1, F.length(rest)), "^[^?#]*", 0)
    return F.translate(host, UPPER, LOWER), path


def judge(pages: DataFrame, rules: DataFrame, url: str = "url", default: str = "allow") -> DataFrame:
    """Every row of pages with ``host``, ``path``, ``rule`` (null if none fits) and ``verdict``.

    pages: any columns; those named like an added one are replaced. rules: host, path, action
    (``allow`` or ``block``); rows with a null or an empty host are ignored, a key listed with both
    actions blocks. Null, empty and malformed URLs get empty host and path and the default verdict;
    repeated rows are judged alike. An empty list leaves every row to the default.
    """
    listed = rules.where("host IS NOT NULL AND host <> '' AND action IS NOT NULL").select(
        F.translate("host", UPPER, LOWER).alias("suffix"), F.coalesce("path", F.lit("")).alias("path"), "action")
    listed = listed.select("suffix", F.concat("suffix", "path").alias("key"), F.length("path").alias("depth"), "action")
    listed = listed.groupBy("suffix", "key", "depth").agg(F.max("action").alias("action"))  # block sorts last
    hosts = listed.groupBy("suffix").agg(F.collect_set("depth").alias("depths"))  # no more than the longest path has characters
    size = listed.agg(F.count("*").alias("keys"), F.coalesce(F.max(F.size(F.split("suffix", "\\."))), F.lit(0)).alias("labels")).first()
    keys = 2 * size.keys
    blocks = bloom.blocks_for(keys)
    small = blocks * bloom.WORDS * 8 <= BROADCAST_BYTES and keys <= BROADCAST_KEYS
    hint = F.broadcast if small else (lambda df: df)

    host, path = host_and_path(F.col(url))
    pages = pages.drop("host", "path", "rule", "verdict")
    pages = pages.withColumns({"host": host, "path": path})
    names = [c for c in pages.columns if c not in ("host", "path")]
    marked = listed.select(F.concat(F.lit("host "), "suffix").alias("key")).distinct().unionByName(listed.select("key"))
    filled = hint(bloom.filled(marked, blocks))
    possible = lambda asked: asked.withColumn("block", bloom.block(F.col("key"), blocks)).join(filled, "block").where(bloom.hit(F.col("key")))

    places = pages.select("host", "path").where("host <> ''").distinct()
    labels = F.least(F.size(F.split("host", "\\.")), F.lit(size.labels))
    suffixes = F.when(labels > 0, F.transform(F.sequence(F.lit(1), labels), lambda n: F.call_function("substring_index", F.col("host"), F.lit("."), -n)))
    asked = places.select("host", "path", F.explode(suffixes).alias("suffix"))
    asked = possible(asked.withColumn("key", F.concat(F.lit("host "), "suffix"))).select("host", "path", "suffix")
    asked = asked.join(hint(hosts), "suffix").select("host", "path", "suffix", F.explode(F.filter("depths", lambda n: n <= F.length("path"))).alias("depth"))
    asked = asked.withColumn("key", F.concat("suffix", F.expr("substring(path, 1, depth)")))
    found = possible(asked).select("host", "path", "key").join(hint(listed.select("key", "action")), "key")
    best = found.groupBy("host", "path").agg(F.max(F.struct(F.length("key").alias("n"), "action", "key")).alias("best"))
    best = best.select("host", "path", F.lit(0).alias("_salt"), F.col("best.key").alias("rule"), F.col("best.action").alias("verdict"))
    # rows without a host, which no rule fits, may be many: they are spread
    salted = pages.select(F.struct(*names).alias("_row"), "host", "path", F.when(F.col("host") == "", F.floor(F.rand(5) * 1024).cast("int") + 1).otherwise(0).alias("_salt"))
    out = salted.join(best, ["host", "path", "_salt"], "left")
    return out.select(*[F.col(f"_row.`{c}`").alias(c) for c in names], "host", "path", "rule", F.coalesce("verdict", F.lit(default)).alias("verdict"))


#: Fixed values of the contract: (host, path, action).
CONTRACT_RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]


def query(spark, sf_dir: str) -> DataFrame:
    rules = small(spark, CONTRACT_RULES, "host string, path string, action string")
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    return judge(pages, rules).select("page_id", "host", "path", "rule", "verdict")


SQL = r"""
WITH u AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
h AS (SELECT page_id, regexp_extract(rest, '^[^/?#]*') AS raw, rest FROM u),
p AS (SELECT page_id, translate(raw, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
        regexp_extract(substr(rest, length(raw) + 1), '^[^?#]*') AS path FROM h),
r(rh, rp, act) AS (VALUES ('net', '/', 'block'), ('example.net', '/en/', 'allow'), ('example.com', '/de/', 'block'), ('org', '/fr/', 'allow'))
SELECT page_id, host, path,
  (SELECT max_by(rh || rp, length(rh || rp)) FROM r WHERE (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp)) AS rule,
  coalesce((SELECT max_by(act, length(rh || rp)) FROM r WHERE (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp)), 'allow') AS verdict
FROM p
"""
