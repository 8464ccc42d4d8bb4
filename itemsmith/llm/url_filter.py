"""URL filtering: a blocked Bloom filter of listed canonical URLs in front of an exact hash join.

Native: DataFrame functions only. A list entry is a host and a path prefix; it
covers its host, every subdomain and every path that starts with its path. Each
distinct URL is probed under its host's suffixes and its path's prefixes that end
with a slash, as many as the list's longest entries have. Probes that pass the
Bloom filter meet the list in an exact join, which also compares the paths, so
false positives never reach the verdict. URLs that match are few and are broadcast
to the pages if their counted size allows; else pages meet them by URL, those of a
URL that holds a large share of the rows in a broadcast.

Edge cases: a null URL or one without ``://`` has an empty host and path and no
rule; repeated rows and rows that share a key give a result each; ties go to the
greater verdict, then the greater entry, as text; an empty list allows everything;
columns ``host``, ``path``, ``rule`` and ``verdict`` of the input give way to the
result's; an empty table gives an empty result.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, bounded, cut, join_skewed

BITS_PER_KEY = 16
WORDS = 8  # a block is eight 64-bit words and each key sets one bit in each word

LIST_SCHEMA = "host string, path string, verdict string, rank int"


def split_url(url):
    """(host, path) columns: the host lower-cased, the path without query and fragment."""
    pattern = r"(?s)^.*?://([^/?#]*)([^?#]*)"
    whole = F.coalesce(url, F.lit(""))
    return ascii_lower(F.regexp_extract(whole, pattern, 1)), F.regexp_extract(whole, pattern, 2)


def _key(host, path):
    return F.concat(host, F.lit("\n"), path)


def _bits(key):
    """Bit positions 0 to 63, one for each word of the block."""
    h = F.xxhash64(key, F.lit("bits"))
    return [F.shiftrightunsigned(h, 6 * j).bitwiseAND(F.lit(63)).cast("int") for j in range(WORDS)]


def _block(key, blocks: int):
    return F.pmod(F.xxhash64(key), F.lit(blocks)).cast("int")


def bloom_filter(keys: DataFrame, blocks: int) -> DataFrame:
    """One row for each used block: (block, w0 .. w7). ``keys`` has a column ``key``."""
    marked = keys.select(_block(F.col("key"), blocks).alias("block"), *[F.call_function("shiftleft", F.lit(1).cast("long"), b).alias(f"b{j}") for j, b in enumerate(_bits(F.col("key")))])
    return marked.groupBy("block").agg(*[F.bit_or(f"b{j}").alias(f"w{j}") for j in range(WORDS)])


def passes(probes: DataFrame, filter_rows: DataFrame, blocks: int) -> DataFrame:
    """The probes whose eight bits are all set. Never loses a listed key."""
    keyed = probes.withColumns({"block": _block(F.col("key"), blocks)} | {f"b{j}": b for j, b in enumerate(_bits(F.col("key")))})
    hit = reduce(lambda a, b: a & b, [F.call_function("getbit", F.col(f"w{j}"), F.col(f"b{j}")) == 1 for j in range(WORDS)])
    return keyed.join(filter_rows, "block").where(hit).select(*probes.columns)


def filter_urls(pages: DataFrame, listed: DataFrame, url: str = "url", default: str = "allow") -> DataFrame:
    """``pages`` with host, path, rule, verdict.

    ``listed`` has LIST_SCHEMA. Entries of the smallest rank win over the others; within a
    rank the longest entry wins, and among equals the smallest text. Entries of rank 0 are named in ``rule``.
    """
    listed = listed.where("host is not null and path is not null").select(
        ascii_lower(F.col("host")).alias("l_host"), F.col("path").alias("l_path"), "verdict", "rank").distinct()
    # An entry is found under its host and its path up to the last slash; the rest of its path is compared in the exact join.
    listed = listed.withColumn("key", _key(F.col("l_host"), F.regexp_replace("l_path", "[^/]*$", "")))
    count, labels, slashes = listed.agg(F.count("*"), F.max(_labels(F.col("l_host"))), F.max(_slashes(F.col("l_path")))).first()
    blocks = 1 << max(0, (max(1, count) * BITS_PER_KEY // 512).bit_length())
    host, path = split_url(F.col(url))
    judged = pages.select(*[F.col(c) for c in pages.columns if c not in ("host", "path", "rule", "verdict")], host.alias("host"), path.alias("path"))
    if not count:
        return judged.withColumns({"rule": F.lit(None).cast("string"), "verdict": F.lit(default)})
    distinct = judged.groupBy("host", "path").agg(F.count("*").alias("_url_n"))
    suffixes = F.transform(F.sequence(F.lit(1), F.least(_labels(F.col("host")), F.lit(labels))), lambda k: F.call_function("substring_index", F.col("host"), F.lit("."), -k))
    anchors = F.transform(F.sequence(F.lit(0), F.least(_slashes(F.col("path")), F.lit(slashes))), lambda j: F.when(j == 0, F.lit("")).otherwise(F.concat(F.call_function("substring_index", F.col("path"), F.lit("/"), j), F.lit("/"))))
    probes = distinct.select("host", "path", F.explode(suffixes).alias("suffix"), anchors.alias("anchors")).select("host", "path", "suffix", F.explode("anchors").alias("anchor"))
    probes = probes.select("host", "path", _key(F.col("suffix"), F.col("anchor")).alias("key"))
    blooms = bounded(bloom_filter(listed.select("key"), blocks), min(count, blocks), 80)
    exact = bounded(listed, count, 300)
    order = F.struct(-F.col("rank"), F.length(F.concat("l_host", "l_path")), F.col("verdict"), F.concat("l_host", "l_path"))
    hits = passes(probes, blooms, blocks).join(exact, "key").where(F.startswith("path", F.col("l_path"))).groupBy("host", "path").agg(
        F.max_by(F.struct("rank", "verdict", F.concat("l_host", "l_path").alias("entry")), order).alias("_url_best"))
    hits = cut(hits)
    found = hits.count()
    small = bounded(hits, found, 400)
    if small is not hits:  # marked for broadcast: pages stay where they are
        joined = judged.join(small, ["host", "path"], "left")
    else:
        classes = distinct.join(hits, ["host", "path"], "left").select(F.struct("host", "path").alias("_url"), "_url_n", "_url_best")
        joined = join_skewed(judged.withColumn("_url", F.struct("host", "path")), cut(classes), "_url", "_url_n", judged.count())
    return joined.select(*judged.columns, F.when(F.col("_url_best.rank") == 0, F.col("_url_best.entry")).alias("rule"), F.coalesce("_url_best.verdict", F.lit(default)).alias("verdict"))


def _labels(host):
    return F.size(F.split(host, r"\."))


def _slashes(path):
    return F.length(path) - F.length(F.replace(path, F.lit("/"), F.lit("")))
