"""URL filters: a blocked Bloom filter over listed canonical URLs, then an exact hash join of its possible hits.

A listed entry is a host and the start of a path; it fits its host and all subdomains, for paths that start with it.
For each URL the candidate entries are the last k labels of its host with the first n characters of its path, for the
label counts and path lengths that occur in the list. The filter has one 256-bit block for each hash; an entry sets
eight bits in its block. It's a table of blocks, built by `bit_or`, broadcast while its counted size is within the
bound, and left out (the exact join then sees all candidates) beyond. All steps are built-in functions.

Null URLs and URLs without '://' have an empty host and path and get the default verdict. Repeated rows and repeated
URLs keep a row each. An empty table gives no rows, an empty list gives every URL the default verdict. If a listed entry
occurs more than once the smallest verdict is taken ('allow' before 'block'). Further columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import LOWER, UPPER, small, written

#: Blocks of 32 bytes each that may be broadcast.
MAX_BLOCKS = 1 << 20
KEYS_PER_BLOCK = 16
LANES = 4


def split_url(url: Column) -> tuple[Column, Column]:
    """(host with A-Z lower-cased, path); both empty for null and for URLs without '://'."""
    found = F.instr(url, "://")
    rest = F.when(found > 0, url.substr(found + 3, F.length(url))).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"(?s)^([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"(?s)^[^/?#]*(/[^?#]*)", 1)
    return F.coalesce(F.translate(host, UPPER, LOWER), F.lit("")), F.coalesce(path, F.lit(""))


def _with_block(df: DataFrame, blocks: int) -> DataFrame:
    """Adds `block` and the masks m0.. of the column `key`: two bits in each of the block's 64-bit words."""
    bit = "shiftleft(1L, cast((_h >> {}) & 63 as int))"
    out = df.withColumn("_h", F.xxhash64(F.lit("bits"), F.col("key"))).withColumn("block", F.pmod(F.xxhash64(F.lit("block"), F.col("key")), F.lit(blocks)))
    for i in range(LANES):
        out = out.withColumn(f"m{i}", F.expr(f"{bit.format(12 * i)} | {bit.format(12 * i + 6)}"))
    return out.drop("_h")


def bloom(keys: DataFrame, blocks: int) -> DataFrame:
    """(block, w0..w3): the filter's non-empty blocks."""
    return _with_block(keys, blocks).groupBy("block").agg(*[F.bit_or(f"m{i}").alias(f"w{i}") for i in range(LANES)])


def may_hold(candidates: DataFrame, keys: DataFrame, n_keys: int) -> DataFrame:
    """The candidates whose `key` the filter may hold; all of them where the filter would be too large to broadcast."""
    blocks = max(1, -(-n_keys // KEYS_PER_BLOCK))
    if blocks > MAX_BLOCKS:
        return candidates
    hit = _with_block(candidates, blocks).join(F.broadcast(bloom(keys, blocks)), "block")
    for i in range(LANES):
        hit = hit.where(F.col(f"w{i}").bitwiseAND(F.col(f"m{i}")) == F.col(f"m{i}"))
    return hit.select(*candidates.columns)


def judge(pages: DataFrame, listed: DataFrame, default: str = "allow", columns: tuple[str, ...] = ("page_id",)) -> DataFrame:
    """`columns`, host, path, rule (host and path of the longest listed entry that fits), verdict.

    pages: with `url`; listed: (host, path, verdict).
    """
    entries = listed.select(F.coalesce("host", F.lit("")).alias("host"), F.coalesce("path", F.lit("")).alias("path"), "verdict")
    entries = entries.groupBy("host", "path").agg(F.min("verdict").alias("verdict")).withColumn("key", F.concat_ws("\u0000", "host", "path"))
    shape = entries.agg(F.count("*").alias("n"), F.collect_set(F.size(F.split("host", r"\."))).alias("labels"), F.collect_set(F.length("path")).alias("lengths")).first()
    host, path = split_url(F.col("url"))
    urls = pages.select(*columns, host.alias("host"), path.alias("path"))
    if not shape["n"]:
        return urls.select("*", F.lit(None).cast("string").alias("rule"), F.lit(default).alias("verdict"))
    names = F.array(*[F.when(F.size(F.split("host", r"\.")) >= k, F.substring_index("host", ".", -k)) for k in sorted(shape["labels"])])
    starts = F.array(*[F.when(F.length("path") >= n, F.substring("path", 1, n)) for n in sorted(shape["lengths"])])
    distinct = urls.groupBy("host", "path").agg(F.lit(1).alias("_seen")).drop("_seen")
    pairs = distinct.withColumn("_names", F.array_compact(names)).withColumn("_start", F.explode(F.array_compact(starts))).withColumn("_name", F.explode("_names"))
    candidates = pairs.select("host", "path", F.concat_ws("\u0000", "_name", "_start").alias("key"))
    hits = may_hold(candidates, entries.select("key"), shape["n"])
    exact = hits.join(small(entries.select("key", F.concat("host", "path").alias("rule"), "verdict"), shape["n"]), "key")
    best = exact.groupBy("host", "path").agg(F.max(F.struct(F.length("rule").alias("n"), F.col("rule"), F.col("verdict"))).alias("_m"))
    # written, so that neither side of the join stands on an aggregation: where it isn't broadcast, a hot URL can be split
    out = urls.join(written(best, "url-verdicts"), ["host", "path"], "left")
    return out.select(*columns, "host", "path", F.col("_m.rule").alias("rule"), F.coalesce("_m.verdict", F.lit(default)).alias("verdict"))
