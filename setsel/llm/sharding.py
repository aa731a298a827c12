"""Sharding by extendible hashing: only buckets that are too large are split on one more bit of the hash.

The directory is indexed by the leading bits of a 60-bit hash of the key, as many as the deepest bucket has. A document's
shard is the shortest prefix whose documents together hold at most `limit` bytes. Sizes are first summed over a grid of
prefixes that is about 64 times finer than needed, so splitting works on sums, level by level upwards until no bucket of
a level fits; only grid cells that are still too large (a few huge documents, or many rows of one key) go back to their
documents with longer prefixes.

A bucket that no bit can split (one document above the limit, or rows of one key) stays at the full depth and is
flagged `oversized`. Null texts have 0 bytes; null ids hash as the empty string; an empty table gives no rows; further
columns are not needed and not read.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import h60, n_bytes, small, written

DEPTH = 60
#: Levels of the grid that are summed at a time.
STEP = 12


def _prefix(h: str, bits: int | str) -> F.Column:
    return F.expr(f"shiftrightunsigned({h}, {DEPTH} - {bits})")


def _levels(cells: DataFrame, depth: int, low: int) -> DataFrame:
    """(depth, prefix, bytes) of the levels low..depth from cells (prefix, bytes) at `depth`."""
    each = cells.withColumn("level", F.explode(F.sequence(F.lit(low), F.lit(depth))))
    return each.groupBy(F.col("level").alias("depth"), F.expr(f"shiftrightunsigned(prefix, {depth} - level)").alias("up")).agg(F.sum("bytes").alias("bytes")).withColumnRenamed("up", "prefix")


def buckets(cells: DataFrame, grid: int, limit: int) -> DataFrame:
    """(depth, prefix, bytes): the buckets that fit and whose parents don't. cells: (prefix, bytes) at depth `grid`."""
    low = max(0, grid - STEP)
    sums = written(_levels(cells, grid, low), "shard-levels")
    while low > 0 and sums.where((F.col("depth") == low) & (F.col("bytes") <= limit)).limit(1).count():
        up = max(0, low - STEP)
        more = _levels(sums.where(F.col("depth") == low).select("prefix", "bytes"), low, up)
        sums, low = written(sums.where(F.col("depth") > low).unionByName(more), "shard-levels"), up
    fits = sums.where(F.col("bytes") <= limit)
    above = fits.select((F.col("depth") + 1).alias("depth"), F.col("prefix").alias("up"))
    return fits.withColumn("up", F.expr("shiftright(prefix, 1)")).join(above, ["depth", "up"], "left_anti").drop("up")


def directory(found: DataFrame, depth: int) -> DataFrame:
    """(cell, depth, leaf_bytes): the bucket that each prefix of `depth` bits leads to; none for those too large."""
    wide = F.expr(f"shiftleft(1L, {depth} - depth)")
    cell = F.explode(F.sequence(F.col("prefix") * wide, (F.col("prefix") + 1) * wide - 1))
    return found.select(cell.alias("cell"), "depth", F.col("bytes").alias("leaf_bytes"))


def shard(docs: DataFrame, limit: int = 4 << 20, finer: int = 6) -> DataFrame:
    """(doc_id, n_bytes, depth, shard, shard_bytes, oversized); shard: the hash prefix as `depth` binary digits."""
    rows = written(docs.select("doc_id", n_bytes(F.col("text")).alias("n_bytes"), h60(F.lit("shard"), F.col("doc_id")).alias("h")), "shard-sizes")
    total = rows.agg(F.coalesce(F.sum("n_bytes"), F.lit(0))).first()[0]
    grid = min(40, max(1, math.ceil(math.log2(max(2, total / limit))) + finer))
    cells = written(rows.groupBy(_prefix("h", grid).alias("prefix")).agg(F.sum("n_bytes").alias("bytes")), "shard-cells")
    found = written(buckets(cells, grid, limit), "shard-buckets")
    bits = found.agg(F.coalesce(F.max("depth"), F.lit(0))).first()[0]
    entries = written(directory(found, bits), "shard-directory")
    placed = rows.withColumn("cell", _prefix("h", bits)).join(small(entries, entries.count()), "cell", "left").drop("cell")
    done, deep = placed.where("depth is not null"), placed.where("depth is null").drop("depth", "leaf_bytes")
    if cells.where(F.col("bytes") > limit).limit(1).count():
        deep = written(deep, "shard-deep")
        levels = deep.groupBy("h").agg(F.sum("n_bytes").alias("b")).withColumn("depth", F.explode(F.sequence(F.lit(grid + 1), F.lit(DEPTH))))
        sums = levels.groupBy("depth", _prefix("h", "depth").alias("prefix")).agg(F.sum("b").alias("leaf_bytes"))
        fit = levels.withColumn("prefix", _prefix("h", "depth")).join(sums, ["depth", "prefix"])
        at = fit.where((F.col("leaf_bytes") <= limit) | (F.col("depth") == DEPTH)).groupBy("h").agg(F.min(F.struct("depth", "leaf_bytes")).alias("m"))
        split = deep.join(at, "h").select("doc_id", "n_bytes", "h", F.col("m.depth").alias("depth"), F.col("m.leaf_bytes").alias("leaf_bytes"))
        done = done.select("doc_id", "n_bytes", "h", "depth", "leaf_bytes").unionByName(split)
    name = F.expr(f"substring(lpad(bin(h), {DEPTH}, '0'), 1, depth)")
    return done.select("doc_id", "n_bytes", F.col("depth").cast("int").alias("depth"), name.alias("shard"), F.col("leaf_bytes").alias("shard_bytes"), (F.col("leaf_bytes") > limit).alias("oversized"))
