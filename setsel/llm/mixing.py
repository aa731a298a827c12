"""Mixing sources to target weights by a multivariate-hypergeometric splitting tree.

Each source's documents, in an order fixed by a hash, form a stream of words that repeats for as many passes as a target
may ask for. The stream is cut into blocks; a source's quota is the number of blocks up to its target, the last of them
in part, so that the words taken equal the target's whole part. The vector of quotas is split down a binary tree over
the output shards: at each node the left half's share is a draw from the multivariate hypergeometric distribution, so
shards are equally full and each quota is used up exactly. Where the tree gives a shard the places r to r + m of a
source, the shard draws the blocks that a seeded permutation of all the source's blocks puts there, so blocks are drawn
at random and no two shards share one. A document is in the mix with the words that drawn blocks cover. Each shard
orders what it has drawn by a hash.

The stream's last block, which may be shorter, keeps the last place, so it's drawn only where all others are.

Null texts and texts without words have size 0 and take no part. Null sources form one source of their own, in the last place. An empty
table gives an empty plan. Repeated rows count each for itself. Further columns of the input travel in a struct, so
their names clash with none of the plan's. They are read with the rows and not stored with the sizes, so the input must
give the same rows when it is read again.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import h60, n_words, running, small, written

#: The catalogue of sources is held on the driver; more sources than this are refused.
MAX_SOURCES = 1_000_000
#: Words of a block, and the number of blocks of a mix above which they get longer.
BLOCK_WORDS, BLOCKS = 1024, 1 << 28
#: Rounds and modulus of the permutation.
ROUNDS, PRIME = 6, 2_147_483_647


def targets(sizes: Sequence[int], weights: Sequence[float], total: float, most: float = 2.0) -> list[float]:
    """Shares `total` by weight; none above `most` times its size, the excess going to the others by weight.

    In order of size/weight the capped sources are a prefix; the first that stays below its cap fixes the level.
    """
    order = sorted(range(len(sizes)), key=lambda i: (most * sizes[i] / weights[i], i))
    left, mass = total, float(sum(weights))
    for i in order:
        level = left / mass
        if most * sizes[i] / weights[i] >= level:
            return [min(most * s, w * level) for s, w in zip(sizes, weights, strict=True)]
        left -= most * sizes[i]
        mass -= weights[i]
    return [most * s for s in sizes]


def shard_draw(shard: int, n_shards: int, quotas: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """(quota, offset) by source of one shard: walks from the root to its leaf, with a generator seeded by the node.

    Every walk that passes a node makes the same draw there, so shards need no common state and reruns agree.
    """
    lo, hi, node = 0, n_shards, 1
    here, offset = quotas.astype(np.int64), np.zeros(len(quotas), np.int64)
    while hi - lo > 1:
        mid = (lo + hi) // 2
        total = int(here.sum())
        rng = np.random.Generator(np.random.Philox(key=[seed, node]))
        left = rng.multivariate_hypergeometric(here, total * (mid - lo) // (hi - lo), method="marginals")
        if shard < mid:
            here, hi, node = left, mid, 2 * node
        else:
            here, offset, lo, node = here - left, offset + left, mid, 2 * node + 1
    return here, offset


def permuted(x: np.ndarray, n: int, seed: int, source: int) -> np.ndarray:
    """Where a seeded permutation of 0..n-1 puts each x: a Feistel network over the next power of four, walked on from
    values of n or more until it comes back below n."""
    if n <= 1:
        return x.astype(np.int64)
    half = next(m for m in range(1, 32) if 4**m >= n)
    keys = [int(hashlib.sha1(f"{seed}|{source}|{i}".encode()).hexdigest()[:7], 16) for i in range(2 * ROUNDS)]
    out, at = x.astype(np.int64), np.arange(len(x))
    while len(at):
        a, b = out[at] >> half, out[at] & ((1 << half) - 1)
        for i in range(ROUNDS):
            t = (b + keys[2 * i]) ** 2 % PRIME
            a, b = b, a ^ (t * (b + keys[2 * i + 1]) % PRIME & ((1 << half) - 1))
        out[at] = a << half | b
        at = at[out[at] >= n]
    return out


def block_shards(spark: SparkSession, n_blocks: Sequence[int], whole: Sequence[int], block_words: int, n_shards: int, seed: int) -> DataFrame:
    """(gid, block, words, shard): the drawn blocks of each source, the words to take from the start of each, and the
    shard that draws it. Shards are drawn by tasks, not by the driver. n_blocks: of the stream; whole: words to take."""
    blocks, goal = np.asarray(n_blocks, np.int64), np.asarray(whole, np.int64)
    quotas = -(-goal // block_words)

    def draw(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard in batch.column(0).to_pylist():
                took, first = shard_draw(shard, n_shards, quotas, seed)
                for g in np.flatnonzero(took).tolist():
                    place = np.arange(first[g], first[g] + took[g])
                    n = int(blocks[g])
                    block = place.copy()  # the stream's last block keeps its place
                    block[place < n - 1] = permuted(place[place < n - 1], n - 1, seed, g)
                    words = np.minimum(block_words, goal[g] - place * block_words)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(place), g, np.int32)), pa.array(block), pa.array(words), pa.array(np.full(len(place), shard, np.int64))], names=["gid", "block", "words", "shard"])

    tasks = max(1, min(n_shards, 1 + int(quotas.sum()) // 50_000))
    return spark.range(0, n_shards, 1, tasks).mapInArrow(draw, "gid int, block long, words long, shard long")


class Mix:
    """The plan of a mix: `docs` in their streams, and the `drawn` blocks."""

    def __init__(
        self, docs: DataFrame, weights: Sequence[float] = (3.0, 1.0, 2.0), share: float = 1.5, most: float = 2.0,
        block_words: int | None = None, blocks_per_shard: int = 4096, seed: int = 7, carry: Sequence[str] = (),
    ):
        """carry: input columns that the struct `row` of `docs` holds. The weights repeat over the sources in code point
        order, null last. block_words: 1024, and longer for mixes of more than 2^38 words."""
        spark = docs.sparkSession
        row = F.struct(*[F.col(f"`{c}`") for c in carry]) if carry else F.lit(None).cast("boolean")
        sized = docs.select("doc_id", "source", row.alias("row"), n_words(F.col("text")).alias("size")).withColumn("h", h60(F.lit(f"mix{seed}"), F.col("doc_id")))
        base = written(sized.drop("row"), "mix-sizes")
        per = base.groupBy("source").agg(F.count("*").alias("n"), F.sum("size").alias("s")).limit(MAX_SOURCES + 1).collect()
        if len(per) > MAX_SOURCES:
            raise ValueError(f"more than {MAX_SOURCES} sources")
        per.sort(key=lambda r: (r["source"] is None, r["source"] or ""))  # Python orders strings by code point
        sizes = [int(r["s"]) for r in per]
        goal = targets(sizes, [float(weights[i % len(weights)]) for i in range(len(per))], share * sum(sizes), most)
        whole = [int(t) for t in goal]
        self.seed, self.passes = seed, max(1, math.ceil(most))
        self.block_words = block_words or max(BLOCK_WORDS, -(-sum(whole) // BLOCKS))
        self.n_blocks = [-(-self.passes * s // self.block_words) for s in sizes]
        self.quotas = [-(-t // self.block_words) for t in whole]
        self.n_shards = max(1, -(-sum(self.quotas) // blocks_per_shard))
        self.drawn = block_shards(spark, self.n_blocks, whole, self.block_words, self.n_shards, seed)
        catalogue = spark.createDataFrame(
            [(i, r["source"], int(r["n"]), s, t) for i, (r, s, t) in enumerate(zip(per, sizes, goal, strict=True))],
            f"gid int, _source {base.schema['source'].dataType.simpleString()}, n long, source_size long, target double",
        )
        named = lambda rows: rows.join(small(catalogue.drop("n"), len(per)), F.col("source").eqNullSafe(F.col("_source"))).drop("_source")
        full, light = named(sized if carry else base.withColumn("row", row)), named(base).select("gid", "h", "size")
        self.docs = running(full, "gid", "h", ["doc_id", "size"], "size", catalogue.select("gid", "n"), len(per), light).drop("h", "n")

    def _on(self, pieces: DataFrame) -> DataFrame:
        return pieces.join(small(self.drawn, sum(self.quotas)), ["gid", "block"], "left")

    def _passes(self, docs: DataFrame) -> DataFrame:
        """A row for each pass, `at` the document's place in the stream."""
        return docs.withColumn("pass", F.explode(F.sequence(F.lit(0), F.lit(self.passes - 1)))).withColumn("at", F.col("before") + F.col("pass") * F.col("source_size"))

    def taken(self) -> DataFrame:
        """A row for each document: doc_id, size, source_size, target, taken (words of it in drawn blocks, over all
        passes). A source's taken words sum to its target's whole part."""
        words, n = F.lit(self.block_words), ["doc_id", "size", "source_size", "target"]
        pieces = self._passes(self.docs.where("size > 0").select("gid", "before", *n))
        pieces = pieces.withColumn("block", F.explode(F.sequence(F.floor(F.col("at") / words), F.floor((F.col("at") + F.col("size") - 1) / words))))
        start = F.col("block") * words
        own = F.least(F.col("at") + F.col("size"), start + F.col("words")) - F.greatest("at", start)
        own = F.when(F.col("shard").isNotNull(), F.greatest(F.lit(0), own)).otherwise(F.lit(0)).cast("long")
        # where documents have words, the place in the source's stream is theirs alone
        found = self._on(pieces).groupBy("gid", "before", *n).agg(F.sum(own).alias("taken"))
        return found.select(*n, "taken").unionByName(self.docs.where("size = 0").select(*n, F.lit(0).cast("long").alias("taken")))

    def whole(self) -> DataFrame:
        """A row for each occurrence of a document in the mix: its row, shard and order there. Documents are whole: one
        is taken in a pass if it starts in what is drawn."""
        words = F.lit(self.block_words)
        rows = self._on(self._passes(self.docs.where("size > 0")).withColumn("block", F.floor(F.col("at") / words)))
        rows = rows.where(F.col("shard").isNotNull() & (F.col("at") - F.col("block") * words < F.col("words")))
        return rows.select("row", "doc_id", "size", "gid", "pass", "shard", h60(F.lit(f"at{self.seed}"), F.col("doc_id"), F.col("pass")).alias("order"))


def mixed(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: the input's columns, a row for each occurrence, in shards of permuted blocks shuffled locally.

    Documents are whole here; Mix.taken() says how many words of each a mix to the exact target reads.
    """
    plan = Mix(docs, carry=docs.columns, **options).whole()
    return plan.repartition("shard").sortWithinPartitions("shard", "order").select("row.*")

