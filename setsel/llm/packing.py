"""Packing by optimal length buckets: bounds from dynamic programming over the global histogram of lengths.

Documents longer than `max_len` are cut into pieces of `max_len` and a rest, so no word is lost. The histogram has at
most max_len + 1 rows whatever the input; dynamic programming over it picks `n_buckets` upper bounds with the least
total padding. Inside a bucket with bound b, each batch holds floor(token_budget / b) pieces.

Length is the number of words (runs without ASCII white space). Null texts and texts without words give one piece of
length 0 in the shortest bucket. An empty table gives no rows. Repeated rows are packed each for itself. Other columns
are not read, unless named in `columns`.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import h60, n_words, running, small, written


def bounds(lengths: Sequence[int], counts: Sequence[int], n_buckets: int) -> tuple[list[int], int]:
    """The upper bounds of at most n_buckets buckets with the least padding, and that padding."""
    order = np.argsort(lengths)
    x, c = np.asarray(lengths, np.int64)[order], np.asarray(counts, np.int64)[order]
    m = len(x)
    if not m:
        return [], 0
    mass, words = np.concatenate([[0], np.cumsum(c)]), np.concatenate([[0], np.cumsum(c * x)])
    best = x * mass[1:] - words[1:]  # one bucket that ends at each length
    back = [np.zeros(m, np.int64)]
    for _ in range(1, min(n_buckets, m)):
        new, where = best.copy(), np.full(m, -1, np.int64)
        for j in range(1, m):  # the last bucket is (i, j]
            cost = best[:j] + x[j] * (mass[j + 1] - mass[1 : j + 1]) - (words[j + 1] - words[1 : j + 1])
            i = int(np.argmin(cost))
            if cost[i] < new[j]:
                new[j], where[j] = cost[i], i
        back.append(where)
        best = new
    out, j, k = [], m - 1, len(back) - 1
    while j >= 0:
        out.append(int(x[j]))
        while k > 0 and back[k][j] < 0:
            k -= 1
        if k == 0:
            break
        j, k = int(back[k][j]), k - 1
    return out[::-1], int(best[m - 1])


def pack(docs: DataFrame, max_len: int = 2048, n_buckets: int = 8, token_budget: int = 65_536, columns: Sequence[str] = ()) -> DataFrame:
    """A row for each piece: doc_id, piece, start, length, bucket (its bound), batch, slot, padding, and `columns`."""
    spark = docs.sparkSession
    extra = ["_row"]
    row = F.struct(*[F.col(f"`{c}`") for c in columns]) if columns else F.lit(None).cast("boolean")
    sized = docs.select("doc_id", row.alias("_row"), n_words(F.col("text")).alias("_n"))
    cut = sized.withColumn("start", F.explode(F.sequence(F.lit(0).cast("long"), F.greatest(F.lit(0).cast("long"), F.col("_n") - 1), F.lit(max_len).cast("long"))))
    pieces = cut.select("doc_id", *extra, (F.col("start") / max_len).cast("int").alias("piece"), "start", F.least(F.lit(max_len), F.col("_n") - F.col("start")).cast("long").alias("length"))
    pieces = written(pieces.withColumn("h", h60(F.lit("pack"), F.col("doc_id"), F.col("start"))), "pack-pieces")
    hist = pieces.groupBy("length").count().collect()  # at most max_len + 1 rows
    ends, _ = bounds([r["length"] for r in hist], [r["count"] for r in hist], n_buckets)
    lows = [-1, *ends][: len(ends)]
    sizes = [sum(r["count"] for r in hist if lo < r["length"] <= hi) for lo, hi in zip(lows, ends, strict=True)]
    buckets = spark.createDataFrame([(e, n) for e, n in zip(ends, sizes, strict=True)], "bucket long, n long")
    bound = F.lit(None).cast("long")
    for e in reversed(ends):
        bound = F.when(F.col("length") <= e, F.lit(e).cast("long")).otherwise(bound)
    ranked = running(pieces.withColumn("bucket", bound).withColumn("_one", F.lit(1).cast("long")), "bucket", "h", ["doc_id", "start"], "_one", buckets, len(ends))
    each = F.greatest(F.lit(1).cast("long"), F.floor(F.lit(token_budget) / F.greatest(F.col("bucket"), F.lit(1).cast("long"))))
    return ranked.select(
        "doc_id", *(["_row.*"] if columns else []), "piece", "start", "length", "bucket", F.floor(F.col("before") / each).cast("long").alias("batch"),
        (F.col("before") % each).cast("long").alias("slot"), (F.col("bucket") - F.col("length")).alias("padding"),
    )
