"""SQL surface: token functions and a table function that estimates the number of similar sets."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from setsel.functions.fixed import UNIT, tau_units
from setsel.functions.hashing import DOMAIN

#: A sample that the table function holds in memory has at most so many entries.
MAX_ENTRIES = 2_000_000


def register_tokens(spark: SparkSession) -> None:
    """set_qgrams(text, q), set_words(text), set_hash(id): SQL functions that Catalyst inlines."""
    spark.sql("create or replace temporary function set_qgrams(s string, q int) returns array<string> return transform(sequence(1, greatest(length(s) - q + 1, 1)), i -> substring(s, i, q))")
    spark.sql(r"create or replace temporary function set_words(s string) returns array<string> return filter(split(lower(s), '[^\\p{L}\\p{N}]+'), w -> w <> '')")
    spark.sql("create or replace temporary function set_hash(id bigint) returns bigint return cast(conv(substring(sha1(cast(id as string)), 1, 15), 16, 10) as bigint)")


def register_similar_count(spark: SparkSession, name: str, sample: DataFrame, dictionary: DataFrame, rate: float) -> None:
    """similar_count(tokens array<string>, tau double) -> (a, r, d_hat, estimate) over a sample that fits in memory.

    The sample is checked against MAX_ENTRIES before it is collected and sent to the executors.
    """
    if sample.limit(MAX_ENTRIES + 1).count() > MAX_ENTRIES:
        raise ValueError("the sample is too large for the table function; use operators.estimate.coordinated")
    lists: dict[str, list[tuple[int, int, int]]] = {}
    for r in sample.select("token", "sid", "w9", "h").collect():
        lists.setdefault(r["token"], []).append((r["sid"], r["w9"], r["h"]))
    idf = {r["token"]: r["idf9"] for r in dictionary.join(sample.select("token").distinct(), "token", "left_semi").select("token", "idf9").collect()}
    unknown = dictionary.agg({"n": "max"}).first()[0] or 1
    top = round(math.log2(1 + unknown) * UNIT)
    held = spark.sparkContext.broadcast((lists, idf, top))

    @udtf(returnType="a bigint, r bigint, d_hat double, estimate double")
    class SimilarCount:
        def eval(self, tokens: list[str], tau: float) -> Iterator[tuple]:
            lists_, idf_, top_ = held.value
            tf: dict[str, int] = {}
            for t in tokens or []:
                tf[t] = tf.get(t, 0) + 1
            length = math.sqrt(sum((n * idf_.get(t, top_) / UNIT) ** 2 for t, n in tf.items()))
            score: dict[int, int] = {}
            h_max = 0
            for t, n in tf.items():
                qw = math.floor(n * idf_.get(t, top_) / length + 0.5)
                for sid, w, h in lists_.get(t, ()):
                    score[sid] = score.get(sid, 0) + qw * w
                    h_max = max(h_max, h)
            a, r = sum(s >= tau_units(tau) for s in score.values()), len(score)
            d = 0.0 if not r else r / rate if r == 1 or not h_max else (r - 1) * DOMAIN / h_max
            yield a, r, d, a * d / r if r else 0.0

    spark.udtf.register(name, SimilarCount)


def python_hash(key: object, salt: int = 0) -> int:
    """functions.hashing.h60 for one value, in Python."""
    return int(hashlib.sha1((f"{salt}|" if salt else "").encode() + str(key).encode()).hexdigest()[:15], 16)
