"""Accuracy and cost measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from setsel.functions.fixed import UNIT
from setsel.functions.hashing import cutoff

PAIR_BYTES = 8


def errors(estimates: DataFrame, exact: DataFrame) -> DataFrame:
    """estimates ⋈ exact with rel_error and signed_error; queries without answers are left out."""
    both = estimates.join(exact.select("qid", "exact"), "qid").where("exact > 0")
    signed = (F.col("estimate") - F.col("exact")) / F.col("exact")
    return both.withColumn("signed_error", signed).withColumn("rel_error", F.abs(signed))


def accuracy(rows: DataFrame, *by: str) -> DataFrame:
    """Mean, 5th and 95th percentile of the relative error, and the mean signed error."""
    return rows.groupBy(*by).agg(
        F.count("*").alias("n"), F.avg("rel_error").alias("rel_error"), F.percentile("rel_error", F.lit(0.05)).alias("p05"),
        F.percentile("rel_error", F.lit(0.95)).alias("p95"), F.avg("signed_error").alias("signed_error"),
    )


def cubed(rows: DataFrame, *by: str) -> DataFrame:
    """accuracy() for all combinations of the dimensions."""
    return rows.cube(*by).agg(F.count("*").alias("n"), F.avg("rel_error").alias("rel_error"), F.avg("signed_error").alias("signed_error"))


def timed(df: DataFrame) -> float:
    """Seconds to compute all rows, without a sink."""
    start = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def speed_up(exact_s: float, estimate_s: float) -> float:
    return exact_s / estimate_s if estimate_s else float("inf")


def share_read(costs: DataFrame) -> DataFrame:
    """(qid, share): entries read in order over all entries of the query's lists."""
    return costs.select("qid", (F.col("sorted_acc") / F.col("total")).alias("share"))


def space(sample: DataFrame, strings: DataFrame, text: str) -> DataFrame:
    """One row: sampled sets, bytes of their ids as pairs, bytes with the string instead, and the ratio.

    strings: (sid, text) of the whole collection.
    """
    ids = sample.select("sid").distinct()
    own = strings.join(ids, "sid", "left_semi").agg(F.count("*").alias("sets"), F.sum(F.octet_length(text)).alias("string_bytes"))
    return own.select("sets", (F.col("sets") * PAIR_BYTES).alias("id_bytes"), "string_bytes", (F.col("string_bytes") / (F.col("sets") * PAIR_BYTES)).alias("ratio"))


def effective_size(budget_bytes: int, mean_string_bytes: float) -> tuple[int, int]:
    """Entries that a budget holds as pairs, and as an id's 8 bytes with the string."""
    return budget_bytes // PAIR_BYTES, int(budget_bytes // mean_string_bytes) if mean_string_bytes else 0


def cumulative_size(dictionary: DataFrame, steps: float = 1.0) -> DataFrame:
    """(idf, entries, share): entries in lists whose token weighs at most idf, by steps; one row a step."""
    binned = dictionary.select(F.ceil(F.col("idf9") / F.lit(UNIT * steps)).alias("b"), "df").groupBy("b").agg(F.sum("df").alias("n"))
    upto = Window.orderBy("b").rowsBetween(Window.unboundedPreceding, 0)
    total = binned.agg(F.sum("n").alias("_t"))
    return binned.crossJoin(F.broadcast(total)).select((F.col("b") * steps).alias("idf"), F.sum("n").over(upto).alias("entries"), (F.sum("n").over(upto) / F.col("_t")).alias("share"))


def light_tokens(query_tokens: DataFrame, idf_cut: float) -> DataFrame:
    """One row: the share of query tokens that weigh less than idf_cut."""
    return query_tokens.agg(F.avg((F.col("idf9") < F.lit(int(idf_cut * UNIT))).cast("double")).alias("share"))


def node_profile(cells: DataFrame) -> DataFrame:
    """(qid, nodes): lattice nodes that hold answers."""
    return cells.groupBy("qid").agg(F.count_if(F.col("a") > 0).alias("nodes"))


def distinct_error(estimates: DataFrame, exact: DataFrame) -> DataFrame:
    """(qid, d, d_hat, error)."""
    return estimates.select("qid", "d_hat").join(exact.select("qid", "d"), "qid").withColumn("error", F.abs(F.col("d_hat") - F.col("d")) / F.col("d"))


def approximation(matched: DataFrame, rate: float) -> DataFrame:
    """(qid, d, r, eps): the greatest gap, over all thresholds, between the shares of the union and of its sample that
    reach it; 1 where the sample is empty. matched: estimate.matches() over whole lists."""
    kept = F.col("h") <= F.lit(cutoff(rate))
    steps = matched.groupBy("qid", "score18").agg(F.count("*").alias("n"), F.count_if(kept).alias("k"))
    upto, whole = Window.partitionBy("qid").orderBy(F.col("score18").desc()), Window.partitionBy("qid")
    at = steps.select("qid", F.sum("n").over(upto).alias("n"), F.sum("k").over(upto).alias("k"), F.sum("n").over(whole).alias("d"), F.sum("k").over(whole).alias("r"))
    gap = F.when(F.col("r") == 0, 1.0).otherwise(F.abs(F.col("n") / F.col("d") - F.try_divide("k", "r")))
    return at.groupBy("qid").agg(F.max("d").alias("d"), F.max("r").alias("r"), F.max(gap).alias("eps"))


def intervals(estimates: DataFrame, exact: DataFrame, eps: float, delta: float) -> DataFrame:
    """Adds lo and hi, within which an estimate lies whose sample is an eps-approximation and whose distinct size, from r
    hashes, has its Chebyshev error at confidence 1 - delta. estimates: (qid, r, ...); exact: (qid, exact, d)."""
    room = F.when(F.col("r") > 2, F.least(F.lit(1.0), 1 / F.sqrt(F.greatest(F.col("r") - 2, F.lit(1))) / F.lit(delta**0.5))).otherwise(1.0)
    both = estimates.join(exact, "qid")
    lo, hi = (F.col("exact") - eps * F.col("d")) * (1 - room), (F.col("exact") + eps * F.col("d")) * (1 + room)
    return both.withColumn("lo", F.greatest(F.lit(0.0), lo)).withColumn("hi", hi)
