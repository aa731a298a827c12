"""Distinct size of the union of a query's lists: exact, from the samples' own hashes, and from separate synopses."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from setsel.functions.hashing import DOMAIN

from .estimate import matches, sized

#: Bits of one bitmap of the probabilistic counter, and its correction factor (fixed value).
FM_MAPS, FM_PHI = 64, 0.77351


def exact_union(query_tokens: DataFrame, postings: DataFrame) -> DataFrame:
    """(qid, d): reads all lists of the queries."""
    ids = postings.join(sized(query_tokens.select("qid", "token")), "token").select("qid", "sid").distinct()
    return ids.groupBy("qid").agg(F.count("*").alias("d"))


def kmv(hashes: DataFrame, by: str = "qid") -> DataFrame:
    """(by, r, h_max, d_hat): the distinct size from the r distinct hashes of a threshold sample and the largest."""
    per = hashes.groupBy(by).agg(F.count_distinct("h").alias("r"), F.max("h").alias("h_max"))
    return per.withColumn("d_hat", F.when((F.col("r") <= 1) | (F.col("h_max") == 0), F.col("r").cast("double")).otherwise((F.col("r") - 1) * F.lit(float(DOMAIN)) / F.col("h_max")))


def kmv_fixed(hashes: DataFrame, k: int, by: str = "qid") -> DataFrame:
    """(by, r, h_max, d_hat) from the k smallest distinct hashes; exact where there are fewer than k."""
    w = Window.partitionBy(by).orderBy("h")
    least = hashes.select(by, "h").distinct().withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= k)
    per = least.groupBy(by).agg(F.count("*").alias("r"), F.max("h").alias("h_max"))
    return per.withColumn("d_hat", F.when(F.col("r") < k, F.col("r").cast("double")).otherwise((F.col("r") - 1) * F.lit(float(DOMAIN)) / F.col("h_max")))


def sampled_union(query_tokens: DataFrame, sample: DataFrame) -> DataFrame:
    """kmv() over the sampled union of each query."""
    return kmv(matches(query_tokens, sample).select("qid", "h"))


def from_sample(query_tokens: DataFrame, entries: DataFrame, rate: float, method: str = "gee") -> DataFrame:
    """(qid, d_hat) from an independent sample of entries alone, by how often its ids repeat: scale, gee or chao.

    scale: distinct ids over the rate. gee: singletons by the root of the inverse rate, others once. chao: distinct ids
    plus the squared singletons over twice the doubletons.
    """
    ids = entries.join(sized(query_tokens.select("qid", "token")), "token").groupBy("qid", "sid").count()
    f = ids.groupBy("qid").agg(F.count("*").alias("d"), F.count_if(F.col("count") == 1).alias("f1"), F.count_if(F.col("count") == 2).alias("f2"))
    forms = {
        "scale": F.col("d") / F.lit(rate),
        "gee": F.sqrt(F.lit(1 / rate)) * F.col("f1") + (F.col("d") - F.col("f1")),
        "chao": F.col("d") + F.when(F.col("f2") > 0, F.col("f1") * F.col("f1") / (2 * F.col("f2"))).otherwise(F.col("f1") * (F.col("f1") - 1) / 2.0),
    }
    return f.select("qid", forms[method].cast("double").alias("d_hat"))


def fm_synopses(postings: DataFrame) -> DataFrame:
    """(token, map, bits): probabilistic counters of each list, mergeable by OR: FM_MAPS bitmaps of trailing-zero counts."""
    which = F.pmod("h", F.lit(FM_MAPS)).cast("int")
    rest = F.shiftright("h", 6)
    zeros = F.least(F.when(rest == 0, 54).otherwise(F.expr("bit_count((shiftright(h, 6) & -shiftright(h, 6)) - 1)")), F.lit(54))
    rows = postings.select("token", which.alias("map"), zeros.cast("int").alias("z"))
    return rows.groupBy("token", "map").agg(F.bit_or(F.expr("shiftleft(1L, z)")).alias("bits"))


def fm_union(query_tokens: DataFrame, synopses: DataFrame) -> DataFrame:
    """(qid, d_hat) from the lists' counters."""
    merged = synopses.join(sized(query_tokens.select("qid", "token")), "token").groupBy("qid", "map").agg(F.bit_or("bits").alias("bits"))
    low = F.expr("bit_count(bits & ~(bits + 1))")  # the ones below the lowest bit that is not set
    sums = merged.select("qid", low.cast("long").alias("z")).groupBy("qid").agg(F.sum("z").alias("z"))
    return sums.select("qid", (F.lit(float(FM_MAPS)) / F.lit(FM_PHI) * F.pow(F.lit(2.0), F.col("z") / F.lit(float(FM_MAPS)))).alias("d_hat"))


def hll_union(query_tokens: DataFrame, postings: DataFrame, lg: int = 12) -> DataFrame:
    """(qid, d_hat) from a HyperLogLog sketch of each list."""
    lists = postings.groupBy("token").agg(F.hll_sketch_agg("sid", F.lit(lg)).alias("s"))
    return lists.join(sized(query_tokens.select("qid", "token")), "token").groupBy("qid").agg(F.hll_sketch_estimate(F.hll_union_agg("s")).cast("double").alias("d_hat"))


def theta_union(query_tokens: DataFrame, postings: DataFrame, lg: int = 12) -> DataFrame:
    """(qid, d_hat) from a theta sketch (k minimum values) of each list."""
    lists = postings.groupBy("token").agg(F.theta_sketch_agg("sid", F.lit(lg)).alias("s"))
    return lists.join(sized(query_tokens.select("qid", "token")), "token").groupBy("qid").agg(F.theta_sketch_estimate(F.theta_union_agg("s", F.lit(lg))).cast("double").alias("d_hat"))


def pair_overlap(sample: DataFrame, first: str, second: str, rate: float) -> DataFrame:
    """One row (both, either, jaccard, intersection, difference) of two lists, estimated from samples that agree on ids."""
    per = sample.where(F.col("token").isin(first, second)).groupBy("sid").agg(F.count_distinct("token").alias("n"), F.max(F.col("token") == first).alias("f"), F.first("h").alias("h"))
    got = per.agg(F.count_if(F.col("n") == 2).alias("both"), F.count("*").alias("either"), F.count_if(F.col("f") & (F.col("n") == 1)).alias("only"), F.max("h").alias("h_max"))
    d = F.when(F.col("either") <= 1, F.col("either") / F.lit(rate)).otherwise((F.col("either") - 1) * F.lit(float(DOMAIN)) / F.col("h_max"))
    return got.select("both", "either", (F.col("both") / F.col("either")).alias("jaccard"), (F.col("both") / F.col("either") * d).alias("intersection"), (F.col("only") / F.col("either") * d).alias("difference"))
