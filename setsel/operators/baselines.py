"""The straightforward samplings that the estimator is compared with.

All draw by hashes of a seed and a key instead of random numbers, so reruns, retries and other engines agree.
"""

from __future__ import annotations

import math
import random

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from setsel.functions.hashing import DOMAIN, cutoff, h60

from . import distinct
from .estimate import mask_words, matches, reaches, sized


def _rate_cut(h: F.Column, rate: float) -> F.Column:
    return h <= F.lit(cutoff(rate))


def _zeros(query_tokens: DataFrame, per: DataFrame, tau: float) -> DataFrame:
    out = query_tokens.select("qid").distinct().join(per, "qid", "left")
    return out.select("qid", F.lit(tau).alias("tau"), F.coalesce("estimate", F.lit(0.0)).alias("estimate"))


# --- one uniform sample of whole sets ----------------------------------------------------------------------------


#: Equal parts of the hash's domain, by whose counts the smallest hashes are told without sorting all of them.
PARTS = 1 << 12


def _part(h: F.Column) -> F.Column:
    return F.floor(h / F.lit(DOMAIN // PARTS)).cast("long")


def uniform(postings: DataFrame, rows: int, seed: str = "u") -> DataFrame:
    """All entries of the `rows` sets with the smallest seeded hashes: a sample that stores whole sets. Only the part of
    the domain in which the last of them lies is sorted; PARTS counts come to the driver."""
    ids = postings.select("sid").distinct().withColumn("r", h60(F.col("sid"), seed))
    upto, last = 0, None
    for part, n in sorted(tuple(x) for x in ids.groupBy(_part(F.col("r"))).count().collect()):
        if upto + n > rows:
            last = part
            break
        upto += n
    if last is None:
        return postings.join(ids.select("sid"), "sid", "left_semi")
    edge = ids.where(_part(F.col("r")) == last).orderBy("r", "sid").limit(rows - upto)
    return postings.join(ids.where(_part(F.col("r")) < last).unionByName(edge).select("sid"), "sid", "left_semi")


def uniform_estimate(query_tokens: DataFrame, sample: DataFrame, tau: float, n: int, rows: int) -> DataFrame:
    """(qid, tau, estimate): the sample's answers times n / rows."""
    per = matches(query_tokens, sample).groupBy("qid").agg(F.count_if(reaches(tau)).alias("a"))
    return _zeros(query_tokens, per.withColumn("estimate", F.col("a") * F.lit(float(n)) / F.lit(float(rows))), tau)


# --- an independent sample of each list --------------------------------------------------------------------------


def per_list(postings: DataFrame, rate: float, seed: str = "l") -> DataFrame:
    """Entries drawn independently in each list, by a hash of seed, id and token."""
    return postings.where(_rate_cut(h60(F.concat_ws("|", F.col("sid"), F.col("token")), seed), rate))


def _full_scores(query_tokens: DataFrame, ids: DataFrame, postings: DataFrame) -> DataFrame:
    """Scores of given (qid, sid) from the whole sets, which such samples have to store or fetch."""
    rows = postings.join(sized(query_tokens.select("qid", "token", "qw9")), "token").join(ids, ["qid", "sid"], "left_semi")
    return rows.groupBy("qid", "sid").agg(F.sum(F.col("qw9") * F.col("w9")).alias("score18"))


def per_list_estimate(query_tokens: DataFrame, sample: DataFrame, postings: DataFrame, tau: float, agg: str = "median") -> DataFrame:
    """(qid, tau, estimate): each list's answers scaled by the list's size over its sample's, then median, max or mean.

    A list that no entry was drawn from estimates 0.
    """
    drawn = sample.join(sized(query_tokens.select("qid", "token")), "token").select("qid", "token", "sid")
    scored = drawn.join(_full_scores(query_tokens, drawn.select("qid", "sid").distinct(), postings), ["qid", "sid"])
    each = scored.groupBy("qid", "token").agg(F.count_if(reaches(tau)).alias("a"), F.count("*").alias("s"))
    sizes = postings.groupBy("token").agg(F.count("*").alias("n"))
    lists = query_tokens.where("known").select("qid", "token").join(sizes, "token").join(each, ["qid", "token"], "left")
    one = F.coalesce(F.col("a") * F.col("n") / F.col("s"), F.lit(0.0))
    how = {"median": F.median, "max": F.max, "mean": F.avg}[agg]
    return _zeros(query_tokens, lists.groupBy("qid").agg(how(one).alias("estimate")), tau)


def per_list_union(query_tokens: DataFrame, sample: DataFrame, postings: DataFrame, tau: float, dedup: bool = True, d: DataFrame | None = None) -> DataFrame:
    """(qid, tau, estimate) from the union of independent samples, with or without repeats, scaled by the distinct size.

    d: (qid, d_hat) from any of the synopses in `distinct`; without it the exact size, at the cost of the exact answer.
    Ids in more lists are drawn more often, which biases the estimate.
    """
    drawn = sample.join(sized(query_tokens.select("qid", "token")), "token").select("qid", "sid")
    full = _full_scores(query_tokens, drawn.distinct(), postings)
    ids = (drawn.distinct() if dedup else drawn).join(full, ["qid", "sid"])
    per = ids.groupBy("qid").agg(F.count_if(reaches(tau)).alias("a"), F.count("*").alias("s"))
    size = distinct.exact_union(query_tokens, postings).select("qid", F.col("d").cast("double").alias("d_hat")) if d is None else d
    return _zeros(query_tokens, per.join(size, "qid").withColumn("estimate", F.col("a") * F.col("d_hat") / F.col("s")), tau)


# --- a reservoir over the query's lists --------------------------------------------------------------------------


def multiset_sample(query_tokens: DataFrame, postings: DataFrame, frac: float, seed: str = "r") -> DataFrame:
    """(qid, sid): a sample of ceil(frac * entries) of the query's concatenated lists, repeats included; declarative:
    the entries with the smallest seeded hashes."""
    rows = postings.join(sized(query_tokens.select("qid", "token")), "token").select("qid", "token", "sid", h60(F.concat_ws("|", F.col("sid"), F.col("token")), seed).alias("r"))
    # by parts of the hash's domain: those before the k-th entry's are taken whole, and only its own is sorted
    rows = rows.withColumn("part", _part(F.col("r")))
    upto = Window.partitionBy("qid").orderBy("part")
    parts = rows.groupBy("qid", "part").agg(F.count("*").alias("n")).withColumn("total", F.sum("n").over(Window.partitionBy("qid")))
    parts = parts.select("qid", "part", F.ceil(F.col("total") * F.lit(frac)).alias("k"), "n", (F.sum("n").over(upto) - F.col("n")).alias("before")).where("before < k")
    near = rows.join(parts, ["qid", "part"])
    whole, edge = F.col("before") + F.col("n") <= F.col("k"), F.row_number().over(Window.partitionBy("qid", "part").orderBy("r", "sid", "token"))
    cut = near.where(~whole).withColumn("p", edge).where(F.col("p") <= F.col("k") - F.col("before"))
    return near.where(whole).select("qid", "sid").unionByName(cut.select("qid", "sid"))


def reservoir(query_tokens: DataFrame, postings: DataFrame, frac: float, seed: int = 0) -> DataFrame:
    """(qid, sid, replacements): the sequential form: one pass over a query's lists in list order that keeps a reservoir
    and jumps ahead by random skips. One task a query, as the method is sequential."""

    def run(group: pd.DataFrame) -> pd.DataFrame:
        stream = group.sort_values(["rk", "sid"])["sid"].to_numpy()
        k = math.ceil(frac * len(stream))
        rng = random.Random(f"{seed}|{group['qid'].iloc[0]}")
        kept, swaps = list(stream[:k]), 0
        weight, at = math.exp(math.log(rng.random()) / k), k - 1
        while True:
            at += math.floor(math.log(rng.random()) / math.log(1 - weight)) + 1
            if at >= len(stream):
                break
            kept[rng.randrange(k)] = stream[at]
            swaps += 1
            weight *= math.exp(math.log(rng.random()) / k)
        return pd.DataFrame({"qid": group["qid"].iloc[0], "sid": kept, "replacements": swaps})

    rows = postings.join(sized(query_tokens.select("qid", "token", "rk")), "token").select("qid", "rk", "sid")
    return rows.groupBy("qid").applyInPandas(run, "qid long, sid long, replacements long")


def multiset_estimate(query_tokens: DataFrame, drawn: DataFrame, postings: DataFrame, tau: float, d: DataFrame | None = None) -> DataFrame:
    """(qid, tau, estimate, fetched): the sampled entries' share of answers times the distinct size. fetched: distinct
    sets read to score them, the method's random accesses."""
    full = _full_scores(query_tokens, drawn.select("qid", "sid").distinct(), postings)
    per = drawn.select("qid", "sid").join(full, ["qid", "sid"]).groupBy("qid").agg(F.count_if(reaches(tau)).alias("a"), F.count("*").alias("s"), F.count_distinct("sid").alias("fetched"))
    size = distinct.exact_union(query_tokens, postings).select("qid", F.col("d").cast("double").alias("d_hat")) if d is None else d
    out = per.join(size, "qid").select("qid", F.lit(tau).alias("tau"), (F.col("a") * F.col("d_hat") / F.col("s")).alias("estimate"), "fetched")
    return query_tokens.select("qid").distinct().join(out, "qid", "left").select("qid", F.lit(tau).alias("tau"), F.coalesce("estimate", F.lit(0.0)).alias("estimate"), F.coalesce("fetched", F.lit(0)).alias("fetched"))


# --- post-stratification of any of them ---------------------------------------------------------------------------


def post_stratified(query_tokens: DataFrame, drawn: DataFrame, postings: DataFrame, tau: float, scope: str = "union") -> DataFrame:
    """(qid, tau, estimate) from any sample (qid, sid) of the queries' unions: each lattice node's share of answers times
    its own exact distinct size, as the exact size is what these samplings scale by. Repeated ids count repeatedly."""
    words = mask_words(query_tokens)
    mask = F.array(*[F.col(f"m{i}") for i in range(words)]).alias("mask")
    full = matches(query_tokens, postings, words).select("qid", "sid", mask, reaches(tau).alias("answer"))
    sizes = full.groupBy("qid", "mask").agg(F.count("*").alias("d"))
    cells = drawn.select("qid", "sid").join(full, ["qid", "sid"]).groupBy("qid", "mask").agg(F.count_if("answer").alias("a"), F.count("*").alias("s"))
    both = sizes.join(cells, ["qid", "mask"], "left").select("qid", "mask", "d", F.coalesce("a", F.lit(0)).alias("a"), F.coalesce("s", F.lit(0)).alias("s"))
    nodes = both.where("a > 0").select("qid", F.col("mask").alias("node"), F.col("a").alias("own"))
    meets = F.exists(F.zip_with("node", "mask", lambda x, y: x.bitwiseAND(y)), lambda z: z != 0) if scope == "union" else F.col("node") == F.col("mask")
    per = nodes.join(both, "qid").where(meets).groupBy("qid", "node").agg(F.first("own").alias("a"), F.sum("d").alias("d"), F.sum("s").alias("s"))
    return _zeros(query_tokens, per.groupBy("qid").agg(F.sum(F.col("a") * F.col("d") / F.col("s")).alias("estimate")), tau)


# --- a control ---------------------------------------------------------------------------------------------------


def ideal_union(query_tokens: DataFrame, postings: DataFrame, tau: float, rate: float, seed: str = "i") -> DataFrame:
    """(qid, tau, estimate) from a uniform sample of the distinct union: what the cheap methods aim at."""
    found = matches(query_tokens, postings).where(h60(F.col("sid"), seed) <= F.lit(int(rate * DOMAIN)))
    all_ = distinct.exact_union(query_tokens, postings)
    per = found.groupBy("qid").agg(F.count_if(reaches(tau)).alias("a"), F.count("*").alias("r")).join(all_, "qid")
    return _zeros(query_tokens, per.withColumn("estimate", F.col("a") * F.col("d") / F.col("r")), tau)
