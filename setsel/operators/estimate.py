"""Estimates of the number of sets that reach a threshold, for batches of queries.

matches() joins the query tokens with (sampled) postings and sums scores by (query, set); the estimators only count and
scale. The query side is broadcast while it has at most MAX_QUERY_TOKENS rows, so the postings aren't shuffled; beyond
that both sides meet by token.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from setsel.functions.fixed import SCORE_UNIT, tau_units
from setsel.functions.hashing import DOMAIN, cutoff

from . import pruning, weights

MAX_QUERY_TOKENS = 1_000_000
#: Query ranks in one word of a membership mask.
WORD = 62


def sized(df: DataFrame, limit: int = MAX_QUERY_TOKENS) -> DataFrame:
    """Marks `df` for a broadcast after counting that it is within the limit."""
    return F.broadcast(df) if df.limit(limit + 1).count() <= limit else df


def mask_words(query_tokens: DataFrame) -> int:
    """Words that the longest query's mask takes."""
    return max(1, -(-(query_tokens.agg(F.max("rk")).first()[0] or 1) // WORD))


def matches(query_tokens: DataFrame, postings: DataFrame, words: int = 0, extra: list[Column] | None = None) -> DataFrame:
    """(qid, sid, score18, best_rk, top_tf, len, size, h, and with words > 0 the mask m0..): one row for each set that
    shares a token with a query. Works alike on whole lists and on samples.

    With gated query tokens also `opened`: whether one of the entries lets the set be an answer by the gates of its rank.
    An answer's best-ranked entry always does.
    """
    gated = pruning.is_gated(query_tokens)
    q = query_tokens.select("qid", "token", "qw9", "rk", *(["opens", "gate"] if gated else []))
    joined = postings.join(sized(q), "token")
    opened = [F.max(pruning.entry_opens()).alias("opened")] if gated else []
    masks = [F.bit_or(F.when(F.floor((F.col("rk") - 1) / WORD) == i, F.expr(f"shiftleft(1L, (rk - 1) % {WORD})")).otherwise(F.lit(0).cast("long"))).alias(f"m{i}") for i in range(words)]
    return joined.groupBy("qid", "sid").agg(
        F.sum(F.col("qw9") * F.col("w9")).alias("score18"), F.min("rk").alias("best_rk"), F.max("tf").alias("top_tf"),
        F.first("len").alias("len"), F.first("size").alias("size"), F.first("h").alias("h"), *opened, *masks, *(extra or []),
    )


def reaches(tau: float, scheme: str = "tfidf") -> Column:
    """Whether a match is an answer. jaccard: common tokens over the union's, both without repeats."""
    if scheme == "jaccard":
        both = F.col("score18") / F.lit(float(SCORE_UNIT))
        return both * (1 + tau) >= tau * (F.col("qsize") + F.col("size")) - 1e-9
    return F.col("score18") >= F.lit(tau_units(tau))


def _flags(a: str = "r") -> Column:
    return F.when(F.col(a) == 0, F.array(F.lit("empty_sample"))).when((F.col(a) == 1) | (F.col("h_max") == 0), F.array(F.lit("kmv_fallback"))).otherwise(F.array().cast("array<string>"))


def scaled(per: DataFrame, rate: float, scale: str = "observed_max", exact: DataFrame | None = None) -> DataFrame:
    """Adds d_hat, estimate and flags to rows with a (answers), r (sampled ids) and h_max.

    observed_max: the union's distinct size from the largest sampled hash, (r - 1) / h_max of the domain. cutoff: the
    same with the sample's cut-off. exact: a given distinct size (qid, d). ratio: answers over the rate.
    """
    r, a = F.col("r").cast("double"), F.col("a").cast("double")
    fallback = r / F.lit(rate)
    if scale == "observed_max":
        d = F.when((F.col("r") <= 1) | (F.col("h_max") == 0), fallback).otherwise((r - 1) * F.lit(float(DOMAIN)) / F.col("h_max"))
    elif scale == "cutoff":
        d = F.when(F.col("r") <= 1, fallback).otherwise((r - 1) * F.lit(float(DOMAIN)) / F.lit(float(cutoff(rate))))
    elif scale == "ratio":
        d = fallback
    elif scale == "exact":
        per = per.join(exact.select("qid", F.col("d").alias("_d")), "qid", "left")
        d = F.coalesce(F.col("_d").cast("double"), F.lit(0.0))
    else:
        raise ValueError(scale)
    out = per.withColumn("d_hat", F.when(F.col("r") == 0, 0.0).otherwise(d)).withColumn("estimate", F.when(F.col("r") == 0, 0.0).otherwise(a * F.col("d_hat") / r))
    return out.withColumn("flags", _flags()).drop("_d")


def _all_queries(query_tokens: DataFrame, per: DataFrame) -> DataFrame:
    """Every query has a row, also one that the sample shares nothing with."""
    ids = query_tokens.select("qid").distinct()
    return ids.join(per, "qid", "left").withColumns({"a": F.coalesce("a", F.lit(0)), "r": F.coalesce("r", F.lit(0)), "h_max": F.coalesce("h_max", F.lit(0))})


def _sizes(query_tokens: DataFrame, scheme: str) -> DataFrame | None:
    return query_tokens.select("qid", "qsize").distinct() if scheme == "jaccard" else None


def coordinated(
    query_tokens: DataFrame, sample: DataFrame, tau: float, rate: float, scale: str = "observed_max", prune: str | None = None,
    stats: DataFrame | None = None, exact: DataFrame | None = None, scheme: str = "tfidf", where: DataFrame | None = None,
) -> DataFrame:
    """(qid, tau, x, a, r, h_max, d_hat, estimate, flags) from samples that agree on ids.

    prune: candidates gates answers by length and suffix weight and never loses one; suffix also takes the sets that an
    entry opens as the population, a smaller one that still holds every answer, in the same single pass; lists skips
    whole lists and may undercount. stats: list_stats() of the whole lists, for these three, unless the query tokens
    come gated (pruning.gated(), worth storing for a batch that is asked again). where: ids (sid) to which the answers
    are restricted; the sample stays uniform on them.
    """
    if where is not None:
        sample = sample.join(where.select("sid"), "sid", "left_semi")
    if prune == "lists":
        query_tokens_read = pruning.kept_lists(query_tokens, stats, tau)
    elif prune in ("suffix", "candidates"):
        query_tokens_read = pruning.gated(query_tokens, stats, tau)
    else:
        query_tokens_read = query_tokens
    found = matches(query_tokens_read, sample)
    if prune == "suffix":
        found = found.where("opened")
    if scheme == "jaccard":
        found = found.join(_sizes(query_tokens, scheme), "qid")
    answer = reaches(tau, scheme)
    if prune == "candidates":
        answer = answer & F.col("opened")
    per = found.groupBy("qid").agg(F.count_if(answer).alias("a"), F.count("*").alias("r"), F.max("h").alias("h_max"))
    out = scaled(_all_queries(query_tokens, per), rate, scale, exact)
    return out.select("qid", F.lit(tau).alias("tau"), F.lit(rate).alias("x"), "a", "r", "h_max", "d_hat", "estimate", "flags")


def lattice(query_tokens: DataFrame, sample: DataFrame, tau: float, prune: str | None = None, stats: DataFrame | None = None) -> DataFrame:
    """(qid, mask, a, r, h_max): sampled ids by the set of the query's lists that hold them; few rows a query. prune:
    candidates or suffix as in coordinated(); with suffix only the sets that an entry opens are counted."""
    words = mask_words(query_tokens)
    found = matches(pruning.gated(query_tokens, stats, tau) if prune else query_tokens, sample, words)
    if prune:
        found = found.where("opened" if prune == "suffix" else F.lit(True))
    return found.groupBy("qid", F.array(*[F.col(f"m{i}") for i in range(words)]).alias("mask")).agg(F.count_if(reaches(tau)).alias("a"), F.count("*").alias("r"), F.max("h").alias("h_max"))


def lattice_scales(cells: DataFrame, rate: float, scope: str = "union", scale: str = "observed_max") -> DataFrame:
    """(qid, node, a, r, h_max, d_hat, estimate): one row for each node with answers.

    union: a node's population is the union of its lists, i.e. all masks that share a list with it; exact: only the ids
    of that very mask. Nodes meet masks by query, never ids.
    """
    nodes = cells.where("a > 0").select("qid", F.col("mask").alias("node"), F.col("a").alias("_a"))
    if scope == "union":
        meets = F.exists(F.zip_with("node", "mask", lambda x, y: x.bitwiseAND(y)), lambda z: z != 0)
    else:
        meets = F.col("node") == F.col("mask")
    pop = nodes.join(cells, "qid").where(meets).groupBy("qid", "node").agg(F.first("_a").alias("a"), F.sum("r").alias("r"), F.max("h_max").alias("h_max"))
    return scaled(pop, rate, scale)


def post_stratified(
    query_tokens: DataFrame, sample: DataFrame, tau: float, rate: float, scope: str = "union", prune: str | None = None, stats: DataFrame | None = None, scale: str = "observed_max",
) -> DataFrame:
    """(qid, tau, x, a, nodes, estimate): the sum of the nodes' own estimates. prune: as in lattice()."""
    cells = lattice(query_tokens, sample, tau, prune, stats)
    per = lattice_scales(cells, rate, scope, scale).groupBy("qid").agg(F.sum("a").alias("a"), F.count("*").alias("nodes"), F.sum("estimate").alias("estimate"))
    ids = query_tokens.select("qid").distinct()
    zero = lambda c, v: F.coalesce(c, F.lit(v)).alias(c)
    return ids.join(per, "qid", "left").select("qid", F.lit(tau).alias("tau"), F.lit(rate).alias("x"), zero("a", 0), zero("nodes", 0), zero("estimate", 0.0))


def selectivity(
    query_tokens: DataFrame, sample: DataFrame, tau: float, rate: float, stats: DataFrame | None = None, poststratify: bool = True, prune: str | None = "candidates", scale: str = "observed_max",
) -> DataFrame:
    """(qid, tau, x, a, estimate): the method with its defaults, post-stratified and gated; each can be turned off."""
    if prune == "lists" or not poststratify:
        out = coordinated(query_tokens, sample, tau, rate, scale, prune, stats)
    else:
        out = post_stratified(query_tokens, sample, tau, rate, "union", prune, stats, scale)
    return out.select("qid", "tau", "x", "a", "estimate")


def two_rate(query_tokens: DataFrame, sample: DataFrame, tau: float, y: float, z: float, partition: str = "score") -> DataFrame:
    """(qid, tau, a_heavy, a_rest, estimate) from a two-rate sample (with `heavy`).

    score: answers that reach tau by heavy lists alone are counted at rate z over the heavy lists' union, the others at
    rate y over the whole union. membership: answers not seen in a light list are counted at rate z, those seen in one
    at rate y; ids between the rates hide their light lists, which biases this form.
    """
    heavy = F.sum(F.when(F.col("heavy"), F.col("qw9") * F.col("w9")).otherwise(F.lit(0).cast("long"))).alias("heavy18")
    found = matches(query_tokens, sample, extra=[heavy, F.max("heavy").alias("in_heavy"), F.max(~F.col("heavy")).alias("in_light")])
    at = F.lit(tau_units(tau))
    by_heavy, low = F.col("heavy18") >= at, F.col("h") <= F.lit(cutoff(y))
    total = F.col("score18") >= at
    one, rest = (by_heavy, total & ~by_heavy) if partition == "score" else (total & ~F.col("in_light"), total & F.col("in_light"))
    per = found.groupBy("qid").agg(
        F.count_if(one & F.col("in_heavy")).alias("a1"), F.count_if(F.col("in_heavy")).alias("r1"), F.coalesce(F.max(F.when(F.col("in_heavy"), F.col("h"))), F.lit(0)).alias("h1"),
        F.count_if(rest & low).alias("a2"), F.count_if(low).alias("r2"), F.coalesce(F.max(F.when(low, F.col("h"))), F.lit(0)).alias("h2"),
    )

    def part(i: int, rate: float) -> Column:
        a, r, h = (F.col(f"{k}{i}").cast("double") for k in "arh")
        d = F.when((r <= 1) | (h == 0), r / F.lit(rate)).otherwise((r - 1) * F.lit(float(DOMAIN)) / h)
        return F.when(r == 0, 0.0).otherwise(a * d / r)

    out = query_tokens.select("qid").distinct().join(per.withColumn("_e", part(1, z) + part(2, y)), "qid", "left")
    return out.select("qid", F.lit(tau).alias("tau"), F.coalesce("a1", F.lit(0)).alias("a_heavy"), F.coalesce("a2", F.lit(0)).alias("a_rest"), F.coalesce("_e", F.lit(0.0)).alias("estimate"))


def from_capped(query_tokens: DataFrame, sample: DataFrame, tau: float) -> DataFrame:
    """(qid, tau, a, r, h_max, estimate) from capped lists: each query at the least cut-off of its lists."""
    joined = sample.join(sized(query_tokens.select("qid", "token", "qw9")), "token")
    least = joined.groupBy("qid").agg(F.min("x_t").alias("x_q"))
    rows = joined.join(least, "qid").where("h <= x_q").groupBy("qid", "sid").agg(F.sum(F.col("qw9") * F.col("w9")).alias("score18"), F.first("h").alias("h"), F.first("x_q").alias("x_q"))
    per = rows.groupBy("qid").agg(F.count_if(reaches(tau)).alias("a"), F.count("*").alias("r"), F.max("h").alias("h_max"), F.first("x_q").alias("x_q"))
    whole = F.col("x_q") >= F.lit(DOMAIN)
    d = F.when(whole, F.col("r").cast("double")).when((F.col("r") <= 1) | (F.col("h_max") == 0), F.col("r") * F.lit(float(DOMAIN)) / F.col("x_q")).otherwise((F.col("r") - 1) * F.lit(float(DOMAIN)) / F.col("h_max"))
    return per.select("qid", F.lit(tau).alias("tau"), "a", "r", "h_max", (F.col("a") * d / F.col("r")).alias("estimate"))


def similar(query_tokens: DataFrame, postings: DataFrame, k: int) -> DataFrame:
    """(qid, place, sid, score18): the k most similar sets of each query, of a sample or of the whole lists."""
    from pyspark.sql import Window

    rank = F.row_number().over(Window.partitionBy("qid").orderBy(F.col("score18").desc(), "sid"))
    return matches(query_tokens, postings).withColumn("place", rank).where(F.col("place") <= k).select("qid", "place", "sid", "score18")


__all__ = ["coordinated", "from_capped", "lattice", "lattice_scales", "matches", "post_stratified", "reaches", "scaled", "selectivity", "similar", "sized", "two_rate", "weights"]
