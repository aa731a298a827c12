"""Exact counts: by a merge of whole lists, by the threshold algorithm, by the algorithm without random access, and by
comparing all pairs (tests only)."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setsel.functions.fixed import tau_units
from setsel.sources.scratch import settled

from .estimate import MAX_QUERY_TOKENS, _all_queries, matches, reaches, sized
from .pruning import entry_opens, gated, length_gates


def merge(query_tokens: DataFrame, postings: DataFrame, tau: float, scheme: str = "tfidf") -> DataFrame:
    """(qid, tau, exact, d): reads every entry of the queries' lists; the ground truth."""
    found = matches(query_tokens, postings)
    if scheme == "jaccard":
        found = found.join(query_tokens.select("qid", "qsize").distinct(), "qid")
    per = found.groupBy("qid").agg(F.count_if(reaches(tau, scheme)).alias("a"), F.count("*").alias("r"), F.max("h").alias("h_max"))
    return _all_queries(query_tokens, per).select("qid", F.lit(tau).alias("tau"), F.col("a").alias("exact"), F.col("r").alias("d"))


def merge_gated(query_tokens: DataFrame, postings: DataFrame, tau: float, stats: DataFrame | None = None) -> DataFrame:
    """(qid, tau, exact, opened): merge() that reads the long lists of light tokens only for sets that an entry of another
    list opens. The opened ids are stored; while few they're broadcast, so the long lists aren't shuffled."""
    q = gated(query_tokens, stats, tau)
    heads = postings.select("token", "sid", "len", "set_max_tf").join(sized(q.where("opens").select("qid", "token", "opens", "gate")), "token")
    opened = settled(heads.where(entry_opens()).select("qid", "sid").distinct(), "opened")
    rows = postings.select("token", "sid", "w9").join(sized(q.select("qid", "token", "qw9")), "token").join(sized(opened), ["qid", "sid"], "left_semi")
    per = rows.groupBy("qid", "sid").agg(F.sum(F.col("qw9") * F.col("w9")).alias("score18")).groupBy("qid").agg(F.count_if(reaches(tau)).alias("exact"), F.count("*").alias("opened"))
    ids = query_tokens.select("qid").distinct()
    return ids.join(per, "qid", "left").select("qid", F.lit(tau).alias("tau"), F.coalesce("exact", F.lit(0)).alias("exact"), F.coalesce("opened", F.lit(0)).alias("opened"))


def merge_many(query_tokens: DataFrame, postings: DataFrame, taus: list[float]) -> DataFrame:
    """(qid, tau, exact) for several thresholds from one read of the lists."""
    found = matches(query_tokens, postings)
    per = found.groupBy("qid").agg(*[F.count_if(reaches(t)).alias(f"t{i}") for i, t in enumerate(taus)])
    rows = F.explode(F.array(*[F.struct(F.lit(float(t)).alias("tau"), F.col(f"t{i}").alias("exact")) for i, t in enumerate(taus)]))
    return per.select("qid", rows.alias("x")).select("qid", "x.tau", "x.exact")


def _read(query_tokens: DataFrame, ranked: DataFrame) -> DataFrame:
    """The queries' entries with `pos` and the product of both weights."""
    return ranked.join(sized(query_tokens.select("qid", "token", "qw9", "rk")), "token").withColumn("part", F.col("qw9") * F.col("w9"))


def frontier(rows: DataFrame) -> DataFrame:
    """(qid, pos, front, n): the greatest score of a set first seen below each depth, and the lists that reach it.

    It's the sum of the lists' parts at the depth; a list that has ended adds nothing.
    """
    return rows.groupBy("qid", "pos").agg(F.sum("part").alias("front"), F.count("*").alias("n"))


def ta(query_tokens: DataFrame, ranked: DataFrame, tau: float) -> DataFrame:
    """(qid, tau, exact, depth, sorted_acc, random_acc, total): the threshold algorithm in closed form.

    It reads all lists in step, completes each new id by random access, and stops at the first depth where the front is
    below tau. The depth follows from the fronts, one aggregation of the lists; the ids seen down to it are the
    candidates, completed by another. Each new id is looked up in every other list of its query.
    """
    rows = _read(query_tokens, ranked)
    at = F.lit(tau_units(tau))
    depth = frontier(rows).groupBy("qid").agg(
        F.least(F.coalesce(F.min(F.when(F.col("front") < at, F.col("pos"))), F.max("pos")), F.max("pos")).alias("depth"),
        F.sum("n").alias("total"), F.max(F.when(F.col("pos") == 1, F.col("n"))).alias("lists"),
    )
    known = rows.join(sized(settled(depth, "ta-depths")), "qid")
    per = known.groupBy("qid", "sid").agg(F.sum("part").alias("score18"), F.min("pos").alias("seen"), F.count_if(F.col("pos") <= F.col("depth")).alias("by_order"), *[F.first(c).alias(c) for c in ("depth", "total", "lists")])
    out = per.where("seen <= depth").groupBy("qid").agg(F.count_if(F.col("score18") >= at).alias("exact"), F.sum("by_order").alias("sorted_acc"), F.count("*").alias("ids"), *[F.first(c).alias(c) for c in ("depth", "total", "lists")])
    return out.select("qid", F.lit(tau).alias("tau"), "exact", "depth", "sorted_acc", (F.col("ids") * (F.col("lists") - 1)).alias("random_acc"), "total")


def _nra_state(rows: DataFrame, depths: DataFrame, tau: float, gates: DataFrame | None, few: bool) -> DataFrame:
    """(qid, front, open, candidates, sorted_acc, sure): where each query stands when its lists are read to its depth.

    depths, gates and totals have a row for each of at most NRA_QUERIES queries; few: the lists are so few, too.
    """
    at = F.lit(tau_units(tau))
    cut = rows.join(F.broadcast(depths), "qid").where("pos <= depth")
    # a list that goes on below the depth may still add its part at the depth; one that has ended adds nothing
    fronts = cut.where("pos = depth and size_ > depth").select("qid", "token", F.col("part").alias("f"))
    total = fronts.groupBy("qid").agg(F.sum("f").alias("front"))
    seen = cut.join(F.broadcast(fronts) if few else fronts, ["qid", "token"], "left").groupBy("qid", "sid").agg(F.sum("part").alias("low"), F.sum(F.coalesce("f", F.lit(0))).alias("own"), F.max("tf").alias("top_tf"), F.first("len").alias("len"), F.count("*").alias("n"))
    both = seen.join(F.broadcast(total), "qid", "left").withColumn("front", F.coalesce("front", F.lit(0)))
    both = both.withColumn("high", F.col("low") + F.col("front") - F.col("own"))
    open_ = (F.col("low") < at) & (F.col("high") >= at)
    if gates is not None:  # sets too long to be answers aren't kept as candidates
        both = both.join(F.broadcast(gates), "qid")
        open_ = open_ & (F.col("len") <= F.col("gate") * F.greatest("top_tf", "most_tf"))
    return both.groupBy("qid").agg(
        F.first("front").alias("front"), F.count_if(open_).alias("open"), F.count_if(open_ | (F.col("low") >= at)).alias("candidates"),
        F.sum("n").alias("sorted_acc"), F.count_if(F.col("low") >= at).alias("sure"),
    )


#: Queries of one batch of nra(): their lists' fronts and gates are broadcast.
NRA_QUERIES = 10_000


def nra(query_tokens: DataFrame, ranked: DataFrame, tau: float, prune: str | None = "candidates") -> DataFrame:
    """(qid, tau, exact, depth, sorted_acc, max_candidates, total): early termination without random access.

    A depth is enough once no set seen is undecided and no unseen one can reach tau. That's monotone in the depth, so
    the depth is doubled until it's enough and then bisected, for all queries at once; a probe is one aggregation over
    the entries above the queries' depths. What comes to the driver is a row for each query. max_candidates: of the
    depths that are probed.
    """
    spark = query_tokens.sparkSession
    if query_tokens.select("qid").distinct().limit(NRA_QUERIES + 1).count() > NRA_QUERIES:
        raise ValueError(f"more than {NRA_QUERIES} queries in a batch")
    few = query_tokens.limit(MAX_QUERY_TOKENS + 1).count() <= MAX_QUERY_TOKENS
    sizes = ranked.groupBy("token").agg(F.count("*").alias("size_"))
    rows = _read(query_tokens, ranked).join(sized(sizes), "token")
    rows = settled(rows.select("qid", "token", "rk", "sid", "pos", "tf", "len", "part", "size_"), "nra-lists")
    gates = None
    if prune == "candidates":
        g = length_gates(query_tokens, tau).where("rk = 1").select("qid", "gate")
        gates = settled(g.join(rows.groupBy("qid").agg(F.max("tf").alias("most_tf")), "qid"), "nra-gates")
    at = tau_units(tau)
    # no depth is enough before the lists that go on have a front below tau
    fronts = rows.groupBy("qid", "pos").agg(F.coalesce(F.sum(F.when(F.col("pos") < F.col("size_"), F.col("part"))), F.lit(0)).alias("front"), F.count("*").alias("n"))
    known = fronts.groupBy("qid").agg(F.max("pos").alias("last"), F.sum("n").alias("total"), F.min(F.when(F.col("front") < F.lit(at), F.col("pos"))).alias("first")).collect()
    ends = {r["qid"]: (int(r["last"]), int(r["total"])) for r in known}
    depth = {r["qid"]: int(r["first"]) for r in known}
    low, high, state = {q: d - 1 for q, d in depth.items()}, {}, {}
    peak = dict.fromkeys(ends, 0)
    while depth:
        table = spark.createDataFrame(list(depth.items()), "qid long, depth long")
        for r in _nra_state(rows, table, tau, gates, few).collect():
            q, d = r["qid"], depth[r["qid"]]
            peak[q] = max(peak[q], r["candidates"])
            if (r["front"] < at and not r["open"]) or d >= ends[q][0]:
                high[q], state[q] = d, r
            else:
                low[q] = d
        depth = {}
        for q, (last, _) in ends.items():
            if q not in high:
                depth[q] = min(last, 2 * low[q] + 1)
            elif high[q] - low[q] > 1:
                depth[q] = (low[q] + high[q]) // 2
    out = [(q, tau, int(r["sure"]), high[q], int(r["sorted_acc"]), peak[q], ends[q][1]) for q, r in state.items()]
    return spark.createDataFrame(out, "qid long, tau double, exact long, depth long, sorted_acc long, max_candidates long, total long")


def nra_small(query_tokens: DataFrame, ranked: DataFrame, tau: float) -> DataFrame:
    """nra() for small batches, a query in one task: reads depth by depth with a table of bounds."""
    at = tau_units(tau)
    schema = "qid long, tau double, exact long, depth long, sorted_acc long, max_candidates long, total long"

    def run(group: pd.DataFrame) -> pd.DataFrame:
        lists = [g.sort_values("pos")[["sid", "part"]].to_numpy() for _, g in group.groupby("rk")]
        low: dict[int, int] = {}
        seen: dict[int, set[int]] = {}
        read = peak = depth = 0
        last = max(len(x) for x in lists)
        while depth < last:
            depth += 1
            for i, x in enumerate(lists):
                if depth <= len(x):
                    sid, part = int(x[depth - 1][0]), int(x[depth - 1][1])
                    low[sid] = low.get(sid, 0) + part
                    seen.setdefault(sid, set()).add(i)
                    read += 1
            front = [int(x[depth - 1][1]) if depth < len(x) else 0 for x in lists]
            if depth & (depth - 1) == 0 or depth == last or depth % 16 == 0:
                high = {s: v + sum(f for i, f in enumerate(front) if i not in seen[s]) for s, v in low.items()}
                undecided = sum(1 for s, v in low.items() if v < at <= high[s])
                peak = max(peak, undecided + sum(v >= at for v in low.values()))
                if sum(front) < at and not undecided:
                    break
        return pd.DataFrame([(group["qid"].iloc[0], tau, int(np.sum([v >= at for v in low.values()])), depth, read, peak, sum(len(x) for x in lists))], columns=[c.split()[0] for c in schema.split(", ")])

    return _read(query_tokens, ranked).select("qid", "rk", "pos", "sid", "part").groupBy("qid").applyInPandas(run, schema)


def all_pairs(query_tokens: DataFrame, postings: DataFrame, tau: float) -> DataFrame:
    """(qid, exact) without an index: every query meets every set. For tests on small collections only."""
    sets = postings.groupBy("sid").agg(F.map_from_entries(F.collect_list(F.struct("token", "w9"))).alias("ws"))
    asked = query_tokens.groupBy("qid").agg(F.collect_list(F.struct("token", "qw9")).alias("qs"))
    score = F.aggregate("qs", F.lit(0).cast("long"), lambda acc, x: acc + x["qw9"] * F.coalesce(F.col("ws")[x["token"]], F.lit(0).cast("long")))
    return asked.crossJoin(sets).withColumn("s", score).groupBy("qid").agg(F.count_if(F.col("s") >= tau_units(tau)).alias("exact"))


__all__ = ["all_pairs", "frontier", "merge", "merge_gated", "merge_many", "nra", "nra_small", "ta"]
