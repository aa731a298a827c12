"""The experiments, one function each; run with
`python -m setsel.plans.reports SF_DIR [NAME...] [--collection=...] [--queries=N] [--per_cell=N]`.

Each returns a DataFrame of averages over the workload's queries, by the parameter that the experiment varies. `ix` is any
collection's index, so the same experiments run on all of them.
"""

from __future__ import annotations

import os
import sys
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setsel.operators import baselines, distinct, estimate, exact, index, samples, weights
from setsel.operators import pruning as operators_pruning
from setsel.sources import tables
from setsel.sources.scratch import settled

from . import bounds, metrics, workload


class Bench:
    """A collection's index, the workload's queries with their exact counts, and samples by rate.

    m queries are drawn, and at most per_cell of each threshold and band of answers are kept. The default cell is the
    lowest threshold and band.
    """

    def __init__(self, spark: SparkSession, sf_dir: str, collection: str = "sentence_words", m: int = 2000, per_cell: int = 100, bands: list[tuple[int, int]] = workload.BANDS):
        self.spark, self.sf_dir, self.collection = spark, sf_dir, collection
        self.ix = index.build(tables.COLLECTIONS[collection](spark, sf_dir), store=True)
        self.stats = settled(weights.list_stats(self.ix.postings), "report-stats")
        self.cells = settled(workload.bands(self.ix, m, edges=bands, per_cell=per_cell), "report-cells")
        self.q = settled(self.ix.queries(self.cells.select(F.col("qid").alias("sid"))), "report-queries")
        self.held: dict[tuple, DataFrame] = {}

    def sample(self, rate: float, salt: int = 0) -> DataFrame:
        if (rate, salt) not in self.held:
            postings = self.ix.postings if salt == 0 else samples.resalted(self.ix.postings, salt)
            self.held[rate, salt] = settled(samples.coordinated(postings, rate), "report-sample")
        return self.held[rate, salt]

    def exact(self, tau: float) -> DataFrame:
        return self.cells.where(F.col("tau") == tau).select("qid", "exact", "band")

    def queries(self, tau: float, band: int | None = None) -> DataFrame:
        """The query tokens of a threshold's cells, or of one cell."""
        own = self.exact(tau) if band is None else self.exact(tau).where(F.col("band") == band)
        return settled(self.q.join(own.select("qid"), "qid", "left_semi"), "report-asked")

    def ranked(self, q: DataFrame) -> DataFrame:
        """The queries' lists by falling weight."""
        own = self.ix.postings.join(q.select("token").distinct(), "token", "left_semi")
        return settled(index.ranked(own), "report-ranked")

    def errors(self, est: DataFrame, at: float, /, **tags: object) -> DataFrame:
        rows = metrics.errors(est.select("qid", "estimate"), self.exact(at))
        return rows.select(*[F.lit(v).alias(k) for k, v in tags.items()], "qid", "exact", "rel_error", "signed_error")


def seconds(df: DataFrame) -> float:
    """Seconds of the second of two runs."""
    metrics.timed(df)
    return metrics.timed(df)


def _all(parts: list[DataFrame], *by: str) -> DataFrame:
    rows = parts[0]
    for p in parts[1:]:
        rows = rows.unionByName(p)
    return metrics.accuracy(rows, *by)


def protocol(b: Bench) -> DataFrame:
    """The whole workload: error in each cell of threshold and answers, at each budget, over four runs."""
    return workload.protocol_accuracy(workload.protocol(b.ix, 0, cells=b.cells)).orderBy("tau", "band", "x")


#: Collections of strings, for the bytes of a sample that stores them: the source, its id and its text.
STRINGS = {
    "customer_grams": lambda b: tables.read(b.spark, b.sf_dir, "customer").select(F.col("c_custkey").alias("sid"), F.col("c_name").alias("s")),
    "part_grams": lambda b: tables.read(b.spark, b.sf_dir, "part").select(F.col("p_partkey").alias("sid"), F.col("p_name").alias("s")),
    "sentence_words": lambda b: tables.sentences(b.spark, b.sf_dir).withColumnRenamed("piece", "s"),
    "sentence_grams": lambda b: tables.sentences(b.spark, b.sf_dir).withColumnRenamed("piece", "s"),
}


def space(b: Bench) -> DataFrame:
    """Bytes of a sample of strings over those of the ids alone, for four independent samples of each collection of strings."""
    out = None
    for name, strings in STRINGS.items():
        ids = settled(strings(b).select("sid", "s"), "report-strings")
        hashed = samples.resalted(ids, 0)
        for salt in workload.RUNS:
            one = metrics.space(samples.coordinated(samples.resalted(hashed, salt), 0.05), ids, "s").select(F.lit(name).alias("collection"), F.lit(salt).alias("run"), "*")
            out = one if out is None else out.unionByName(one)
    return out.orderBy("collection", "run")


def whole_sets(b: Bench) -> DataFrame:
    """One uniform sample of whole sets, by budget."""
    n = b.ix.lengths.count()
    parts = []
    for rate in workload.BUDGETS:
        rows = max(1, round(n * rate))
        drawn = settled(baselines.uniform(b.ix.postings, rows), "report-uniform")
        parts += [b.errors(baselines.uniform_estimate(b.queries(t), drawn, t, n, rows), t, method="uniform", x=rate, tau=t) for t in workload.TAUS]
    return _all(parts, "method", "x", "tau")


def reservoirs(b: Bench) -> DataFrame:
    """Query-time reservoirs over the concatenated lists, declarative and sequential, by budget: error and seconds beside
    those of the estimator and of exact answers without random access."""
    q = b.queries(0.4, 0)
    rows = None
    for frac in workload.BUDGETS:
        forms = {
            "reservoir": baselines.multiset_estimate(q, baselines.multiset_sample(q, b.ix.postings, frac), b.ix.postings, 0.4),
            "sequential reservoir": baselines.multiset_estimate(q, baselines.reservoir(q, b.ix.postings, frac), b.ix.postings, 0.4),
            "estimate": estimate.coordinated(q, b.sample(frac), 0.4, frac),
        }
        for name, est in forms.items():
            one = metrics.accuracy(b.errors(est, 0.4, method=name, x=frac), "method", "x").withColumn("seconds", F.lit(seconds(est)))
            rows = one if rows is None else rows.unionByName(one)
    r = b.ranked(q)
    start = time.perf_counter()
    exact.nra(q, r, 0.4)
    line = b.spark.createDataFrame([("exact, no random access", 1.0, 0, 0.0, 0.0, 0.0, 0.0, time.perf_counter() - start)], rows.schema)
    return rows.unionByName(line).orderBy("x", "method")


def budgets(b: Bench) -> DataFrame:
    """The estimator by budget over four runs: mean, 5th and 95th percentile of the error, plain and post-stratified."""
    parts = []
    for x in workload.BUDGETS:
        for s in workload.RUNS:
            q = b.queries(0.4, 0)
            parts += [b.errors(estimate.coordinated(q, b.sample(x, s), 0.4, x), 0.4, method="plain", x=x), b.errors(estimate.post_stratified(q, b.sample(x, s), 0.4, x), 0.4, method="post-stratified", x=x)]
    return _all(parts, "method", "x").orderBy("x", "method")


def _exact_seconds(b: Bench, q: DataFrame, tau: float) -> dict[str, float]:
    """Seconds of each exact algorithm on a batch; lists are ranked beforehand."""
    r = b.ranked(q)
    out = {"merge": seconds(exact.merge(q, b.ix.postings, tau)), "merge, light lists probed": metrics.timed(exact.merge_gated(q, b.ix.postings, tau, b.stats))}
    for name, run in {
        "no random access": lambda: exact.nra(q, r, tau), "no random access, light lists read": lambda: exact.nra(q, r, tau, prune=None), "threshold algorithm": lambda: exact.ta(q, r, tau).collect(),
    }.items():
        start = time.perf_counter()
        run()
        out[name] = time.perf_counter() - start
    return out


def costs(b: Bench) -> DataFrame:
    """Seconds of a batch by budget: the exact algorithms, the estimator from stored and memory-resident samples, gated
    or not, post-stratified or not, and with exact distinct sizes. speed_up: over exact answers without random access."""
    q = b.queries(0.4, 0)
    own = _exact_seconds(b, q, 0.4)
    base = own["no random access"]
    rows = [(name, 1.0, s, base / s) for name, s in own.items()]
    gates = settled(operators_pruning.gated(q, b.stats, 0.4), "report-gates")
    for x in workload.BUDGETS:
        s = b.sample(x)
        held = s.persist()
        held.count()
        forms = {
            "estimate": estimate.coordinated(q, s, 0.4, x), "estimate, suffix gates": estimate.coordinated(gates, s, 0.4, x, prune="suffix"),
            "estimate, post-stratified": estimate.post_stratified(q, s, 0.4, x), "estimate, exact distinct size": estimate.coordinated(q, s, 0.4, x, "exact", exact=distinct.exact_union(q, b.ix.postings)),
        }
        try:
            memory = seconds(estimate.coordinated(q, held, 0.4, x))
        finally:
            held.unpersist(blocking=True)
        rows += [("estimate, memory-resident", x, memory, base / memory)]
        rows += [(name, x, took, base / took) for name, est in forms.items() for took in (seconds(est),)]
    return b.spark.createDataFrame(rows, "method string, x double, seconds double, speed_up double")


def lists_read(b: Bench) -> DataFrame:
    """Share of their lists that the early-terminating algorithms read, with and without the gate."""
    q = b.queries(0.4, 0)
    r = b.ranked(q)
    rows = exact.ta(q, r, 0.4).select(F.lit("threshold algorithm").alias("method"), "sorted_acc", "random_acc", "total", F.lit(None).cast("long").alias("candidates"))
    for name, prune in (("no random access", "candidates"), ("no random access, light lists read", None)):
        one = exact.nra(q, r, 0.4, prune)
        rows = rows.unionByName(one.select(F.lit(name).alias("method"), "sorted_acc", F.lit(0).cast("long").alias("random_acc"), "total", F.col("max_candidates").alias("candidates")))
    return rows.groupBy("method").agg(F.avg(F.col("sorted_acc") / F.col("total")).alias("share"), *[F.avg(c).alias(c) for c in ("sorted_acc", "random_acc", "candidates")])


def _with_seconds(b: Bench, cells: list[tuple[float, int | None]], *by: str) -> DataFrame:
    """Error of the estimator and seconds of it and of exact answers without random access, by cell."""
    out = []
    for tau, band in cells:
        q = b.queries(tau, band)
        est = estimate.coordinated(q, b.sample(0.05), tau, 0.05)
        e = metrics.accuracy(b.errors(est, tau, tau=tau), "tau").first()
        if e is None:
            continue
        r = b.ranked(q)
        start = time.perf_counter()
        exact.nra(q, r, tau)
        out.append((tau, -1 if band is None else band, e["n"], e["rel_error"], e["signed_error"], seconds(est), time.perf_counter() - start))
    return b.spark.createDataFrame(out, "tau double, band int, n long, rel_error double, signed_error double, seconds double, exact_seconds double")


def thresholds(b: Bench) -> DataFrame:
    """By threshold, in the first band of answers."""
    return _with_seconds(b, [(t, 0) for t in workload.TAUS])


def answer_bands(b: Bench) -> DataFrame:
    """By band of answers, at the lowest threshold."""
    return _with_seconds(b, [(0.4, i) for i in range(len(workload.BANDS))])


def lattice(b: Bench) -> DataFrame:
    """With and without post-stratification, by budget: over all queries, and over those with more than four nodes (more
    than two where no query has as many), profiled on the whole lists."""
    q = b.queries(0.4)
    nodes = settled(metrics.node_profile(estimate.lattice(q, b.ix.postings, 0.4)), "report-nodes")
    most = nodes.agg(F.max("nodes")).first()[0] or 0
    least = 4 if most > 4 else 2
    rows = None
    for x in workload.BUDGETS:
        s = b.sample(x)
        forms = {"plain": estimate.coordinated(q, s, 0.4, x), "union": estimate.post_stratified(q, s, 0.4, x), "exact nodes": estimate.post_stratified(q, s, 0.4, x, "exact")}
        for name, est in forms.items():
            one = b.errors(est, 0.4, method=name, x=x).join(nodes, "qid").withColumn("nodes", F.when(F.col("nodes") > least, f"over {least}").otherwise(f"to {least}"))
            rows = one if rows is None else rows.unionByName(one)
    return metrics.accuracy(rows, "method", "x", "nodes").orderBy("nodes", "x", "method")


def idf_profile(b: Bench) -> DataFrame:
    return metrics.cumulative_size(b.ix.dictionary)


def two_rates(b: Bench, cut: float = 8.0) -> DataFrame:
    """Two rates at the same overall budget against one rate."""
    y, z = samples.solve_rates(0.05, samples.low_share(b.ix.postings, b.ix.dictionary, cut))
    two = settled(samples.two_rate(b.ix.postings, b.ix.dictionary, cut, y, z), "report-two")
    parts = []
    for t in workload.TAUS:
        q = b.queries(t)
        parts.append(b.errors(estimate.coordinated(q, b.sample(0.05), t, 0.05), t, method="one rate", tau=t))
        parts += [b.errors(estimate.two_rate(q, two, t, y, z, p), t, method=p, tau=t) for p in ("score", "membership")]
    return _all(parts, "method", "tau")


def pruning(b: Bench) -> DataFrame:
    """Error and seconds of each gate, by budget, and seconds of the exact algorithm with and without it."""
    q = b.queries(0.4, 0)
    gates = settled(operators_pruning.gated(q, b.stats, 0.4), "report-gates")
    rows = None
    for x in workload.BUDGETS:
        for mode in (None, "candidates", "suffix", "lists"):
            est = estimate.coordinated(gates if mode in ("candidates", "suffix") else q, b.sample(x), 0.4, x, prune=mode, stats=b.stats)
            one = metrics.accuracy(b.errors(est, 0.4, method="estimate", prune=mode or "none", x=x), "method", "prune", "x").withColumn("seconds", F.lit(seconds(est)))
            rows = one if rows is None else rows.unionByName(one)
    own = _exact_seconds(b, q, 0.4)
    for name, prune, took in (
        ("merge", "none", own["merge"]), ("merge", "suffix", own["merge, light lists probed"]), ("no random access", "candidates", own["no random access"]), ("no random access", "none", own["no random access, light lists read"]),
    ):
        rows = rows.unionByName(b.spark.createDataFrame([(name, prune, 1.0, 0, 0.0, 0.0, 0.0, 0.0, took)], rows.schema))
    return rows.orderBy("method", "x", "prune")


def kmv(b: Bench) -> DataFrame:
    """Hash-based against exact distinct sizes, by budget: error of the estimate, of the size itself, and seconds."""
    q = b.queries(0.4, 0)
    d = settled(distinct.exact_union(q, b.ix.postings), "report-distinct")
    scan = seconds(distinct.exact_union(q, b.ix.postings))
    rows = None
    for x in workload.BUDGETS:
        size = metrics.distinct_error(distinct.sampled_union(q, b.sample(x)), d).agg(F.avg("error")).first()[0]
        for scale in ("observed_max", "cutoff", "exact", "ratio"):
            est = estimate.coordinated(q, b.sample(x), 0.4, x, scale, exact=d)
            own = metrics.accuracy(b.errors(est, 0.4, scale=scale, x=x), "scale", "x")
            one = own.withColumns({"size_error": F.lit(0.0 if scale == "exact" else size), "seconds": F.lit(seconds(est) + (scan if scale == "exact" else 0.0))})
            rows = one if rows is None else rows.unionByName(one)
    return rows.orderBy("x", "scale")


def bound(b: Bench) -> DataFrame:
    """The sample size that is enough, and the gap of the scores' shares that a 5 % sample really has, over all matches
    of the queries of the default cell."""
    gap = metrics.approximation(estimate.matches(b.queries(0.4, 0), b.ix.postings), 0.05)
    return gap.agg(F.lit(bounds.sample_size(0.01, 0.01)).alias("enough"), F.avg("d").alias("union_size"), F.avg("r").alias("sampled"), F.avg("eps").alias("eps"), F.max("eps").alias("largest_eps"))


REPORTS: dict[str, Callable[[Bench], DataFrame]] = {
    "protocol": protocol, "space": space, "whole_sets": whole_sets, "reservoirs": reservoirs, "budgets": budgets, "costs": costs, "lists_read": lists_read, "thresholds": thresholds,
    "answer_bands": answer_bands, "lattice": lattice, "idf_profile": idf_profile, "two_rates": two_rates, "pruning": pruning, "kmv": kmv, "bound": bound,
}


def main(args: list[str]) -> None:
    spark = SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '*')}]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    options = dict(a[2:].split("=", 1) for a in args if a.startswith("--"))
    collection = options.get("collection", "sentence_words")
    names = [a for a in args[1:] if not a.startswith("--")] or list(REPORTS)
    b = Bench(spark, args[0], collection, m=int(options.get("queries", 2000)), per_cell=int(options.get("per_cell", 100)))
    for name in names:
        print(f"## {name} ({collection})")
        REPORTS[name](b).show(60, False)


if __name__ == "__main__":
    main(sys.argv[1:])
