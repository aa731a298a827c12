"""Query workloads: sets drawn from the collection by hash, grouped by threshold and number of answers."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from setsel.functions.hashing import cutoff, h60
from setsel.operators import estimate, exact, samples
from setsel.operators.index import Index
from setsel.operators.sets import Sets
from setsel.sources.scratch import settled

from . import metrics

TAUS = [0.4, 0.6, 0.8]
BANDS = [(100, 200), (200, 300), (300, 400)]
BUDGETS = [0.01, 0.05, 0.10]
RUNS = [0, 1, 2, 3]


def drawn(index: Index, m: int, seed: str = "q") -> DataFrame:
    """(sid): the m sets with the smallest seeded hashes. `q` and the id are joined without a separator."""
    order = F.sha1(F.concat(F.lit(seed), F.col("sid").cast("string")))
    return index.lengths.select("sid").orderBy(order, "sid").limit(m)


def band_of(count: F.Column, bands: list[tuple[int, int]] = BANDS, closed: bool = False) -> F.Column:
    """Number of the half-open band that a count lies in, or null; closed: the last band holds its upper edge."""
    out = F.lit(None).cast("int")
    for i, (lo, hi) in enumerate(bands):
        top = count <= hi if closed and i == len(bands) - 1 else count < hi
        out = F.when((count >= lo) & top, F.lit(i)).otherwise(out)
    return out


def bands(index: Index, m: int, taus: list[float] = TAUS, edges: list[tuple[int, int]] = BANDS, per_cell: int = 100) -> DataFrame:
    """(qid, tau, band, exact): at most per_cell queries in each cell; a cell that the draw doesn't fill stays smaller."""
    q = index.queries(drawn(index, m))
    return _placed(exact.merge_many(q, index.postings, taus), edges, per_cell)


def _placed(counts: DataFrame, edges: list[tuple[int, int]], per_cell: int) -> DataFrame:
    rows = counts.withColumn("band", band_of(F.col("exact"), edges)).where("band is not null")
    place = F.row_number().over(Window.partitionBy("tau", "band").orderBy(h60(F.col("qid"), "cell"), "qid"))
    return rows.withColumn("_p", place).where(F.col("_p") <= per_cell).select("qid", "tau", "band", "exact")


def protocol(
    index: Index, m: int, taus: list[float] = TAUS, edges: list[tuple[int, int]] = BANDS, budgets: list[float] = BUDGETS, runs: list[int] = RUNS,
    per_cell: int = 100, cells: DataFrame | None = None,
) -> DataFrame:
    """(qid, tau, band, x, run, exact, estimate, rel_error, signed_error) of the whole workload: queries of each cell of
    threshold and answers, at each budget, in independent runs that differ by the hash's salt.

    A run reads its sample once, at the largest budget: smaller budgets are parts of it, and all thresholds are counted
    from the same matches. cells: as bands() gives them, for queries that are already drawn.
    """
    cells = settled(bands(index, m, taus, edges, per_cell) if cells is None else cells, "cells")
    q = settled(index.queries(cells.select(F.col("qid").alias("sid"))), "cell-queries")
    out = None
    for run in runs:
        sample = samples.coordinated(samples.resalted(index.postings, run) if run != index.salt else index.postings, max(budgets))
        found = estimate.matches(q, sample)
        kept = {x: F.col("h") <= F.lit(cutoff(x)) for x in budgets}
        per = found.groupBy("qid").agg(
            *[F.count_if(kept[x]).alias(f"r{i}") for i, x in enumerate(budgets)], *[F.coalesce(F.max(F.when(kept[x], F.col("h"))), F.lit(0)).alias(f"h{i}") for i, x in enumerate(budgets)],
            *[F.count_if(kept[x] & estimate.reaches(t)).alias(f"a{i}{j}") for i, x in enumerate(budgets) for j, t in enumerate(taus)],
        )
        each = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.lit(float(t)).alias("tau"), F.col(f"a{i}{j}").alias("a"), F.col(f"r{i}").alias("r"), F.col(f"h{i}").alias("h_max")) for i in range(len(budgets)) for j, t in enumerate(taus)]))
        flat = settled(per.select("qid", each.alias("e")).select("qid", "e.*"), "cell-counts")
        for i, x in enumerate(budgets):
            one = _estimates(cells, flat.where(F.col("i") == i).drop("i"), x, run)
            out = one if out is None else out.unionByName(one)
    return out


def _estimates(cells: DataFrame, counts: DataFrame, x: float, run: int) -> DataFrame:
    """The cells' estimates at one budget in one run; counts: (qid, tau, a, r, h_max)."""
    wide = cells.join(counts, ["qid", "tau"], "left").withColumns({c: F.coalesce(c, F.lit(0)) for c in ("a", "r", "h_max")})
    signed = (F.col("estimate") - F.col("exact")) / F.col("exact")
    return estimate.scaled(wide, x).select("qid", "tau", "band", F.lit(x).alias("x"), F.lit(run).alias("run"), "exact", "estimate", F.abs(signed).alias("rel_error"), signed.alias("signed_error"))


def protocol_by_set(whole: Sets, m: int, taus: list[float] = TAUS, edges: list[tuple[int, int]] = BANDS, budgets: list[float] = BUDGETS, runs: list[int] = RUNS, per_cell: int = 100) -> DataFrame:
    """protocol() from one pass over whole sets, which counts all drawn queries at all thresholds, budgets and runs: pairs
    of a query and a set are never rows."""
    counts = settled(whole.run_counts(settled(whole.queries(drawn(whole, m)), "drawn-queries"), taus, budgets, runs), "run-counts")
    each = lambda *columns: F.explode(F.array(*[F.struct(F.lit(float(t)).alias("tau"), *[F.col(c.format(j=j)).alias(n) for c, n in columns]) for j, t in enumerate(taus)])).alias("e")
    cells = settled(_placed(counts.select("qid", each(("t{j}", "exact"))).select("qid", "e.*"), edges, per_cell), "cells")
    out = None
    for run in runs:
        for i, x in enumerate(budgets):
            flat = counts.select("qid", each((f"a{run}_{i}_{{j}}", "a"), (f"r{run}_{i}", "r"), (f"h{run}_{i}", "h_max"))).select("qid", "e.*")
            one = _estimates(cells, flat, x, run)
            out = one if out is None else out.unionByName(one)
    return out


def protocol_accuracy(rows: DataFrame) -> DataFrame:
    """(tau, band, x, queries, n, rel_error, p05, p95, signed_error): averages over a cell's queries and runs."""
    n = rows.groupBy("tau", "band", "x").agg(F.count_distinct("qid").alias("queries"))
    return metrics.accuracy(rows, "tau", "band", "x").join(n, ["tau", "band", "x"])
