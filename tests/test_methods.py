"""Worked examples, invariants and equalities between algorithms."""

from __future__ import annotations

import math

import pytest
from pyspark.sql import functions as F

from setsel import catalog
from setsel.functions import tokens
from setsel.functions.fixed import SCORE_UNIT, UNIT, tau_units
from setsel.functions.hashing import DOMAIN, cutoff
from setsel.functions.sqlapi import python_hash, register_similar_count, register_tokens
from setsel.operators import baselines, distinct, estimate, exact, index, pruning, samples, weights
from setsel.plans import bounds, metrics, planner, workload
from setsel.sources import tables


def collected(df, key, value):
    return {r[key]: r[value] for r in df.collect()}


@pytest.fixture(scope="module")
def orders(spark, tiny):
    return index.build(tables.order_part_names(spark, tiny), store=True)


@pytest.fixture(scope="module")
def words(spark, tiny):
    return index.build(tables.sentence_words(spark, tiny), store=True)


def test_two_addresses_by_hand(spark):
    ix = index.build(tables.in_memory(spark, {1: ["main", "st", "main"], 2: ["main", "st", "maine"]}))
    idf = {k: v / UNIT for k, v in collected(ix.dictionary, "token", "idf9").items()}
    assert math.isclose(idf["main"], 1.0) and math.isclose(idf["maine"], math.log2(3), abs_tol=1e-9)
    lens = collected(ix.lengths, "sid", "len")
    assert math.isclose(lens[1], math.sqrt(4 + 1), abs_tol=1e-6)
    m = estimate.matches(ix.queries(spark.createDataFrame([(1,)], "sid long")), ix.postings)
    got = {r["sid"]: r["score18"] / SCORE_UNIT for r in m.collect()}
    assert math.isclose(got[1], 1.0, abs_tol=1e-8)
    assert math.isclose(got[2], (2 * 1 + 1) / (lens[1] * lens[2]), abs_tol=1e-6)


def test_grams_and_words(spark):
    df = spark.createDataFrame([(1, "abcd"), (2, "ab"), (3, ""), (4, None), (5, "été日本語")], "id int, s string")
    got = {(r["sid"], r["token"]) for r in tokens.qgrams(df, "id", "s").collect()}
    assert {t for s, t in got if s == 1} == {"abc", "bcd"} and {t for s, t in got if s == 2} == {"ab"}
    assert not any(s in (3, 4) for s, _ in got) and (5, "té日") in got
    assert {r["token"] for r in tokens.qgrams(df.where("id = 2"), "id", "s", pad="#").collect()} == {"##a", "#ab", "ab#", "b##"}
    w = tokens.words(spark.createDataFrame([(1, "A b, B—c a"), (2, "--")], "id int, s string"), "id", "s")
    assert {(r["sid"], r["token"], r["tf"]) for r in w.collect()} == {(1, "a", 2), (1, "b", 2), (1, "c", 1)}
    with pytest.raises(ValueError):
        tokens.checked_ids(df.union(df), "id")


def test_thresholds_and_rates_are_checked():
    for bad in (0, -1, 1.5):
        with pytest.raises(ValueError):
            tau_units(bad)
        with pytest.raises(ValueError):
            cutoff(bad)


def test_scaling_by_hand(spark):
    rows = [(1, 2, 5, DOMAIN // 10), (2, 0, 0, 0), (3, 1, 1, 7), (4, 1, 1, 0)]
    out = {r["qid"]: r for r in estimate.scaled(spark.createDataFrame(rows, "qid long, a long, r long, h_max long"), 0.5).collect()}
    assert math.isclose(out[1]["d_hat"], 40) and math.isclose(out[1]["estimate"], 16)
    assert out[2]["estimate"] == 0 and out[2]["flags"] == ["empty_sample"]
    assert out[3]["estimate"] == 2 and out[3]["flags"] == ["kmv_fallback"] and out[4]["flags"] == ["kmv_fallback"]


def test_a_sample_keeps_whole_columns(orders):
    bad = samples.coordinated(orders.postings, 0.3).groupBy("sid").agg(F.count("*").alias("k")).join(orders.postings.groupBy("sid").agg(F.count("*").alias("n")), "sid").where("k <> n")
    assert bad.count() == 0
    assert samples.shrink(samples.coordinated(orders.postings, 0.3), 0.1).count() == samples.coordinated(orders.postings, 0.1).count()


def test_sets_first_gives_the_same_sample(spark, tiny, orders):
    a = samples.coordinated(orders.postings, 0.2).select("token", "sid", "w9", "h")
    b = samples.sets_first(orders.tokens, 0.2).select("token", "sid", "w9", "h")
    assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0


def test_whole_sample_is_exact(orders):
    q = orders.queries(workload.drawn(orders, 15))
    truth = collected(exact.merge(q, orders.postings, 0.4), "qid", "exact")
    full = samples.coordinated(orders.postings, 1.0)
    d = distinct.exact_union(q, orders.postings)
    for scale in ("exact", "ratio"):
        assert {k: round(v, 6) for k, v in collected(estimate.coordinated(q, full, 0.4, 1.0, scale, exact=d), "qid", "estimate").items()} == truth
    near = collected(estimate.coordinated(q, full, 0.4, 1.0), "qid", "estimate")
    assert all(abs(near[k] - v) <= v * 3 / math.sqrt(50) + 1 for k, v in truth.items())


@pytest.mark.parametrize("tau", [0.4, 0.8])
def test_exact_algorithms_agree(orders, tau):
    q = orders.queries(workload.drawn(orders, 4))
    r = index.ranked(orders.postings)
    truth = collected(exact.merge(q, orders.postings, tau), "qid", "exact")
    assert collected(exact.all_pairs(q, orders.postings, tau), "qid", "exact") == truth
    ta = {r["qid"]: r for r in exact.ta(q, r, tau).collect()}
    assert {k: v["exact"] for k, v in ta.items()} == truth
    small = {r["qid"]: r for r in exact.nra_small(q, r, tau).collect()}
    assert {k: v["exact"] for k, v in small.items()} == truth
    assert all(small[k]["sorted_acc"] >= ta[k]["sorted_acc"] * 0.9 for k in truth)
    if tau == 0.8:
        assert collected(exact.nra(q, r, tau), "qid", "exact") == truth
        assert collected(exact.nra(q, r, tau, prune=None), "qid", "exact") == truth


def test_gates_lose_nothing_and_list_skipping_may(spark):
    """A two-word set repeated 350 times: skipping its second list halves every score."""
    sets = {i: ["copy", "twin"] for i in range(350)} | {1000 + i: [f"w{i}", f"v{i % 7}", "copy"] for i in range(60)} | {2000 + i: [f"x{i}", "twin"] * (1 + i % 5) for i in range(30)}
    ix = index.build(tables.in_memory(spark, sets))
    q = ix.queries(spark.createDataFrame([(0,)], "sid long"))
    stats, full = weights.list_stats(ix.postings), samples.coordinated(ix.postings, 1.0)
    truth = collected(exact.merge(q, ix.postings, 0.8), "qid", "exact")[0]
    for prune in ("candidates", "suffix"):
        assert collected(estimate.coordinated(q, full, 0.8, 1.0, prune=prune, stats=stats), "qid", "a")[0] == truth
    assert collected(estimate.coordinated(q, full, 0.8, 1.0, prune="lists", stats=stats), "qid", "a")[0] <= truth


def test_the_gate_needs_the_matched_tf(words):
    q = words.queries(workload.drawn(words, 30))
    gates = pruning.length_gates(q, 0.6).select("qid", F.col("rk").alias("best_rk"), "gate")
    answers = estimate.matches(q, words.postings).where(estimate.reaches(0.6)).join(gates, ["qid", "best_rk"])
    assert answers.where(F.col("len") > F.col("gate") * F.col("top_tf")).count() == 0


def test_lattice_nodes_are_disjoint(words):
    q = words.queries(workload.drawn(words, 10))
    s = samples.coordinated(words.postings, 0.5)
    cells = estimate.lattice(q, s, 0.4)
    plain = {r["qid"]: r for r in estimate.coordinated(q, s, 0.4, 0.5).collect()}
    got = {r["qid"]: r for r in cells.groupBy("qid").agg(F.sum("a").alias("a"), F.sum("r").alias("r")).collect()}
    assert all(got[k]["a"] == v["a"] and got[k]["r"] == v["r"] for k, v in plain.items() if k in got)
    strat = estimate.post_stratified(q, s, 0.4, 0.5).collect()
    assert all(r["nodes"] <= max(1, r["a"]) for r in strat) and all(r["a"] == plain[r["qid"]]["a"] for r in strat)


def test_estimates_are_unbiased_and_unions_of_independent_samples_are_not(spark, orders, tiny):
    q = orders.queries(workload.drawn(orders, 25))
    truth = exact.merge(q, orders.postings, 0.4)
    signed = []
    for salt in range(8):
        own = index.build(orders.tokens, salt=salt)
        rows = metrics.errors(estimate.coordinated(q, samples.coordinated(own.postings, 0.2), 0.4, 0.2), truth)
        signed.append(rows.agg(F.avg("signed_error")).first()[0])
    assert abs(sum(signed) / len(signed)) < 0.1
    biased = metrics.errors(baselines.per_list_union(q, baselines.per_list(orders.postings, 0.2), orders.postings, 0.4), truth).agg(F.avg("signed_error")).first()[0]
    assert biased > 0.3
    drawn = baselines.reservoir(q, orders.postings, 0.2)
    assert metrics.errors(baselines.multiset_estimate(q, drawn, orders.postings, 0.4), truth).agg(F.avg("signed_error")).first()[0] > 0.3


def test_reservoir_has_its_size(orders):
    q = orders.queries(workload.drawn(orders, 3))
    n = collected(orders.postings.join(q.select("qid", "token"), "token").groupBy("qid").count(), "qid", "count")
    got = collected(baselines.reservoir(q, orders.postings, 0.1).groupBy("qid").count(), "qid", "count")
    assert got == {k: math.ceil(0.1 * v) for k, v in n.items()}


def test_two_rates_and_budgets(words):
    y, z = samples.solve_rates(0.05, 0.5)
    assert math.isclose(y * 0.5 + z * 0.5, 0.05) and math.isclose(z, 3 * y)
    total = words.postings.count()
    assert math.isclose(samples.cutoff_for_budget(words.postings, total * 8 * 0.1, "bytes"), 0.1)
    assert abs(samples.cutoff_for_budget(words.postings, total * 0.25, "rows", exact=True) - 0.25) < 0.05
    q = words.queries(workload.drawn(words, 5))
    whole = samples.two_rate(words.postings, words.dictionary, 8.0, 1.0, 1.0)
    truth = collected(exact.merge(q, words.postings, 0.4), "qid", "exact")
    for part in ("score", "membership"):
        got = {r["qid"]: r["a_heavy"] + r["a_rest"] for r in estimate.two_rate(q, whole, 0.4, 1.0, 1.0, part).collect()}
        assert got == truth


def test_synopses_are_near(orders):
    q = orders.queries(workload.drawn(orders, 6))
    d = distinct.exact_union(q, orders.postings)
    for est, most in ((distinct.hll_union(q, orders.postings), 0.1), (distinct.theta_union(q, orders.postings), 0.05), (distinct.fm_union(q, distinct.fm_synopses(orders.postings)), 0.5)):
        assert metrics.distinct_error(est, d).agg(F.max("error")).first()[0] < most
    pair = distinct.pair_overlap(samples.coordinated(orders.postings, 1.0), *[r["token"] for r in orders.dictionary.orderBy("token").limit(2).collect()], 1.0).first()
    assert 0 <= pair["jaccard"] <= 1 and pair["intersection"] <= pair["either"] * 1.3


def test_empty_and_unknown_queries(spark, orders):
    q = orders.external(tables.in_memory(spark, {7: ["no such token"], 8: []}))
    out = estimate.coordinated(q, samples.coordinated(orders.postings, 0.5), 0.4, 0.5).collect()
    assert [(r["qid"], r["estimate"], r["flags"]) for r in out] == [(7, 0.0, ["empty_sample"])]


def test_capped_lists_agree_with_the_whole_when_nothing_is_cut(orders):
    q = orders.queries(workload.drawn(orders, 5))
    got = collected(estimate.from_capped(q, samples.capped(orders.postings, 10**6), 0.4), "qid", "estimate")
    assert got == collected(exact.merge(q, orders.postings, 0.4), "qid", "exact")


def test_sql_surface(spark, orders):
    register_tokens(spark)
    assert spark.sql("select set_qgrams('abcd', 3) g, set_words('Ab, c') w, set_hash(42) h").first() == (["abc", "bcd"], ["ab", "c"], python_hash(42))
    s = samples.coordinated(orders.postings, 0.5)
    register_similar_count(spark, "similar_count", s, orders.dictionary, 0.5)
    row = orders.tokens.groupBy("sid").agg(F.collect_list(F.struct("token", "tf")).alias("x")).orderBy("sid").first()
    names = [t["token"] for t in row["x"] for _ in range(t["tf"])]
    got = spark.sql(f"select * from similar_count(array({', '.join(repr(n) for n in names)}), 0.4D)").first()
    want = estimate.coordinated(orders.queries(spark.createDataFrame([(row["sid"],)], "sid long")), s, 0.4, 0.5).first()
    assert got["a"] == want["a"] and got["r"] == want["r"] and math.isclose(got["estimate"], want["estimate"])


def test_plans_have_no_cartesian_product(spark, orders):
    q = orders.queries(workload.drawn(orders, 5))
    plan = estimate.coordinated(q, samples.coordinated(orders.postings, 0.05), 0.4, 0.05)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "PushedFilters: [IsNotNull(hband), IsNotNull(h), LessThanOrEqual(hband" in plan.replace("\n", "") or "LessThanOrEqual(h" in plan


def test_text_sources(spark, tmp_path):
    (tmp_path / "a.json").write_text('{"sid": 1, "tokens": ["x", "y", "x"]}\n{"sid": 2, "tokens": []}\n')
    (tmp_path / "b.csv").write_text("1,x y x\n")
    want = {(1, "x", 2), (1, "y", 1)}
    assert {tuple(r) for r in tables.json_sets(spark, str(tmp_path / "a.json")).collect()} == want
    assert {tuple(r) for r in tables.csv_sets(spark, str(tmp_path / "b.csv")).collect()} == want


def test_entry(spark):
    assert catalog.flagship(spark, "/root/testdata/sf0.001").count() == 20


def test_dictionaries_by_epoch(spark):
    old = tables.in_memory(spark, {1: ["a", "b"], 2: ["a"]})
    new = old.unionByName(tables.in_memory(spark, {3: ["a", "c"], 4: ["c"]}))
    both = weights.dictionary(old, 0).unionByName(weights.dictionary(new, 1))
    epochs = spark.createDataFrame([(0, 10), (1, 20)], "epoch int, since int")
    got = weights.as_of(both, epochs, spark.createDataFrame([(7, 15), (8, 20), (9, 5)], "qid long, ts int"))
    assert {(r["qid"], r["token"], r["df"]) for r in got.collect()} == {(7, "a", 2), (7, "b", 1), (8, "a", 3), (8, "b", 1), (8, "c", 2)}
    ix = index.build(old, salt=3)
    fresh, lists = weights.reweighed(ix.postings, new, 1)
    before, after = (collected(p, "sid", "h") for p in (ix.postings, lists))
    assert all(after[s] == h for s, h in before.items()) and fresh.first()["epoch"] == 1


def test_reports_have_a_row_for_each_parameter(spark, tiny):
    from setsel.plans import reports

    b = reports.Bench(spark, tiny, "part_grams", m=40, bands=[(2, 10**9)], per_cell=8)
    assert {r["scale"] for r in reports.kmv(b).collect()} == {"observed_max", "cutoff", "exact", "ratio"}
    assert {r["method"] for r in reports.two_rates(b, cut=3.0).collect()} == {"one rate", "score", "membership"}
    assert reports.space(b).count() == 16 and reports.bound(b).first()["enough"] == 5_014_979
    assert len({r["method"] for r in reports.lists_read(b).collect()}) == 3
    assert {r["x"] for r in reports.lattice(b).collect()} == set(workload.BUDGETS)
    rows = [r["share"] for r in reports.idf_profile(b).orderBy("idf").collect()]
    assert rows == sorted(rows) and math.isclose(rows[-1], 1.0)


def test_resalted_sample_equals_a_salted_index(spark, tiny, orders):
    salted = index.build(tables.order_part_names(spark, tiny), salt=2)
    want = samples.coordinated(salted.postings, 0.2).select("token", "sid", "h", "hband")
    got = samples.coordinated(samples.resalted(orders.postings, 2), 0.2).select("token", "sid", "h", "hband")
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty() and not got.isEmpty()


def test_approximation_gap_equals_the_plain_function(orders):
    m = estimate.matches(catalog.asked(orders, 5), orders.postings)
    found = {r["qid"]: r for r in metrics.approximation(m, 0.1).collect()}
    rows = m.select("qid", "score18", (F.col("h") <= F.lit(cutoff(0.1))).alias("kept")).collect()
    for q, r in found.items():
        full, kept = [x["score18"] for x in rows if x["qid"] == q], [x["score18"] for x in rows if x["qid"] == q and x["kept"]]
        assert r["d"] == len(full) and r["r"] == len(kept)
        assert math.isclose(r["eps"], bounds.eps_of_sample(full, kept), abs_tol=1e-9)


def test_intervals_and_choices_equal_the_plain_functions(spark):
    est = spark.createDataFrame([(1, 900, 40.0), (2, 2, 5.0), (3, 0, 0.0)], "qid long, r long, estimate double")
    exact_ = spark.createDataFrame([(1, 45, 9000), (2, 4, 30), (3, 1, 9)], "qid long, exact long, d long")
    for r in metrics.intervals(est, exact_, 0.001, 0.1).collect():
        lo, hi = bounds.interval(r["exact"], r["d"], 0.001, min(1.0, bounds.kmv_rel_error(r["r"], 0.1)))
        assert math.isclose(r["lo"], lo, abs_tol=1e-9) and math.isclose(r["hi"], hi, abs_tol=1e-9)
    for r in planner.choices(est, 500).collect():
        one = planner.choose(r["estimate"], 500)
        assert (r["access"], r["join"]) == (one.access, one.join)


def test_gated_forms_keep_every_answer(words):
    q = words.queries(workload.drawn(words, 25))
    stats, full = weights.list_stats(words.postings), samples.coordinated(words.postings, 1.0)
    for tau in (0.4, 0.8):
        truth = collected(exact.merge(q, words.postings, tau), "qid", "exact")
        assert collected(exact.merge_gated(q, words.postings, tau, stats), "qid", "exact") == truth
        gates = pruning.gated(q, stats, tau)
        for prune in ("candidates", "suffix"):
            assert collected(estimate.coordinated(gates, full, tau, 1.0, prune=prune), "qid", "a") == truth
            assert collected(estimate.post_stratified(q, full, tau, 1.0, prune=prune, stats=stats), "qid", "a") == truth
        assert collected(estimate.selectivity(q, full, tau, 1.0, stats), "qid", "a") == truth
    opened = estimate.coordinated(gates, full, 0.8, 1.0, prune="suffix").agg(F.sum("r")).first()[0]
    assert opened < 0.5 * estimate.coordinated(q, full, 0.8, 1.0).agg(F.sum("r")).first()[0]


def test_the_protocol_equals_single_estimates(spark, orders):
    cells = workload.bands(orders, 60, edges=[(1, 20), (20, 10**9)], per_cell=5)
    rows = workload.protocol(orders, 0, cells=cells, runs=[0, 2]).collect()
    assert len(rows) == cells.count() * 3 * 2
    for run in (0, 2):
        s = samples.coordinated(samples.resalted(orders.postings, run), 0.05)
        q = orders.queries(cells.select(F.col("qid").alias("sid")))
        for tau in workload.TAUS:
            want = collected(estimate.coordinated(q, s, tau, 0.05), "qid", "estimate")
            assert all(math.isclose(r["estimate"], want[r["qid"]]) for r in rows if (r["run"], r["tau"], r["x"]) == (run, tau, 0.05))
    assert {r["n"] for r in workload.protocol_accuracy(workload.protocol(orders, 0, cells=cells, runs=[0, 2])).collect()} <= {2 * n for n in range(1, 6)}


def test_baselines_by_node_are_exact_on_whole_unions(orders):
    """With every id drawn, post-stratification gives the exact counts."""
    q = orders.queries(workload.drawn(orders, 6))
    full = estimate.matches(q, orders.postings).select("qid", "sid")
    truth = collected(exact.merge(q, orders.postings, 0.4), "qid", "exact")
    for scope in ("union", "exact"):
        assert {k: round(v, 6) for k, v in collected(baselines.post_stratified(q, full, orders.postings, 0.4, scope), "qid", "estimate").items()} == truth


def test_samples_by_parts_of_the_domain_equal_sorted_ones(spark, orders):
    from pyspark.sql import Window

    from setsel.functions.hashing import h60

    want = {r["sid"] for r in orders.lengths.orderBy(h60(F.col("sid"), "u"), "sid").limit(37).collect()}
    assert {r["sid"] for r in baselines.uniform(orders.postings, 37).select("sid").distinct().collect()} == want
    assert baselines.uniform(orders.postings, 10**9).count() == orders.postings.count()
    q = orders.queries(workload.drawn(orders, 5))
    rows = orders.postings.join(q.select("qid", "token"), "token").withColumn("r", h60(F.concat_ws("|", "sid", "token"), "r"))
    place, whole = Window.partitionBy("qid").orderBy("r", "sid", "token"), Window.partitionBy("qid")
    plain = rows.withColumn("p", F.row_number().over(place)).withColumn("k", F.ceil(F.count("*").over(whole) * 0.3)).where("p <= k").select("qid", "sid")
    got = baselines.multiset_sample(q, orders.postings, 0.3)
    assert got.exceptAll(plain).isEmpty() and plain.exceptAll(got).isEmpty()


def test_the_size_is_told_better_than_the_answers(spark, tiny):
    """And the bound on a sample's size doesn't depend on the input's."""
    rows = catalog.distinct_error_by_budget(spark, "/root/testdata/sf0.01").collect()
    assert all(r["size_error"] < 0.5 * r["estimate_error"] for r in rows)
    sizes = {sf: catalog.sample_size_bound(spark, f"/root/testdata/{sf}").collect() for sf in ("sf0.001", "sf0.01")}
    assert sizes["sf0.001"] == sizes["sf0.01"]
