"""Cost models, robustness and significance against exact arithmetic."""

import math
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from ordermine.functions.udf import fisher_p
from ordermine.operators import cost, experiments, greedy, lineage, merge, robustness, significance, strict, synth
from ordermine.operators.kernel import rises
from ordermine.plans import workloads
from ordermine.schema import fraction, reaches
from ordermine.sources.matrices import ATTRS, matrix, normalise
from ordermine.storage import load


@pytest.mark.parametrize("n,total", [(3, 15), (5, 325), (10, 9864100), (18, 17403456103284420)])
def test_order_space(spark, n, total):
    assert cost.order_space_total(n) == total
    assert int(cost.order_space(spark, n).orderBy(F.desc("m")).first().total) == total


def test_hierarchy_ratio(spark):
    assert [cost.hierarchy_ratio(1, n) for n in (0, 1, 2)] == [1, 1.5, 1.75]
    assert cost.hierarchy_ratio(0.3, 0) == 1 and cost.hierarchy_ratio(1, 0, "printed") == 2
    root = 1 / math.sqrt(2)
    assert math.isclose(cost.hierarchy_ratio(root, 3), 4 / 8)
    for r in cost.hierarchy_ratios(spark, [0.5, 0.9], [0, 3]).collect():
        assert math.isclose(r.exact, cost.hierarchy_ratio(r.p, r.n)) and math.isclose(r.printed, cost.hierarchy_ratio(r.p, r.n, "printed"))
    with pytest.raises(ValueError):
        cost.hierarchy_ratio(0, 1)
    assert cost.basic_operations(682, 60, 5, 0.1)["pair_tests"] > 682 * 681 / 2


def exact_p(k, m, big, n):
    return sum(Fraction(math.comb(big, i) * math.comb(n - big, m - i), math.comb(n, m)) for i in range(k, min(m, big) + 1))


def test_fisher_equals_exact_fractions(spark):
    cases = [(k, m, big, n) for n in (12, 60, 799) for m in (4, 10) for big in (3, 11) for k in range(max(0, m + big - n), min(m, big) + 1)]
    df = spark.createDataFrame(cases, "k bigint, m bigint, big bigint, n bigint")
    got = df.select("*", significance.log10_p(F.col("k"), F.col("m"), F.col("big"), F.col("n")).alias("p"), fisher_p("k", "m", "big", "n").alias("q"))
    for r in got.collect():
        want = float(exact_p(r.k, r.m, r.big, r.n))
        assert math.isclose(10**r.p, want, rel_tol=1e-8) and math.isclose(r.q, want, rel_tol=1e-8)
    both = df.select(significance.log10_p(F.col("k"), F.col("m"), F.col("big"), F.col("n"), "two-sided").alias("p"), "k", "m", "big", "n").collect()
    for r in both:
        mass = [exact_p(i, r.m, r.big, r.n) - (exact_p(i + 1, r.m, r.big, r.n) if i < min(r.m, r.big) else 0) for i in range(max(0, r.m + r.big - r.n), min(r.m, r.big) + 1)]
        own = mass[r.k - max(0, r.m + r.big - r.n)]
        assert math.isclose(10**r.p, float(sum(x for x in mass if x <= own)), rel_tol=1e-6)


def test_fisher_of_large_tables(spark):
    """Tables of a million: a tail's sum stops after some standard deviations, the p-value doesn't change."""
    n = 1_000_000
    cases = [(k, 400_000, 300_000, n) for k in (119_000, 119_990, 120_000, 120_010, 121_000, 125_000)] + [(40, 5000, 2000, n), (3, 5000, 2000, n)]
    df = spark.createDataFrame(cases, "k bigint, m bigint, big bigint, n bigint")
    lf = [0.0] * (n + 1)
    for i in range(1, n + 1):
        lf[i] = lf[i - 1] + math.log(i)
    choose = lambda a, b: lf[a] - lf[b] - lf[a - b]
    args = [F.col(c) for c in ("k", "m", "big", "n")]
    for r in df.select("*", significance.log10_p(*args).alias("p"), significance.log10_p(*args, "two-sided").alias("q")).collect():
        i = np.arange(max(0, r.m + r.big - n), min(r.m, r.big) + 1)
        mass = np.array([choose(r.big, j) + choose(n - r.big, r.m - j) - choose(n, r.m) for j in i.tolist()])
        log_sum = lambda x: x.max() + math.log(math.fsum(np.exp(x - x.max())))
        assert math.isclose(r.p, min(0.0, log_sum(mass[i >= r.k]) / math.log(10)), rel_tol=1e-5, abs_tol=1e-6)
        own = mass[i == r.k][0]
        assert math.isclose(r.q, min(0.0, log_sum(mass[mass <= own + 1e-7]) / math.log(10)), rel_tol=1e-4, abs_tol=1e-5)


def test_voted_consensus_and_fresh_noise(spark):
    t = synth.trials(spark, 25, seed=4).cache()
    held = {}
    for r in t.collect():
        held.setdefault(r.trial, []).append((r.vals, r.noise))
    dc, ds = fraction("0.6"), fraction("0.2")
    voted = {r.trial: r.sigma_star for r in robustness.tolerant_turning_points(t, consensus="vote").collect()}
    for trial, rows in held.items():
        vals, noise = (np.array([x[k] for x in rows]) for k in (0, 1))
        at = math.sqrt(voted[trial])
        assert not robustness.is_tolerant(vals + at * 1.01 * noise, dc, ds, consensus="vote")[0] or not robustness.is_tolerant(vals + at * noise, dc, ds, consensus="vote")[0]
        assert robustness.is_tolerant(vals + 0.5e-4 * noise, dc, ds, consensus="vote")[0]
    fresh = robustness.fresh_turning_points(t, refine=50).collect()
    steps = [r.sigma_star / 1e-7 for r in fresh]
    assert len(fresh) == 50 and all(0 < s <= 1e8 for s in steps)
    again = robustness.fresh_turning_points(t.repartition(3), refine=50).collect()
    assert sorted(map(tuple, fresh)) == sorted(map(tuple, again))
    with pytest.raises(ValueError):
        robustness.tolerant_turning_points(t, consensus="x")


def test_counted_costs_follow_the_models(spark, data):
    x, m = workloads.mined(spark, data, "supp_year"), workloads.ranked_matrix(spark, data, "supp_year")
    rows = {r.what: r for r in cost.predicted_and_counted(greedy.run(x, m).metrics, 2, 4).collect()}
    assert 0.1 < rows["pair_tests"].counted / rows["pair_tests"].predicted < 1.01
    deep = cost.survivors(greedy.hierarchy(x, m, levels=3).metrics, greedy.run(x, m).metrics).orderBy("groups").collect()
    assert [r.groups for r in deep] == [1, 2, 4, 8] and all(0 < r.p <= 1 and r.counted_ratio > 0 for r in deep)
    assert deep[0].counted_ratio == max(r.counted_ratio for r in deep)


def test_planted_matrix_of_the_published_size(spark):
    """At 60 objects and 5 attributes: noise breaks what was planted into many strict clusters, merging brings it together, and
    more of the merged clusters have more than six strong categories."""
    rows = {r.model: r for r in workloads.QUERIES["strong_distribution__planted"](spark, "").where("n_strong is null").collect()}
    assert workloads.planted_matrix(spark).count() == 799 and rows["strict"].clusters > 100
    assert rows["basic"].clusters < rows["strict"].clusters and abs(rows["basic"].clusters - rows["hierarchical"].clusters) < 0.2 * rows["strict"].clusters
    share = {k: r.above / r.clusters for k, r in rows.items()}
    assert share["basic"] >= share["strict"] and share["hierarchical"] >= share["strict"]


def test_strong_categories_of_a_planted_matrix(spark):
    rows = [(i, [float((i * 37 + a * 11) % 101) for a in range(6)]) for i in range(400)]
    base = spark.createDataFrame(rows, "object_id bigint, vals array<double>")
    planted = synth.plant(base, 2, 0.3, 5, 6).cache()
    m = normalise(planted.select("object_id", "vals"))
    x = strict.mine(m, 40, 5)
    cats = planted.select("object_id", F.col("planted").cast("string").alias("category"))
    found = significance.fisher(x.members, cats, m)
    counts = significance.strong(found, x.clusters, 1e-9)
    assert counts.agg(F.max("n_strong")).first()[0] >= 1
    total = significance.distribution(counts, 0).where("n_strong is null").first()
    assert total.clusters == x.clusters.count()
    best = experiments.recovery(x.members, x.clusters, planted).collect()
    assert all(r.object_recall == 1.0 and r.attribute_f1 == 1.0 for r in best)


def test_labels_of_vectors_mean_nothing(spark, data):
    found = significance.fisher(workloads.mined(spark, data, "emb8").members, significance.categories(spark, data, "label"), workloads.ranked_matrix(spark, data, "emb8"))
    assert found.where("log10_p <= -9").count() == 0


def test_turning_points(spark):
    t = synth.trials(spark, 60, seed=2).cache()
    strict_points = {r.trial: r for r in robustness.strict_turning_points(t).collect()}
    tolerant_points = {r.trial: r for r in robustness.tolerant_turning_points(t).collect()}
    held = {}
    for r in t.collect():
        held.setdefault(r.trial, []).append((r.vals, r.noise))
    for trial, rows in held.items():
        vals, noise = (np.array([x[k] for x in rows]) for k in (0, 1))
        s, c = strict_points[trial], tolerant_points[trial]
        assert c.steps >= s.steps

        def fits(steps, model, vals=vals, noise=noise):
            best = rises(vals + math.sqrt(steps * 1e-7) * noise)
            whole = int((best == vals.shape[1]).sum())
            if model == "strict":
                return whole == len(vals)
            return reaches(best, vals.shape[1], fraction("0.6")).all() and reaches(whole, len(vals), fraction("0.2"))

        for point, model in ((s, "strict"), (c, "tolerant")):
            assert not fits(point.steps * (1 + 1e-9), model)
            assert fits(max(0, point.steps - 1) * (1 - 1e-9), model)
    lead = robustness.gap(robustness.strict_turning_points(t).unionByName(robustness.tolerant_turning_points(t))).first()
    assert 2 < lead.decades < 5
    assert robustness.histogram(robustness.strict_turning_points(t)).agg(F.sum("n")).first()[0] == 60
    fresh = robustness.fresh_turning_points(t.where("trial < 8")).groupBy("model").agg(F.median("sigma_star").alias("s")).collect()
    by = {r.model: r.s for r in fresh}
    assert by["strict"] < by["tolerant"]


def test_draws_do_not_depend_on_partitions(spark):
    a = synth.trials(spark, 5).orderBy("trial", "object_id").collect()
    b = synth.trials(spark, 5).repartition(7).orderBy("trial", "object_id").collect()
    assert a == b
    draws = [r[0] for r in spark.range(20000).select(synth.normal(3, F.col("id"))).collect()]
    assert abs(np.mean(draws)) < 0.03 and abs(np.std(draws) - 1) < 0.03


def test_merged_cluster_against_its_leaves(spark, data):
    x, r = workloads.mined(spark, data, "supp_year"), workloads.merged(spark, data, "supp_year")
    roots = lineage.leaves(r.lineage, r.clusters)
    got = lineage.compare(roots, r.members, x.members, significance.categories(spark, data, "region"), workloads.ranked_matrix(spark, data, "supp_year"))
    assert got.count() and got.where("log10_p > 0").count() == 0
    assert roots.select("leaf").distinct().count() == x.clusters.count()


def test_likeness_of_equal_results_is_one(spark, data):
    r = workloads.merged(spark, data, "supp_year")
    assert experiments.likeness(r.members, r.members).where("similarity < 1").count() == 0


def test_matrices_have_declared_widths(spark, data):
    for name, attrs in ATTRS.items():
        widths = matrix(spark, data, name).select(F.size("vals")).distinct().collect()
        assert [w[0] for w in widths] == [len(attrs)], name


def test_missing_policies(spark):
    df = spark.createDataFrame([(0, [1.0, float("nan"), 2.0]), (1, [3.0, 1.0, 2.0])], "object_id bigint, vals array<double>")
    assert normalise(df, "drop_object").count() == 1
    assert normalise(df, "fill", fill=9.0).orderBy("object_id").first().ranks == [0, 2, 1]
    assert normalise(df).orderBy("object_id").first().ranks == [0, None, 1]
    with pytest.raises(ValueError):
        normalise(df, "x")


def test_scans_read_only_what_is_asked(spark, data):
    plan = matrix(spark, data, "supp_year")._jdf.queryExecution().executedPlan().toString()
    scan = plan[plan.index("ReadSchema") :]
    assert "l_suppkey" in scan and "l_quantity" not in scan.split("\n")[0]
    filtered = load(spark, data, "lineitem").where("l_quantity > 10").select("l_suppkey")
    assert "GreaterThan(l_quantity,10.0)" in filtered._jdf.queryExecution().executedPlan().toString()


def test_no_cartesian_product_and_partial_counts(spark, data):
    x = workloads.mined(spark, data, "supp_year")
    plan = merge.overlap_counts(x.clusters, x.members, "0.2")._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan
    pairs = strict.pair_counts(workloads.ranked_matrix(spark, data, "supp_year"))._jdf.queryExecution().executedPlan().toString()
    assert "partial_count" in pairs
