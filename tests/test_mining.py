"""Phase 1 and Phase 2 on worked examples and against brute force."""

import random
from collections import Counter
from fractions import Fraction
from itertools import combinations, permutations

import pytest
from pyspark.sql import functions as F

from ordermine import storage
from ordermine.operators import exhaustive, experiments, greedy, lineage, merge, strict, tolerant
from ordermine.plans import workloads
from ordermine.schema import COUNTERS, LINEAGE
from ordermine.sources.matrices import normalise

BROKEN = [(0, [1, 2, 6, 4, 5]), (1, [1, 2, 3, 4, 5]), (2, [1, 2, 3, 4, 5]), (3, [1, 2, 3, 4, 0])]


def table(spark, rows):
    rows = [(i, [None if v is None else float(v) for v in vals]) for i, vals in rows]
    return normalise(spark.createDataFrame(rows, "object_id bigint, vals array<double>")).cache()


def brute(rows, s_min, l_min):
    """Closed clusters from all orders of all objects."""
    held = {}
    for i, vals in rows:
        there = [a for a, v in enumerate(vals) if v is not None and v == v]
        for n in range(1, len(there) + 1):
            for part in combinations(there, n):
                if len({vals[a] for a in part}) == n:
                    held.setdefault(tuple(sorted(part, key=lambda a: vals[a])), set()).add(i)
    held = {o: x for o, x in held.items() if len(x) >= s_min}
    shorter = Counter()
    for o, x in held.items():
        for k in range(len(o)):
            part = o[:k] + o[k + 1 :]
            shorter[part] = max(shorter[part], len(x))
    return [(o, held[o]) for o in sorted(held) if len(o) >= l_min and shorter[o] < len(held[o])]


def found(mined):
    who = {}
    for r in mined.members.collect():
        who.setdefault(r.seq, set()).add(r.object_id)
    return [(tuple(r.ord), who[r.seq]) for r in mined.clusters.orderBy("seq").collect()]


def noisy(seed, n=14, width=5, holes=0.0, ties=False):
    draw = random.Random(seed)
    cell = lambda: None if draw.random() < holes else (draw.randint(0, 4) if ties else draw.random())
    return [(i, [cell() for _ in range(width)]) for i in range(n)]


@pytest.mark.parametrize("strategy", ["occurrence", "bitwords", "two_pass", "dfs"])
@pytest.mark.parametrize("rows", [noisy(1), noisy(2, holes=0.2), noisy(3, ties=True)], ids=["plain", "holes", "ties"])
def test_strategies_equal_brute_force(spark, strategy, rows):
    assert found(strict.mine(table(spark, rows), 3, 2, strategy=strategy)) == brute(rows, 3, 2)


def test_broken_cluster(spark):
    m = table(spark, BROKEN)
    mined = strict.mine(m, 2, 4)
    assert found(mined) == [((0, 1, 2, 3), {1, 2, 3}), ((0, 1, 2, 3, 4), {1, 2}), ((0, 1, 3, 4), {0, 1, 2})]
    assert strict.mine(m, 2, 4, "objects").clusters.count() == 6
    r = greedy.run(mined, m, "0.6", "0.5")
    one = r.clusters.collect()
    assert [(tuple(c.ord), c.n_objects, c.n_core) for c in one] == [((0, 1, 2, 3, 4), 4, 2)]
    count = r.metrics.first()
    assert (count.overlap_tests, count.merges) == (4, 2)
    assert [round(e.adhesion, 4) for e in r.lineage.orderBy("step", "parent").collect()] == [0.5333, 0.5333, 0.4, 0.4]
    assert {x.object_id: x.lcs_len for x in r.members.collect()} == {0: 4, 1: 5, 2: 5, 3: 4}
    assert greedy.run(mined, m, "0.6", "0.5", boundary="exclusive").clusters.count() == 2
    far = greedy.distributed(mined, m, "0.6", "0.5")
    assert [(tuple(c.ord), c.n_objects, c.n_core) for c in far.clusters.collect()] == [((0, 1, 2, 3, 4), 4, 2)]
    assert sorted(x.leaf for x in lineage.leaves(r.lineage, r.clusters).collect()) == [0, 1, 2]
    assert lineage.trace(r.lineage, one[0].seq).count() == 4


def test_depth_first_numbering(spark):
    rows = [(i, list(p)) for i, p in enumerate(permutations([1, 2, 3]))]
    orders = [o for o, _ in found(strict.mine(table(spark, rows), 1, 1, "objects"))]
    assert len(orders) == 15 and orders == sorted(orders) and orders[1:5] == [(0, 1), (0, 1, 2), (0, 2), (0, 2, 1)]


@pytest.mark.parametrize("rows,s,l", [([], 1, 1), ([(0, [1])], 1, 1), ([(0, [1, 1]), (1, [2, 2])], 1, 2), ([(0, [None, None])], 1, 1), ([(0, [float("nan"), 1])], 1, 1), ([(0, [1, 2])], 5, 1), ([(0, [1, 2])], 1, 9)])
def test_edges(spark, rows, s, l):
    for strategy in ("occurrence", "dfs"):
        m = table(spark, rows)
        mined = strict.mine(m, s, l, strategy=strategy)
        assert found(mined) == brute([(i, [None if v is None else v for v in x]) for i, x in rows], s, l)
        assert greedy.run(mined, m).clusters.count() == mined.clusters.count()


def test_bad_parameters(spark):
    m = table(spark, BROKEN)
    mined = strict.mine(m, 2, 4)
    for bad in (lambda: strict.mine(m, 0, 1), lambda: strict.mine(m, 1, 1, strategy="x"), lambda: greedy.run(mined, m, "1.2"), lambda: greedy.hierarchy(mined, m, levels=1, stop_groups=4), lambda: greedy.distributed(mined, m, mode="x")):
        with pytest.raises(ValueError):
            bad()


def slow_greedy(clusters, rows, dc, ds):
    """Greedy merging in another style: every round tests all pairs afresh with plain sets."""
    vals = dict(rows)
    dc, ds = Fraction(dc), Fraction(ds)

    def rise(x, order):
        best = 0
        for n in range(len(order), 0, -1):
            if any(all(vals[x][a] < vals[x][b] for a, b in zip(p, p[1:], strict=False)) for p in combinations(order, n)):
                best = n
                break
        return best

    def test(a, b):
        attrs = sorted(set(a[0]) | set(b[0]))
        union = a[1] | b[1]
        votes = Counter(tuple(sorted(attrs, key=lambda t: vals[x][t])) for x in a[2] & b[2])
        if not votes:
            return None
        order = min(votes, key=lambda o: (-votes[o], o))
        core = {x for x in union if rise(x, order) == len(order)}
        if len(core) < ds * len(union) or any(rise(x, order) < dc * len(order) for x in union):
            return None
        shared = max(n for n in range(len(a[0]) + 1) for p in combinations(a[0], n) if _sub(p, b[0]))
        return Fraction(len(core) * shared, len(union) * len(order)), order, union, core

    live = [(o, set(x), set(x)) for o, x in clusters]
    alive = list(range(len(live)))
    while True:
        options = [(t[0], -i, -j, t) for i, j in combinations(alive, 2) if (t := test(live[i], live[j]))]
        if not options:
            return sorted((live[k][0], frozenset(live[k][1]), frozenset(live[k][2])) for k in alive)
        _, i, j, t = max(options, key=lambda x: x[:3])
        alive = [k for k in alive if k not in (-i, -j)] + [len(live)]
        live.append((t[1], t[2], t[3]))


def _sub(part, whole):
    it = iter(whole)
    return all(x in it for x in part)


def final(r):
    who, core = {}, {}
    for x in r.members.collect():
        who.setdefault(x.seq, set()).add(x.object_id)
        core.setdefault(x.seq, set())
        if x.in_core:
            core[x.seq].add(x.object_id)
    return sorted((tuple(c.ord), frozenset(who[c.seq]), frozenset(core[c.seq])) for c in r.clusters.collect())


@pytest.mark.parametrize("seed", [5, 6])
def test_greedy_equals_plain_greedy(spark, seed):
    rows = noisy(seed, n=12, width=5)
    m = table(spark, rows)
    mined = strict.mine(m, 3, 3)
    want = slow_greedy(brute(rows, 3, 3), rows, "0.6", "0.3")
    base = greedy.run(mined, m, "0.6", "0.3")
    assert final(base) == want
    assert final(greedy.run(mined, m, "0.6", "0.3", prefilter=False)) == want
    assert final(greedy.run(mined, m, "0.6", "0.3", retire=False)) == want
    assert base.clusters.count() == mined.clusters.count() - base.metrics.first().merges


def test_distributed_rounds_equal_the_kernel(spark):
    rows = noisy(26, n=9, width=4)
    m = table(spark, rows)
    mined = strict.mine(m, 3, 3)
    base = greedy.run(mined, m, "0.6", "0.4")
    assert 0 < base.metrics.first().merges < 8
    assert final(greedy.distributed(mined, m, "0.6", "0.4")) == final(base)


def test_hierarchy_on_a_table(spark, data):
    m = workloads.ranked_matrix(spark, data, "supp_year")
    mined = workloads.mined(spark, data, "supp_year")
    for levels in (0, 3):
        r = greedy.hierarchy(mined, m, levels=levels)
        assert tolerant.check(m, r.clusters, r.members, "0.6", "0.2").where("not valid").count() == 0
        # Every follower of a result's order in the whole table is in its core.
        assert r.clusters.join(strict.support(m, r.clusters), "ord").where("n <> n_core").count() == 0
        full = greedy.hierarchy(mined, m, levels=levels, skip_failed=False)
        assert final(r) == final(full)
        total = r.metrics.agg(F.sum("merges")).first()[0]
        assert r.clusters.count() == mined.clusters.count() - total
    few = greedy.hierarchy(mined, m, levels=3, stop_groups=4)
    assert few.clusters.count() >= r.clusters.count()


def test_metrics_count_the_clusters_that_came_in(spark, data):
    """Not the children born on the way: each level takes in what the one below left."""
    mined = workloads.mined(spark, data, "supp_year")
    for levels in (0, 3):
        r = workloads.merged(spark, data, "supp_year", levels)
        into = mined.clusters.count()
        for row in r.metrics.orderBy(F.desc("level")).collect():
            assert row.clusters_in == into and row.clusters_out == into - row.merges
            into = row.clusters_out
        assert into < mined.clusters.count()
        assert workloads.QUERIES[f"hierarchy_{levels}_conserved__supp_year"](spark, data).first().conserved


def test_more_groups_than_clusters(spark):
    m = table(spark, BROKEN)
    mined = strict.mine(m, 2, 4)
    assert greedy.hierarchy(mined, m, "0.6", "0.5", levels=4).clusters.count() == 1


def test_retired_clusters_come_back_with_a_sibling(spark):
    """Lone in its first group, mergeable in the next."""
    m = table(spark, BROKEN)
    mined = strict.mine(m, 2, 4)
    r = greedy.hierarchy(mined, m, "0.6", "0.5", levels=2)
    first = r.metrics.orderBy(F.desc("level")).first()
    assert first.retired > 0 and r.clusters.count() == 1


def test_support_of_one_is_the_strict_model(spark, data):
    m = workloads.ranked_matrix(spark, data, "supp_year")
    r = greedy.run(workloads.mined(spark, data, "supp_year"), m, "0.6", "1")
    assert r.clusters.where("n_core <> n_objects").count() == 0


def test_mutual_best_results_are_valid(spark, data):
    m = workloads.ranked_matrix(spark, data, "user_type")
    r = greedy.distributed(workloads.mined(spark, data, "user_type"), m, mode="mutual_best")
    assert tolerant.check(m, r.clusters, r.members, "0.6", "0.2").where("not valid").count() == 0


def test_two_overlap_routes_agree(spark, data):
    x = workloads.mined(spark, data, "supp_year")
    a = merge.overlap_pairs(x.clusters, x.members, "0.2").collect()
    b = merge.overlap_pairs_bits(x.clusters, x.members, "0.2").collect()
    assert sorted(map(tuple, a)) == sorted(map(tuple, b)) and a


def test_lower_thresholds_merge_more(spark, data):
    x, m = workloads.mined(spark, data, "supp_year"), workloads.ranked_matrix(spark, data, "supp_year")
    rows = experiments.sweep(x, m, ["0.6"], ["0.2", "0.5"]).orderBy("delta_s").collect()
    assert rows[0].final_clusters <= rows[1].final_clusters and rows[0].prefiltered_pct <= rows[1].prefiltered_pct
    with pytest.warns(UserWarning):
        experiments.advise(100, 10, 4, 0.9, 0.6)


def test_partitions_do_not_matter(spark):
    rows = noisy(9)
    base = found(strict.mine(table(spark, rows), 3, 2))
    for n in (1, 7):
        assert found(strict.mine(table(spark, rows[::-1]).repartition(n), 3, 2, strategy="occurrence")) == base


def test_monotone_values_and_pregroup(spark):
    rows = noisy(4)
    grown = [(i, [2 * v + 1 for v in vals]) for i, vals in rows]
    assert found(strict.mine(table(spark, rows), 3, 2)) == found(strict.mine(table(spark, grown), 3, 2))
    wide = spark.createDataFrame([(0, [1.0, 1.05, 2.0, None])], "object_id bigint, vals array<double>")
    assert strict.pregroup(wide, 0.1).first().ranks == [0, 0, 1, None]
    assert strict.pregroup(wide, 0.01).first().ranks == [0, 1, 2, None]


def test_greedy_stays_under_the_exhaustive_bound(spark):
    rows = noisy(11, n=12, width=5)
    m = table(spark, rows)
    bound = {tuple(r.ord): r for r in exhaustive.largest_clusters(m, "0.6", "0.3", 3, 3).collect()}
    vals = dict(rows)
    for o, r in list(bound.items())[::17]:
        assert r.followers == sum(all(v[a] < v[b] for a, b in zip(o, o[1:], strict=False)) for v in vals.values())
    result = greedy.run(strict.mine(m, 3, 3), m, "0.6", "0.3")
    for c in result.clusters.collect():
        assert c.n_objects <= bound[tuple(c.ord)].largest and c.n_core == bound[tuple(c.ord)].followers
    with pytest.raises(ValueError):
        exhaustive.every_order(table(spark, [(0, list(range(9)))]))


def test_plan_costs_are_counted(spark, data):
    m = workloads.ranked_matrix(spark, data, "cust_prio")
    counted = experiments.spark_cost(strict.pair_counts(m))
    assert counted["shuffle_bytes"] > 0 and counted["bytes_read"] > 0 and counted["rows_made"] > 0


def test_two_pass_in_many_partitions_and_dfs_bound(spark, monkeypatch):
    rows = noisy(21, n=60, width=5)
    m = table(spark, rows)
    monkeypatch.setattr(strict, "LEAST_LOCAL", 3)
    assert found(strict.mine(m, 9, 2, strategy="two_pass")) == brute(rows, 9, 2)
    monkeypatch.setattr(strict, "MAX_DFS_CELLS", 100)
    with pytest.raises(ValueError, match="cells"):
        strict.mine(m, 9, 2, strategy="dfs")


def test_members_and_support_without_comparing_objects_with_orders(spark):
    rows = noisy(22, n=70, width=5, holes=0.1)
    m = table(spark, rows)
    vals = dict(rows)
    orders = [[0], [3], [0, 1], [2, 1, 0], [4, 3, 2, 1, 0], [1, 4, 2]]
    follow = lambda i, o: all(vals[i][a] is not None for a in o) and all(vals[i][a] < vals[i][b] for a, b in zip(o, o[1:], strict=False))
    given = spark.createDataFrame([(k, o) for k, o in enumerate(orders)], "seq bigint, ord array<int>")
    got = {tuple(r.ord): r.n for r in strict.support(m, given).collect()}
    assert got == {tuple(o): sum(follow(i, o) for i in vals) for o in orders}
    who = {(r.seq, r.object_id) for r in strict.followers(m, given).collect()}
    assert who == {(k, i) for k, o in enumerate(orders) for i in vals if follow(i, o)}
    for df in (strict.support(m, given), strict.followers(m, given), strict.mine(m, 9, 2, strategy="occurrence").members):
        assert "NestedLoop" not in df._jdf.queryExecution().executedPlan().toString()


def test_candidates_have_only_frequent_parts(spark):
    orders = [(0, 1, 2), (1, 2, 3), (0, 2, 3), (0, 1, 3), (1, 2, 0), (2, 3, 4)]
    frequent = spark.createDataFrame([(list(o), 5) for o in orders], "ord array<int>, n bigint")
    got = {(tuple(r.ord), x) for r in strict.candidates(frequent, 3).collect() for x in r.nexts}
    assert got == {((0, 1, 2), 3)}


def random_clusters(draw, n, objects):
    """Clusters with cores, a few objects in nearly all of them."""
    out = []
    for k in range(n):
        who = set(draw.sample(range(objects), draw.randrange(3, 25))) | {0, 1}
        core = {x for x in who if draw.random() < 0.7} or {0}
        out.append((k, who, core))
    return out


@pytest.mark.parametrize("delta", ["0.1", "0.34", "1"])
def test_pair_tests_equal_sets(spark, monkeypatch, delta):
    monkeypatch.setattr(merge, "SIDE", 16)
    some = random_clusters(random.Random(8), 70, 60)
    some += [(70 + k, set(some[k][1]), set(some[k][1])) for k in range(3)]
    some += [(80 + k, set(some[k][1]), set(some[k][1])) for k in range(3)]
    clusters = spark.createDataFrame([(k, [0, 1], len(w), len(c)) for k, w, c in some], "seq bigint, ord array<int>, n_objects bigint, n_core bigint")
    members = spark.createDataFrame([(k, x, x in c, 2) for k, w, c in some for x in w], "seq bigint, object_id bigint, in_core boolean, lcs_len int")
    d = Fraction(delta)
    for boundary in ("inclusive", "exclusive"):
        want = set()
        for (i, w, c), (j, v, e) in combinations(some, 2):
            n, u = len(c & e), len(w | v)
            if n and (n >= d * u if boundary == "inclusive" else n > d * u):
                want.add((i, j, n, u))
        assert {tuple(r) for r in merge.overlap_pairs(clusters, members, delta, boundary).collect()} == want
        assert {tuple(r) for r in merge.overlap_pairs_bits(clusters, members, delta, boundary).collect()} == want


def test_a_hot_object_makes_no_pairs_by_itself(spark):
    """Two thousand clusters that share one object and nothing else."""
    rows = [(k, x, True, 2) for k in range(2000) for x in (0, 1 + 5 * k, 2 + 5 * k, 3 + 5 * k, 4 + 5 * k)]
    members = spark.createDataFrame(rows, "seq bigint, object_id bigint, in_core boolean, lcs_len int")
    clusters = spark.createDataFrame([(k, [0, 1], 5, 5) for k in range(2000)], "seq bigint, ord array<int>, n_objects bigint, n_core bigint")
    assert merge.overlap_candidates(clusters, members, "0.4").count() == 0


def test_components_give_the_flat_result(spark):
    for seed in (5, 31):
        rows = noisy(seed, n=14, width=5)
        m = table(spark, rows)
        mined = strict.mine(m, 3, 3)
        base = greedy.run(mined, m, "0.6", "0.4")
        parts = greedy.by_component(mined, m, "0.6", "0.4")
        assert final(parts) == final(base) and parts.metrics.first().merges == base.metrics.first().merges
        assert parts.metrics.first().clusters_in == base.metrics.first().clusters_in


def test_distributed_counters_are_the_kernels(spark):
    rows = noisy(26, n=9, width=4)
    m = table(spark, rows)
    mined = strict.mine(m, 3, 3)
    want = greedy.run(mined, m, "0.6", "0.4", retire=False).metrics.first().asDict()
    got = greedy.distributed(mined, m, "0.6", "0.4").metrics.first().asDict()
    assert {c: got[c] for c in COUNTERS} == {c: want[c] for c in COUNTERS} and got["merges"] > 0


def test_kernel_of_many_attributes_and_its_bound(spark):
    width = 300
    up, down = list(range(width)), [float(width - k) for k in range(width)]
    swapped = [1, 0, *range(2, width)]
    m = table(spark, [(0, up), (1, up), (2, swapped), (3, down)])
    clusters = spark.createDataFrame([(0, [*range(250, 280)], 3, 3), (1, [*range(260, 299)], 3, 3)], "seq bigint, ord array<int>, n_objects bigint, n_core bigint")
    members = strict.followers(m, clusters)
    mined = strict.Mined(clusters, members)
    r = greedy.run(mined, m, "0.6", "0.5")
    assert [(c.ord, c.n_objects, c.n_core) for c in r.clusters.collect()] == [([*range(250, 299)], 3, 3)]
    with pytest.raises(Exception, match="more than 1000"):
        greedy.run(mined, m, "0.6", "0.5", max_bytes=1000).clusters.count()


def test_lineage_of_roots_below_roots(spark):
    edges = [(10, 0), (10, 1), (11, 2), (11, 3), (12, 10), (12, 4), (13, 12), (13, 11), (20, 5), (20, 6)]
    table_ = spark.createDataFrame([(c, p, 1, 0, 0.5) for c, p in edges], LINEAGE)
    roots = spark.createDataFrame([(13,), (10,), (20,), (7,)], "seq bigint")
    got = {(r.root, r.leaf) for r in lineage.leaves(table_, roots).collect()}
    assert got == {*((13, k) for k in range(5)), (10, 0), (10, 1), (20, 5), (20, 6), (7, 7)}
    depth = {(r.child, r.parent): r.depth for r in lineage.trace(table_, 13).collect()}
    assert depth == {(13, 12): 1, (13, 11): 1, (12, 10): 2, (12, 4): 2, (11, 2): 2, (11, 3): 2, (10, 0): 3, (10, 1): 3}
    chain = spark.createDataFrame([(k + 1, k, 1, 0, 0.5) for k in range(40)], LINEAGE)
    assert lineage.trace(chain, 40).count() == 40


def test_cleared_tables_are_made_again(spark, data):
    before = workloads.mined(spark, data, "user_type").clusters.count()
    storage.clear(spark)
    assert workloads.mined(spark, data, "user_type").clusters.count() == before


def test_the_earlier_miner_loses_clusters(spark, data):
    rows = {r.miner: r for r in workloads.QUERIES["earlier_miner__supp_year"](spark, data).collect()}
    assert rows["grouped"].lost > 0 and rows["ours"].lost == rows["unordered"].lost == 0


def test_a_sweep_packs_its_clusters_once(spark, monkeypatch):
    m = table(spark, BROKEN)
    mined = strict.mine(m, 2, 4)
    calls, pack = [], greedy.pack
    monkeypatch.setattr(greedy, "pack", lambda *x: calls.append(x[2:]) or pack(*x))
    rows = experiments.sweep(mined, m, ["0.6", "0.8"], ["0.2", "0.5"]).collect()
    assert calls == [(1, "fifo")]
    for r in rows:
        alone = greedy.run(mined, m, r.delta_c, r.delta_s)
        assert r.final_clusters == alone.clusters.count() and r.merge_tests == alone.metrics.first().merge_tests
    assert [(r.delta_c, r.delta_s) for r in rows] == [("0.6", "0.2"), ("0.6", "0.5"), ("0.8", "0.2"), ("0.8", "0.5")]
