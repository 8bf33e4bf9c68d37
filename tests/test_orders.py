"""Worked orders, likeness and support predicates."""

from itertools import combinations, permutations

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from ordermine.functions import orders as O
from ordermine.functions.udf import om_lcs, om_lis, register, vote_agg
from ordermine.operators.kernel import lcs_of_orders, rises
from ordermine.schema import fraction, reaches


def brute_lis(values):
    for n in range(len(values), 0, -1):
        for part in combinations(values, n):
            if None not in part and all(x < y for x, y in zip(part, part[1:], strict=False)):
                return n
    return 0


def test_two_worked_orders(spark):
    rows = [(0, [4.0, 1.0, 2.0, 5.0, 3.0]), (1, [7.0, 10.0, 9.0, 5.0, 8.0])]
    df = spark.createDataFrame(rows, "id int, vals array<double>").withColumn("r", O.ranks(F.col("vals")))
    every = F.array(*(F.lit(k) for k in range(5)))
    got = df.orderBy("id").select(O.shown(O.induced_order(F.col("r"), every), list("abcde"))).collect()
    assert [g[0] for g in got] == ["b>c>e>a>d", "d>a>e>c>b"]
    x, y = (F.array(*map(F.lit, o)) for o in ([1, 2, 4, 0, 3], [3, 0, 4, 2, 1]))
    assert spark.range(1).select(O.lcs_orders(x, y)).first()[0] == 1


CASES = [([1, 2, 6, 4, 5], 4), ([5, 4, 3], 1), ([1, 2, 3, 4, 0], 4), ([2, 2, 3], 2), ([], 0), ([None, 1], 1)]


def test_lis_cases_by_three_routes(spark):
    df = spark.createDataFrame([(v, n) for v, n in CASES], "v array<int>, n int")
    got = df.select("n", O.lis(F.col("v")), om_lis(F.transform("v", lambda x: x.cast("double")))).collect()
    assert all(a == b == c for a, b, c in got)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.one_of(st.none(), st.integers(0, 6)), max_size=7))
def test_rises_is_the_longest_rise(values):
    import numpy as np

    row = np.array([[np.nan if v is None else v for v in values]], float).reshape(1, -1)
    assert int(rises(row)[0]) == brute_lis(values)


@settings(max_examples=40, deadline=None)
@given(st.permutations(range(6)), st.permutations(range(6)), st.integers(1, 6), st.integers(1, 6))
def test_lcs_of_orders(one, other, a, b):
    one, other = tuple(one[:a]), tuple(other[:b])
    common = max((len(p) for n in range(7) for p in combinations(one, n) if _inside(p, other)), default=0)
    assert lcs_of_orders(one, other) == common


def _inside(part, whole):
    it = iter(whole)
    return all(x in it for x in part)


def test_lcs_and_witness_columns(spark):
    rows = [(list(a), list(b)) for a in list(permutations(range(4)))[::5] for b in list(permutations(range(4)))[::7]]
    df = spark.createDataFrame(rows, "a array<int>, b array<int>")
    got = df.select("a", "b", O.lcs_orders(F.col("a"), F.col("b")).alias("n"), O.lcs_witness(F.col("a"), F.col("b")).alias("w"), om_lcs("a", "b").alias("u")).collect()
    for r in got:
        assert r.n == r.u == len(r.w) == lcs_of_orders(tuple(r.a), tuple(r.b))
        assert _inside(r.w, r.a) and _inside(r.w, r.b)


def test_follows_null_tie_and_single(spark):
    rows = [([1.0, 2.0, 3.0],), ([1.0, 1.0, 3.0],), ([1.0, None, 3.0],), ([None, None, None],)]
    df = spark.createDataFrame(rows, "vals array<double>").withColumn("r", O.ranks(F.col("vals")))
    col = lambda o: O.follows(F.col("r"), F.array(*map(F.lit, o)))
    got = [tuple(r) for r in df.select(col([0, 1, 2]), col([0, 2]), col([0])).collect()]
    assert got == [(True, True, True), (False, True, True), (False, True, True), (False, False, False)]


def test_ties_by_index(spark):
    df = spark.createDataFrame([([2.0, 1.0, 2.0, None],)], "vals array<double>")
    assert df.select(O.ranks(F.col("vals"), "by_index")).first()[0] == [1, 0, 2, None]
    with pytest.raises(ValueError):
        O.ranks(F.col("vals"), "other")


def test_suborder_and_text_round_trip(spark):
    df = spark.createDataFrame([([0, 2], [0, 1, 2]), ([2, 0], [0, 1, 2])], "a array<int>, b array<int>")
    assert [r[0] for r in df.select(O.is_suborder(F.col("a"), F.col("b"))).collect()] == [True, False]
    names = ["x", "y", "z"]
    assert df.select(O.parsed(O.shown(F.col("b"), names), names)).first()[0] == [0, 1, 2]


def test_exact_thresholds():
    assert reaches(7, 25, fraction("0.28")) and not reaches(7, 25, fraction("0.28"), "exclusive")
    assert reaches(3, 5, fraction("0.6")) and not reaches(3, 5, fraction(0.6), "exclusive")
    for bad in (0, -1, "1.5"):
        with pytest.raises(ValueError):
            fraction(bad)
    with pytest.raises(ValueError):
        reaches(1, 1, fraction("1"), "other")


def test_sql_functions(spark):
    register(spark)
    row = spark.sql("select om_follows(array(1D, 2D, 0D), array(2, 0, 1)) f, om_adhesion(2L, 3L, 4, 5) a, om_lis(array(1D, 3D, 2D)) l").first()
    assert row.f and abs(row.a - 8 / 15) < 1e-12 and row.l == 2
    assert spark.sql("select count(*) n from suborders(array(1, 2, 3), 2)").first().n == 3
    assert spark.sql("select sum(orders) n from order_space(5)").first().n == 325
    df = spark.createDataFrame([([1, 2],), ([2, 1],), ([1, 2],)], "o array<int>")
    assert df.agg(vote_agg("o")).first()[0] == "1,2"
