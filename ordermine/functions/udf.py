"""The same methods as functions for SQL, user-defined aggregates and table functions."""

from __future__ import annotations

import math
from collections import Counter
from decimal import Decimal
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ordermine.operators.kernel import rises

#: Registered as they are; their bodies are built-in expressions, so the optimiser sees through them.
SQL_FUNCTIONS = {
    "om_follows": (
        "vals ARRAY<DOUBLE>, ord ARRAY<INT>",
        "BOOLEAN",
        "IF(size(ord) > 1, forall(sequence(1, greatest(size(ord) - 1, 1)), k -> coalesce(get(vals, get(ord, k - 1)) < get(vals, get(ord, k)), false)), get(vals, get(ord, 0)) IS NOT NULL)",
    ),
    "om_adhesion": (
        "n_core BIGINT, n_union BIGINT, lcs INT, length INT",
        "DOUBLE",
        "CAST(n_core * lcs AS DOUBLE) / CAST(n_union * length AS DOUBLE)",
    ),
}


@F.pandas_udf(T.IntegerType())
def om_lis(values: pd.Series) -> pd.Series:
    """Longest strictly rising subsequence of an array of doubles; nulls take no part."""
    return pd.Series([0 if v is None or not len(v) else int(rises(np.array([v], float))[0]) for v in values])


@F.pandas_udf(T.IntegerType())
def om_lcs(one: pd.Series, other: pd.Series) -> pd.Series:
    """Longest common subsequence of two orders."""
    out = []
    for a, b in zip(one, other, strict=True):
        place = {int(x): k for k, x in enumerate(b)}
        shared = [place[int(x)] for x in a if int(x) in place]
        out.append(int(rises(np.array([shared], float))[0]) if shared else 0)
    return pd.Series(out)


@F.pandas_udf(T.StringType())
def vote_agg(ords: pd.Series) -> str:
    """The most frequent order of a group as comma-joined indices; ties go to the least. A reference for the vote."""
    ballots = Counter(tuple(map(int, o)) for o in ords if o is not None)
    if not ballots:
        return ""
    return ",".join(map(str, min(ballots, key=lambda o: (-ballots[o], o))))


@F.pandas_udf(T.DoubleType())
def fisher_p(k: pd.Series, m: pd.Series, total: pd.Series, universe: pd.Series) -> pd.Series:
    """P-value of k or more hits, from log-gamma: a second route to the exact test."""

    def choose(n: int, r: int) -> float:
        return math.lgamma(n + 1) - math.lgamma(r + 1) - math.lgamma(n - r + 1)

    out = []
    for a, b, c, n in zip(k, m, total, universe, strict=True):
        logs = [choose(c, i) + choose(n - c, b - i) - choose(n, b) for i in range(int(a), int(min(b, c)) + 1)]
        top = max(logs, default=-math.inf)
        out.append(min(1.0, math.exp(top) * sum(math.exp(x - top) for x in logs)) if logs else 0.0)
    return pd.Series(out)


@F.udtf(returnType=T.StructType([T.StructField("ord", T.ArrayType(T.IntegerType()))]))
class SubOrders:
    """All sub-orders of length k of an order."""

    def eval(self, ord: list, k: int):
        for part in combinations(ord, k):
            yield (list(part),)


@F.udtf(returnType=T.StructType([T.StructField("m", T.IntegerType()), T.StructField("orders", T.DecimalType(38, 0))]))
class OrderSpace:
    """The number of orders of each length over n attributes."""

    def eval(self, n: int):
        for m in range(1, n + 1):
            yield m, Decimal(math.perm(n, m))


def register(spark: SparkSession) -> list[str]:
    """Make everything callable from SQL; returns the names."""
    for name, (arguments, kind, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {kind} RETURN {body}")
    for name, f in (("om_lis", om_lis), ("om_lcs", om_lcs), ("vote_agg", vote_agg), ("fisher_p", fisher_p)):
        spark.udf.register(name, f)
    spark.udtf.register("suborders", SubOrders)
    spark.udtf.register("order_space", OrderSpace)
    return [*SQL_FUNCTIONS, "om_lis", "om_lcs", "vote_agg", "fisher_p", "suborders", "order_space"]
