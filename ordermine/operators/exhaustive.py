"""Every order over few attributes, for comparison: what a greedy result could reach at most.

Full search is exponential, so the width is limited to :data:`WIDEST`.
"""

from __future__ import annotations

from fractions import Fraction
from itertools import permutations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordermine.functions import orders as O
from ordermine.schema import fraction, reaches

WIDEST = 6


def every_order(matrix: DataFrame, least: int = 1) -> DataFrame:
    """``ord``: all orders of at least ``least`` of the matrix's attributes."""
    n = matrix.agg(F.max(F.size("ranks"))).first()[0] or 0
    if n > WIDEST:
        raise ValueError(f"{n} attributes are too many: at most {WIDEST}")
    rows = [(list(p),) for m in range(least, n + 1) for p in permutations(range(n), m)]
    return matrix.sparkSession.createDataFrame(rows, "ord array<int>")


def largest_clusters(matrix: DataFrame, delta_c: str | Fraction, delta_s: str | Fraction, s_min: int, l_min: int, boundary: str = "inclusive") -> DataFrame:
    """Per order that some tolerant cluster of ``s_min`` objects has: ``ord``, ``followers``, ``near`` (objects that meet the
    consistency criterion), ``largest`` (objects of its largest cluster: all followers, and as many near ones as they support)."""
    dc, ds = fraction(delta_c, "delta_c"), fraction(delta_s, "delta_s")
    # At most 1956 orders: the width is checked.
    rows = matrix.join(F.broadcast(every_order(matrix, l_min)))
    follow = O.follows(F.col("ranks"), F.col("ord"))
    near = reaches(O.lcs_object(F.col("ranks"), F.col("ord")), F.size("ord"), dc, boundary)
    per = rows.groupBy("ord").agg(F.count_if(follow).alias("followers"), F.count_if(near | follow).alias("near"))
    bound = F.col("followers") * ds.denominator
    most = F.floor(bound / ds.numerator) if boundary == "inclusive" else F.ceil(bound / ds.numerator) - 1
    return per.withColumn("largest", F.least("near", most)).where((F.col("followers") > 0) & (F.col("largest") >= s_min))
