"""The tolerant model: clusters of which a fraction follows the order and the rest comes near it."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordermine.functions import orders as O
from ordermine.schema import fraction, reaches


def check(
    matrix: DataFrame,
    clusters: DataFrame,
    members: DataFrame,
    delta_c: str | Fraction,
    delta_s: str | Fraction,
    boundary: str = "inclusive",
) -> DataFrame:
    """Per cluster (``seq``, ``ord``; members ``seq``, ``object_id``): ``n_objects``, ``n_core``, ``min_lcs``, and whether it
    is ``consistent``, ``supported`` and ``valid``, from raw ranks."""
    dc, ds = fraction(delta_c, "delta_c"), fraction(delta_s, "delta_s")
    rows = members.select("seq", "object_id").join(clusters.select("seq", "ord"), "seq").join(matrix, "object_id")
    per = rows.groupBy("seq").agg(
        F.count("*").alias("n_objects"),
        F.count_if(O.follows(F.col("ranks"), F.col("ord"))).alias("n_core"),
        F.min(O.lcs_object(F.col("ranks"), F.col("ord"))).alias("min_lcs"),
        F.first(F.size("ord")).alias("_len"),
    )
    consistent = reaches(F.col("min_lcs"), F.col("_len"), dc, boundary)
    supported = reaches(F.col("n_core"), F.col("n_objects"), ds, boundary)
    return per.select(
        "seq",
        "n_objects",
        "n_core",
        "min_lcs",
        consistent.alias("consistent"),
        supported.alias("supported"),
        (consistent & supported).alias("valid"),
    )


def core(matrix: DataFrame, clusters: DataFrame, members: DataFrame) -> DataFrame:
    """``seq``, ``object_id`` of the members that follow their cluster's order."""
    rows = members.select("seq", "object_id").join(clusters.select("seq", "ord"), "seq").join(matrix, "object_id")
    return rows.where(O.follows(F.col("ranks"), F.col("ord"))).select("seq", "object_id")
