"""Cost models and the size of the search space."""

from __future__ import annotations

import math
from decimal import Decimal

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T


def order_space(spark: SparkSession, n: int) -> DataFrame:
    """``m``, ``orders`` of length m over n attributes, and their running ``total``, as exact decimals (n up to 30)."""
    if not 1 <= n <= 30:
        raise ValueError("n is 1 to 30: beyond that the total has more than 38 digits")
    rows, total = [], 0
    for m in range(1, n + 1):
        total += math.perm(n, m)
        rows.append((m, math.perm(n, m), total))
    kind = T.StructType(
        [T.StructField("m", T.IntegerType()), T.StructField("orders", T.DecimalType(38, 0)), T.StructField("total", T.DecimalType(38, 0))]
    )
    return spark.createDataFrame([(m, Decimal(a), Decimal(b)) for m, a, b in rows], kind)


def order_space_total(n: int) -> int:
    """All orders over all subsets of n attributes."""
    return sum(math.perm(n, m) for m in range(1, n + 1))


def hierarchy_ratio(p: float, n: int, form: str = "exact") -> float:
    """Cost of an n-level hierarchy over that of the flat run, if a fraction p of the clusters survives each level.

    ``exact`` is the sum over levels k of p^(2(n-k)) / 2^k. ``printed`` is the published closed form, which drops a term.
    """
    if not 0 < p <= 1 or n < 0:
        raise ValueError("p is in (0, 1] and n at least 0")
    if form == "exact":
        return sum(p ** (2 * (n - k)) / 2**k for k in range(n + 1))
    if form != "printed":
        raise ValueError(f"form is exact or printed, not {form}")
    return 2 * p ** (2 * n + 2) / (2 * p * p - 1) if 2 * p * p != 1 else math.inf


def hierarchy_ratios(spark: SparkSession, ps: list[float], ns: list[int]) -> DataFrame:
    """``p``, ``n``, ``exact``, ``printed`` over a grid."""
    return ratios_of(spark.createDataFrame([(p, n) for p in ps for n in ns], "p double, n int"))


def ratios_of(grid: DataFrame) -> DataFrame:
    """The same for each ``p``, ``n`` of a table."""
    level = F.sequence(F.lit(0), F.col("n"))
    exact = F.aggregate(level, F.lit(0.0), lambda s, k: s + F.pow("p", 2 * (F.col("n") - k)) / F.pow(F.lit(2.0), k))
    square = 2 * F.col("p") * F.col("p") - 1
    return grid.select("p", "n", exact.alias("exact"), (2 * F.pow("p", 2 * F.col("n") + 2) / square).alias("printed"))


def basic_operations(n: int, s_min: int, l_min: int, pass_rate: float) -> dict[str, float]:
    """Operations that the flat run is predicted to make: pair tests before and during merging, and queue work."""
    pairs = n * (n - 1) / 2
    later = n * (n - 1)
    mean = s_min + pass_rate * s_min * l_min**2
    return {
        "pair_tests": pairs + later,
        "test_operations": (pairs + later) * mean,
        "queue_operations": pass_rate * (pairs + later) * max(1.0, math.log2(max(n, 2))),
    }


def chance_lift(objects: int, s_min: int, l_min: int) -> float:
    """``s_min`` over the followers that an order of length l_min has by chance among independent values."""
    return s_min / (objects / math.factorial(l_min)) if objects else math.inf


def survivors(deep: DataFrame, flat: DataFrame) -> DataFrame:
    """Per level of a hierarchical run: the fraction ``p`` of its clusters that survive it, the share of the flat run's pair
    tests that were made up to and with it, and what the model gives for the mean fraction so far."""
    top = deep.agg(F.max("level")).first()[0] or 0
    upto = W.orderBy(F.desc("level")).rowsBetween(W.unboundedPreceding, 0)
    rows = deep.withColumn("p", F.col("clusters_out") / F.col("clusters_in")).withColumn("depth", F.lit(top) - F.col("level"))
    mean = F.pow(F.exp(F.sum(F.log("p")).over(upto)), 1 / (F.col("depth") + 1))
    whole = flat.agg(F.sum("overlap_tests").alias("flat_tests"))
    level = F.sequence(F.lit(0), F.col("depth"))
    # A hierarchy of n levels tests p^(2(n-k)) / 2^k of the flat run's pairs at level k.
    model = F.aggregate(level, F.lit(0.0), lambda s, j: s + F.pow(F.col("mean_p"), 2 * j) / F.pow(F.lit(2.0), F.lit(top) - j))
    counted = rows.withColumn("mean_p", mean).withColumn("tests", F.sum("overlap_tests").over(upto))
    return counted.join(F.broadcast(whole)).select(
        "level", "groups", "clusters_in", "clusters_out", "p", "mean_p", (F.col("tests") / F.col("flat_tests")).alias("counted_ratio"), model.alias("model_ratio")
    )


def predicted_and_counted(metrics: DataFrame, s_min: int, l_min: int) -> DataFrame:
    """``what``, ``predicted``, ``counted`` for the pair tests and queue entries of a flat run."""
    row = metrics.agg(*(F.sum(c).alias(c) for c in ("clusters_in", "overlap_tests", "overlap_passed", "pushes", "pops"))).first()
    rate = row["overlap_passed"] / row["overlap_tests"] if row["overlap_tests"] else 0.0
    model = basic_operations(row["clusters_in"], s_min, l_min, rate)
    rows = [("pair_tests", float(model["pair_tests"]), row["overlap_tests"]), ("queue_entries", float(rate * model["pair_tests"]), row["pushes"])]
    return metrics.sparkSession.createDataFrame(rows, "what string, predicted double, counted bigint")
