"""Generated clusters, noise and planted matrices. Every draw is a hash of its place, so results
don't depend on partitions or on the order of rows."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def uniform(seed: int, *place: Column) -> Column:
    """A number in (0, 1) decided by the seed and the place."""
    bits = F.shiftrightunsigned(F.xxhash64(F.lit(seed), *place), 11)
    return (bits.cast("double") + 0.5) / float(1 << 53)


def normal(seed: int, *place: Column) -> Column:
    """A standard normal draw, by Box and Muller's transform."""
    radius = F.sqrt(-2 * F.log(uniform(seed, F.lit(1), *place)))
    return radius * F.cos(2 * math.pi * uniform(seed, F.lit(2), *place))


def trials(spark: SparkSession, n: int, seed: int = 0, objects: tuple[int, int] = (10, 60), length: tuple[int, int] = (5, 10)) -> DataFrame:
    """``trial``, ``object_id``, ``vals``, ``noise``: ``n`` strict clusters of various sizes on the identity order, with
    standard normal values and one fixed direction of noise per cell."""
    pick = lambda k, span: (span[0] + F.floor(uniform(seed, F.lit(k), F.col("trial")) * (span[1] - span[0] + 1))).cast("int")
    sizes = spark.range(n).select(F.col("id").alias("trial"), pick(11, objects).alias("m"), pick(12, length).alias("l"))
    rows = sizes.select("trial", "l", F.explode(F.sequence(F.lit(0), F.col("m") - 1)).alias("object_id"))
    cell = lambda s: F.transform(F.sequence(F.lit(0), F.col("l") - 1), lambda k: normal(s, F.col("trial"), F.col("object_id"), k))
    return rows.select("trial", F.col("object_id").cast("bigint"), F.array_sort(cell(seed + 101)).alias("vals"), cell(seed + 202).alias("noise"))


def embedding_trials(embeddings: DataFrame, size: int = 10, length: int = 8) -> DataFrame:
    """The same from a table of vectors: unit vectors times eight are fixed draws that any engine can read."""
    part = lambda a: F.transform(F.slice("embedding", a, length), lambda v: v.cast("double") * 8)
    return embeddings.select(
        F.floor(F.col("vec_id") / size).alias("trial"), F.col("vec_id").alias("object_id"), F.array_sort(part(1)).alias("vals"), part(length + 1).alias("noise")
    )


def add_noise(matrix: DataFrame, variance: float, seed: int = 0) -> DataFrame:
    """Every cell plus normal noise of the given variance."""
    scale = math.sqrt(variance)
    return matrix.select("object_id", F.transform("vals", lambda v, k: v + scale * normal(seed, F.col("object_id"), k)).alias("vals"))


def plant(matrix: DataFrame, clusters: int, share: float, length: int, width: int, seed: int = 0) -> DataFrame:
    """``matrix`` (``object_id``, ``vals``) with hidden clusters: ``planted`` is the cluster of an object, or null.

    A planted object's values on its cluster's attributes are put into the order of the attributes; nothing else changes, so the
    distribution of every row stays.
    """
    u = uniform(seed, F.lit(31), F.col("object_id"))
    planted = F.when(u < share, F.floor(u / share * clusters)).cast("int")
    turn = lambda c: F.array_sort(F.transform(F.sequence(F.lit(0), F.lit(width - 1)), lambda a: F.struct(uniform(seed, F.lit(32), c, a).alias("u"), a.alias("a"))))
    rows = matrix.select("object_id", F.transform("vals", lambda v: v.cast("double")).alias("vals"), planted.alias("planted"))
    rows = rows.withColumn("order", F.when(F.col("planted").isNotNull(), F.transform(F.slice(turn(F.col("planted")), 1, length), lambda x: x["a"])))
    sorted_vals = F.array_sort(F.transform("order", lambda a: F.get("vals", a)))
    moved = F.transform(
        "vals", lambda v, k: F.when(F.array_contains("order", k), F.get(sorted_vals, (F.array_position("order", k) - 1).cast("int"))).otherwise(v)
    )
    return rows.select("object_id", F.when(F.col("planted").isNull(), F.col("vals")).otherwise(moved).alias("vals"), "planted", "order")


def literal(spark: SparkSession, objects: int = 799, width: int = 18, clusters: int = 8, share: float = 0.9, length: int = 8, variance: float = 5e-3, seed: int = 7) -> DataFrame:
    """A planted matrix of the published size: ``object_id``, ``vals``, ``planted``, ``order``, with noise over all cells."""
    cell = F.transform(F.sequence(F.lit(0), F.lit(width - 1)), lambda k: normal(seed, F.col("object_id"), k))
    plain = spark.range(objects).select(F.col("id").alias("object_id"), cell.alias("vals"))
    hidden = plant(plain, clusters, share, length, width, seed)
    return hidden.drop("vals").join(add_noise(hidden.select("object_id", "vals"), variance, seed + 1), "object_id")


def tags(planted: DataFrame, kinds: int = 10, inside: float = 0.8, outside: float = 0.03, seed: int = 0) -> DataFrame:
    """``object_id``, ``category``: ``kinds`` categories per planted cluster, each of which most of its objects have and few others."""
    ids = planted.where("planted is not null").select(F.col("planted").alias("of")).distinct()
    every = planted.select("object_id", "planted").join(F.broadcast(ids)).withColumn("kind", F.explode(F.sequence(F.lit(0), F.lit(kinds - 1))))
    chance = F.when(F.col("planted") == F.col("of"), inside).otherwise(outside)
    has = uniform(seed, F.lit(41), F.col("object_id"), F.col("of"), F.col("kind")) < chance
    return every.where(has).select("object_id", F.concat_ws("/", "of", "kind").alias("category"))
