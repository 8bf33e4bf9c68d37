"""Where a merged cluster came from, and how it compares with that."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordermine.operators.significance import fisher
from ordermine.storage import save


def _tops(lineage: DataFrame, roots: DataFrame) -> DataFrame:
    """``node``, ``top``, ``depth``: from every cluster that merged, the first of ``roots`` above it, and how many merges away.

    Every cluster merges into one at most, so its way up is a chain; pointers along it are doubled, in as many rounds as the
    logarithm of the longest chain. Only a count a round reaches the driver.
    """
    step = lineage.select(F.col("parent").alias("node"), F.col("child").alias("top"), F.lit(1).cast("bigint").alias("depth"))
    ends = save(roots.select(F.col("seq").alias("end")).distinct())
    now = save(step)
    while True:
        on = now.join(ends, F.col("top") == F.col("end"), "left_anti")
        further = now.select(F.col("node").alias("top"), F.col("top").alias("next"), F.col("depth").alias("more"))
        moved = save(on.join(further, "top").select("node", F.col("next").alias("top"), (F.col("depth") + F.col("more")).alias("depth")))
        if moved.isEmpty():
            return now.join(ends, F.col("top") == F.col("end"), "left_semi")
        now = save(now.join(moved.select("node"), "node", "left_anti").unionByName(moved))


def leaves(lineage: DataFrame, roots: DataFrame) -> DataFrame:
    """``root``, ``leaf``: the strict clusters that each of ``roots`` (``seq``) was merged from; itself if none.

    Roots may lie below each other; an unknown one is its own leaf.
    """
    roots = save(roots.select("seq").distinct())
    tops = save(_tops(lineage, roots).select("node", "top"))
    made = save(lineage.select(F.col("child").alias("node")).distinct())
    strict = tops.join(made, "node", "left_anti").select(F.col("top").alias("root"), F.col("node").alias("leaf"))
    alone = roots.select(F.col("seq").alias("node")).join(made, "node", "left_anti").select(F.col("node").alias("root"), F.col("node").alias("leaf"))
    # What a root below another one was merged from belongs to that one too.
    up = save(tops.join(roots.select(F.col("seq").alias("node")), "node", "left_semi").select(F.col("node").alias("root"), F.col("top").alias("above")))
    now = found = save(strict.unionByName(alone).distinct())
    while True:
        now = save(now.join(up, "root").select(F.col("above").alias("root"), "leaf").join(found, ["root", "leaf"], "left_anti").distinct())
        if now.isEmpty():
            return found
        found = save(found.unionByName(now))


def trace(lineage: DataFrame, cluster: int) -> DataFrame:
    """All merge edges below one cluster, with their ``depth``: 1 for the edges of its own merge."""
    one = lineage.sparkSession.createDataFrame([(cluster,)], "seq bigint")
    tops = _tops(lineage, one)
    return lineage.join(tops.withColumnRenamed("node", "parent"), "parent").select("child", "parent", F.col("depth").cast("int").alias("depth"), "adhesion")


def compare(roots: DataFrame, root_members: DataFrame, leaf_members: DataFrame, category: DataFrame, universe: DataFrame) -> DataFrame:
    """Per ``root`` and ``category``: ``log10_p`` of the merged cluster, ``best_leaf`` (the least of its leaves), and ``stronger``."""
    mine = fisher(root_members, category, universe).select(F.col("seq").alias("root"), "category", "log10_p")
    theirs = fisher(leaf_members, category, universe).select(F.col("seq").alias("leaf"), "category", F.col("log10_p").alias("p"))
    best = roots.join(theirs, "leaf").groupBy("root", "category").agg(F.min("p").alias("best_leaf"), F.count("*").alias("leaves"))
    both = mine.join(best, ["root", "category"], "left")
    return both.withColumn("stronger", F.coalesce(F.col("log10_p") < F.col("best_leaf"), F.lit(True)))
