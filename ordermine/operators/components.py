"""Connected components of link tables."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordermine.storage import save


def local_components(n: int, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """For nodes 0..n-1 and links between them: each node's smallest reachable node."""
    root = np.arange(n)
    while len(left):
        a, b = root[left], root[right]
        low = np.minimum(a, b)
        grown = root.copy()
        np.minimum.at(grown, a, low)
        np.minimum.at(grown, b, low)
        while not np.array_equal(hop := grown[grown], grown):
            grown = hop
        if np.array_equal(grown, root):
            break
        root = grown
    return root


def components(links: DataFrame) -> DataFrame:
    """``node``, ``root`` (smallest node reachable) for every node of ``links`` (``a``, ``b``: long).

    Alternates the two star contractions until nothing changes: each round hangs the
    larger neighbours of a node, then the smaller ones, on its least neighbour. Rounds are
    written to the shared folder; only a count and a checksum reach the driver. A hub costs
    one partial aggregate and a join that the runtime planner can split.
    """
    state, now = None, save(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    while True:
        seen = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)")).alias("x")).first()
        if seen == state:
            break
        state = seen
        both = now.union(now.select("b", "a"))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        large = save(large)
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        hung = large.join(least, "a").where("b > m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        now = save(hung.union(least.select("a", "m")).distinct())
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).union(
        now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct()
    )
