"""Parameter sweeps, quality comparisons and guidance."""

from __future__ import annotations

import itertools
import math
import time
import warnings
from collections.abc import Iterable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordermine.functions.orders import lcs_orders
from ordermine.operators import greedy
from ordermine.operators.cost import chance_lift
from ordermine.operators.strict import Mined, pregroup
from ordermine.operators.strict import mine as strict_mine
from ordermine.schema import COUNTERS
from ordermine.storage import save

RUN = "delta_c string, delta_s string, levels int, stop_groups int, prefilter boolean, partition string, strict_clusters bigint, final_clusters bigint, " + ", ".join(f"{c} bigint" for c in COUNTERS) + ", prefiltered_pct double, seconds double, kernel_seconds double, slowest_seconds double"
#: Settings of a sweep that run at a time.
AT_ONCE = 3
#: Measures that differ from run to run: wall time, the kernels' time in all, and that of the slowest kernel of each level.
SECONDS = ("seconds", "kernel_seconds", "slowest_seconds")


def sweep(
    mined: Mined,
    matrix: DataFrame,
    delta_c: Iterable[str] = ("0.6", "0.7", "0.8"),
    delta_s: Iterable[str] = ("0.1", "0.2", "0.3", "0.4", "0.5"),
    levels: Iterable[int] = (0,),
    stop_groups: Iterable[int] = (1,),
    prefilter: Iterable[bool] = (True,),
    partition: Iterable[str] = ("fifo",),
) -> DataFrame:
    """One row per setting: clusters, counts of tests, share of pairs rejected by the core-overlap test, seconds.

    Clusters are packed once for all settings that deal them alike, and ``AT_ONCE`` settings run side by side, as the last level of each is one task.
    """
    n = mined.clusters.count()
    settings = list(itertools.product(delta_c, delta_s, levels, stop_groups, prefilter, partition))
    packed = {(k, p): save(greedy.pack(mined, n, 2**k, p)) for k, p in {(x[2], x[5]): None for x in settings}}

    def run(setting: tuple) -> tuple:
        c, s, k, g, f, p = setting
        began = time.time()
        done = greedy.hierarchy(mined, matrix, c, s, levels=k, stop_groups=g, prefilter=f, partition=p, rows=packed[k, p])
        spent = time.time() - began
        sums = done.metrics.agg(*(F.sum(x).alias(x) for x in (*COUNTERS, "kernel_seconds", "slowest_seconds"))).first()
        final = done.metrics.orderBy("level").first()["clusters_out"]
        tests, passed = sums["overlap_tests"], sums["overlap_passed"]
        share = round(100.0 * (tests - passed) / tests, 4) if tests else None
        return (*setting, n, final, *(sums[x] for x in COUNTERS), share, spent, sums["kernel_seconds"], sums["slowest_seconds"])

    with ThreadPoolExecutor(AT_ONCE) as pool:
        rows = list(pool.map(run, settings))
    return matrix.sparkSession.createDataFrame(rows, RUN)


def advise(objects: int, s_min: int, l_min: int, delta_c: float, delta_s: float) -> dict[str, float]:
    """The chance lift of a setting; warns where the rule of thumb (support at most 0.5, consistency 0.6 to 0.8) is left."""
    lift = chance_lift(objects, s_min, l_min)
    if delta_s > 0.5:
        warnings.warn("a support above 0.5 prevents most merges", stacklevel=2)
    if not 0.6 <= delta_c <= 0.8:
        warnings.warn("a consistency outside 0.6 to 0.8 is too loose or too strict", stacklevel=2)
    if lift < 2:
        warnings.warn("orders of this length have as many followers by chance", stacklevel=2)
    return {"chance_followers": objects / math.factorial(l_min), "lift": lift}


def likeness(one: DataFrame, other: DataFrame) -> DataFrame:
    """Per cluster of ``one`` (members: seq, object_id): the best Jaccard ``similarity`` of its objects with a cluster of ``other``."""
    a, b = one.select("seq", "object_id"), other.select(F.col("seq").alias("seq_b"), "object_id")
    na, nb = a.groupBy("seq").agg(F.count("*").alias("na")), b.groupBy("seq_b").agg(F.count("*").alias("nb"))
    shared = a.join(b, "object_id").groupBy("seq", "seq_b").agg(F.count("*").alias("n"))
    scored = shared.join(na, "seq").join(nb, "seq_b").withColumn("similarity", F.col("n") / (F.col("na") + F.col("nb") - F.col("n")))
    best = scored.groupBy("seq").agg(F.max("similarity").alias("similarity"))
    return na.join(best, "seq", "left").select("seq", F.coalesce("similarity", F.lit(0.0)).alias("similarity"))


def quality_gap(one: greedy.Merged, other: greedy.Merged) -> DataFrame:
    """Per cluster of ``one``: the cluster of ``other`` likest by objects, that similarity, and the orders' (twice the common
    subsequence over both lengths). ``likest`` is null if no object is shared."""
    a, b = one.members.select("seq", "object_id"), other.members.select(F.col("seq").alias("likest"), "object_id")
    sizes = one.clusters.select("seq", "ord", "n_objects")
    theirs = other.clusters.select(F.col("seq").alias("likest"), F.col("ord").alias("ord_b"), F.col("n_objects").alias("n_b"))
    shared = a.join(b, "object_id").groupBy("seq", "likest").agg(F.count("*").alias("n")).join(sizes, "seq").join(theirs, "likest")
    scored = shared.withColumn("objects", F.col("n") / (F.col("n_objects") + F.col("n_b") - F.col("n")))
    scored = scored.withColumn("orders", 2 * lcs_orders(F.col("ord"), F.col("ord_b")) / (F.size("ord") + F.size("ord_b")))
    best = scored.groupBy("seq").agg(F.max_by(F.struct("likest", "objects", "orders"), F.struct("objects", "orders", -F.col("likest"))).alias("x"))
    return sizes.select("seq").join(best.select("seq", "x.*"), "seq", "left").select("seq", "likest", F.coalesce("objects", F.lit(0.0)).alias("objects"), F.coalesce("orders", F.lit(0.0)).alias("orders"))


def earlier(matrix: DataFrame, ranked: DataFrame, mined: Mined, s_min: int, l_min: int, eps: float, levels: int = 4) -> DataFrame:
    """The earlier strict miner beside this one: ``miner``, ``strict_clusters``, ``lost`` (clusters of ours it has no order for), and
    what the hierarchy makes of each: ``final_clusters``, ``overlap_tests``, ``merge_tests``.

    ``grouped``: values of an object nearer than ``eps`` are made unordered first, and clusters come in no order. ``unordered``: our
    clusters in no order, which takes from the slices what depth-first numbering puts next to each other. ``ours``: neither.
    """
    first = strict_mine(pregroup(matrix, eps), s_min, l_min)
    rows = []
    for miner, x, m, partition in (("grouped", first, pregroup(matrix, eps), "hash"), ("unordered", mined, ranked, "hash"), ("ours", mined, ranked, "fifo")):
        done = greedy.hierarchy(x, m, levels=levels, partition=partition)
        sums = done.metrics.agg(F.sum("overlap_tests"), F.sum("merge_tests")).first()
        lost = mined.clusters.join(x.clusters.select("ord"), "ord", "left_anti").count()
        rows.append((miner, x.clusters.count(), lost, done.clusters.count(), sums[0], sums[1]))
    kind = "miner string, strict_clusters bigint, lost bigint, final_clusters bigint, overlap_tests bigint, merge_tests bigint"
    return ranked.sparkSession.createDataFrame(rows, kind)


def recovery(members: DataFrame, clusters: DataFrame, planted: DataFrame) -> DataFrame:
    """Per planted cluster (``planted``: object_id, planted, order): the found cluster that fits best, with object and
    attribute ``precision``, ``recall`` and ``f1``."""
    truth = planted.where("planted is not null")
    sizes = truth.groupBy("planted").agg(F.count("*").alias("true_objects"), F.first("order").alias("true_order"))
    shared = members.join(truth.select("object_id", "planted"), "object_id").groupBy("planted", "seq").agg(F.count("*").alias("n"))
    rows = shared.join(sizes, "planted").join(clusters.select("seq", "ord", "n_objects"), "seq")
    attrs = F.size(F.array_intersect("ord", "true_order"))
    f1 = lambda hit, found, true: 2 * hit / (found + true)
    rows = rows.select(
        "planted",
        "seq",
        (F.col("n") / F.col("n_objects")).alias("object_precision"),
        (F.col("n") / F.col("true_objects")).alias("object_recall"),
        f1(F.col("n"), F.col("n_objects"), F.col("true_objects")).alias("object_f1"),
        f1(attrs, F.size("ord"), F.size("true_order")).alias("attribute_f1"),
    )
    best = rows.groupBy("planted").agg(F.max_by(F.struct(*rows.columns[1:]), F.struct(F.col("object_f1") * F.col("attribute_f1"), -F.col("seq"))).alias("x"))
    return sizes.select("planted").join(best, "planted", "left").select("planted", "x.*")


_COSTS = {
    "shuffle bytes written": "shuffle_bytes",
    "spill size": "spill_bytes",
    "number of output rows": "rows_made",
    "number of files read": "files_read",
    "size of files read": "bytes_read",
}


def spark_cost(df: DataFrame) -> dict[str, int]:
    """Run a plan without keeping its rows and add up its operators' own counters: bytes shuffled, spilled and read, rows made."""
    plan = df._jdf.queryExecution().executedPlan()
    df._jdf.queryExecution().toRdd().count()
    out = dict.fromkeys(_COSTS.values(), 0)

    def visit(node) -> None:
        inner = node.nodeName()
        if inner == "AdaptiveSparkPlan":
            return visit(node.executedPlan())
        if "QueryStage" in inner:
            visit(node.plan())
        metrics = node.metrics().values().iterator()
        while metrics.hasNext():
            metric = metrics.next()
            text = metric.name().get() if metric.name().isDefined() else ""
            if text in _COSTS and metric.value() > 0:
                out[_COSTS[text]] += metric.value()
        children = node.children()
        for k in range(children.size()):
            visit(children.apply(k))
        return None

    visit(plan)
    return out
