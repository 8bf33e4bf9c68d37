"""Phase 2: greedy merging, flat or in a hierarchy of groups.

Four ways to run it. :func:`hierarchy`: every group inside one task (:mod:`kernel`), for groups that fit
``MAX_BYTES``. :func:`by_component`: the flat run, exactly, as one kernel per connected component of the pairs that pass
the core-overlap test. :func:`distributed`: the same greedy choice with the pair tests as
DataFrame plans, one merge per round, for a component that fits no task. Its ``mutual_best`` merges all pairs that are
each other's best in one round; a labelled approximation, as scores may rise along the way.
"""

from __future__ import annotations

import time
from dataclasses import dataclass
from fractions import Fraction

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordermine.operators import merge
from ordermine.operators.components import components
from ordermine.operators.kernel import Cluster, Group, Settings, bit_set, bytes_needed, numbers
from ordermine.operators.strict import Mined
from ordermine.schema import COUNTERS, LINEAGE, METRICS, fraction
from ordermine.storage import ranked, save

#: What one group may take in its task; see :func:`kernel.bytes_needed`.
MAX_BYTES = 4 << 30
#: Rounds of the distributed run after which the members of dead clusters are dropped from the table.
COMPACT = 8
_PACKED = "grp int, pos bigint, seq bigint, ord array<int>, objects array<bigint>, core array<bigint>, lcs array<int>, origin int"
_OUT = _PACKED + ", alive boolean, left bigint, right bigint, step int, adhesion double, counts array<bigint>"


@dataclass
class Merged:
    """Final ``clusters`` (seq, ord, n_objects, n_core), ``members``, ``lineage`` (child, parent, step, level, adhesion) and ``metrics``."""

    clusters: DataFrame
    members: DataFrame
    lineage: DataFrame
    metrics: DataFrame


def pack(mined: Mined | Merged, n: int, groups: int, partition: str = "fifo") -> DataFrame:
    """One row per cluster, dealt to ``groups``: contiguous slices of the queue (``fifo``), or, for comparison, of a queue put in
    another order (``shuffled``), or by hash of the order (``hash``)."""
    members = mined.members.groupBy("seq").agg(F.array_sort(F.collect_list(F.struct("object_id", "in_core", "lcs_len"))).alias("m"))
    if partition == "fifo":
        grp = slice_of(F.col("seq"), n, groups)
    elif partition == "hash":
        grp = F.pmod(F.xxhash64("ord"), F.lit(groups))
    elif partition == "shuffled":
        grp = slice_of(F.col("turn"), n, groups)
    else:
        raise ValueError(f"partition is fifo, hash or shuffled, not {partition}")
    clusters = mined.clusters
    if partition == "shuffled":  # slices as large as those of the queue, of clusters in an order drawn by hash
        clusters = clusters.join(ranked(clusters.select("seq"), F.xxhash64(F.lit(17), "seq"), "seq", name="turn"), "seq")
    return clusters.join(members, "seq").select(
        grp.cast("int").alias("grp"),
        F.col("seq").alias("pos"),
        "seq",
        "ord",
        F.col("m.object_id").alias("objects"),
        F.transform(F.filter("m", lambda x: x["in_core"]), lambda x: x["object_id"]).alias("core"),
        F.col("m.lcs_len").alias("lcs"),
        F.lit(-1).alias("origin"),
    )


def slice_of(seq, n: int, groups: int):
    """Group i holds seq in [floor(i n / groups), floor((i + 1) n / groups)): the inverse of that rule."""
    return F.floor(((seq + 1) * groups - 1) / F.lit(max(n, 1))).cast("int")


def merge_group(clusters: pd.DataFrame, cells: pd.DataFrame, settings: Settings, first: int, stride: int, max_bytes: int = MAX_BYTES) -> pd.DataFrame:
    """Run the kernel on one group's packed clusters and the ranks of their objects."""
    width = max((len(r) for r in cells["ranks"]), default=0)
    need = bytes_needed(len(clusters), len(cells), width, int(clusters["objects"].map(len).sum()))
    if need > max_bytes:
        raise ValueError(f"a group of {len(clusters)} clusters over {len(cells)} objects needs {need} bytes, more than {max_bytes}: use more levels, greedy.by_component or greedy.distributed")
    began = time.perf_counter()
    names = cells["object_id"].to_numpy()
    turn = np.argsort(names, kind="stable")
    names = names[turn]
    values = np.full((len(cells), width), np.nan)
    ranks = cells["ranks"].to_numpy()
    for k, at in enumerate(turn):
        r = ranks[at]
        values[k, : len(r)] = [np.nan if x is None else x for x in r]
    place = lambda ids: np.searchsorted(names, np.asarray(ids, np.int64))
    rows = []
    for r in clusters.sort_values("pos").itertuples():
        own = place(r.objects)  # rising, as objects are packed in rising order
        rows.append(Cluster(int(r.seq), tuple(map(int, r.ord)), bit_set(own), bit_set(place(r.core)), np.asarray(r.lcs, np.int32), int(r.origin)))
    group = Group(rows, values, settings)
    grp = int(clusters["grp"].iloc[0])
    done = group.run(first + grp * stride)
    out, pos = [], 0
    for c in done:
        out.append(
            (grp, pos, c.key, list(c.ord), names[numbers(c.members)].tolist(), names[numbers(c.core)].tolist(), c.likeness.tolist(), grp)
            + (c.alive, c.left, c.right, c.step, c.adhesion, None)
        )
        pos += c.alive
    spent = int(1e6 * (time.perf_counter() - began))
    counts = [*(group.counts[c] for c in COUNTERS), len(clusters), spent]  # the kernel's own list has grown by the children
    out.append((grp, -1, -1, [], [], [], [], grp, False, -1, -1, 0, 0.0, counts))
    return pd.DataFrame(out, columns=[f.split()[0] for f in _OUT.split(", ")])


def _level(rows: DataFrame, matrix: DataFrame, settings: Settings, first: int, stride: int, max_bytes: int) -> DataFrame:
    """All groups of one level at once, in one job."""
    needed = rows.select(F.col("grp").alias("of"), F.explode("objects").alias("object_id")).distinct().join(matrix, "object_id")

    def kernel(key, clusters: pd.DataFrame, cells: pd.DataFrame) -> pd.DataFrame:
        if not len(clusters):
            return pd.DataFrame(columns=[f.split()[0] for f in _OUT.split(", ")])
        return merge_group(clusters, cells, settings, first, stride, max_bytes)

    both = rows.groupBy("grp").cogroup(needed.select("of", "object_id", "ranks").groupBy("of"))
    return save(both.applyInPandas(kernel, _OUT))


def _outcome(done: DataFrame, level: int, groups: int) -> tuple[DataFrame, DataFrame]:
    """Lineage and metrics of one level."""
    born = done.where("step > 0").select("seq", "left", "right", "step", "adhesion")
    edges = born.select(F.col("seq").alias("child"), F.explode(F.array("left", "right")).alias("parent"), "step", F.lit(level).alias("level"), "adhesion")
    total = lambda k: F.coalesce(F.sum(F.get("counts", F.lit(k))), F.lit(0)).cast("bigint")
    spent = F.get("counts", F.lit(len(COUNTERS) + 1)) / 1e6
    sums = done.agg(
        total(len(COUNTERS)).alias("clusters_in"),
        F.count_if("alive").alias("clusters_out"),
        *(total(k).alias(c) for k, c in enumerate(COUNTERS)),
        F.coalesce(F.sum(spent), F.lit(0.0)).alias("kernel_seconds"),
        F.coalesce(F.max(spent), F.lit(0.0)).alias("slowest_seconds"),
    )
    return edges, sums.select(F.lit(level).alias("level"), F.lit(groups).alias("groups"), *sums.columns)


def _final(alive: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Clusters and members of packed rows."""
    final = alive.select("seq", "ord", F.size("objects").cast("bigint").alias("n_objects"), F.size("core").cast("bigint").alias("n_core"), "objects", "core", "lcs")
    members = final.select("seq", F.explode(F.arrays_zip("objects", "lcs")).alias("x"), "core").select(
        "seq", F.col("x.objects").alias("object_id"), F.array_contains("core", F.col("x.objects")).alias("in_core"), F.col("x.lcs").alias("lcs_len")
    )
    return final.drop("objects", "core", "lcs"), members


def hierarchy(
    mined: Mined,
    matrix: DataFrame,
    delta_c: str | Fraction = "0.6",
    delta_s: str | Fraction = "0.2",
    levels: int = 0,
    stop_groups: int = 1,
    boundary: str = "inclusive",
    prefilter: bool = True,
    retire: bool = True,
    partition: str = "fifo",
    skip_failed: bool = True,
    max_bytes: int = MAX_BYTES,
    rows: DataFrame | None = None,
) -> Merged:
    """Merge inside 2**levels groups, join sibling groups, and again, until ``stop_groups`` are left. ``rows``: what :func:`pack`
    gave for these groups, if it is there already.

    A group's clusters meet those of the sibling only (``skip_failed``): pairs of one group have failed there, and
    neither has changed since. Clusters retired in a group take part again in the next.
    """
    if levels < 0 or stop_groups < 1 or stop_groups & (stop_groups - 1) or stop_groups > 2**levels:
        raise ValueError("levels is at least 0 and stop_groups a power of two up to 2**levels")
    settings = Settings(fraction(delta_c, "delta_c"), fraction(delta_s, "delta_s"), boundary, prefilter, retire)
    spark = matrix.sparkSession
    n, groups = mined.clusters.count(), 2**levels
    rows = save(pack(mined, n, groups, partition)) if rows is None else rows
    first = (mined.clusters.agg(F.max("seq")).first()[0] or 0) + 1
    lineage, metrics, level = [], [], levels
    while True:
        done = _level(rows, matrix, settings, first, n or 1, max_bytes)
        first += groups * (n or 1)
        alive = done.where("alive")
        edges, sums = _outcome(done, level, groups)
        lineage.append(edges)
        metrics.append(sums)
        if groups <= stop_groups:
            break
        groups, level = groups // 2, level - 1
        rows = alive.select(
            F.floor(F.col("grp") / 2).cast("int").alias("grp"),
            (F.col("grp").cast("bigint") * 2**40 + F.col("pos")).alias("pos"),
            "seq", "ord", "objects", "core", "lcs",
            (F.col("grp") if skip_failed else F.lit(-1)).alias("origin"),
        )
    clusters, members = _final(alive)
    return Merged(clusters, members, _union(spark, lineage, LINEAGE), save(_union(spark, metrics, METRICS).coalesce(1)))


def _union(spark, parts: list[DataFrame], kind: str) -> DataFrame:
    out = spark.createDataFrame([], kind)
    for p in parts:
        out = out.unionByName(p)
    return out


def run(mined: Mined, matrix: DataFrame, delta_c: str | Fraction = "0.6", delta_s: str | Fraction = "0.2", **options) -> Merged:
    """Flat greedy merging: the hierarchy of one group."""
    return hierarchy(mined, matrix, delta_c, delta_s, levels=0, **options)


def by_component(
    mined: Mined,
    matrix: DataFrame,
    delta_c: str | Fraction = "0.6",
    delta_s: str | Fraction = "0.2",
    boundary: str = "inclusive",
    max_bytes: int = MAX_BYTES,
) -> Merged:
    """The flat run, exactly, as one kernel per connected component of the pairs that pass the core-overlap test.

    A child's core lies in the cores of both parents and its members hold theirs, so what overlaps a child enough
    overlaps each parent enough: no merge ever joins two components, and each is merged on its own. Clusters outside all
    pairs are done at once. Components are found without the driver and run in parallel; only their numbers and kernels' sums differ from a flat run's.
    """
    settings = Settings(fraction(delta_c, "delta_c"), fraction(delta_s, "delta_s"), boundary)
    spark = matrix.sparkSession
    clusters, members = save(mined.clusters), save(mined.members)
    n = clusters.count()
    passed = merge.overlap_pairs(clusters, members, settings.delta_s, boundary)
    found = save(components(passed.select(F.col("left").alias("a"), F.col("right").alias("b"))))
    numbered = ranked(found.select("root").distinct(), "root", name="grp").withColumn("grp", F.col("grp").cast("int"))
    place = save(found.join(numbered, "root").select(F.col("node").alias("seq"), "grp"))
    rows = pack(mined, n, 1).drop("grp").join(place, "seq", "left")
    bound = save(rows.where("grp is not null").select(*(f.split()[0] for f in _PACKED.split(", "))))
    first = (clusters.agg(F.max("seq")).first()[0] or 0) + 1
    done = _level(bound, matrix, settings, first, n or 1, max_bytes)
    edges, sums = _outcome(done, 0, 1)
    alone = clusters.join(place, "seq", "left_anti")
    kept, who = _final(done.where("alive"))
    lone = alone.count()
    sums = sums.withColumn("clusters_in", F.col("clusters_in") + lone).withColumn("clusters_out", F.col("clusters_out") + lone).withColumn("retired", F.col("retired") + lone)
    return Merged(
        kept.unionByName(alone.select(*kept.columns)),
        who.unionByName(members.join(alone.select("seq"), "seq", "left_semi").select(*who.columns)),
        _union(spark, [edges], LINEAGE),
        save(_union(spark, [sums], METRICS).coalesce(1)),
    )


def distributed(
    mined: Mined,
    matrix: DataFrame,
    delta_c: str | Fraction = "0.6",
    delta_s: str | Fraction = "0.2",
    boundary: str = "inclusive",
    mode: str = "exact",
    max_rounds: int | None = None,
) -> Merged:
    """Greedy merging as DataFrame rounds, for components too large for a task.

    ``exact``: the best pair of each round merges. ``mutual_best``: all pairs that are each other's best do. Only the
    new clusters are tested again, and members are added to, not rewritten: dead clusters' rows are left out where they are read and
    dropped every ``COMPACT`` rounds. The driver reads counts only. Counters mean what the kernel's mean without retirement: a pair that
    the index never brings together is an overlap test that failed.
    """
    if mode not in ("exact", "mutual_best"):
        raise ValueError(f"mode is exact or mutual_best, not {mode}")
    spark = matrix.sparkSession
    began = time.perf_counter()
    clusters, members = save(mined.clusters), save(mined.members)
    n = alive = clusters.count()
    counts = dict.fromkeys(COUNTERS, 0)

    def test(only: DataFrame | None) -> DataFrame:
        passed = save(merge.overlap_pairs(clusters, members, delta_s, boundary, only=only))
        tested = save(merge.full_test(passed, clusters, members, matrix, delta_c, delta_s, boundary).where("valid"))
        hits, good = passed.count(), tested.count()
        counts["overlap_passed"] += hits
        counts["merge_tests"] += hits
        counts["merge_passed"] += good
        counts["pushes"] += good
        return tested

    counts["overlap_tests"] = n * (n - 1) // 2
    pairs = test(None)
    lineage, step = [], 0
    next_key = (clusters.agg(F.max("seq")).first()[0] or 0) + 1
    left_out = spark.createDataFrame([], "seq bigint")
    while (max_rounds is None or step < max_rounds) and not pairs.isEmpty():
        step += 1
        rank = F.struct(-F.col("adhesion"), F.col("left"), F.col("right"))
        if mode == "exact":
            chosen = pairs.orderBy(F.desc("adhesion"), "left", "right").limit(1).withColumn("child", F.lit(next_key).cast("bigint"))
            made = 1
        else:
            ends = pairs.select(F.explode(F.array("left", "right")).alias("end"), rank.alias("rank"))
            best = ends.groupBy("end").agg(F.min("rank").alias("rank"))
            mutual = pairs.withColumn("rank", rank)
            for c in ("left", "right"):
                mutual = mutual.join(best.select(F.col("end").alias(c), "rank"), [c, "rank"], "left_semi")
            chosen = ranked(mutual, F.desc("adhesion"), "left", "right", name="at").withColumn("child", F.col("at") + next_key).drop("at", "rank")
            made = None
        chosen = save(chosen.select("left", "right", "ord", "adhesion", "child"))
        made = made or chosen.count()
        next_key += made
        lineage.append(chosen.select("child", F.explode(F.array("left", "right")).alias("parent"), F.lit(step).alias("step"), F.lit(0).alias("level"), "adhesion"))
        new, joined = merge.apply(chosen, clusters, members, matrix)
        gone = save(chosen.select(F.explode(F.array("left", "right")).alias("seq")))
        left_out = left_out.unionByName(gone)
        # Clusters are few numbers each and written anew; members are only written anew now and then.
        clusters = save(clusters.join(gone, "seq", "left_anti").unionByName(new.select(*clusters.columns)))
        members = members.unionByName(joined)
        if step % COMPACT == 0:
            members, left_out = save(members.join(left_out, "seq", "left_anti")), spark.createDataFrame([], "seq bigint")
        born = save(chosen.select(F.col("child").alias("seq")))
        counts["merges"] += made
        alive -= made
        counts["overlap_tests"] += made * (alive - made) + made * (made - 1) // 2
        stale = lambda df, c: df.join(gone.select(F.col("seq").alias(c)), c, "left_anti")
        fresh = test(born)
        pairs = save(stale(stale(pairs, "left"), "right").select(*fresh.columns).unionByName(fresh))
    counts["pops"] = counts["pushes"]
    row = (0, 1, n, alive, *(counts[c] for c in COUNTERS), time.perf_counter() - began, 0.0)
    return Merged(
        clusters,
        save(members.join(left_out, "seq", "left_anti")),
        _union(spark, lineage, LINEAGE),
        spark.createDataFrame([row], METRICS),
    )
