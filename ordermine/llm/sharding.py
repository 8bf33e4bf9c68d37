"""Sharding by balanced label propagation.

Documents with equal texts are linked, through their common digest rather than pair by
pair. Every document starts in a shard its hash names. In each round, a linked
document asks for the shard that holds most of its group among those with room, and
moves if that shard holds more of the group than its own; what a shard has room for
decides the share of requests granted. Small groups are granted whole, large ones by
document. The driver sees counts per shard only. Documents without links cost no cut
edge wherever they are, so they, and the few rows over a quota, fill what is left: law
``rows``, counts at most one apart.

A null text has no bytes, size 8 and crc32 zero, and is linked with the empty text. Rows without a doc_id and
repeated rows are placed like others. An empty table gives an empty result. With fewer
rows than shards, the first shards get one row each.
"""

from __future__ import annotations

from itertools import accumulate

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ordermine.llm.text import digest, documents, whole
from ordermine.storage import ranked, save


def _chance(*columns: Column) -> Column:
    """A number in [0, 1) that the columns decide."""
    return F.shiftrightunsigned(F.xxhash64(*columns), 11).cast("double") / float(1 << 53)


def propagate(linked: DataFrame, shards: int, cap: int, rounds: int = 24) -> DataFrame:
    """``linked`` (``g``, ``label``, ...) after moving rows towards the shards of their group.

    Ends when no row asks to move to a shard with room, or after ``rounds`` rounds, whatever the number of rows. What is still
    apart then, as full shards left no room, stays a cut group: :func:`cut_groups` lists them.
    """
    for k in range(rounds):
        held = {r["label"]: r["n"] for r in linked.groupBy("label").agg(F.count("*").alias("n")).collect()}
        room = [max(0, cap - held.get(s, 0)) for s in range(shards)]
        spread = save(linked.groupBy("g", "label").agg(F.count("*").alias("own")))
        free = F.array(*map(F.lit, room))[F.col("label")] > 0
        # A shard without room keeps what it has of a group; only the others are asked for more.
        best = spread.groupBy("g").agg(
            F.max(F.when(free, F.struct("own", -F.col("label")))).alias("best"), F.sum("own").alias("members")
        )
        full = ~free
        # Of a group that is split, what lies in a full shard follows the rest to where there is room; a group larger than
        # a shard leaves there what it has.
        asks = (
            spread.join(best, "g")
            .select("g", "label", "own", "members", F.col("best.own").alias("most"), (-F.col("best.col2")).alias("target"))
            .where(F.col("target") != F.col("label"))
            .where(
                F.when(full, F.col("members") <= cap).otherwise(
                    (F.col("most") > F.col("own")) | ((F.col("most") == F.col("own")) & (F.col("target") < F.col("label")))
                )
            )
        )
        asks = save(asks)
        wanted = {r["target"]: r["n"] for r in asks.groupBy("target").agg(F.sum("own").alias("n")).collect()}
        if not wanted:
            break
        share = [min(1.0, room[s] / wanted[s]) if wanted.get(s) else 0.0 for s in range(shards)]
        small = F.col("members") * 50 <= cap
        draw = F.when(small, _chance(F.col("g"), F.lit(k))).otherwise(_chance(F.col("doc_id"), F.lit(k)))
        granted = draw < F.array(*map(F.lit, share))[F.col("target")]
        moved = linked.join(asks.select("g", "label", "members", "target"), ["g", "label"], "left")
        label = F.when(F.col("target").isNotNull() & granted, F.col("target")).otherwise(F.col("label"))
        linked = save(moved.withColumn("label", label.cast("int")).drop("members", "target"))
    return linked


def assign(docs: DataFrame, shards: int = 24) -> DataFrame:
    """Per row: ``doc_id``, ``size``, ``text_crc32``, ``law``, ``shard``, ``slot``, ``grown_shard``."""
    rows = save(
        documents(docs, "doc_id", "text").select(
            "doc_id",
            (F.coalesce(F.octet_length("text"), F.lit(0)) + 8).cast("long").alias("size"),
            F.crc32(whole()).alias("text_crc32"),
            digest(whole()).alias("g"),
        )
    )
    total = rows.count()
    quota = [total // shards + (s < total % shards) for s in range(shards)]
    # Written before it is joined, so that a hot group's rows can be split.
    groups = save(rows.groupBy("g").agg(F.count("*").alias("n")).where("n > 1").select("g"))
    start = F.pmod(F.xxhash64("g", "doc_id"), F.lit(shards)).cast("int")
    linked = save(rows.join(groups, "g", "left_semi").withColumn("label", start))
    linked = propagate(linked, shards, max(1, total // shards))
    alone = rows.join(groups, "g", "left_anti").withColumn("label", F.lit(shards))
    placed = save(ranked(linked.unionByName(alone), "label", "g", "doc_id"))

    counts = {r["label"]: r["n"] for r in placed.groupBy("label").agg(F.count("*").alias("n")).collect()}
    held = [counts.get(s, 0) for s in range(shards)]
    kept = [min(h, q) for h, q in zip(held, quota, strict=True)]
    first = [0, *accumulate(held)]
    extra = [0, *accumulate(h - k for h, k in zip(held, kept, strict=True))]
    gap = [0, *accumulate(q - k for q, k in zip(quota, kept, strict=True))]
    at = lambda values, i: F.array(*(F.lit(v).cast("long") for v in values))[i]
    label = F.col("label")
    inside = F.col("rank") - at(first, label)
    stays = (label < shards) & (inside < at([*kept, 0], label))
    filler = at(extra, label) + inside - at([*kept, 0], label)
    hole = F.size(F.filter(F.array(*(F.lit(v).cast("long") for v in gap[1:])), lambda x: x <= F.col("_filler")))
    return (
        placed.withColumn("_filler", F.when(stays, F.lit(-1)).otherwise(filler))
        .withColumn("shard", F.when(stays, label).otherwise(hole).cast("int"))
        .withColumn("slot", F.when(stays, inside).otherwise(at([*kept, 0], F.col("shard")) + F.col("_filler") - at(gap, F.col("shard"))))
        .select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
    )


def cut_groups(placed: DataFrame, groups: DataFrame) -> DataFrame:
    """``groups`` (``doc_id``, ``g``) over more than one shard: ``g``, ``shards``, ``rows``.

    Rows without a doc_id or group are left out. A doc_id that several rows share counts once for each pair of its rows in the two
    tables, so ids should be unique here; other columns are ignored.
    """
    placed, groups = placed.select("doc_id", "shard"), groups.where("g is not null").select("doc_id", "g")
    return (
        placed.join(groups, "doc_id")
        .groupBy("g")
        .agg(F.count_distinct("shard").alias("shards"), F.count("*").alias("rows"))
        .where("shards > 1")
    )
