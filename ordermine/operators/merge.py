"""Pair tests of Phase 2 as DataFrame plans.

Clusters are ``seq, ord, n_objects, n_core``; members are ``seq, object_id, in_core,
lcs_len``; the matrix is normalised. Pairs are ``left < right`` by ``seq``.
"""

from __future__ import annotations

import math
from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordermine.functions import orders as O
from ordermine.schema import fraction, reaches
from ordermine.storage import ranked, save

BLOCK_WORDS = 16
#: Clusters of one side of a block's comparison, about.
SIDE = 2048


def _shared(pairs: DataFrame, members: DataFrame) -> DataFrame:
    """Objects that both clusters of each pair have: ``left``, ``right``, ``object_id``. Work is the left clusters' sizes,
    not the number of clusters an object is in."""
    rows = members.select("seq", "object_id")
    one = pairs.select("left", "right").join(rows.withColumnRenamed("seq", "left"), "left")
    return one.join(rows.withColumnRenamed("seq", "right"), ["right", "object_id"], "left_semi").select("left", "right", "object_id")


def _prefixes(cores: DataFrame, ds: Fraction) -> DataFrame:
    """The rarest core objects of each cluster, so many that two clusters that can pass have one of them in common.

    A pair passes with a shared core of delta_s times the larger cluster at least, so each core can miss at most what it has beyond
    delta_s times its own cluster. Any one order of all objects will do; with rare ones first, an object in very many cores meets few.
    """
    degree = cores.groupBy("object_id").agg(F.count("*").alias("degree"))
    need = F.ceil(F.col("n_objects") * ds.numerator / ds.denominator).cast("long")
    rarest = F.array_sort(F.collect_list(F.struct("degree", "object_id")))
    rows = cores.join(degree, "object_id").groupBy("seq").agg(rarest.alias("r"), F.first("n_objects").alias("n_objects"), F.first("n_core").alias("n_core"))
    able = rows.where(F.col("n_core") >= need)
    return able.select("seq", "n_objects", "n_core", F.explode(F.slice("r", F.lit(1), (F.col("n_core") - F.greatest(need, F.lit(1)) + 1).cast("int"))).alias("x")).select(
        "seq", "n_objects", "n_core", F.col("x.object_id").alias("object_id")
    )


def overlap_candidates(clusters: DataFrame, members: DataFrame, delta_s: str | Fraction, only: DataFrame | None = None) -> DataFrame:
    """``left``, ``right`` of every pair that could pass the core-overlap test: an inverted index over the rarest core objects,
    keyed by the object and a class of sizes, as a cluster can only pass with one at most 1/delta_s times as large."""
    ds = fraction(delta_s, "delta_s")
    sizes = clusters.select("seq", "n_objects", "n_core")
    some = save(_prefixes(members.where("in_core").join(sizes, "seq"), ds))
    grade = F.floor(F.log(F.col("n_objects").cast("double")) / math.log(1 / ds) + 1e-9) if ds < 1 else F.lit(0).cast("long")
    a = some.select("object_id", grade.alias("grade"), F.col("seq").alias("left"), F.col("n_objects").alias("na"), F.col("n_core").alias("ca"))
    later = some if only is None else some.join(only, "seq", "left_semi")
    b = later.select("object_id", F.explode(F.sequence(grade - 1, grade + 1)).alias("grade"), F.col("seq").alias("right"), F.col("n_objects").alias("nb"), F.col("n_core").alias("cb"))
    bound = reaches(F.least("ca", "cb"), F.greatest("na", "nb"), ds, "inclusive")
    return a.join(b, ["object_id", "grade"]).where((F.col("left") < F.col("right")) & bound).select("left", "right").distinct()


def overlap_counts(clusters: DataFrame, members: DataFrame, delta_s: str | Fraction, boundary: str = "inclusive", only: DataFrame | None = None) -> DataFrame:
    """``left``, ``right``, ``n_inter`` (shared core), ``n_union`` of every pair that shares a core object and could pass by size.

    Candidates come from :func:`overlap_candidates`; their shared cores and members are counted exactly. ``only`` (``seq``) limits the
    right side, so that new clusters meet all others and nothing else is read.
    """
    ds = fraction(delta_s, "delta_s")
    size = clusters.select("seq", "n_objects")
    pairs = save(overlap_candidates(clusters, members, ds, only))
    named = pairs.join(size.select(F.col("seq").alias("left"), F.col("n_objects").alias("na")), "left").join(
        size.select(F.col("seq").alias("right"), F.col("n_objects").alias("nb")), "right"
    )
    inter = _shared(pairs, members.where("in_core")).groupBy("left", "right").agg(F.count("*").alias("n_inter"))
    able = save(named.join(inter, ["left", "right"]).where(reaches(F.col("n_inter"), F.greatest("na", "nb"), ds, "inclusive")))
    meet = _shared(able, members).groupBy("left", "right").agg(F.count("*").alias("n_meet"))
    return able.join(meet, ["left", "right"]).select("left", "right", "n_inter", (F.col("na") + F.col("nb") - F.col("n_meet")).alias("n_union"))


def overlap_pairs(clusters: DataFrame, members: DataFrame, delta_s: str | Fraction, boundary: str = "inclusive", only: DataFrame | None = None) -> DataFrame:
    """The pairs that pass the core-overlap test."""
    ds = fraction(delta_s, "delta_s")
    counts = overlap_counts(clusters, members, ds, boundary, only)
    return counts.where(reaches(F.col("n_inter"), F.col("n_union"), ds, boundary))


def packed(members: DataFrame) -> DataFrame:
    """``seq``, ``block``, ``words``, ``core_words``: memberships as bit words of blocks of objects."""
    at = ranked(members.select("object_id").distinct(), "object_id", name="at")
    size = 64 * BLOCK_WORDS
    bits = members.join(at, "object_id").select(
        "seq",
        F.floor(F.col("at") / size).alias("block"),
        (F.floor(F.col("at") / 64) % BLOCK_WORDS).cast("int").alias("w"),
        F.expr("shiftleft(1L, cast(at % 64 as int))").alias("bit"),
        "in_core",
    )
    words = bits.groupBy("seq", "block", "w").agg(
        F.bit_or("bit").alias("word"), F.coalesce(F.bit_or(F.when(F.col("in_core"), F.col("bit"))), F.lit(0).cast("bigint")).alias("core")
    )
    rows = words.groupBy("seq", "block").agg(
        F.map_from_entries(F.collect_list(F.struct("w", "word"))).alias("m"), F.map_from_entries(F.collect_list(F.struct("w", "core"))).alias("c")
    )
    spread = lambda m: F.transform(F.sequence(F.lit(0), F.lit(BLOCK_WORDS - 1)), lambda k: F.coalesce(F.try_element_at(m, k), F.lit(0).cast("bigint")))
    return rows.select("seq", "block", spread(F.col("m")).alias("words"), spread(F.col("c")).alias("core_words"))


def overlap_pairs_bits(clusters: DataFrame, members: DataFrame, delta_s: str | Fraction, boundary: str = "inclusive") -> DataFrame:
    """The same pairs from bit words, joined block by block; a block that many clusters are in is dealt to a grid of about ``SIDE``
    by ``SIDE`` of them a cell."""
    ds = fraction(delta_s, "delta_s")
    rows = save(packed(members.join(clusters.select("seq"), "seq", "left_semi")))
    parts = max(1, -(-clusters.count() // SIDE))
    own = F.pmod(F.xxhash64("seq"), F.lit(parts)).cast("int")
    every = F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))
    a = rows.select("block", own.alias("x"), every.alias("y"), F.col("seq").alias("left"), F.col("words").alias("wa"), F.col("core_words").alias("ca"))
    b = rows.select("block", every.alias("x"), own.alias("y"), F.col("seq").alias("right"), F.col("words").alias("wb"), F.col("core_words").alias("cb"))
    ones = lambda words: F.aggregate(words, F.lit(0).cast("bigint"), lambda s, w: s + F.bit_count(w))
    both = a.join(b, ["block", "x", "y"]).where("left < right").groupBy("left", "right").agg(
        F.sum(ones(F.zip_with("ca", "cb", lambda x, y: x.bitwiseAND(y)))).alias("n_inter"),
        F.sum(ones(F.zip_with("wa", "wb", lambda x, y: x.bitwiseAND(y)))).alias("n_meet"),
    )
    size = clusters.select("seq", "n_objects")
    out = (
        both.where("n_inter > 0")
        .join(size.select(F.col("seq").alias("left"), F.col("n_objects").alias("na")), "left")
        .join(size.select(F.col("seq").alias("right"), F.col("n_objects").alias("nb")), "right")
        .select("left", "right", "n_inter", (F.col("na") + F.col("nb") - F.col("n_meet")).alias("n_union"))
    )
    return out.where(reaches(F.col("n_inter"), F.col("n_union"), ds, boundary))


def with_orders(pairs: DataFrame, clusters: DataFrame) -> DataFrame:
    one = clusters.select(F.col("seq").alias("left"), F.col("ord").alias("ord_left"))
    two = clusters.select(F.col("seq").alias("right"), F.col("ord").alias("ord_right"))
    return pairs.join(one, "left").join(two, "right")


def vote(pairs: DataFrame, clusters: DataFrame, members: DataFrame, matrix: DataFrame) -> DataFrame:
    """``left``, ``right``, ``ord``, ``n_core``: the order most shared core objects have on both sets of attributes; ties go to
    the least order, objects with a missing or tied cell there cast no vote."""
    named = with_orders(pairs.select("left", "right"), clusters)
    rows = _shared(pairs, members.where("in_core")).join(named, ["left", "right"]).join(matrix, "object_id")
    ballots = rows.select("left", "right", O.induced_order(F.col("ranks"), O.union_attrs(F.col("ord_left"), F.col("ord_right"))).alias("ord"))
    counts = ballots.where("ord is not null").groupBy("left", "right", "ord").agg(F.count("*").alias("n"))
    best = counts.groupBy("left", "right").agg(F.min_by("ord", F.struct(-F.col("n"), F.col("ord"))).alias("ord"), F.max("n").alias("n_core"))
    return best


def full_test(
    pairs: DataFrame,
    clusters: DataFrame,
    members: DataFrame,
    matrix: DataFrame,
    delta_c: str | Fraction,
    delta_s: str | Fraction,
    boundary: str = "inclusive",
) -> DataFrame:
    """``pairs`` (left, right, n_inter, n_union) with ``ord``, ``n_core``, ``min_lcs``, ``adhesion``, ``valid``.

    Support is checked on the vote before any object is read; pairs that fail it have null ``min_lcs``.
    """
    dc, ds = fraction(delta_c, "delta_c"), fraction(delta_s, "delta_s")
    voted = save(pairs.join(vote(pairs, clusters, members, matrix), ["left", "right"], "left"))
    able = voted.where(F.col("ord").isNotNull() & reaches(F.col("n_core"), F.col("n_union"), ds, boundary)).select("left", "right", "ord")
    side = lambda c: able.join(members.select(F.col("seq").alias(c), "object_id"), c).select("left", "right", "ord", "object_id")
    union = side("left").unionByName(side("right")).distinct().join(matrix, "object_id")
    near = union.groupBy("left", "right").agg(F.min(O.lcs_object(F.col("ranks"), F.col("ord"))).alias("min_lcs"))
    whole = with_orders(voted.join(near, ["left", "right"], "left"), clusters)
    length = F.size("ord")
    return whole.select(
        "left",
        "right",
        "n_inter",
        "n_union",
        "ord",
        "n_core",
        "min_lcs",
        O.adhesion(F.col("n_core"), F.col("n_union"), O.lcs_orders(F.col("ord_left"), F.col("ord_right")), length).alias("adhesion"),
        F.coalesce(reaches(F.col("min_lcs"), length, dc, boundary), F.lit(False)).alias("valid"),
    )


def apply(chosen: DataFrame, clusters: DataFrame, members: DataFrame, matrix: DataFrame) -> tuple[DataFrame, DataFrame]:
    """New clusters and members of the chosen pairs (``left``, ``right``, ``ord``, ``child``)."""
    side = lambda c: chosen.join(members.select(F.col("seq").alias(c), "object_id"), c).select("child", "ord", "object_id")
    rows = side("left").unionByName(side("right")).distinct().join(matrix, "object_id")
    born = save(
        rows.select(
            F.col("child").alias("seq"),
            "object_id",
            O.follows(F.col("ranks"), F.col("ord")).alias("in_core"),
            O.lcs_object(F.col("ranks"), F.col("ord")).alias("lcs_len"),
            "ord",
        )
    )
    made = born.groupBy("seq").agg(F.first("ord").alias("ord"), F.count("*").alias("n_objects"), F.count_if("in_core").alias("n_core"))
    return made, born.select("seq", "object_id", "in_core", "lcs_len")
