"""Phase 1: all valid strict clusters, level by level.

An order's followers can only get fewer as it grows, so a level keeps the orders with at least
``s_min`` followers, and an order is only looked at if all orders one shorter in it are frequent: candidates are
joined from the frequent orders of a level before any object is read. Every strategy gives the same orders and counts:

``occurrence``: a row per order and follower; an extension reads nothing but the row.
``bitwords``: followers as bit words of 1024 objects; extending is an AND with a pair's words.
``two_pass``: partitions are mined alone at a scaled threshold, and the union is recounted by bit words.
``dfs``: one depth-first task; for tests and tiny inputs.

Members come from the rows or words that were counted, never from a comparison of objects with orders. Only per-level
counts of orders reach the driver.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ordermine.functions import orders as O
from ordermine.storage import ranked, save, shuffle_width

BLOCK_WORDS = 16
#: Frequent orders above this many are joined, not broadcast.
BROADCAST_ORDERS = 200_000
#: Cells that one depth-first task may hold; ``auto`` takes that strategy for a hundredth of them.
MAX_DFS_CELLS = 10_000_000
#: Followers that an order needs within a partition of the two-pass strategy, at least, if there is more than one partition.
LEAST_LOCAL = 16
STRATEGIES = ("auto", "occurrence", "bitwords", "two_pass", "dfs")


@dataclass
class Mined:
    """``clusters``: seq, ord, n_objects, n_core; ``members``: seq, object_id, in_core, lcs_len."""

    clusters: DataFrame
    members: DataFrame


@dataclass
class Found:
    """``orders`` (``ord``, ``n``) that are frequent, and a way from ``seq``, ``ord`` of some of them to ``seq``, ``object_id``."""

    orders: DataFrame
    members: Callable[[DataFrame], DataFrame]


def _sent(orders: DataFrame, n: int) -> DataFrame:
    """Broadcast orders up to a checked number."""
    return F.broadcast(orders) if n <= BROADCAST_ORDERS else orders


def _check(matrix: DataFrame, s_min: int, l_min: int) -> None:
    if s_min < 1 or l_min < 1:
        raise ValueError("s_min and l_min are at least 1")
    if "ranks" not in matrix.columns:
        raise ValueError("the matrix is not normalised: it has no ranks")


def width(matrix: DataFrame) -> int:
    return matrix.agg(F.max(F.size("ranks"))).first()[0] or 0


def _filled(matrix: DataFrame) -> Column:
    """The filled cells of an object: attribute ``i`` and rank ``r``."""
    return F.filter(F.transform("ranks", lambda r, i: F.struct(i.alias("i"), r.alias("r"))), lambda c: c["r"].isNotNull())


def pair_counts(matrix: DataFrame) -> DataFrame:
    """``ord`` of two attributes and ``n`` objects whose values rise from the first to the second."""
    rows = matrix.select(_filled(matrix).alias("c")).select(F.explode("c").alias("x"), "c").select("x", F.explode("c").alias("y"))
    return rows.where("x.r < y.r").groupBy(F.array("x.i", "y.i").alias("ord")).agg(F.count("*").alias("n"))


def candidates(frequent: DataFrame, length: int) -> DataFrame:
    """``ord``, ``nexts``: frequent orders of one ``length`` and the attributes that may follow each.

    Two orders that share all but the first and the last attribute make one that is longer by one; it stays if all its other
    sub-orders of that length are frequent too. Only orders are joined here, no objects.
    """
    one = frequent.select("ord", F.slice("ord", 2, length).alias("shared"))
    two = frequent.select(F.slice("ord", 1, max(length - 1, 0)).alias("shared"), F.element_at("ord", -1).alias("next"))
    if length == 1:  # nothing is shared: pairs of attributes, at most the square of the width
        one, two = one.withColumn("shared", F.lit(0)), two.withColumn("shared", F.lit(0))
    grown = one.join(two, "shared").where(~F.array_contains("ord", F.col("next"))).select("ord", "next")
    if length > 2:
        longer = F.concat("ord", F.array("next"))
        # Without the first or the last attribute it is one of the two that made it.
        inner = F.transform(F.sequence(F.lit(2), F.lit(length)), lambda k: F.concat(F.slice(longer, F.lit(1), k - 1), F.slice(longer, k + 1, F.lit(length + 1))))
        parts = grown.select("ord", "next", F.explode(inner).alias("part"))
        held = parts.join(frequent.select(F.col("ord").alias("part")), "part", "left_semi")
        grown = held.groupBy("ord", "next").agg(F.count("*").alias("held")).where(F.col("held") == length - 1)
    return grown.groupBy("ord").agg(F.collect_list("next").alias("nexts"))


def _of_length_one(matrix: DataFrame, clusters: DataFrame) -> DataFrame:
    cells = matrix.select("object_id", F.explode(_filled(matrix)).alias("c")).select("object_id", F.array("c.i").alias("ord"))
    return cells.join(clusters.where(F.size("ord") == 1), "ord").select("seq", "object_id")


def _occurrence(matrix: DataFrame, s_min: int, max_len: int | None) -> Found:
    start = matrix.select("object_id", _filled(matrix).alias("c"))
    level = start.select("object_id", F.explode("c").alias("x"), "c").select(
        "object_id", F.array("x.i").alias("ord"), F.filter("c", lambda c: c["r"] > F.col("x")["r"]).alias("rest")
    )
    found, levels = [], []
    while True:
        rows = save(level)
        counts = save(rows.groupBy("ord").agg(F.count("*").alias("n")).where(F.col("n") >= s_min))
        n = counts.count()
        if not n:
            break
        found.append(counts)
        levels.append(rows)
        if max_len and len(found) >= max_len:
            break
        able = save(candidates(counts, len(found)))
        grown = rows.join(_sent(able, n), "ord").select(
            "object_id", "ord", F.explode(F.filter("rest", lambda c: F.array_contains("nexts", c["i"]))).alias("x"), "rest"
        )
        level = grown.select(
            "object_id",
            F.concat("ord", F.array("x.i")).alias("ord"),
            F.filter("rest", lambda c: c["r"] > F.col("x")["r"]).alias("rest"),
        )

    def members(clusters: DataFrame) -> DataFrame:
        n = clusters.count()
        parts = [
            rows.join(_sent(clusters.where(F.size("ord") == k).select("seq", "ord"), n), "ord").select("seq", "object_id")
            for k, rows in enumerate(levels, 1)
        ]
        return _all(parts, matrix, "seq bigint, object_id bigint")

    return Found(_all(found, matrix), members)


def _all(parts: list[DataFrame], matrix: DataFrame, kind: str = "ord array<int>, n bigint") -> DataFrame:
    if not parts:
        return matrix.sparkSession.createDataFrame([], kind)
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


@dataclass
class Words:
    """``placed``: object_id, ranks, at (its number); ``pairs``: block, a, b, words."""

    placed: DataFrame
    pairs: DataFrame


def pair_words(matrix: DataFrame) -> Words:
    """Bit k of a pair's words is set if object k of the block rises from a to b."""
    placed = save(ranked(matrix.select("object_id", "ranks"), "object_id", name="at"))
    size = 64 * BLOCK_WORDS
    rows = placed.select(
        F.floor(F.col("at") / size).alias("block"),
        (F.floor(F.col("at") / 64) % BLOCK_WORDS).cast("int").alias("w"),
        F.expr("shiftleft(1L, cast(at % 64 as int))").alias("bit"),
        _filled(placed).alias("c"),
    )
    pairs = rows.select("block", "w", "bit", F.explode("c").alias("x"), "c").select("block", "w", "bit", "x", F.explode("c").alias("y"))
    words = pairs.where("x.r < y.r").groupBy("block", F.col("x.i").alias("a"), F.col("y.i").alias("b"), "w").agg(F.bit_or("bit").alias("word"))
    packed = words.groupBy("block", "a", "b").agg(F.map_from_entries(F.collect_list(F.struct("w", "word"))).alias("m"))
    spread = F.transform(F.sequence(F.lit(0), F.lit(BLOCK_WORDS - 1)), lambda k: F.coalesce(F.try_element_at("m", k), F.lit(0).cast("bigint")))
    return Words(placed, save(packed.select("block", "a", "b", spread.alias("words"))))


def _bits(words) -> Column:
    return F.aggregate(words, F.lit(0).cast("bigint"), lambda s, w: s + F.bit_count(w))


def order_words(words: Words, orders: DataFrame) -> DataFrame:
    """``ord``, ``block``, ``words`` of given orders of two attributes or more: the AND of their adjacent pairs, as rising is transitive.

    Orders meet pairs in an equi-join on the two attributes, and nothing else meets: no object is compared with an order.
    """
    some = orders.where(F.size("ord") > 1).select("ord").distinct()
    n = some.count()
    link = F.transform(F.sequence(F.lit(1), F.size("ord") - 1), lambda k: F.struct(F.get("ord", k - 1).alias("a"), F.get("ord", k).alias("b")))
    steps = some.select("ord", F.explode(link).alias("x")).select("ord", F.col("x.a").alias("a"), F.col("x.b").alias("b"))
    met = words.pairs.join(_sent(steps, n), ["a", "b"]).groupBy("ord", "block").agg(
        F.count("*").alias("steps"), F.array(*(F.bit_and(F.get("words", F.lit(k))) for k in range(BLOCK_WORDS))).alias("words")
    )
    return met.where((F.col("steps") == F.size("ord") - 1) & F.exists("words", lambda w: w != 0)).select("ord", "block", "words")


def objects_of(words: Words, rows: DataFrame) -> DataFrame:
    """``seq``, ``object_id`` of the bits set in ``rows`` (``seq``, ``block``, ``words``)."""
    each = rows.select("seq", "block", F.posexplode("words").alias("w", "word")).where("word <> 0")
    bits = F.filter(F.sequence(F.lit(0), F.lit(63)), lambda b: F.getbit("word", b) == 1)
    at = each.select("seq", "block", "w", F.explode(bits).alias("b")).select(
        "seq", (F.col("block") * 64 * BLOCK_WORDS + F.col("w") * 64 + F.col("b")).alias("at")
    )
    return at.join(words.placed.select("at", "object_id"), "at").select("seq", "object_id")


def _bitwords(matrix: DataFrame, s_min: int, max_len: int | None) -> Found:
    single = matrix.select(F.posexplode("ranks").alias("i", "r")).where("r is not null").groupBy(F.array("i").alias("ord")).agg(F.count("*").alias("n"))
    found, levels = [single.where(F.col("n") >= s_min)], []
    words = pair_words(matrix)
    level = words.pairs.select("block", F.array("a", "b").alias("ord"), "words")
    step = words.pairs.select("block", F.col("a").alias("last"), F.col("b").alias("next"), F.col("words").alias("more"))
    while not max_len or len(found) < max_len:
        rows = save(level.where(F.exists("words", lambda w: w != 0)))
        counts = save(rows.groupBy("ord").agg(F.sum(_bits("words")).alias("n")).where(F.col("n") >= s_min))
        n = counts.count()
        if not n:
            break
        found.append(counts)
        levels.append(rows)
        able = save(candidates(counts, len(found)))
        kept = rows.join(_sent(able, n), "ord").select("block", "ord", F.element_at("ord", -1).alias("last"), F.explode("nexts").alias("next"), "words")
        level = kept.join(step, ["block", "last", "next"]).select(
            "block", F.concat("ord", F.array("next")).alias("ord"), F.zip_with("words", "more", lambda x, y: x.bitwiseAND(y)).alias("words")
        )

    def members(clusters: DataFrame) -> DataFrame:
        n = clusters.count()
        chosen = _sent(clusters.select("seq", "ord"), n)
        rows = [x.join(chosen, "ord").select("seq", "block", "words") for x in levels]
        parts = [objects_of(words, _all(rows, matrix))] if rows else []
        return _all([_of_length_one(matrix, clusters), *parts], matrix)

    return Found(_all(found, matrix), members)


def _search(rows: list, s_min: int, max_len: int | None) -> Iterator[tuple[list[int], np.ndarray]]:
    """Depth-first search over orders, children by attribute index, with the places of their followers; all children of an
    order are counted at once."""
    n = max(map(len, rows), default=0)
    cells = np.full((len(rows), n), np.nan)
    for k, r in enumerate(rows):
        cells[k, : len(r)] = [np.nan if x is None else x for x in r]

    def visit(order: list[int], who: np.ndarray) -> Iterator[tuple[list[int], np.ndarray]]:
        yield order, who
        if max_len and len(order) >= max_len:
            return
        own = cells[who]
        above = own > own[:, order[-1], None]
        for b in np.flatnonzero(above.sum(axis=0) >= s_min):
            yield from visit([*order, int(b)], who[above[:, b]])

    for a in range(n):
        who = np.flatnonzero(~np.isnan(cells[:, a]))
        if len(who) >= s_min:
            yield from visit([a], who)


def _two_pass(matrix: DataFrame, s_min: int, max_len: int | None) -> Found:
    """Orders frequent overall are frequent, at a scaled threshold, in some partition; candidates are recounted on all.

    Partitions are so large that the scaled threshold stays at ``LEAST_LOCAL`` or more: a small one would let almost every order pass.
    """
    total = matrix.count()
    parts = max(1, min(4 * shuffle_width(matrix.sparkSession), s_min // LEAST_LOCAL))

    def mine(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rows = [r for batch in batches for r in batch["ranks"]]
        least = max(1, -(-s_min * len(rows) // total)) if total else 1
        found = [o for o, _ in _search(rows, least, max_len)]
        yield pd.DataFrame({"ord": pd.Series(found, dtype=object)})

    some = save(matrix.select("ranks").repartition(parts, F.xxhash64("object_id")).mapInPandas(mine, "ord array<int>").distinct())
    words = pair_words(matrix)
    rows = save(order_words(words, some))
    single = matrix.select(F.explode(_filled(matrix)).alias("c")).groupBy(F.array("c.i").alias("ord")).agg(F.count("*").alias("n"))
    counts = rows.groupBy("ord").agg(F.sum(_bits("words")).alias("n")).unionByName(single)

    def members(clusters: DataFrame) -> DataFrame:
        longer = objects_of(words, rows.join(clusters.select("seq", "ord"), "ord").select("seq", "block", "words"))
        return _of_length_one(matrix, clusters).unionByName(longer)

    return Found(counts.where(F.col("n") >= s_min), members)


def _dfs(matrix: DataFrame, s_min: int, max_len: int | None) -> Found:
    """One task over all objects, whose number of cells is checked."""
    cells = matrix.count() * width(matrix)
    if cells > MAX_DFS_CELLS:
        raise ValueError(f"{cells} cells are more than {MAX_DFS_CELLS}: use another strategy than dfs")

    def mine(part: pd.DataFrame) -> pd.DataFrame:
        names = part["object_id"].to_numpy()
        found = list(_search(list(part["ranks"]), s_min, max_len))
        return pd.DataFrame({"ord": pd.Series([o for o, _ in found], dtype=object), "who": pd.Series([names[w].tolist() for _, w in found], dtype=object)})

    one = matrix.select(F.lit(0).alias("one"), "object_id", "ranks").groupBy("one")
    rows = save(one.applyInPandas(mine, "ord array<int>, who array<bigint>"))
    return Found(
        rows.select("ord", F.size("who").cast("bigint").alias("n")),
        lambda clusters: rows.join(clusters.select("seq", "ord"), "ord").select("seq", F.explode("who").alias("object_id")),
    )


def support(matrix: DataFrame, orders: DataFrame) -> DataFrame:
    """``ord``, ``n``: followers of each given order, zero included, by the AND of its pairs' bit words."""
    orders = save(orders.select("ord").distinct())
    rows = order_words(pair_words(matrix), orders).groupBy("ord").agg(F.sum(_bits("words")).alias("n"))
    single = matrix.select(F.explode(_filled(matrix)).alias("c")).groupBy(F.array("c.i").alias("ord")).agg(F.count("*").alias("n"))
    return orders.join(rows.unionByName(single), "ord", "left").select("ord", F.coalesce("n", F.lit(0)).cast("bigint").alias("n"))


def chosen_strategy(matrix: DataFrame, s_min: int) -> str:
    """``dfs`` for tiny matrices, bit words where orders are dense (a follower per word), else occurrences."""
    rows, n = matrix.count(), width(matrix)
    if rows * n < MAX_DFS_CELLS // 100:
        return "dfs"
    mean = pair_counts(matrix).agg(F.avg("n")).first()[0] or 0
    return "bitwords" if n > 4 and mean / 2 ** (n // 3) > rows / 64 else "occurrence"


def search(matrix: DataFrame, s_min: int, max_len: int | None = None, strategy: str = "auto") -> Found:
    """Every order with at least ``s_min`` followers."""
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy is one of {', '.join(STRATEGIES)}, not {strategy}")
    if strategy == "auto":
        strategy = chosen_strategy(matrix, s_min)
    run = {"occurrence": _occurrence, "bitwords": _bitwords, "two_pass": _two_pass, "dfs": _dfs}
    found = run[strategy](matrix, s_min, max_len)
    return Found(save(found.orders), found.members)


def frequent(matrix: DataFrame, s_min: int, max_len: int | None = None, strategy: str = "auto") -> DataFrame:
    """``ord``, ``n`` of every order with at least ``s_min`` followers."""
    return search(matrix, s_min, max_len, strategy).orders


def maximal(found: DataFrame, how: str = "closed") -> DataFrame:
    """Orders of ``found`` (all valid ones) that are maximal.

    ``closed``: no super-order has the same followers. ``longest``: no super-order is valid. ``objects``: all.
    One more attribute is enough to look at, as every longer super-order passes through one.
    """
    if how not in ("closed", "longest", "objects"):
        raise ValueError(f"maximality is closed, longest or objects, not {how}")
    if how == "objects":
        return found
    length = F.size("ord")
    shorter = found.where(length > 1).select(
        F.explode(F.transform(F.sequence(F.lit(1), length), lambda k: F.concat(F.slice("ord", F.lit(1), k - 1), F.slice("ord", k + 1, length - k)))).alias("ord"),
        "n",
    )
    inside = shorter.groupBy("ord").agg(F.max("n").alias("most"))
    both = found.join(inside, "ord", "left")
    return both.where(F.col("most").isNull() | (F.col("most") < F.col("n")) if how == "closed" else F.col("most").isNull()).select("ord", "n")


def closed_by_gaps(clusters: DataFrame, members: DataFrame, matrix: DataFrame) -> DataFrame:
    """Closed clusters by another route: an outside attribute whose value falls strictly into one gap of the order for
    all members could be inserted."""
    rows = members.join(clusters.select("seq", "ord"), "seq").join(matrix, "object_id")
    outside = rows.select("seq", "ord", "ranks", F.explode(F.array_except(F.transform("ranks", lambda r, i: i), "ord")).alias("b"))
    along = F.transform("ord", lambda i: F.get("ranks", i))
    value = F.get("ranks", F.col("b"))
    gap = F.when(value.isNotNull() & ~F.coalesce(F.array_contains(along, value), F.lit(False)), F.size(F.filter(along, lambda r: r < value)))
    fits = outside.select("seq", "b", gap.alias("gap")).groupBy("seq", "b").agg(
        (F.bool_and(F.col("gap").isNotNull()) & (F.min("gap") == F.max("gap"))).alias("one")
    )
    return clusters.join(fits.where("one").select("seq").distinct(), "seq", "left_anti")


def fifo(found: DataFrame) -> DataFrame:
    """``seq``, ``ord``, ``n``: numbered as a depth-first search would visit them, which is the order of arrays."""
    return ranked(found.select("ord", "n"), "ord", name="seq").select("seq", "ord", "n")


def followers(matrix: DataFrame, clusters: DataFrame) -> DataFrame:
    """Members of strict clusters given by ``seq``, ``ord``: ``seq``, ``object_id``, ``in_core``, ``lcs_len``."""
    words = pair_words(matrix)
    rows = order_words(words, clusters).join(clusters.select("seq", "ord"), "ord").select("seq", "block", "words")
    return _as_members(_of_length_one(matrix, clusters).unionByName(objects_of(words, rows)), clusters)


def _as_members(rows: DataFrame, clusters: DataFrame) -> DataFrame:
    length = clusters.select("seq", F.size("ord").alias("lcs_len"))
    return rows.join(length, "seq").select("seq", "object_id", F.lit(True).alias("in_core"), "lcs_len")


def clusters_of(found: Found, l_min: int, maximality: str = "closed") -> Mined:
    """The maximal orders of ``found`` as clusters, numbered as a depth-first search visits them, with their members."""
    kept = maximal(found.orders, maximality).where(F.size("ord") >= l_min)
    numbered = save(fifo(kept))
    clusters = numbered.select("seq", "ord", F.col("n").alias("n_objects"), F.col("n").alias("n_core"))
    return Mined(clusters, save(_as_members(found.members(clusters), clusters)))


def mine(matrix: DataFrame, s_min: int, l_min: int, maximality: str = "closed", strategy: str = "auto", max_len: int | None = None) -> Mined:
    """All valid strict clusters of a normalised matrix (``object_id``, ``ranks``), in depth-first order, with their members."""
    _check(matrix, s_min, l_min)
    return clusters_of(search(save(matrix), s_min, max_len, strategy), l_min, maximality)


def is_strict_cluster(matrix: DataFrame, members: DataFrame, orders: DataFrame, s_min: int = 1, l_min: int = 1) -> DataFrame:
    """``seq``, ``valid``: whether all members of each (``members``: seq, object_id; ``orders``: seq, ord) follow it and sizes suffice."""
    rows = members.select("seq", "object_id").join(orders.select("seq", "ord"), "seq").join(matrix, "object_id")
    return rows.groupBy("seq").agg(
        (F.bool_and(O.follows(F.col("ranks"), F.col("ord"))) & (F.count("*") >= s_min) & (F.first(F.size("ord")) >= l_min)).alias("valid")
    )


def pregroup(matrix: DataFrame, eps: float, how: str = "abs") -> DataFrame:
    """Ranks in which neighbouring values of an object closer than ``eps`` share one (so they are unordered).

    ``rel`` measures a gap against the larger of the two magnitudes. Off by default in :func:`mine`, which takes what
    this returns in place of a normalised matrix.
    """
    held = F.array_sort(F.filter("vals", lambda v: v.isNotNull() & ~F.isnan(v)))
    far = lambda lo, hi: (hi - lo) >= (eps if how == "abs" else eps * F.greatest(F.abs(lo), F.abs(hi)))
    starts = F.filter(held, lambda v, k: (k == 0) | far(F.get(held, F.greatest(k - 1, F.lit(0))), v))
    return matrix.withColumn("starts", starts).select(
        "object_id",
        F.transform("vals", lambda v: F.when(v.isNotNull() & ~F.isnan(v), F.size(F.filter("starts", lambda s: s <= v)) - 1).cast("int")).alias("ranks"),
    )
