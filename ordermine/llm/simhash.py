"""SimHash near-dedup by tiled exact comparison.

Fingerprints are compared exactly, not by bands: distinct ones are sorted and cut into tiles of equal size, and pairs of
tiles are compared with exclusive-or and bit counts.

:func:`cluster` links documents by their fingerprints alone. Tiles are sorted by population counts, and a pair of tiles is
skipped if its population counts, of the whole or summed over 16-bit blocks, differ by more than the radius; two
fingerprints that far apart can't be within it. Blocks make the tiles of larger inputs narrower, so the share of pairs
skipped grows with the input. A pair of tiles returns at most one link per fingerprint
(a spanning forest of what it found), so a group of any size costs linear output.

:func:`keep_one` uses fingerprints to find candidates and decides by the texts. Tiles are sorted by the number of shingles, and a
pair of tiles is skipped if no two sizes in it allow the similarity, or its population counts differ too much. A
document has at most three candidates, whatever the size of its group: its nearest, and of the most central documents
(the middle of a group of copies) the most central one and the first. Links are candidates that are alike as
whole texts. What these few candidates leave apart is compared in full: every pair within the radius that they haven't
connected, so no link is lost to their number. Such pairs never become rows: their number goes with the square of a group.
:func:`unsettled` returns the documents that have one, once by fingerprints and once, for those left, by a bound on what two
sets can share; :func:`settle` compares the sets of the rest inside its tasks and returns at most one link per document and pair of tiles.

Null and empty texts, and texts of blanks, have fingerprint zero and are linked like any
other. Repeated rows are documents like others. In :func:`cluster` a null doc_id gets a
component by its text, and is never its name; a component without any doc_id is null.
In :func:`keep_one` rows without a doc_id stay. Empty tables give empty results. Columns that came along are ignored by
the first and kept by the second, whatever their names.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ordermine.operators.components import components, local_components
from ordermine.llm.text import digest, documents, packed, unpacked
from ordermine.storage import ranked, save, shuffle_width

TILE = 8192
#: Pairs of tiles for one task, about, and tasks of one comparison at most.
PAIRS_A_TASK, MAX_TASKS = 8, 20_000
#: The most central documents of a tile, as candidates for the rest.
HUBS = 32
#: Documents named to all executors at once (an id and a digest each, some 60 MB); texts are only shuffled to find more than these.
NAMED = 1_000_000
#: Candidate pairs of one document that a task verifies, about.
EDGES_A_TASK = 1000
#: Bits that bound how many shingles two sets don't share, and pairs of rows whose bits are held at once.
MARKS, PAIRS_AT_ONCE = 1024, 1 << 16
#: Shingles of one tile of sets, at most (one longer text has a tile of its own).
SHINGLES_A_TILE = 1 << 20
M64 = (1 << 64) - 1


def shingle_hashes(text: bytes, words: int, seed: int) -> np.ndarray:
    """XXH64 of each run of ``words`` words, repeats included; of all words if they are fewer."""
    w = text.lower().split()
    if not w:
        return np.empty(0, np.uint64)
    one = xxhash.xxh64_intdigest
    if len(w) <= words:
        return np.array([one(b" ".join(w), seed)], np.uint64)
    runs = map(b" ".join, zip(*(w[k:] for k in range(words)), strict=False))
    return np.fromiter((one(x, seed) for x in runs), np.uint64, len(w) - words + 1)


def _mixed(h: np.ndarray) -> np.ndarray:
    """A second, independent-looking hash of a hash."""
    h = h + np.uint64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def majority(h: np.ndarray, piece: int = 1 << 16) -> int:
    """The 64 bits set in over half of ``h``."""
    if not len(h):
        return 0
    ones = np.zeros(64, np.int64)
    for k in range(0, len(h), piece):
        part = h[k : k + piece].view(np.uint8)
        ones += np.unpackbits(part, bitorder="little").reshape(-1, 64).sum(axis=0, dtype=np.int32)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view(np.uint64)[0])


def fingerprint(text: Column, words: int = 3, seed: int = 42, width: int = 1) -> Column:
    """``width`` times 64 bits of SimHash as ``array<bigint>``."""

    @F.arrow_udf("array<bigint>")
    def run(texts: pa.Array) -> pa.Array:
        out = []
        for x in texts.cast(pa.large_binary()):
            h = shingle_hashes(x.as_py() or b"", words, seed)
            bits = []
            for _ in range(width):
                bits.append(majority(h))
                h = _mixed(h)
            out += bits
        flat = pa.array(np.array(out, np.uint64).view(np.int64))
        return pa.ListArray.from_arrays(pa.array(np.arange(0, len(out) + 1, width, dtype=np.int32)), flat)

    return run(text)


def _blocks(bits: Column, width: int) -> list[Column]:
    return [
        F.bit_count(F.shiftrightunsigned(bits[w], 16 * k).bitwiseAND(0xFFFF)) for w in range(width) for k in range(4)
    ]


def _at(k: int) -> Callable[[Column], Column]:
    return lambda row: row["counts"][k]


def _field(name: str) -> Callable[[Column], Column]:
    return lambda row: row[name]


def _tiles(rows: DataFrame, width: int, by_size: bool = False) -> DataFrame:
    """Sorted fingerprints in tiles: ids, bits, sizes, what rows have of ``roots``, ``marks`` and ``shingles``, and the least and
    greatest population counts and sizes. Tiles with ``shingles`` hold a bounded number of them."""
    counts = _blocks(F.col("bits"), width)
    total = sum(counts[1:], counts[0])
    size = F.col("size") if by_size else F.lit(0)
    root = F.col("root") if "root" in rows.columns else F.col("id")
    lists = [c for c in ("marks", "shingles") if c in rows.columns]
    keyed = rows.select("id", "bits", size.cast("int").alias("size"), root.alias("root"), total.alias("total"), F.array(*counts).alias("counts"), *lists)
    order = ["size", "total", "id"] if by_size else ["total", *(F.col("counts")[k] for k in range(3)), "id"]
    tile = F.floor(F.col("at") / TILE)
    if "shingles" in lists:  # sizes of one tile are under one power of two
        grade = F.floor(F.log2(F.col("size") + 1.0)).cast("bigint")
        rows_a_tile = F.greatest(F.lit(1), F.least(F.lit(TILE), F.floor(SHINGLES_A_TILE / F.pow(F.lit(2.0), grade + 1))))
        tile = F.shiftleft(grade, 40) + F.floor(F.col("at") / rows_a_tile)
    placed = ranked(keyed, *order, name="at").withColumn("tile", tile)
    row = F.struct("at", "id", "bits", "counts", "total", "size", "root", *lists)
    body = placed.groupBy("tile").agg(F.array_sort(F.collect_list(row)).alias("r"))  # TILE rows each

    def ends(find: Callable[[Column], Column]) -> Column:
        return F.array(*(find(F.transform("r", _at(k))) for k in range(4 * width)))

    return save(
        body.select(
            "tile",
            F.transform("r", lambda x: x["id"]).alias("ids"),
            F.flatten(F.transform("r", lambda x: x["bits"])).alias("bits"),
            F.transform("r", lambda x: x["size"]).alias("sizes"),
            *([F.transform("r", lambda x: x["root"]).alias("roots")] if "root" in rows.columns else []),
            *(F.flatten(F.transform("r", _field(c))).alias(c) for c in lists),
            ends(F.array_min).alias("low"),
            ends(F.array_max).alias("high"),
            F.array_min(F.transform("r", lambda x: x["total"])).alias("least"),
            F.array_max(F.transform("r", lambda x: x["total"])).alias("most"),
            F.array_min(F.transform("r", lambda x: x["size"])).alias("small"),
            F.array_max(F.transform("r", lambda x: x["size"])).alias("large"),
        )
    )


def _pairs_of_tiles(tiles: DataFrame, radius: int, width: int, by_size: bool = False) -> DataFrame:
    """``x``, ``y`` and the ``ids``, ``bits``, ``sizes`` and further lists of both: the pairs of tiles that aren't skipped, dealt out by pairs."""
    spark = tiles.sparkSession
    zone = tiles.select("tile", "low", "high", "least", "most", "small", "large")
    if by_size:  # sizes that allow the similarity are in the same class or in neighbouring ones
        grade = lambda c: F.floor(F.log(F.greatest(F.col(c), F.lit(1)).cast("double")) / math.log(1.25) + 1e-9)
        ends = grade("small"), grade("large")
    else:
        grade = lambda c: F.floor(F.col(c) / (radius + 1))
        ends = grade("least"), grade("most")
    left = zone.withColumn("bucket", F.explode(F.sequence(ends[0] - 1, ends[1] + 1)))
    right = zone.withColumn("bucket", F.explode(F.sequence(*ends)))
    gap = lambda lo, hi: F.greatest(F.lit(0), lo - hi)
    apart = F.aggregate(
        F.sequence(F.lit(0), F.lit(4 * width - 1)),
        F.lit(0),
        lambda s, k: s
        + gap(F.col("x.low")[k], F.col("y.high")[k])
        + gap(F.col("y.low")[k], F.col("x.high")[k]),
    )
    whole = gap(F.col("x.least"), F.col("y.most")) + gap(F.col("y.least"), F.col("x.most"))
    fits = (5 * F.col("x.large") >= 4 * F.col("y.small")) & (5 * F.col("y.large") >= 4 * F.col("x.small"))
    pairs = (
        left.alias("x")
        .join(right.alias("y"), "bucket")
        .where((F.col("x.tile") <= F.col("y.tile")) & (whole <= radius) & (apart <= radius) & fits)
        .select(F.col("x.tile").alias("x"), F.col("y.tile").alias("y"))
        .distinct()
    )
    # A pair goes to where one of its tiles is, either one by turns: one tile travels per pair, and no place gets more than others.
    turned = F.xxhash64("x", "y") % 2 == 0
    pairs = save(pairs.select(F.when(turned, F.col("y")).otherwise(F.col("x")).alias("x"), F.when(turned, F.col("x")).otherwise(F.col("y")).alias("y")))
    # Work goes by pairs, not by bytes: the planner would put many pairs into one task.
    tasks = min(MAX_TASKS, max(shuffle_width(spark), -(-pairs.count() // PAIRS_A_TASK)))
    columns = [c for c in ("ids", "bits", "sizes", "roots", "marks", "shingles") if c in tiles.columns]
    side = lambda t: tiles.select(F.col("tile").alias(t), *(F.col(c).alias(f"{c}_{t}") for c in columns))
    # Every pair has a place of its own among the tasks; the side tiles are copied to where their pairs are.
    placed = ranked(pairs, F.xxhash64("x", "y"), "x", "y", name="turn").withColumn("turn", F.col("turn") % tasks)
    return placed.join(side("x"), "x").join(side("y"), "y").repartition(tasks, "turn").drop("turn")


def _compare(ids: np.ndarray, bits: np.ndarray, m: int, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Forest of the links between rows before ``m`` and those from ``m`` on; within all rows if m is 0."""
    n, total = len(ids), np.bitwise_count(bits).sum(axis=1, dtype=np.int32)
    left, right = [], []
    for a in range(0, m or n, 256):
        b = min(a + 256, m or n)
        first = m or a
        near = first + np.flatnonzero(
            (total[first:] >= total[a:b].min() - radius) & (total[first:] <= total[a:b].max() + radius)
        )
        apart = np.zeros((b - a, len(near)), np.uint8)
        for w in range(bits.shape[1]):
            apart += np.bitwise_count(bits[a:b, w, None] ^ bits[None, near, w])
        i, j = np.nonzero(apart <= radius)
        left.append(i + a)
        right.append(near[j])
    root = local_components(n, np.concatenate(left), np.concatenate(right))
    hung = np.flatnonzero(root != np.arange(n))
    return ids[hung], ids[root[hung]]


def _sides(batch: pa.RecordBatch, k: int, width: int) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Ids, bits and sizes of both tiles of a row."""
    get = lambda c: batch[c][k].values.to_numpy()
    return [(get(f"ids_{t}"), get(f"bits_{t}").view(np.uint64).reshape(-1, width), get(f"sizes_{t}")) for t in ("x", "y")]


def near_links(rows: DataFrame, radius: int, width: int = 1) -> DataFrame:
    """``a``, ``b``: links that connect all ``id`` (long, unique) whose ``bits`` differ in ``radius`` places or fewer.

    Links are a spanning forest of each pair of tiles: the components are those of all pairs within the radius.
    """

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                (ids, bits, _), (ids_y, bits_y, _) = _sides(batch, k, width)
                same = batch["x"][k].as_py() == batch["y"][k].as_py()
                m = 0 if same else len(ids)
                if not same:
                    ids, bits = np.concatenate([ids, ids_y]), np.concatenate([bits, bits_y])
                a, b = _compare(ids, bits, m, radius)
                yield pa.RecordBatch.from_pydict({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return _pairs_of_tiles(_tiles(rows, width), radius, width).mapInArrow(compare, "a bigint, b bigint")


def _apart(one: np.ndarray, other: np.ndarray) -> np.ndarray:
    out = np.zeros((len(one), len(other)), np.uint8)
    for w in range(one.shape[1]):
        out += np.bitwise_count(one[:, w, None] ^ other[None, :, w])
    return out


def _neighbours(x: tuple, y: tuple, same: bool, radius: int) -> dict[str, np.ndarray]:
    """Candidates of the rows of two tiles, each (ids, bits, sizes), sorted by size: ``a`` with its nearest ``b`` across and with
    those of the ``HUBS`` of the other side that it is near to. Sizes must allow four fifths of the larger set to be shared."""
    (ids_x, bits_x, sizes_x), (ids_y, bits_y, sizes_y) = x, y
    n, m = len(ids_x), len(ids_y)
    near_x, near_y = np.full(n, 255, np.uint8), np.full(m, 255, np.uint8)
    who_x, who_y = np.zeros(n, np.int64), np.zeros(m, np.int64)
    # How near all others are: in a group of edited copies the text they were made from stands out, as copies differ twice as much.
    central_x, central_y = np.zeros(n, np.int64), np.zeros(m, np.int64)
    for a in range(0, n, 256):
        b = min(a + 256, n)
        lo = np.searchsorted(sizes_y, -(-4 * int(sizes_x[a]) // 5))
        hi = np.searchsorted(sizes_y, 5 * int(sizes_x[b - 1]) // 4, side="right")
        if lo >= hi:
            continue
        apart = _apart(bits_x[a:b], bits_y[lo:hi])
        if same:
            own = np.arange(max(a, lo), min(b, hi))
            apart[own - a, own - lo] = 255
        within = apart <= radius
        close = np.where(within, radius + 1 - apart, 0).astype(np.uint8)
        central_x[a:b] += close.sum(axis=1, dtype=np.int64)
        central_y[lo:hi] += close.sum(axis=0, dtype=np.int64)
        # Of several at one distance the first, so that equal sets come together.
        at = apart.argmin(axis=1)
        near_x[a:b], who_x[a:b] = apart[np.arange(b - a), at], at + lo
        at = apart.argmin(axis=0)
        closer = apart[at, np.arange(hi - lo)]
        better = closer < near_y[lo:hi]
        near_y[lo:hi][better], who_y[lo:hi][better] = closer[better], at[better] + a
    out = []

    def side(ids: np.ndarray, bits: np.ndarray, near: np.ndarray, who: np.ndarray, others: tuple, central: np.ndarray) -> None:
        live = np.flatnonzero(near <= radius)
        out.append((ids[live], others[0][who[live]], near[live], central[who[live]]))
        hubs = np.argsort(-central, kind="stable")[:HUBS]
        hubs = hubs[central[hubs] > 0]
        if len(live) and len(hubs):
            i, j = np.nonzero(_apart(bits[live], others[1][hubs]) <= radius)
            far = ids[live][i] != others[0][hubs][j]
            out.append((ids[live][i][far], others[0][hubs][j][far], np.full(int(far.sum()), 255, np.uint8), central[hubs][j][far]))

    side(ids_x, bits_x, near_x, who_x, y, central_y)
    if not same:
        side(ids_y, bits_y, near_y, who_y, x, central_x)
    a, b, near, central = (np.concatenate([o[k] for o in out]) for k in range(4))
    # One row a document and tile pair of each kind: its nearest, its most central and its first hub.
    keep = np.zeros(len(a), bool)
    for order in (np.lexsort((b, near, a)), np.lexsort((b, -central, a)), np.lexsort((b, near != 255, a))):
        first = np.r_[True, a[order][1:] != a[order][:-1]] if len(a) else np.empty(0, bool)
        keep[order[first]] = True
    return {"a": a[keep], "b": b[keep], "near": near[keep].astype(np.int32), "central": central[keep]}


def candidates(rows: DataFrame, radius: int, width: int = 1) -> DataFrame:
    """``a``, ``b``: at most three candidates ``b`` of each ``id`` among those whose ``bits`` differ in ``radius`` places or fewer and
    whose ``size`` allows a Jaccard similarity of 0.8."""

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                x, y = _sides(batch, k, width)
                yield pa.RecordBatch.from_pydict(_neighbours(x, y, batch["x"][k].as_py() == batch["y"][k].as_py(), radius))

    pairs = _pairs_of_tiles(_tiles(rows, width, by_size=True), radius, width, by_size=True)
    every = save(pairs.mapInArrow(compare, "a bigint, b bigint, near int, central bigint"))
    best = every.groupBy("a").agg(
        F.min_by("b", F.struct("near", "b")).alias("nearest"),
        F.min_by("b", F.struct(-F.col("central"), F.col("b"))).alias("middle"),
        F.coalesce(F.min(F.when(F.col("near") == 255, F.col("b"))), F.min("b")).alias("first"),
    )
    edges = best.select("a", F.explode(F.array("nearest", "middle", "first")).alias("b"))
    return edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def _parities(sets: list[np.ndarray]) -> np.ndarray:
    """``MARKS`` bits of each set: whether an odd number of its elements fall on a bit. Two sets that differ in n elements differ in n
    bits or fewer."""
    odd = [np.packbits((np.bincount(x & (MARKS - 1), minlength=MARKS) & 1).astype(np.uint8)) for x in sets]
    return np.array(odd, np.uint8).reshape(-1, MARKS // 8).view(np.uint64)


def _marks(sets: Column) -> Column:
    """:func:`_parities` as ``array<bigint>``."""

    @F.arrow_udf("array<bigint>")
    def run(shingles: pa.Array) -> pa.Array:
        bits = _parities([x.values.to_numpy() for x in shingles])
        ends = np.arange(0, bits.size + 1, MARKS // 64, dtype=np.int32)
        return pa.ListArray.from_arrays(pa.array(ends), pa.array(bits.ravel().view(np.int64)))

    return run(sets)


def _unconnected(x: tuple, y: tuple, roots: tuple, marks: tuple | None, same: bool, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Places of every pair of rows of two tiles within the radius whose roots differ and whose sizes, and ``marks`` if given, allow
    the similarity: some at a time, those of a row of the first tile in succession."""
    (ids_x, bits_x, sizes_x), (_, bits_y, sizes_y) = x, y
    for a in range(0, len(ids_x), 256):
        b = min(a + 256, len(ids_x))
        lo = np.searchsorted(sizes_y, -(-4 * int(sizes_x[a]) // 5))
        hi = np.searchsorted(sizes_y, 5 * int(sizes_x[b - 1]) // 4, side="right")
        near = _apart(bits_x[a:b], bits_y[lo:hi]) <= radius
        near &= roots[0][a:b, None] != roots[1][None, lo:hi]
        every = np.flatnonzero(near)
        for k in range(0, len(every), PAIRS_AT_ONCE):
            i, j = np.divmod(every[k : k + PAIRS_AT_ONCE], hi - lo)
            i, j = i + a, j + lo
            fits = 5 * np.minimum(sizes_x[i], sizes_y[j]) >= 4 * np.maximum(sizes_x[i], sizes_y[j])
            if same:
                fits &= i < j
            i, j = i[fits], j[fits]
            if marks is not None:  # at 0.8 sets differ in at most a ninth of both sizes
                differ = np.bitwise_count(marks[0][i] ^ marks[1][j]).sum(axis=1, dtype=np.int64)
                fits = 9 * differ <= sizes_x[i].astype(np.int64) + sizes_y[j]
                i, j = i[fits], j[fits]
            if len(i):
                yield i, j


def _lists(batch: pa.RecordBatch, k: int, name: str) -> tuple[np.ndarray, np.ndarray]:
    """One further list of both tiles of a row."""
    return batch[f"{name}_x"][k].values.to_numpy(), batch[f"{name}_y"][k].values.to_numpy()


def unsettled(rows: DataFrame, radius: int, width: int = 1) -> DataFrame:
    """Each ``id`` of ``rows`` once that has a partner of another ``root`` whose ``bits`` differ in ``radius`` places or fewer and whose
    ``size``, and ``marks`` if rows have them (:func:`_marks`), allow a Jaccard similarity of 0.8."""
    marked = "marks" in rows.columns

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                x, y = _sides(batch, k, width)
                names = batch["x"][k].as_py(), batch["y"][k].as_py()
                marks = tuple(m.view(np.uint64).reshape(-1, MARKS // 64) for m in _lists(batch, k, "marks")) if marked else None
                has = np.zeros(len(x[0]), np.uint8), np.zeros(len(y[0]), np.uint8)
                for i, j in _unconnected(x, y, _lists(batch, k, "roots"), marks, names[0] == names[1], radius):
                    has[0][i], has[1][j] = 1, 1
                masks = [(t, np.packbits(h).tobytes()) for t, h in zip(names, has, strict=True) if h.any()]
                yield pa.RecordBatch.from_pydict(
                    {"tile": pa.array([t for t, _ in masks], pa.int64()), "mask": pa.array([m for _, m in masks], pa.binary())}
                )

    @F.arrow_udf("array<bigint>")
    def chosen(ids: pa.Array, masks: pa.Array) -> pa.Array:
        out = []
        for x, mask in zip(ids, masks, strict=True):
            each = x.values.to_numpy()
            out.append(each[np.unpackbits(np.frombuffer(mask.as_py(), np.uint8), count=len(each)) == 1])
        return pa.array(out, pa.list_(pa.int64()))

    tiles = _tiles(rows, width, by_size=True)
    masks = _pairs_of_tiles(tiles, radius, width, by_size=True).mapInArrow(compare, "tile bigint, mask binary")
    found = masks.groupBy("tile").agg(F.bitmap_or_agg("mask").alias("mask"))
    return tiles.join(found, "tile").select(F.explode(chosen("ids", "mask")).alias("id"))


def _linked(x: tuple, y: tuple, roots: tuple, shingles: tuple, same: bool, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Forest of the pairs of rows of two tiles that are alike by their sets and apart by their roots."""
    ends = [np.cumsum([0, *side[2]]) for side in (x, y)]
    marks = tuple(_parities(np.split(s, e[1:-1])) for s, e in zip(shingles, ends, strict=True))
    n = 0 if same else len(x[0])  # places of the second tile's rows start here
    if same:
        ids, sizes, code, root = x[0], x[2].astype(np.int64), shingles[0], roots[0]
    else:
        ids, code, root = (np.concatenate(p) for p in ((x[0], y[0]), shingles, roots))
        sizes = np.concatenate([x[2], y[2]]).astype(np.int64)
    names, code = np.unique(code, return_inverse=True)
    end = np.cumsum(sizes)
    label = np.unique(root, return_inverse=True)[1]
    held = np.zeros(len(names), bool)
    left, right = [], []
    for i, j in _unconnected(x, y, roots, marks, same, radius):
        cuts = np.flatnonzero(np.r_[True, i[1:] != i[:-1]])
        for one, others in zip(i[cuts], np.split(j + n, cuts[1:]), strict=True):
            others = others[label[others] != label[one]]
            if not len(others):
                continue
            own = code[end[one] - sizes[one] : end[one]]
            held[own] = True
            lengths = sizes[others]
            upto = np.cumsum(lengths)
            places = np.repeat(end[others] - upto, lengths) + np.arange(upto[-1])
            counted = np.concatenate([[0], np.cumsum(held[code[places]])])
            held[own] = False
            both = counted[upto] - counted[upto - lengths]
            others = others[9 * both >= 4 * (sizes[one] + lengths)]
            groups, first = np.unique(label[others], return_index=True)
            left.append(np.full(len(first), one))
            right.append(others[first])
            label[np.isin(label, groups)] = label[one]
    a, b = (np.concatenate([*p, np.empty(0, np.int64)]).astype(np.int64) for p in (left, right))
    return np.minimum(ids[a], ids[b]), np.maximum(ids[a], ids[b])


def settle(rows: DataFrame, radius: int, width: int = 1) -> DataFrame:
    """``a``, ``b``: links between rows whose ``bits`` differ in ``radius`` places or fewer and whose ``shingles`` have a Jaccard similarity
    of 0.8 or more, exactly. With what ``root`` connects already they connect all such rows; ``size`` is the number of shingles."""

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                x, y = _sides(batch, k, width)
                same = batch["x"][k].as_py() == batch["y"][k].as_py()
                a, b = _linked(x, y, _lists(batch, k, "roots"), _lists(batch, k, "shingles"), same, radius)
                yield pa.RecordBatch.from_pydict({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return _pairs_of_tiles(_tiles(rows, width, by_size=True), radius, width, by_size=True).mapInArrow(compare, "a bigint, b bigint")


def cluster(docs: DataFrame, words: int = 3, radius: int = 3, seed: int = 42) -> DataFrame:
    """Per row: ``doc_id``, ``bits`` (the fingerprint as a long), ``component_id`` (its component's least doc_id)."""
    prints = save(documents(docs, "doc_id", "text").select("doc_id", fingerprint(F.col("text"), words, seed)[0].alias("bits")))
    nodes = save(prints.groupBy(F.col("bits").alias("id")).agg(F.min("doc_id").alias("least")))
    links = near_links(nodes.select("id", F.array("id").alias("bits")), radius)
    found = components(links).withColumnRenamed("node", "id")
    placed = nodes.join(found, "id", "left").withColumn("root", F.coalesce("root", "id"))
    names = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    named = save(placed.join(names, "root").select(F.col("id").alias("bits"), "component_id"))
    return prints.join(named, "bits").select("doc_id", "bits", "component_id")


def _shingle_set(text: Column, words: int) -> Column:
    """The set of shingles as 32-bit hashes. Two long texts of 20 000 words that share nothing share 0.1 of them by chance."""

    @F.arrow_udf("array<int>")
    def run(texts: pa.Array) -> pa.Array:
        hashed = (shingle_hashes(x.as_py() or b"", words, 0) for x in texts.cast(pa.large_binary()))
        each = [np.unique((h >> np.uint64(32)).astype(np.uint32)).view(np.int32) for h in hashed]
        ends = np.cumsum([0, *map(len, each)], dtype=np.int32)
        return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([*each, np.empty(0, np.int32)])))

    return run(text)


def set_fingerprint(text: Column, words: int = 5, width: int = 2) -> Column:
    """``size`` of the set of shingles, each counted once, and its SimHash in ``width`` times 64 ``bits``."""

    @F.arrow_udf("struct<size: int, bits: array<bigint>>")
    def run(texts: pa.Array) -> pa.Array:
        sizes, out = [], []
        for x in texts.cast(pa.large_binary()):
            h = np.unique(shingle_hashes(x.as_py() or b"", words, 0))
            sizes.append(len(h))
            for _ in range(width):
                out.append(majority(h))
                h = _mixed(h)
        bits = pa.ListArray.from_arrays(pa.array(np.arange(0, len(out) + 1, width, dtype=np.int32)), pa.array(np.array(out, np.uint64).view(np.int64)))
        return pa.StructArray.from_arrays([pa.array(sizes, pa.int32()), bits], names=["size", "bits"])

    return run(text)


def alike(edges: DataFrame, sets: DataFrame) -> DataFrame:
    """The ``edges`` (``a``, ``b``) whose ``sets`` (``id``, ``shingles``) have a Jaccard similarity of 0.8 or more, exactly.

    The middle of a large group is in an edge of every member; its edges are dealt to several places and its set is copied there.
    Sets travel to their edges, at every size of the input: a broadcast of the one or the other would only suit small ones.
    """
    uses = edges.select(F.explode(F.array("a", "b")).alias("id")).groupBy("id").agg(F.count("*").alias("n"))
    hot = save(uses.where(F.col("n") > EDGES_A_TASK).select("id", F.ceil(F.col("n") / EDGES_A_TASK).cast("int").alias("places")))
    spread = F.explode(F.sequence(F.lit(0), F.coalesce("places", F.lit(1)) - 1))
    copied = save(sets.join(hot, "id", "left").select("id", spread.alias("place"), "shingles"))
    rows = edges
    for c in ("a", "b"):
        place = F.pmod(F.xxhash64("a", "b"), F.coalesce("places", F.lit(1))).cast("int")
        dealt = rows.join(hot.select(F.col("id").alias(c), "places"), c, "left").withColumn(f"place_{c}", place).drop("places")
        own = copied.select(F.col("id").alias(c), F.col("place").alias(f"place_{c}"), F.col("shingles").alias(f"set_{c}"))
        rows = dealt.join(own.hint("merge"), [c, f"place_{c}"])
    both = F.size(F.array_intersect("set_a", "set_b"))
    return rows.where(9 * both >= 4 * (F.size("set_a") + F.size("set_b"))).select("a", "b")


def _told(names: DataFrame) -> DataFrame:
    """``names`` as a broadcast if they are at most ``NAMED``, whatever the planner would guess; else to be joined by a shuffle."""
    names = save(names)
    return F.broadcast(names) if names.count() <= NAMED else names


def keep_one(docs: DataFrame, words: int = 5, radius: int = 32, width: int = 2) -> DataFrame:
    """``docs`` with one document, that of the least doc_id, of each group of near copies.

    Exact copies are joined by digest. Texts whose sets of five-word shingles have a Jaccard similarity of 0.8 or more are
    near copies, and so is what they connect. Candidates have fingerprints of those sets within the radius (:func:`candidates`) and
    are compared as whole texts (:func:`alike`), so nothing is removed that isn't alike; then every pair within the radius that is
    still apart is (:func:`unsettled`, :func:`settle`). Sets at 0.8 differ in about 19 of 128 bits with a
    standard deviation of 4, so about one pair in a thousand at the very threshold lies beyond 32; tests measure what is found.
    Rows equal in doc_id and text are one document; texts that share a doc_id are documents of their own, judged apart.
    """
    same = F.coalesce(digest(F.col("text")), F.lit(b""))
    texts = documents(docs, "doc_id", "text").where("doc_id is not null").withColumn("same", same)
    prints = save(texts.select("doc_id", "same", set_fingerprint(F.col("text"), words, width).alias("f")).select("doc_id", "same", "f.*"))
    once = prints.groupBy("same").agg(F.min("doc_id").alias("doc_id"), F.first("bits").alias("bits"), F.first("size").alias("size"))
    reps = save(ranked(once, "doc_id", "same", name="id"))  # a doc_id may stand for several texts, its rank for one
    named = reps.select("id", F.col("doc_id").alias("_id"), F.col("same").alias("_same"))
    own = (F.col("doc_id") == F.col("_id")) & (F.col("same") == F.col("_same"))
    repeated = prints.count() != prints.select("doc_id", "same").distinct().count()

    def sets_of(ids: DataFrame) -> DataFrame:
        asked = _told(named.join(ids, "id", "left_semi"))
        members = texts.join(asked, own).select("id", "text")
        members = members.dropDuplicates(["id"]) if repeated else members
        return members.select("id", _shingle_set(F.col("text"), words).alias("shingles"))

    nodes = reps.select("id", "bits", "size")
    edges = save(candidates(nodes, radius, width))
    found = save(alike(edges, sets_of(edges.select(F.explode(F.array("a", "b")).alias("id")).distinct())))
    links = save(components(found))
    # A candidate's place is all that a document lacks in a group with more: pairs still apart are compared, each of them.
    placed = nodes.join(links.select(F.col("node").alias("id"), "root"), "id", "left").withColumn("root", F.coalesce("root", "id"))
    placed = save(placed)
    open_ids = save(unsettled(placed, radius, width))
    if not open_ids.isEmpty():
        sets = save(sets_of(open_ids).withColumn("size", F.size("shingles")))
        placed = placed.drop("size")
        marked = placed.join(sets.select("id", "size", _marks(F.col("shingles")).alias("marks")), "id")
        still_open = _told(unsettled(marked, radius, width))
        rest = settle(placed.join(sets.join(still_open, "id", "left_semi"), "id"), radius, width)
        links = components(found.unionByName(save(rest)))
    losers = links.where("node <> root").join(named, F.col("node") == F.col("id")).select("_id", "_same")
    copies = prints.join(named, F.col("same") == F.col("_same")).where("doc_id <> _id").select(F.col("doc_id").alias("_id"), "_same")
    gone = _told(losers.union(copies).distinct())
    rows = packed(docs).withColumn("same", F.coalesce(digest(F.col("row.text")), F.lit(b"")))
    kept = rows.join(gone, (F.col("row.doc_id") == F.col("_id")) & (F.col("same") == F.col("_same")), "left_anti")
    if repeated:
        kept = kept.withColumn("doc_id", F.col("row.doc_id"))
        first = kept.where("doc_id is not null").dropDuplicates(["doc_id", "same"])
        kept = first.unionByName(kept.where("doc_id is null"))
    return unpacked(kept, docs.columns)
