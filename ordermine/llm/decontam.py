"""Benchmark decontamination by SimHash over item-sized windows.

Words are runs of letters and digits, A-Z in lower case, so case and punctuation don't
hide a passage. For every length of a benchmark item, each window of as many words of a document
gets the SimHash of its five-word shingles. Fingerprints of items are indexed by blocks: if two
differ in at most ``RADIUS`` of 64 bits, then some of ``BLOCKS`` blocks differs in at
most RADIUS // BLOCKS bits, so looking up every block value with all its near values finds all
fingerprints within the radius. Candidates are verified by the exact weighted Jaccard similarity of
the shingles, a shingle's weight being its number of occurrences.

Windows that can't pass verification aren't fingerprinted: at similarity s, a window of n
shingles shares at least 2ns/(1+s) of them with its item, so it holds as many shingles that occur in any item.
The benchmark is the stated query set. It is read in blocks of ``ITEMS`` items, all
documents against each block. Documents shorter than an item are one window.

Null and empty texts, and items without words, match nothing. Repeated rows of documents
are scanned one by one; items with equal texts each match. Items without an item_id are left out. Empty tables give empty results.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ordermine.llm.simhash import majority
from ordermine.llm.text import documents
from ordermine.storage import shipped

WIDTH = 5
RADIUS, BLOCKS = 19, 10
ITEMS = 20_000
ALIKE = (4, 5)
_FOLD = bytes(
    c + 32 if 65 <= c <= 90 else c if c >= 128 or chr(c).isalnum() else 32 for c in range(256)
)
_ODD = np.uint64(0x9E3779B97F4A7C15)


def words(text: bytes) -> list[bytes]:
    return text.translate(_FOLD).split()


class _Known(dict):
    """64-bit hashes of words, kept for the words seen before."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 500_000:
            self.clear()
        value = self[word] = xxhash.xxh64_intdigest(word, 11)
        return value


_known = _Known()


def shingles(found: np.ndarray, width: int) -> np.ndarray:
    """A hash of each run of ``width`` words from the words' hashes; of all of them if they are fewer."""
    width = min(width, len(found))
    if not width:
        return np.empty(0, np.uint64)
    n = len(found) - width + 1
    out = np.full(n, width, np.uint64)
    for k in range(width):
        out = (out ^ found[k : k + n]) * _ODD
        out ^= out >> np.uint64(29)
    return out


def word_hashes(text: bytes) -> np.ndarray:
    w = words(text)
    return np.fromiter(map(_known.__getitem__, w), np.uint64, len(w))


@dataclass
class Index:
    """Items by length, with what is needed to find and verify their copies."""

    width: int
    radius: int
    lengths: dict[int, list[int]] = field(default_factory=lambda: defaultdict(list))
    ids: list[int] = field(default_factory=list)
    bags: list[Counter] = field(default_factory=list)
    prints: list[int] = field(default_factory=list)

    def add(self, item_id: int, text: bytes) -> None:
        found = word_hashes(text)
        if not len(found):
            return
        h = shingles(found, self.width)
        self.lengths[len(found)].append(len(self.ids))
        self.ids.append(item_id)
        self.bags.append(Counter(h.tolist()))
        self.prints.append(majority(h))

    def close(self) -> Index:
        every = np.array(sorted({h for bag in self.bags for h in bag}), np.uint64)
        self.hashes = every
        self.mask = np.zeros(1 << 20, bool)
        self.mask[(every >> np.uint64(44)).astype(np.int64)] = True
        edges = np.linspace(0, 64, BLOCKS + 1).astype(int)
        self.spans = [(int(a), (1 << int(b - a)) - 1, int(b - a)) for a, b in zip(edges, edges[1:], strict=False)]
        near = self.radius // BLOCKS
        self.tables: dict[int, list[dict[int, list[int]]]] = {}
        for size, members in self.lengths.items():
            self.tables[size] = []
            for shift, mask, bits in self.spans:
                table = defaultdict(list)
                for i in members:
                    value = self.prints[i] >> shift & mask
                    for k in range(near + 1):
                        for flips in combinations(range(bits), k):
                            table[value ^ sum(1 << f for f in flips)].append(i)
                self.tables[size].append(dict(table))
        return self

    def within(self, size: int, print_: int) -> set[int]:
        """Items of ``size`` words whose fingerprint lies within the radius."""
        some: set[int] = set()
        for (shift, mask, _), table in zip(self.spans, self.tables[size], strict=True):
            some.update(table.get(print_ >> shift & mask, ()))
        return {i for i in some if (self.prints[i] ^ print_).bit_count() <= self.radius}

    def known(self, h: np.ndarray) -> np.ndarray:
        """Which hashes occur in any item."""
        hit = self.mask[(h >> np.uint64(44)).astype(np.int64)]
        at = np.flatnonzero(hit)
        if len(at):
            place = np.minimum(np.searchsorted(self.hashes, h[at]), len(self.hashes) - 1)
            hit[at] = self.hashes[place] == h[at]
        return hit

    def search(self, text: bytes) -> list[tuple[int, int, int, float]]:
        """Best window per item: item_id, first word, words, similarity."""
        if not self.ids:
            return []
        found = word_hashes(text)
        n = len(found)
        best: dict[int, tuple[float, int, int]] = {}
        cache: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for size in self.lengths:
            span = min(size, n)
            if not span:
                continue
            width = min(self.width, size)
            if width not in cache:
                h = shingles(found, width)
                cache[width] = h, np.concatenate([[0], np.cumsum(self.known(h))])
            h, upto = cache[width]
            if not upto[-1]:
                continue
            own, theirs = max(1, span - width + 1), size - width + 1
            # shared >= s / (1 + s) * (own + theirs)
            least = -(-ALIKE[0] * (own + theirs) // (ALIKE[0] + ALIKE[1]))
            starts = np.flatnonzero(upto[own:] - upto[:-own] >= least) if len(upto) > own else []
            for start in starts:
                part = h[start : start + own]
                for i in self.within(size, majority(part)):
                    bag = self.bags[i]
                    mine = Counter(part.tolist())
                    both = sum(min(c, bag[x]) for x, c in mine.items() if x in bag)
                    union = own + theirs - both
                    if ALIKE[1] * both >= ALIKE[0] * union:
                        alike = both / union
                        if i not in best or (-alike, start) < (-best[i][0], best[i][1]):
                            best[i] = (alike, int(start), span)
        return [(self.ids[i], start, span, alike) for i, (alike, start, span) in sorted(best.items())]


def build(items: list[tuple[int, str]], width: int = WIDTH, radius: int = RADIUS) -> Index:
    index = Index(width, radius)
    for item_id, text in items:
        index.add(item_id, (text or "").encode())
    return index.close()


_NAMES = ("item_id", "start_word", "n_words", "similarity")
_KIND = "array<struct<item_id:bigint,start_word:bigint,n_words:bigint,similarity:double>>"
_ARROW = pa.list_(pa.struct([*((c, pa.int64()) for c in _NAMES[:3]), (_NAMES[3], pa.float64())]))


def _search(text: Column, index: Callable[[], Index]) -> Column:
    @F.arrow_udf(_KIND)
    def run(texts: pa.Array) -> pa.Array:
        each = [index().search(x.as_py() or b"") for x in texts.cast(pa.large_binary())]
        return pa.array([[dict(zip(_NAMES, r, strict=True)) for r in found] for found in each], _ARROW)

    return run(text)


def _indexes(benchmark: DataFrame, width: int, radius: int) -> list[Callable[[], Index]]:
    """The benchmark in blocks of about ``ITEMS`` items, each indexed and sent out."""
    items = documents(benchmark, "item_id", "text").where("item_id is not null and text is not null")
    blocks = max(1, -(-items.count() // ITEMS))
    out = []
    for k in range(blocks):
        part = items.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == k).orderBy("item_id", "text").collect()
        out.append(shipped(benchmark.sparkSession, build([(r["item_id"], r["text"]) for r in part], width, radius)))
    return out


def matches(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, radius: int = RADIUS) -> DataFrame:
    """``doc_id``, ``item_id``, ``start_word``, ``n_words``, ``similarity``: the best window of each item in each document that holds it."""
    docs = documents(docs, "doc_id", "text")
    parts = [docs.select("doc_id", F.inline(_search(F.col("text"), x))) for x in _indexes(benchmark, width, radius)]
    return reduce(DataFrame.unionByName, parts)


def clean(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, radius: int = RADIUS) -> DataFrame:
    """``docs`` without the rows whose text holds a benchmark item. The decision is made row by row; nothing is shuffled."""
    for index in _indexes(benchmark, width, radius):
        docs = docs.where(F.size(_search(F.col("text"), index)) == 0)
    return docs
