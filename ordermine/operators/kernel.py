"""Exact greedy merging of one group of clusters inside one task.

Objects are numbered within the group; a cluster's members and core are bit sets, in whole numbers and as rows of two
tables of words, so the core-overlap test of one cluster against all others is two ANDs and two counts. Likeness is
kept per member. What a group will take is known before anything is allocated (:func:`bytes_needed`). The merge test votes among shared core
objects, checks support first, decides consistency from the parents' stored likeness where
that suffices, and reads values only for the rest.
"""

from __future__ import annotations

import heapq
from collections import Counter
from dataclasses import dataclass
from fractions import Fraction

import numpy as np

from ordermine.schema import COUNTERS, reaches


@dataclass
class Settings:
    """Thresholds and switches of one run."""

    delta_c: Fraction
    delta_s: Fraction
    boundary: str = "inclusive"
    prefilter: bool = True
    retire: bool = True


@dataclass
class Cluster:
    """A cluster in the kernel; ``likeness`` has, by the members' places in rising order, their longest common subsequence with the order."""

    key: int
    ord: tuple[int, ...]
    members: int
    core: int
    likeness: np.ndarray
    origin: int = -1
    left: int = -1
    right: int = -1
    step: int = 0
    adhesion: float = 0.0
    alive: bool = True


def rises(values: np.ndarray) -> np.ndarray:
    """Longest strictly rising subsequence of each row; NaN takes no part."""
    best = np.zeros(values.shape, np.int32)
    for k in range(values.shape[1]):
        now = values[:, k]
        before = (best[:, :k] * (values[:, :k] < now[:, None])).max(axis=1, initial=0)
        best[:, k] = np.where(np.isnan(now), 0, before + 1)
    return best.max(axis=1, initial=0)


def lcs_of_orders(one: tuple[int, ...], other: tuple[int, ...]) -> int:
    place = {a: k for k, a in enumerate(other)}
    shared = [place[a] for a in one if a in place]
    return int(rises(np.array([shared], float))[0]) if shared else 0


def numbers(bits: int) -> np.ndarray:
    """Positions of the set bits."""
    raw = np.frombuffer(bits.to_bytes((bits.bit_length() + 7) // 8 or 1, "little"), np.uint8)
    return np.flatnonzero(np.unpackbits(raw, bitorder="little"))


def bit_set(places) -> int:
    flags = np.zeros((int(max(places)) // 8 + 1) * 8 if len(places) else 8, np.uint8)
    flags[list(places)] = 1
    return int.from_bytes(np.packbits(flags, bitorder="little").tobytes(), "little")


def bytes_needed(clusters: int, objects: int, width: int, memberships: int) -> int:
    """What a group can take: two tables of words for the clusters and every child there can be, the same sets as whole
    numbers, the cells, and likeness and names of the members, of parents and children."""
    sets = 2 * clusters * (objects // 8 + 8)
    return 4 * sets + objects * width * 8 + 2 * memberships * 32


@dataclass
class Outcome:
    """What a passed merge test found."""

    ord: tuple[int, ...]
    core: int
    members: int
    adhesion: float


class Group:
    """Clusters and the values of their objects, merged until no pair passes."""

    def __init__(self, clusters: list[Cluster], cells: np.ndarray, settings: Settings):
        self.clusters, self.cells, self.settings = clusters, cells, settings
        self.counts = dict.fromkeys(COUNTERS, 0)
        # The same sets as words, a row per cluster and per child there can be, to test one cluster against many at once.
        self._width = max(1, -(-len(cells) // 64))
        self._members = np.zeros((2 * len(clusters), self._width), np.uint64)
        self._cores = np.zeros_like(self._members)
        for k, c in enumerate(clusters):
            self._enter(k, c)

    def _enter(self, at: int, c: Cluster) -> None:
        for table, bits in ((self._members, c.members), (self._cores, c.core)):
            table[at] = np.frombuffer(bits.to_bytes(8 * self._width, "little"), np.uint64)

    def overlap(self, i: int, others: np.ndarray) -> np.ndarray:
        """The core-overlap test of one cluster against others: shared core over union, against the support threshold."""
        shared = np.bitwise_count(self._cores[others] & self._cores[i]).sum(axis=1, dtype=np.int64)
        whole = np.bitwise_count(self._members[others] | self._members[i]).sum(axis=1, dtype=np.int64)
        passed = (shared > 0) & reaches(shared, whole, self.settings.delta_s, self.settings.boundary)
        self.counts["overlap_tests"] += len(others)
        self.counts["overlap_passed"] += int(passed.sum())
        return passed

    def vote(self, one: Cluster, other: Cluster) -> tuple[tuple[int, ...], np.ndarray] | None:
        """The order that most shared core objects have on all attributes of both, and who has it."""
        attrs = np.array(sorted({*one.ord, *other.ord}), np.int32)
        who = numbers(one.core & other.core)
        values = self.cells[who][:, attrs]
        turns = np.argsort(values, axis=1, kind="stable")
        along = np.take_along_axis(values, turns, axis=1)
        strict = (along[:, 1:] > along[:, :-1]).all(axis=1) & ~np.isnan(values).any(axis=1)
        ballots = attrs[turns[strict]]
        if not len(ballots):
            return None
        # Equal bytes are equal orders; the least order of the most votes is found among those few as numbers.
        votes = Counter(r.tobytes() for r in ballots)
        most = max(votes.values())
        winner = min(tuple(np.frombuffer(b, np.int32).tolist()) for b, n in votes.items() if n == most)
        return winner, who[strict][(ballots == np.array(winner, np.int32)).all(axis=1)]

    def full_test(self, one: Cluster, other: Cluster) -> Outcome | None:
        """Vote, support, consistency."""
        s = self.settings
        self.counts["merge_tests"] += 1
        if not one.core & other.core or (voted := self.vote(one, other)) is None:
            return None
        order, voters = voted
        members = one.members | other.members
        size, length = members.bit_count(), len(order)
        if not reaches(len(voters), size, s.delta_s, s.boundary):
            return None
        core = bit_set(voters)
        doubtful = []
        for part in (one, other):
            own = numbers(part.members & ~core)
            low = part.likeness[np.searchsorted(numbers(part.members), own)]
            high = low + length - len(part.ord)
            if len(own) and not reaches(high, length, s.delta_c, s.boundary).all():
                return None
            doubtful.append(own[~reaches(low, length, s.delta_c, s.boundary)])
        sure = np.concatenate([np.setdiff1d(numbers(p.members), d) for p, d in zip((one, other), doubtful, strict=True)])
        asked = np.setdiff1d(np.concatenate(doubtful), sure)
        if len(asked) and not reaches(rises(self.cells[asked][:, list(order)]), length, s.delta_c, s.boundary).all():
            return None
        self.counts["merge_passed"] += 1
        alike = lcs_of_orders(one.ord, other.ord)
        return Outcome(order, core, members, len(voters) * alike / (size * length))

    def _meet(self, i: int, others: np.ndarray, heap: list) -> np.ndarray:
        """Test a cluster against others and queue the pairs that pass; which ones the core-overlap test let through."""
        let = self.overlap(i, others) if self.settings.prefilter else np.ones(len(others), bool)
        for j in others[let].tolist():
            left, right = min(i, j), max(i, j)
            if found := self.full_test(self.clusters[left], self.clusters[right]):
                self.counts["pushes"] += 1
                heapq.heappush(heap, (-found.adhesion, left, right, found))
        return let

    def run(self, first_key: int) -> list[Cluster]:
        """Merge greedily; children get keys from ``first_key`` on and join the end of the queue."""
        heap: list = []
        n = len(self.clusters)
        origin = np.array([c.origin for c in self.clusters])
        lone = np.ones(n, bool)
        for i in range(n):
            others = np.arange(i + 1, n)
            # Both came out of one group a level below, where this pair has failed for good.
            others = others[(origin[others] != origin[i]) | (origin[i] < 0)]
            let = others[self._meet(i, others, heap)]
            lone[let] = False
            lone[i] &= not len(let)
        drops = self.settings.retire and self.settings.prefilter
        pool = np.flatnonzero(~lone) if drops else np.arange(n)
        self.counts["retired"] += n - len(pool)
        step = 0
        while heap:
            negative, i, j, found = heapq.heappop(heap)
            self.counts["pops"] += 1
            one, other = self.clusters[i], self.clusters[j]
            if not (one.alive and other.alive):
                continue
            step += 1
            self.counts["merges"] += 1
            one.alive = other.alive = False
            likeness = rises(self.cells[numbers(found.members)][:, list(found.ord)]).astype(np.int32)
            child = Cluster(first_key + step - 1, found.ord, found.members, found.core, likeness, -1, one.key, other.key, step, -negative)
            at = len(self.clusters)
            self.clusters.append(child)
            self._enter(at, child)
            pool = pool[(pool != i) & (pool != j)]
            if self._meet(at, pool, heap).any() or not drops:
                pool = np.append(pool, at)
            else:
                self.counts["retired"] += 1
        return self.clusters
