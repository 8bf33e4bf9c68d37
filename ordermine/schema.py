"""Output schemas, declared once, and thresholds as exact fractions."""

from __future__ import annotations

from fractions import Fraction

MATRIX = "object_id bigint, vals array<double>"
RANKS = "object_id bigint, ranks array<int>"
CLUSTERS = "seq bigint, ord array<int>, n_objects bigint, n_core bigint"
MEMBERS = "seq bigint, object_id bigint, in_core boolean, lcs_len int"
LINEAGE = "child bigint, parent bigint, step int, level int, adhesion double"
COUNTERS = (
    "overlap_tests",
    "overlap_passed",
    "merge_tests",
    "merge_passed",
    "merges",
    "pushes",
    "pops",
    "retired",
)
METRICS = "level int, groups int, clusters_in bigint, clusters_out bigint, " + ", ".join(f"{c} bigint" for c in COUNTERS) + ", kernel_seconds double, slowest_seconds double"


def fraction(delta: str | float | Fraction, name: str = "delta") -> Fraction:
    """A threshold in (0, 1] as an exact fraction; 0.28 means 28/100, not the nearest binary number."""
    value = delta if isinstance(delta, Fraction) else Fraction(str(delta))
    if not 0 < value <= 1:
        raise ValueError(f"{name} must be above 0 and at most 1, not {delta}")
    return value


def reaches(part, whole, delta: Fraction, boundary: str = "inclusive"):
    """part >= delta * whole in whole numbers (``exclusive``: part > delta * whole); for columns and numbers alike."""
    if boundary not in ("inclusive", "exclusive"):
        raise ValueError(f"boundary is inclusive or exclusive, not {boundary}")
    left, right = part * delta.denominator, whole * delta.numerator
    return left >= right if boundary == "inclusive" else left > right
