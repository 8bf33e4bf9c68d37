"""Quality classifier: ordinal cumulative-link regression on graded ratings.

One vector of weights over hashed text features is shared by all grades, and ordered
thresholds turn its score into P(grade > k) = sigmoid(score - threshold k). Training
takes a bounded sample of rated documents (``max_rated``), drawn by hash over all of
them; features are made on the executors and the fit is a few passes of descent in numpy on the
driver. The model is a fixed-size vector, whatever the input. Grades of the given ratings: 0 for low quality, 1 for toxic
documents of good quality, 2 for the rest; a document is kept if P(grade 2) reaches the cut.

Null and empty texts have one feature of their own, get a grade like others, and are never
kept. Ratings with a null, or without a document, are not used; equal ratings of equal rows count once. Without ratings
nothing speaks against any document: the tail probability is that of the empty model, 0.95, and all with a word are kept.
Repeated rows are graded alike. Columns of the input named like an output give way in :func:`grade` and stay in :func:`keep`.
An empty table gives an empty result.
"""

from __future__ import annotations

import string
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ordermine.llm.text import documents, packed, unpacked
from ordermine.storage import shipped

WIDTH = 1 << 18
GRADES = 3
#: Features of one rated document that training takes, about; a longer one gives a seeded sample of its features.
MAX_FEATURES = 4096
#: Log-odds of the highest grade where there is nothing to learn from.
EMPTY = 3.0


def features(text: bytes) -> np.ndarray:
    """Hashed features of a text, each once: words, marks at the end of words, and shapes of the whole."""
    if not text.strip():
        return np.array([0], np.int32)
    lower = text.lower()
    words = set(lower.split())
    keys = set()
    for w in words:
        core = w.rstrip(b".,;:!?'\"()[]*#$%&|<>")
        if core:
            keys.add(core)
        if len(core) < len(w):
            keys.add(b"\x00end" + w[len(core) :])
    n = len(text)
    upper = n - len(text.translate(None, _CAPITALS))
    runs = text.split()
    full = [x for x in text.split(b"\n") if x.strip()]
    marks = len(text.translate(None, _PLAIN))
    digits = sum(map(text.count, b"0 1 2 3 4 5 6 7 8 9".split()))
    shapes = (
        (b"upper", int(20 * upper / n)),
        (b"marks", int(20 * marks / n)),
        (b"digits", int(20 * digits / n)),
        (b"words", len(runs).bit_length()),
        (b"word", int(n / len(runs))),
        (b"unique", int(10 * len(words) / len(runs))),
        (b"lines", int(10 * len(set(full)) / max(1, len(full)))),
        (b"line", (len(runs) // max(1, len(full))).bit_length()),
    )
    keys.update(b"\x00%s%d" % s for s in shapes)
    return np.unique(np.fromiter((1 + zlib.crc32(k) % (WIDTH - 1) for k in keys), np.int32, len(keys)))


_CAPITALS = string.ascii_uppercase.encode()
_PLAIN = bytes(x for x in range(256) if x >= 0x80 or chr(x).isalnum() or chr(x).isspace() or chr(x) in ".,;:'-")


def _some(found: np.ndarray) -> np.ndarray:
    """At most about ``MAX_FEATURES`` of a document's features, by a hash of each with their number."""
    if len(found) <= MAX_FEATURES:
        return found
    mixed = (found.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(len(found))) >> np.uint64(40)
    return found[mixed < (1 << 24) * MAX_FEATURES // len(found)]


def _features(text: Column) -> Column:
    @F.arrow_udf("array<int>")
    def run(texts: pa.Array) -> pa.Array:
        each = [_some(features(x.as_py() or b"")) for x in texts.cast(pa.large_binary())]
        ends = np.cumsum([0, *map(len, each)], dtype=np.int32)
        return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([*each, np.empty(0, np.int32)])))

    return run(text)


@dataclass
class OrdinalModel:
    """Shared ``weights`` over hashed features and increasing ``cuts`` between grades."""

    weights: np.ndarray
    cuts: np.ndarray

    def score(self, found: np.ndarray) -> float:
        return float(self.weights[found].sum())

    def tails(self, scores: np.ndarray) -> np.ndarray:
        """P(grade > k) for each score (rows) and cut (columns)."""
        return 1 / (1 + np.exp(np.clip(self.cuts[None, :] - scores[:, None], -30, 30)))


def evidence(rows: list[np.ndarray], grades: np.ndarray, min_docs: int = 4) -> np.ndarray:
    """How far each feature's presence tells grades apart: its largest log-odds over the cuts, less a standard error.

    Words of one or two documents tell nothing and get zero, so the fit can't learn documents by heart.
    """
    seen = np.zeros((GRADES, WIDTH))
    for found, g in zip(rows, grades, strict=True):
        seen[g, found] += 1
    size = np.bincount(grades, minlength=GRADES)
    out = np.zeros(WIDTH)
    for k in range(1, GRADES):
        high, low = seen[k:].sum(axis=0) + 1, seen[:k].sum(axis=0) + 1
        odds = np.log(high / (size[k:].sum() + 2)) - np.log(low / (size[:k].sum() + 2))
        out = np.maximum(out, np.abs(odds) - np.sqrt(1 / high + 1 / low))
    out[seen.sum(axis=0) < min_docs] = 0
    return out


def fit(rows: list[np.ndarray], grades: np.ndarray, passes: int = 10, rate: float = 0.3, decay: float = 1e-4, seed: int = 5) -> OrdinalModel:
    """Maximum likelihood of the cumulative-link model, by stochastic descent over documents in a seeded order.

    A feature's value is its evidence, so that features that tell grades apart learn first.
    """
    if not len(rows):
        return OrdinalModel(np.zeros(WIDTH, np.float32), np.full(GRADES - 1, -EMPTY))
    share = [np.clip((grades > k).mean(), 0.02, 0.98) for k in range(GRADES - 1)]
    cuts = np.maximum.accumulate([-np.log(p / (1 - p)) for p in share])
    weights, value = np.zeros(WIDTH), evidence(rows, grades)
    rows = [found[value[found] > 0] for found in rows]
    draw = np.random.default_rng(seed)
    for k in range(passes):
        speed = rate / (1 + 0.3 * k)
        for i in draw.permutation(len(rows)):
            found, g = rows[i], grades[i]
            x = value[found]
            above = 1 / (1 + np.exp(np.clip(cuts - weights[found] @ x, -30, 30)))
            tail = np.concatenate([[1.0], above, [0.0]])
            slope = np.concatenate([[0.0], above * (1 - above), [0.0]])
            mass = max(tail[g] - tail[g + 1], 1e-9)
            pull = (slope[g] - slope[g + 1]) / mass  # of the log-likelihood by the score
            weights[found] += speed * (pull * x / max(1.0, np.sqrt(x @ x)) - decay * weights[found])
            if g > 0:
                cuts[g - 1] -= 0.01 * slope[g] / mass
            if g < len(cuts):
                cuts[g] += 0.01 * slope[g + 1] / mass
            cuts = np.maximum.accumulate(cuts)
    return OrdinalModel((weights * value).astype(np.float32), cuts)


def rated(docs: DataFrame, labels: DataFrame, max_rated: int = 12_000) -> DataFrame:
    """``text``, ``grade`` of at most about ``max_rated`` rated documents, the same ones on every run."""
    grade = F.when(F.col("quality") == 0, 0).when(F.col("toxic") == 1, 1).otherwise(2)
    marks = labels.where("doc_id is not null and quality is not null and toxic is not null").select(
        F.col("doc_id").alias("_id"), grade.alias("grade")
    )
    marks = _thinned(marks.distinct(), max_rated, F.col("_id"))
    found = documents(docs, "doc_id", "text").join(F.broadcast(marks), F.col("doc_id") == F.col("_id"))
    # An id that many rows share can still bring more.
    return _thinned(found, max_rated, F.col("doc_id"), F.col("text")).select("text", "grade")


def _thinned(rows: DataFrame, most: int, *key: Column) -> DataFrame:
    """About ``most`` rows, drawn by a hash of ``key``, or all if they are fewer."""
    n = rows.count()
    return rows if n <= most else rows.where(F.pmod(F.xxhash64(F.lit(3), *key), F.lit(1_000_000)) < int(1_000_000 * most / n))


def train(docs: DataFrame, labels: DataFrame, max_rated: int = 12_000) -> OrdinalModel:
    """The model fitted to the rated documents; rows come in an order of their own, not the cluster's."""
    sample = rated(docs, labels, max_rated).select("grade", _features(F.col("text")).alias("f"), F.xxhash64("text").alias("h"))
    table = sample.dropDuplicates(["grade", "h"]).toArrow().sort_by([("h", "ascending"), ("grade", "ascending")])
    return fit([x.values.to_numpy() for x in table["f"]], table["grade"].to_numpy().astype(int))


def _graded(docs: DataFrame, model: OrdinalModel, cut: float) -> DataFrame:
    """``docs`` as ``row``, with ``m`` (``expected_grade``, ``tail_prob``) and ``accepted``."""
    get = shipped(docs.sparkSession, model)

    @F.arrow_udf("expected_grade double, tail_prob double")
    def run(texts: pa.Array) -> pa.Array:
        m = get()
        scores = np.array([m.score(features(x.as_py() or b"")) for x in texts.cast(pa.large_binary())], float)
        tails = m.tails(scores)
        return pa.StructArray.from_arrays(
            [pa.array(tails.sum(axis=1)), pa.array(tails[:, -1])], names=["expected_grade", "tail_prob"]
        )

    text = F.col("row.text")
    has_words = F.coalesce(text.rlike(r"[^\x20\x09-\x0D]"), F.lit(False))
    return packed(docs).withColumn("m", run(text)).withColumn("accepted", has_words & (F.col("m.tail_prob") >= cut))


GRADED = ("expected_grade", "tail_prob", "accepted")


def grade(docs: DataFrame, model: OrdinalModel, cut: float = 0.6) -> DataFrame:
    """``docs`` with ``expected_grade``, ``tail_prob`` (of the highest grade) and ``accepted``."""
    own = [F.col("row").getField(c).alias(c) for c in docs.columns if c not in GRADED]
    return _graded(docs, model, cut).select(*own, "m.expected_grade", "m.tail_prob", "accepted")


def keep(docs: DataFrame, model: OrdinalModel, cut: float = 0.6) -> DataFrame:
    """The rows of ``docs`` that are accepted, with their columns."""
    return unpacked(_graded(docs, model, cut).where("accepted"), docs.columns)
