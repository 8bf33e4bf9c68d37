"""How much noise each model bears: turning points of noisy strict clusters.

With a fixed direction of noise per cell, growing its variance can only break pairs that rise: so the strict
turning point has a closed form, and support and likeness only fall, which makes a search
over the scales at which some pair swaps exact.
"""

from __future__ import annotations

from fractions import Fraction

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordermine.operators.kernel import rises
from ordermine.schema import fraction, reaches

STEP = 1e-7


def strict_turning_points(trials: DataFrame, step: float = STEP) -> DataFrame:
    """``trial``, ``model``, ``sigma_star``, ``steps``: the least noise variance on the grid at which some object breaks the order."""
    cells = trials.select("trial", F.explode(F.transform(F.sequence(F.lit(1), F.size("vals") - 1), lambda k: F.struct(
        (F.get("vals", k) - F.get("vals", k - 1)).alias("gap"), (F.get("noise", k - 1) - F.get("noise", k)).alias("push")
    ))).alias("x"))
    scale = F.min(F.when(F.col("x.push") > 0, F.col("x.gap") / F.col("x.push")))
    return _gridded(cells.groupBy("trial").agg(scale.alias("scale")), "strict", step)


def _gridded(scales: DataFrame, model: str, step: float) -> DataFrame:
    steps = F.ceil(F.col("scale") * F.col("scale") / step)
    return scales.where("scale is not null").select("trial", F.lit(model).alias("model"), (steps * step).alias("sigma_star"), steps.cast("bigint").alias("steps"))


def tolerant_scale(vals: np.ndarray, noise: np.ndarray, delta_c: Fraction, delta_s: Fraction, boundary: str = "inclusive") -> float | None:
    """The least scale of the noise at which the rows (in the planted order) are no tolerant cluster; None if they always are."""
    n, length = vals.shape
    first, second = np.triu_indices(length, 1)
    push = noise[:, first] - noise[:, second]
    with np.errstate(divide="ignore", invalid="ignore"):
        swaps = np.where(push > 0, (vals[:, second] - vals[:, first]) / push, np.inf)
    events = np.unique(swaps[np.isfinite(swaps)])

    def holds(at: float) -> bool:
        risen = np.zeros((n, length), np.int32)
        # A pair rises at this scale unless it has swapped; dynamic programming over pairs, exact at the event itself.
        up = np.zeros((n, length, length), bool)
        up[:, first, second] = swaps > at
        for k in range(length):
            risen[:, k] = 1 + (risen[:, :k] * up[:, :k, k]).max(axis=1, initial=0)
        best = risen.max(axis=1)
        follow = int((best == length).sum())
        return bool(reaches(best, length, delta_c, boundary).all() and reaches(follow, n, delta_s, boundary))

    low, high = 0, len(events)
    while low < high:  # the first event at which it fails
        middle = (low + high) // 2
        if holds(events[middle]):
            low = middle + 1
        else:
            high = middle
    return float(events[low]) if low < len(events) else None


def majority_order(vals: np.ndarray) -> np.ndarray:
    """The order that most rows have; of equals the least."""
    orders, counts = np.unique(np.argsort(vals, axis=1, kind="stable"), axis=0, return_counts=True)
    return orders[counts.argmax()]


def is_tolerant(vals: np.ndarray, delta_c: Fraction, delta_s: Fraction, boundary: str = "inclusive", consensus: str = "planted") -> tuple[bool, int]:
    """Whether the rows are a tolerant cluster of the planted order, or of the one most of them have, and how many follow it."""
    best = rises(vals if consensus == "planted" else vals[:, majority_order(vals)])
    follow = int((best == vals.shape[1]).sum())
    return bool(reaches(best, vals.shape[1], delta_c, boundary).all() and reaches(follow, len(vals), delta_s, boundary)), follow


def voted_scale(vals: np.ndarray, noise: np.ndarray, delta_c: Fraction, delta_s: Fraction, boundary: str = "inclusive", per_decade: int = 64) -> float | None:
    """The same where the consensus is voted anew at each scale. The vote can change at any swap, so failing once need not mean
    failing from there on: scales are tried upwards on a geometric grid from 1e-4 to 10, and the first failure is halved in on."""
    grid = 10.0 ** (np.arange(5 * per_decade + 1) / per_decade - 4)
    low = 0.0
    for at in grid:
        if not is_tolerant(vals + at * noise, delta_c, delta_s, boundary, "vote")[0]:
            high = at
            for _ in range(30):
                middle = (low + high) / 2
                low, high = (middle, high) if is_tolerant(vals + middle * noise, delta_c, delta_s, boundary, "vote")[0] else (low, middle)
            return float(high)
        low = at
    return None


def tolerant_turning_points(
    trials: DataFrame, delta_c: str | Fraction = "0.6", delta_s: str | Fraction = "0.2", boundary: str = "inclusive", step: float = STEP, consensus: str = "planted"
) -> DataFrame:
    """The same for the tolerant model, with the planted order as consensus or (``vote``) the one most objects have under the noise."""
    if consensus not in ("planted", "vote"):
        raise ValueError(f"consensus is planted or vote, not {consensus}")
    dc, ds = fraction(delta_c, "delta_c"), fraction(delta_s, "delta_s")
    search = tolerant_scale if consensus == "planted" else voted_scale

    def run(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("object_id")
        found = search(np.stack(part["vals"]), np.stack(part["noise"]), dc, ds, boundary)
        return pd.DataFrame({"trial": [part["trial"].iloc[0]], "scale": [np.nan if found is None else found]})

    scales = trials.groupBy("trial").applyInPandas(run, "trial bigint, scale double")
    return _gridded(scales.where(~F.isnan("scale")), "tolerant", step)


def fresh_turning_points(
    trials: DataFrame,
    delta_c: str | Fraction = "0.6",
    delta_s: str | Fraction = "0.2",
    boundary: str = "inclusive",
    per_decade: int = 8,
    refine: int = 200,
    step: float = STEP,
    consensus: str = "planted",
    seed: int = 0,
) -> DataFrame:
    """Turning points under new noise at every step: stochastic, the draws are the trial's own.

    A geometric grid of variances from ``step`` to 10 brackets each turning point; the bracket is then walked upwards in steps of
    ``step``, or in ``refine`` steps where it has more, with new noise at each, to the first variance at which the model fails.
    """
    dc, ds = fraction(delta_c, "delta_c"), fraction(delta_s, "delta_s")
    grid = step * 10.0 ** (np.arange(8 * per_decade + 1) / per_decade)

    def run(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("object_id")
        vals, trial = np.stack(part["vals"]), int(part["trial"].iloc[0])
        draw, out = np.random.default_rng([seed, trial]), {}

        def fails(sigma: float, model: str) -> bool:
            holds, follow = is_tolerant(vals + np.sqrt(sigma) * draw.standard_normal(vals.shape), dc, ds, boundary, consensus)
            return follow < len(vals) if model == "strict" else not holds

        for model in ("strict", "tolerant"):
            high = next((k for k, sigma in enumerate(grid) if fails(sigma, model)), None)
            if high is None:
                continue
            low = grid[high - 1] if high else 0.0
            size = step * max(1, int(np.ceil((grid[high] - low) / step / refine)))
            walk = np.arange(low + size, grid[high] + size / 2, size)
            out[model] = float(next((s for s in walk if fails(s, model)), grid[high]))
        return pd.DataFrame({"trial": [trial] * len(out), "model": list(out), "sigma_star": list(out.values())})

    return trials.groupBy("trial").applyInPandas(run, "trial bigint, model string, sigma_star double")


def histogram(points: DataFrame, width: float = 0.25) -> DataFrame:
    """``model``, ``bin`` (lower edge of lg sigma), ``n``."""
    edge = F.floor(F.log10("sigma_star") / width) * width
    return points.where("sigma_star > 0").groupBy("model", edge.alias("bin")).agg(F.count("*").alias("n"))


def gap(points: DataFrame) -> DataFrame:
    """Median lg sigma of each model and the tolerant model's lead in decades, one row."""
    mid = lambda m: F.median(F.when(F.col("model") == m, F.log10("sigma_star")))
    return points.where("sigma_star > 0").agg(mid("strict").alias("strict_lg"), mid("tolerant").alias("tolerant_lg")).withColumn("decades", F.col("tolerant_lg") - F.col("strict_lg"))


