"""Association of clusters with categories by the exact test, in the log domain."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ordermine.storage import load

_SMALL = [math.lgamma(n + 1) for n in range(20)]


def log_factorial(n: Column) -> Column:
    """ln n!, from a table below 20 and Stirling's series from there on (error under 1e-12)."""
    x = n.cast("double") + 1
    inverse = 1 / x
    series = inverse / 12 - F.pow(inverse, 3) / 360 + F.pow(inverse, 5) / 1260 - F.pow(inverse, 7) / 1680
    large = (x - 0.5) * F.log(x) - x + 0.5 * math.log(2 * math.pi) + series
    return F.when(n < 20, F.get(F.array(*map(F.lit, _SMALL)), F.greatest(n, F.lit(0)).cast("int"))).otherwise(large)


def _log_choose(n: Column, k: Column) -> Column:
    return log_factorial(n) - log_factorial(k) - log_factorial(n - k)


def _log_mass(k: Column, m: Column, big_k: Column, n: Column) -> Column:
    """ln of the probability that k of m drawn are among the K of N."""
    return _log_choose(big_k, k) + _log_choose(n - big_k, m - k) - _log_choose(n, m)


def _sum_from(k: Column, step: int, last: Column, m: Column, big_k: Column, n: Column, limit: Column | None = None) -> Column:
    """ln of the sum of the masses of k, k + step, ... to ``last``; with a ``limit``, of those at or under it (ln).

    Only the first table's mass is computed; each next one follows from it, and their sum is kept in the log domain.
    """

    def add(state: Column, i: Column) -> Column:
        x, most, total = state["x"], state["most"], state["total"]
        high = F.greatest(most, x)
        up = F.log(((big_k - i) * (m - i)).cast("double")) - F.log(((i + 1) * (n - big_k - m + i + 1)).cast("double"))
        down = F.log((i * (n - big_k - m + i)).cast("double")) - F.log(((big_k - i + 1) * (m - i + 1)).cast("double"))
        counted = F.lit(True) if limit is None else x <= limit
        return F.struct(
            (x + (up if step > 0 else down)).alias("x"),
            F.when(counted, high).otherwise(most).alias("most"),
            F.when(counted, total * F.exp(most - high) + F.exp(x - high)).otherwise(total).alias("total"),
        )

    zero = F.struct(_log_mass(k, m, big_k, n).alias("x"), F.lit(-1e300).alias("most"), F.lit(0.0).alias("total"))
    there = (last >= k) if step > 0 else (last <= k)
    places = F.when(there, F.sequence(k, last, F.lit(step).cast("bigint"))).otherwise(F.array().cast("array<bigint>"))
    return F.aggregate(places, zero, add, lambda s: F.when(s["total"] > 0, s["most"] + F.log(s["total"])).otherwise(F.lit(-1e300)))


def _reach(m: Column, big_k: Column, n: Column) -> Column:
    """Tables from the mean, or from further out, within which all but a 1e-17th of a tail lies: ten standard deviations and 64."""
    share = big_k.cast("double") / n
    return F.ceil(10 * F.sqrt(m * share * (1 - share) * (n - m) / F.greatest(n - 1, F.lit(1)))).cast("bigint") + 64


def log10_p(k: Column, m: Column, big_k: Column, n: Column, alternative: str = "greater") -> Column:
    """log10 of the p-value of a table. ``greater``: k or more by chance; ``two-sided``: tables as unlikely or more.

    From the mean outwards masses fall, faster and faster, so a tail is summed over some standard deviations, not to its end:
    work goes with the root of the category's size. A one-sided tail that holds the mean is one less the other tail.
    """
    if alternative not in ("greater", "two-sided"):
        raise ValueError(f"alternative is greater or two-sided, not {alternative}")
    low, high = F.greatest(F.lit(0).cast("bigint"), m + big_k - n), F.least(m, big_k)
    mean = F.floor(m * (big_k.cast("double") / n)).cast("bigint")
    reach = _reach(m, big_k, n)
    if alternative == "greater":
        upper = _sum_from(k, 1, F.least(high, k + reach), m, big_k, n)
        lower = F.log1p(-F.least(F.lit(1.0), F.exp(_sum_from(k - 1, -1, F.greatest(low, k - 1 - reach), m, big_k, n))))
        total = F.when(k > mean, upper).otherwise(F.when(k <= low, F.lit(0.0)).otherwise(lower))
    else:
        limit = _log_mass(k, m, big_k, n) + 1e-7  # logarithms of factorials of a million are good to about 1e-8
        # Both tails, each from the mean, or from the table itself if that is further out than the reach.
        far = F.abs(k - mean) + reach
        right = _sum_from(F.least(high, mean + 1), 1, F.least(high, mean + far), m, big_k, n, limit)
        left = _sum_from(F.greatest(low, F.least(mean, high - 1)), -1, F.greatest(low, mean - far), m, big_k, n, limit)
        top = F.greatest(left, right)
        total = F.when(high == low, F.lit(0.0)).otherwise(top + F.log(F.exp(left - top) + F.exp(right - top)))
    return F.least(F.lit(0.0), total / math.log(10))


def fisher(members: DataFrame, category: DataFrame, universe: DataFrame, alternative: str = "greater") -> DataFrame:
    """Per cluster and category that share an object: ``seq``, ``category``, ``k``, ``m``, ``cat_total``, ``universe``, ``log10_p``.

    ``members``: seq, object_id; ``category``: object_id, category (several per object are fine); ``universe``: object_id.
    """
    cats = category.where("category is not null").select("object_id", F.col("category").cast("string").alias("category")).distinct()
    cats = cats.join(universe.select("object_id").distinct(), "object_id", "left_semi")
    totals = cats.groupBy("category").agg(F.count("*").alias("cat_total"))
    sizes = members.groupBy("seq").agg(F.count("*").alias("m"))
    hits = members.select("seq", "object_id").join(cats, "object_id").groupBy("seq", "category").agg(F.count("*").alias("k"))
    n = universe.select("object_id").distinct().count()
    table = hits.join(totals, "category").join(sizes, "seq").withColumn("universe", F.lit(n).cast("bigint"))
    return table.withColumn("log10_p", log10_p(F.col("k"), F.col("m"), F.col("cat_total"), F.col("universe"), alternative))


def strong(found: DataFrame, clusters: DataFrame, cutoff: float = 1e-9) -> DataFrame:
    """``seq``, ``n_strong``: categories at or under the cut-off, zero included."""
    counts = found.groupBy("seq").agg(F.count_if(F.col("log10_p") <= math.log10(cutoff)).alias("n_strong"))
    return clusters.select("seq").join(counts, "seq", "left").select("seq", F.coalesce("n_strong", F.lit(0)).cast("bigint").alias("n_strong"))


def distribution(counts: DataFrame, more_than: int = 6) -> DataFrame:
    """``n_strong`` (null: all), ``clusters``, and how many of them have ``more_than`` strong categories or more than that."""
    return counts.rollup("n_strong").agg(F.count("*").alias("clusters"), F.count_if(F.col("n_strong") > more_than).alias("above"))


def sweep(found: DataFrame, cutoffs: list[float]) -> DataFrame:
    """``log10_cutoff``, ``strong_pairs``, ``clusters_with_any`` for each cut-off."""
    table = found.select("seq", "log10_p", F.explode(F.array(*(F.lit(math.log10(c)) for c in cutoffs))).alias("log10_cutoff"))
    hit = F.col("log10_p") <= F.col("log10_cutoff")
    return table.groupBy("log10_cutoff").agg(F.count_if(hit).alias("strong_pairs"), F.count_distinct(F.when(hit, F.col("seq"))).alias("clusters_with_any"))


def categories(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """``object_id``, ``category`` on the given tables: nation, region (suppliers), segment (customers), label (vectors),
    lang, source, quality (documents), brand (parts)."""
    table = lambda t: load(spark, sf_dir, t)
    if name in ("nation", "region"):
        rows = table("supplier").join(F.broadcast(table("nation")), F.col("s_nationkey") == F.col("n_nationkey"))
        if name == "region":
            rows = rows.join(F.broadcast(table("region")), F.col("n_regionkey") == F.col("r_regionkey"))
        return rows.select(F.col("s_suppkey").alias("object_id"), F.col("n_name" if name == "nation" else "r_name").alias("category"))
    where = {
        "segment": ("customer", "c_custkey", "c_mktsegment"),
        "label": ("embeddings", "vec_id", "label"),
        "lang": ("documents", "doc_id", "lang"),
        "source": ("documents", "doc_id", "source"),
        "quality": ("labels", "doc_id", "quality"),
        "brand": ("part", "p_partkey", "p_brand"),
    }
    if name not in where:
        raise ValueError(f"unknown category {name!r}")
    t, key, value = where[name]
    return table(t).select(F.col(key).cast("bigint").alias("object_id"), F.col(value).cast("string").alias("category"))
