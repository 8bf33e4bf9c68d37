"""Object-by-attribute matrices on the given tables.

A wide matrix has one row per object: ``object_id`` and ``vals``, an array with a
place for each declared attribute, null where the object has no value.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ordermine.functions.orders import ranks
from ordermine.storage import load


@dataclass(frozen=True)
class MatrixSpec:
    """How a table becomes a matrix: one object column, an attribute and a value per row, and how values are combined."""

    object_col: Column
    attr: Column
    value: Column
    attrs: tuple
    agg: Callable[[Column], Column] = F.sum


def long(df: DataFrame, spec: MatrixSpec) -> DataFrame:
    """``object_id``, ``attr_idx``, ``value``: one row per filled cell."""
    if len(set(spec.attrs)) != len(spec.attrs):
        raise ValueError("an attribute is declared twice")
    place = F.array_position(F.array(*map(F.lit, spec.attrs)), spec.attr) - 1
    cells = df.select(spec.object_col.cast("bigint").alias("object_id"), place.cast("int").alias("attr_idx"), spec.value.alias("value"))
    return cells.where("object_id is not null and attr_idx >= 0").groupBy("object_id", "attr_idx").agg(spec.agg(F.col("value")).alias("value"))


def wide(cells: DataFrame, n_attrs: int) -> DataFrame:
    """The wide matrix of a long one: ``object_id``, ``vals``."""
    packed = cells.groupBy("object_id").agg(F.map_from_entries(F.collect_list(F.struct("attr_idx", "value"))).alias("m"))
    return packed.select("object_id", F.transform(F.sequence(F.lit(0), F.lit(n_attrs - 1)), lambda i: F.try_element_at("m", i)).alias("vals"))


def pivoted(cells: DataFrame, n_attrs: int) -> DataFrame:
    """The same by ``pivot`` with declared values."""
    names = list(range(n_attrs))
    table = cells.groupBy("object_id").pivot("attr_idx", names).agg(F.first("value"))
    return table.select("object_id", F.array(*(F.col(f"`{k}`") for k in names)).alias("vals"))


def melt(matrix: DataFrame) -> DataFrame:
    """A wide matrix as rows of filled cells."""
    return matrix.select("object_id", F.posexplode("vals").alias("attr_idx", "value")).where("value is not null")


def from_array(df: DataFrame, object_col: str, array_col: str, k: int | None = None) -> DataFrame:
    """A matrix of the first ``k`` entries of an array column."""
    vals = F.col(array_col) if k is None else F.slice(array_col, 1, k)
    return df.select(F.col(object_col).cast("bigint").alias("object_id"), F.transform(vals, lambda v: v.cast("double")).alias("vals"))


def normalise(matrix: DataFrame, missing: str = "exclude", ties: str = "strict", fill: float | None = None) -> DataFrame:
    """``object_id``, ``ranks``. NaN counts as missing.

    ``missing="exclude"``: an object follows no order over a missing cell. ``"drop_object"``: objects with one go.
    ``"fill"``: missing cells take the value ``fill``.
    """
    if missing not in ("exclude", "drop_object", "fill"):
        raise ValueError(f"missing is exclude, drop_object or fill, not {missing}")
    kind = matrix.schema["vals"].dataType.elementType.simpleString()
    vals = F.col("vals")
    if kind in ("double", "float"):
        vals = F.transform(vals, lambda v: F.when(~F.isnan(v), v))
    if missing == "fill":
        vals = F.transform(vals, lambda v: F.coalesce(v, F.lit(fill).cast(kind)))
    rows = matrix.select("object_id", vals.alias("vals"))
    if missing == "drop_object":
        rows = rows.where(~F.exists("vals", lambda v: v.isNull()))
    return rows.select("object_id", ranks(F.col("vals"), ties).alias("ranks"))


def project(matrix: DataFrame, attrs: list[int]) -> DataFrame:
    """The matrix on a subset of its attributes, in the given order."""
    return matrix.select("object_id", F.array(*(F.get("vals", F.lit(a)) for a in attrs)).alias("vals"))


def objects(matrix: DataFrame, ids: DataFrame) -> DataFrame:
    """The rows of the objects in ``ids`` (``object_id``)."""
    return matrix.join(ids.select("object_id"), "object_id", "left_semi")


def sample(matrix: DataFrame, share: float, seed: int = 0) -> DataFrame:
    """About a ``share`` of the objects, chosen by arithmetic on their ids that any engine can repeat."""
    mixed = F.pmod(F.col("object_id") * 2654435761 + seed, F.lit(1_000_003))
    return matrix.where(mixed < int(share * 1_000_003))


def quality_report(matrix: DataFrame) -> DataFrame:
    """Per attribute: cells, nulls, NaN; and per matrix rows with ties, by ``attr_idx`` -1."""
    cells = matrix.select("object_id", F.posexplode_outer("vals").alias("attr_idx", "value"))
    per = cells.where("attr_idx is not null").groupBy("attr_idx").agg(
        F.count("*").alias("cells"),
        F.count_if(F.col("value").isNull()).alias("nulls"),
        F.count_if(F.isnan(F.col("value").cast("double"))).alias("nans"),
    )
    held = F.filter("vals", lambda v: v.isNotNull())
    tied = matrix.agg(
        F.lit(-1).alias("attr_idx"),
        F.count("*").alias("cells"),
        F.count_if(F.size(held) < F.size("vals")).alias("nulls"),
        F.count_if(F.size(F.array_distinct(held)) < F.size(held)).alias("nans"),
    )
    return per.unionByName(tied)


MONTHS = tuple(str(m) for m in range(1, 13))
YEARS = tuple(str(y) for y in range(1995, 2002))
#: Fixed values of the given tables.
EVENT_TYPES = ("click", "error", "purchase", "signup", "view")
PRIORITIES = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")
TAGS = ("a", "p", "li", "div", "h2", "table")
SHAPES = ("words", "lines", "digits", "punctuation", "upper", "distinct_words")
LETTERS = ("vowels", "consonants", "spaces", "points", "upper")



def exact_mean(value: Column) -> Column:
    """The mean of doubles as they are printed, to 18 places: whatever order they are added in, equal means are equal. Null, a missing cell, if one is NaN."""
    shown = F.when(~F.isnan(value), value).cast("decimal(38,18)")
    return F.when(~F.coalesce(F.bool_or(F.isnan(value)), F.lit(False)), F.sum(shown) / F.nullif(F.count(value), F.lit(0)))


_money = lambda c: F.col(c).cast("decimal(18,2)")


def _long_spec(name: str, spark: SparkSession, sf_dir: str) -> tuple[DataFrame, MatrixSpec]:
    table = lambda t: load(spark, sf_dir, t)
    if name == "supp_month":
        return table("lineitem"), MatrixSpec(F.col("l_suppkey"), F.month("l_shipdate").cast("string"), _money("l_extendedprice"), MONTHS)
    if name == "supp_year":
        return table("lineitem"), MatrixSpec(F.col("l_suppkey"), F.year("l_shipdate").cast("string"), _money("l_extendedprice"), YEARS)
    if name == "user_type":
        return table("events"), MatrixSpec(F.col("user_id"), F.col("event_type"), F.col("value"), EVENT_TYPES, exact_mean)
    if name == "user_hour":
        hours = tuple(str(h) for h in range(24))
        return table("events"), MatrixSpec(F.col("user_id"), F.hour("ts").cast("string"), F.col("value"), hours, exact_mean)
    if name == "cust_prio":
        return table("orders"), MatrixSpec(F.col("o_custkey"), F.col("o_orderpriority"), _money("o_totalprice"), PRIORITIES)
    if name == "part_year":
        return table("lineitem"), MatrixSpec(F.col("l_partkey"), F.year("l_shipdate").cast("string"), _money("l_quantity"), YEARS)
    if name == "brand_month":
        joined = table("lineitem").join(table("part"), F.col("l_partkey") == F.col("p_partkey"))
        brand = F.regexp_extract("p_brand", r"(\d+)", 1)
        return joined, MatrixSpec(brand, F.month("l_shipdate").cast("string"), _money("l_extendedprice"), MONTHS)
    if name == "conv_turn":
        turns = tuple(str(t) for t in range(8))
        return table("conversations"), MatrixSpec(F.col("conv_id"), F.col("turn").cast("string"), F.length("text"), turns)
    raise ValueError(f"unknown matrix {name!r}")


def _text_counts(name: str, spark: SparkSession, sf_dir: str) -> DataFrame | None:
    n = lambda text, pattern: F.regexp_count(text, F.lit(pattern)).cast("double")
    if name == "doc_shape":
        t = F.coalesce("text", F.lit(""))
        words = F.filter(F.split(F.lower(t), r"\s+"), lambda w: w != "")
        vals = (F.size(words), F.size(F.split(t, "\n", -1)), n(t, "[0-9]"), n(t, "[.,;:!?]"), n(t, "[A-Z]"), F.size(F.array_distinct(words)))
        return load(spark, sf_dir, "documents").select(F.col("doc_id").alias("object_id"), F.array(*(v.cast("double") for v in vals)).alias("vals"))
    if name == "page_tags":
        vals = [n(F.col("html"), f"<{tag}[ >]") for tag in TAGS]
        return load(spark, sf_dir, "pages").select(F.col("page_id").alias("object_id"), F.array(*vals).alias("vals"))
    if name == "bench_chars":
        t = F.lower("text")
        vals = [n(t, "[aeiou]"), n(t, "[b-df-hj-np-tv-z]"), n(t, " "), n(t, "[.,]"), n(F.col("text"), "[A-Z]")]
        return load(spark, sf_dir, "benchmark").select(F.col("item_id").alias("object_id"), F.array(*vals).alias("vals"))
    return None


ATTRS = {
    "supp_month": MONTHS,
    "supp_year": YEARS,
    "user_type": EVENT_TYPES,
    "user_hour": tuple(str(h) for h in range(24)),
    "cust_prio": PRIORITIES,
    "part_year": YEARS,
    "brand_month": MONTHS,
    "conv_turn": tuple(str(t) for t in range(8)),
    "doc_shape": SHAPES,
    "page_tags": TAGS,
    "bench_chars": LETTERS,
    **{f"emb{k}": tuple(f"d{i}" for i in range(k)) for k in (8, 18, 64)},
}


def matrix(spark: SparkSession, sf_dir: str, name: str, layout: str = "wide") -> DataFrame:
    """A named matrix, ``wide`` or ``long``."""
    if name not in ATTRS:
        raise ValueError(f"unknown matrix {name!r}; one of {', '.join(ATTRS)}")
    if name.startswith("emb"):
        table = from_array(load(spark, sf_dir, "embeddings"), "vec_id", "embedding", len(ATTRS[name]))
    elif (counted := _text_counts(name, spark, sf_dir)) is not None:
        table = counted
    else:
        df, spec = _long_spec(name, spark, sf_dir)
        cells = long(df, spec)
        if layout == "long":
            return cells
        table = wide(cells, len(spec.attrs))
    return melt(table) if layout == "long" else table
