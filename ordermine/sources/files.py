"""Scans and sinks: text matrices, JSON, ORC, and saved results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ordermine.functions.orders import shown
from ordermine.operators.greedy import Merged
from ordermine.storage import TABLES


def read_checked(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """Parquet with a declared schema; an error if a declared column is missing or of another type."""
    there = {f.name: f.dataType for f in spark.read.parquet(path).schema}
    want = T._parse_datatype_string(schema)
    wrong = [f.name for f in want if there.get(f.name) != f.dataType]
    if wrong:
        raise ValueError(f"{path} differs from the schema in {', '.join(wrong)}")
    return spark.read.schema(want).parquet(path)


def read_matrix_csv(spark: SparkSession, path: str, attrs: list[str], sep: str = "\t") -> DataFrame:
    """A matrix from delimited text with a header: the object's id, then one column per attribute; empty cells are null."""
    fields = [T.StructField("object_id", T.LongType())] + [T.StructField(a, T.DoubleType()) for a in attrs]
    table = spark.read.csv(path, schema=T.StructType(fields), header=True, sep=sep, enforceSchema=False)
    return table.select("object_id", F.array(*(F.col(f"`{a}`") for a in attrs)).alias("vals"))


def write_matrix_csv(matrix: DataFrame, path: str, attrs: list[str], sep: str = "\t") -> None:
    columns = (F.get("vals", F.lit(k)).alias(a) for k, a in enumerate(attrs))
    matrix.select("object_id", *columns).write.csv(path, header=True, sep=sep, mode="overwrite")


def read_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def read_orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.orc(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path)


def register(spark: SparkSession, sf_dir: str, names: list[str] | None = None) -> list[str]:
    """The given tables, or some of them, as temporary views, for SQL."""
    names = list(TABLES) if names is None else names
    for name in names:
        spark.read.parquet(f"{sf_dir}/{name}.parquet").createOrReplaceTempView(name)
    return names


def save_result(result: Merged, path: str) -> None:
    """All four tables of a run as Parquet; merge edges are partitioned by level."""
    for name in ("clusters", "members", "metrics"):
        getattr(result, name).write.mode("overwrite").parquet(f"{path}/{name}")
    result.lineage.write.mode("overwrite").partitionBy("level").parquet(f"{path}/lineage")


def load_result(spark: SparkSession, path: str, level: int | None = None) -> Merged:
    """A saved run; with a level, only that partition of the merge edges is read."""
    parts = [spark.read.parquet(f"{path}/{name}") for name in ("clusters", "members", "lineage", "metrics")]
    if level is not None:
        parts[2] = parts[2].where(F.col("level") == level)
    return Merged(*parts)


def export(result: Merged, path: str, names: list[str], kind: str = "json") -> None:
    """Clusters with readable orders, as JSON lines or CSV."""
    table = result.clusters.select("seq", shown(F.col("ord"), names).alias("ord"), "n_objects", "n_core")
    getattr(table.write.mode("overwrite"), kind)(path)
