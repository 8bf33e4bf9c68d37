"""Intermediate tables, loaders and distributed ranks shared by all operators."""

from __future__ import annotations

import pickle
import sys
import tempfile
import uuid
from collections.abc import Callable
from functools import cache

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

TABLES = (
    "region nation customer supplier part orders lineitem events documents "
    "embeddings pages benchmark labels conversations"
).split()


@cache
def _own_folder() -> str:
    return tempfile.mkdtemp(prefix="ordermine-")


def shared_folder(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``. Where that is unset, a temporary one in local mode (tests), and an error on a
    cluster, whose executors would each write to a disk of their own."""
    given = spark.conf.get("spark.checkpoint.dir", None)
    if not given and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return (given or f"file://{_own_folder()}").rstrip("/")


def _own_tables(spark: SparkSession) -> str:
    """Where this application's intermediate tables are."""
    return f"{shared_folder(spark)}/ordermine/{spark.sparkContext.applicationId}"


_kept: dict = {}


def once(spark: SparkSession, key: tuple, make: Callable[[], object]) -> object:
    """What ``make`` returned the first time in this application; forgotten by :func:`clear`."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _kept:
        _kept[key] = make()
    return _kept[key]


def save(df: DataFrame, *partition_by: str) -> DataFrame:
    """Write ``df`` to the shared folder as Parquet and return a reader of it.

    The lineage ends here: a lost executor costs a re-read, not a recomputation, and
    the optimiser sees the true size of what follows.
    """
    spark = df.sparkSession
    path = f"{_own_tables(spark)}/{uuid.uuid4().hex}"
    writer = df.write
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def clear(spark: SparkSession) -> None:
    """Delete every table that this application's :func:`save` has written, and forget what :func:`once` keeps of them."""
    _kept.clear()
    path = spark._jvm.org.apache.hadoop.fs.Path(_own_tables(spark))
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, by name."""
    if name not in TABLES:
        raise ValueError(f"unknown table {name!r}; one of {', '.join(TABLES)}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shipped(spark: SparkSession, value: object) -> Callable[[], object]:
    """A function that gives ``value`` on any executor, also where this package isn't installed.

    The value travels as a broadcast of bytes that hold its classes, and is kept by a worker for its next tasks.
    """
    sent, key = spark.sparkContext.broadcast(cloudpickle.dumps(value)), uuid.uuid4().hex

    def get() -> object:
        held = sys.__dict__.setdefault("_ordermine_values", {})
        if key not in held:
            if len(held) > 3:
                held.clear()
            held[key] = pickle.loads(sent.value)
        return held[key]

    return get


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def ranked(df: DataFrame, *keys: str | Column, name: str = "rank") -> DataFrame:
    """``df`` with a dense rank 0, 1, 2, ... in the order of ``keys``, without a single-task sort.

    Rows are range-partitioned and sorted, written once, and each partition's count
    becomes an offset. Only one row per partition is broadcast. Ties get an arbitrary
    but fixed order, as the sorted rows are written before they are counted.
    """
    spark = df.sparkSession
    place = "_place"
    laid = save(
        df.repartitionByRange(shuffle_width(spark), *keys)
        .sortWithinPartitions(*keys)
        .withColumn(place, F.monotonically_increasing_id())
    )
    counts = laid.groupBy(F.shiftright(place, 33).alias("_part")).agg(F.count("*").alias("_n"))
    upto = W.orderBy("_part").rowsBetween(W.unboundedPreceding, -1)
    offsets = counts.select("_part", F.coalesce(F.sum("_n").over(upto), F.lit(0)).alias("_offset"))
    return (
        laid.withColumn("_part", F.shiftright(place, 33))
        .join(F.broadcast(offsets), "_part")
        .withColumn(name, F.col("_offset") + F.col(place).bitwiseAND((1 << 33) - 1))
        .drop("_part", "_offset", place)
    )
