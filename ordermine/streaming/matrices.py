"""Streams that keep a matrix of users and event types current for the miners."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ordermine.functions.orders import ranks
from ordermine.operators import strict
from ordermine.sources.matrices import EVENT_TYPES, normalise

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def read(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """Events from Parquet files as they arrive."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path)


def tumbling(events: DataFrame, size: str = "1 day", late: str = "1 hour") -> DataFrame:
    """``start``, ``user_id``, ``event_type``, ``n``, ``total`` per window."""
    keyed = events.withWatermark("ts", late).groupBy(F.window("ts", size), "user_id", "event_type")
    return _flat(keyed)


def sliding(events: DataFrame, size: str = "2 hours", slide: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """The same over overlapping windows."""
    return _flat(events.withWatermark("ts", late).groupBy(F.window("ts", size, slide), "user_id", "event_type"))


def _flat(keyed) -> DataFrame:
    sums = keyed.agg(F.count("*").alias("n"), F.sum(F.col("value").cast("decimal(18,2)")).alias("total"))
    return sums.select(F.col("window.start").alias("start"), "user_id", "event_type", "n", "total")


def session(events: DataFrame, gap: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """``start``, ``end``, ``user_id``, ``n`` of each user's runs of events less than ``gap`` apart."""
    keyed = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("s"), "user_id")
    return keyed.agg(F.count("*").alias("n")).select(F.col("s.start").alias("start"), F.col("s.end").alias("end"), "user_id", "n")


def dedup(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event once, as long as its copies come within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def user_averages(events: DataFrame) -> DataFrame:
    """Running averages per user: ``object_id``, ``vals`` in the order of the event types, updated as events come."""
    types = list(EVENT_TYPES)

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        count, total = ([int(x) for x in state.get[0]], [float(x) for x in state.get[1]]) if state.exists else ([0] * len(types), [0.0] * len(types))
        for batch in batches:
            for kind, value in zip(batch["event_type"], batch["value"], strict=True):
                if kind in types and pd.notna(value):
                    count[types.index(kind)] += 1
                    total[types.index(kind)] += value
        state.update((count, total))
        vals = [t / n if n else None for n, t in zip(count, total, strict=True)]
        yield pd.DataFrame({"object_id": [key[0]], "vals": [vals]})

    return events.groupBy("user_id").applyInPandasWithState(
        update, "object_id bigint, vals array<double>", "count array<bigint>, total array<double>", "update", GroupStateTimeout.NoTimeout
    )


def support(averages: DataFrame, orders: DataFrame) -> DataFrame:
    """Followers of fixed orders in the latest averages: apply inside ``foreachBatch`` to the current matrix."""
    matrix = averages.select("object_id", ranks(F.col("vals")).alias("ranks"))
    return strict.support(matrix, orders)


def support_changes(events: DataFrame, orders: list[list[int]]) -> DataFrame:
    """``ord``, ``change``: +1 or -1 whenever a user starts or stops following one of the fixed orders."""
    types = list(EVENT_TYPES)

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        count, total, bits = (
            ([int(x) for x in state.get[0]], [float(x) for x in state.get[1]], [int(x) for x in state.get[2]])
            if state.exists
            else ([0] * len(types), [0.0] * len(types), [0] * len(orders))
        )
        for batch in batches:
            for kind, value in zip(batch["event_type"], batch["value"], strict=True):
                if kind in types and pd.notna(value):
                    count[types.index(kind)] += 1
                    total[types.index(kind)] += value
        mean = [t / n if n else None for n, t in zip(count, total, strict=True)]

        def holds(order: list[int]) -> bool:
            along = [mean[a] for a in order]
            return None not in along and all(x < y for x, y in zip(along, along[1:], strict=False))

        now = [int(holds(o)) for o in orders]
        moved = [(o, n - b) for o, n, b in zip(orders, now, bits, strict=True) if n != b]
        state.update((count, total, now))
        yield pd.DataFrame({"ord": pd.Series([m[0] for m in moved], dtype=object), "change": pd.Series([m[1] for m in moved], dtype="int32")})

    return events.groupBy("user_id").applyInPandasWithState(
        update, "ord array<int>, change int", "count array<bigint>, total array<double>, bits array<bigint>", "update", GroupStateTimeout.NoTimeout
    )


def remine(averages: DataFrame, s_min: int, l_min: int, sink: Callable[[DataFrame, int], None], checkpoint: str, path: str) -> StreamingQuery:
    """After each batch, write the changed rows, mine the latest matrix, and hand the clusters to ``sink``."""

    def batch(changed: DataFrame, epoch: int) -> None:
        spark = changed.sparkSession
        changed.withColumn("epoch", F.lit(epoch)).write.mode("append").parquet(path)
        every = spark.read.parquet(path)
        latest = every.groupBy("object_id").agg(F.max_by("vals", "epoch").alias("vals"))
        sink(strict.mine(normalise(latest), s_min, l_min).clusters, epoch)

    return averages.writeStream.outputMode("update").option("checkpointLocation", checkpoint).foreachBatch(batch).trigger(availableNow=True).start()


def errors_near_purchases(events: DataFrame, within: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """Stream-stream join: ``user_id``, ``error_id``, ``purchase_id`` of an error at most ``within`` before a purchase."""
    watched = events.withWatermark("ts", late)
    errors = watched.where("event_type = 'error'").select(F.col("user_id").alias("u"), F.col("event_id").alias("error_id"), F.col("ts").alias("error_ts"))
    buys = watched.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), "ts")
    near = (F.col("u") == F.col("user_id")) & F.expr(f"ts >= error_ts AND ts <= error_ts + INTERVAL {within}")
    return errors.join(buys, near).select("user_id", "error_id", "purchase_id")


def with_category(events: DataFrame, category: DataFrame) -> DataFrame:
    """Stream-static join with a small table of categories (``event_type``, ``category``)."""
    return events.join(category, "event_type", "left")


def drain(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return the rows of its memory sink."""
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.table(name)


