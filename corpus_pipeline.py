"""The corpus pipeline: five stages, each over all that its predecessor kept.

A stage takes ``(spark, docs, sf_dir)``. All but the last return the columns of
``docs``; the last returns where each document goes.

1. quality: documents that the ordinal classifier rejects go (low quality, toxic, without words).
2. near copies: of each group of texts alike, the document with the least doc_id stays.
3. decontamination: documents that hold a benchmark item go.
4. mixing: each source is drawn to its target, whole documents as often as their rate says.
5. sharding: every row gets a shard and a slot.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ordermine.llm import decontam, mixing, quality, sharding, simhash
from ordermine.storage import load, save


def by_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the ordinal classifier accepts. Null and empty texts go; without ratings all others stay; equal rows are
    judged alike; columns keep their names, whatever they are."""
    return quality.keep(docs, quality.train(docs, load(spark, sf_dir, "labels")))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of texts alike: the least doc_id. Null and empty texts are alike; equal rows are one; rows
    without a doc_id stay."""
    return simhash.keep_one(docs)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text holds no benchmark item. Null and empty texts hold none; an empty benchmark leaves all rows."""
    return decontam.clean(docs, load(spark, sf_dir, "benchmark"))


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as its source's rate says, drawn by doc_id: rows that share one are drawn alike. Null sources are one
    source; texts without words cost nothing and are drawn like others."""
    return mixing.mix_documents(docs)


def sharded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Shard and slot of every row; equal texts, null and empty ones among them, come together; repeated rows get slots of their own."""
    return sharding.assign(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality", by_quality),
    ("near_copies", near_copies),
    ("decontamination", decontaminated),
    ("mixing", mixed),
    ("sharding", sharded),
]

#: The classifier, fingerprint groups and propagation are beyond SQL; tests hold copies, passages, mixing and shards against brute
#: force and the classifier against ratings it has not seen.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each written and read again before the next."""
    docs = load(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = save(docs)
    return docs
