"""Mixing sources to target weights by capped water-filling.

All steps are DataFrame functions. Sizes are words. A source may be taken at most
``max_epochs`` times; the words asked for beyond that are reshared among the others
in proportion to their weights until no source is above its cap. The loop exchanges
two sums with the driver per round, never rows. Targets become repetitions of each document:
``floor(rate)`` whole ones and a fraction, drawn by a seeded hash of the document, so a
rerun takes the same words.

Null sources form one source, last in order. Null and empty texts have size zero and
are taken zero words. Repeated rows are mixed one by one. An empty table gives an
empty result.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ordermine.llm.text import documents, packed, unpacked, whole, word_count
from ordermine.storage import ranked, save

CYCLE = (5, 2, 1)


def water_fill(sources: DataFrame, total: int, max_epochs: int = 3) -> DataFrame:
    """``sources`` (``source_size``, ``weight``) with ``target``: min(cap, level * weight), summing to ``total``."""
    capped = F.lit(False)
    level = 0.0
    while True:
        row = sources.agg(
            F.sum(F.when(capped, F.col("source_size") * max_epochs).otherwise(0)).alias("full"),
            F.sum(F.when(~capped, F.col("weight")).otherwise(0)).alias("weights"),
            F.count_if(capped).alias("n"),
        ).first()
        if not row["weights"]:
            break
        before, level = row["n"], (total - row["full"]) / row["weights"]
        capped = F.lit(level) * F.col("weight") > F.col("source_size") * max_epochs
        if sources.where(capped).count() == before:
            break
    cap = (F.col("source_size") * max_epochs).cast("double")
    return sources.withColumn("target", F.when(capped, cap).otherwise(F.lit(level) * F.col("weight")))


def unit(seed: int, *columns: Column) -> Column:
    """A number in [0, 1) that only the seed and the columns decide."""
    text = F.concat_ws("/", F.lit(str(seed)), *(F.coalesce(c.cast("string"), F.lit("")) for c in columns))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") / F.lit(float(1 << 32))


def plan_mix(docs: DataFrame, cycle: Sequence[int] = CYCLE, max_epochs: int = 3, seed: int = 7) -> DataFrame:
    """Per document: ``doc_id``, ``source``, ``size``, ``source_size``, ``target`` (its source's),
    ``rate``, ``taken`` words, and ``copies`` (whole documents, if the fraction is drawn by document)."""
    sized = save(
        documents(docs, "doc_id", "text", "source").select("doc_id", "source", word_count(whole()).alias("size"))
    )
    sources = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    placed = ranked(sources, F.col("source").asc_nulls_last(), name="_rank")
    weight = F.element_at(F.array(*map(F.lit, cycle)), (F.col("_rank") % len(cycle) + 1).cast("int"))
    placed = save(placed.withColumn("weight", weight).drop("_rank"))
    total = placed.agg(F.sum("source_size")).first()[0] or 0
    targets = save(water_fill(placed, total, max_epochs)).withColumnRenamed("source", "_source")
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    draw = unit(seed, F.col("doc_id"))
    return (
        sized.join(targets, F.col("source").eqNullSafe(F.col("_source")))
        .withColumn("rate", rate)
        .withColumn("taken", F.least(F.floor(F.col("rate") * F.col("size") + draw), F.col("size") * max_epochs))
        .withColumn("copies", F.floor(F.col("rate") + draw))
        .drop("_source", "weight")
    )


def mix_documents(docs: DataFrame, cycle: Sequence[int] = CYCLE, max_epochs: int = 3, seed: int = 7) -> DataFrame:
    """The documents of the mix: each row as often as it is drawn, whole, with the columns of ``docs``.

    The rates are those of :func:`plan_mix`, drawn by document instead of by word, so each source's words come near the same
    target. Two rows with one doc_id are drawn alike. The draw needs doc_id and source only, so texts are not shuffled
    unless the targets of the sources are too many to broadcast.
    """
    rates = plan_mix(docs, cycle, max_epochs, seed).groupBy("source").agg(F.first("rate").alias("rate"))
    rates = save(rates).withColumnRenamed("source", "of")
    times = F.floor(F.col("rate") + unit(seed, F.col("row.doc_id"))).cast("int")
    drawn = (
        packed(docs)
        .join(rates, F.col("row.source").eqNullSafe(F.col("of")))
        .withColumn("n", times)
        .where("n > 0")
        .withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("n"))))
    )
    return unpacked(drawn, docs.columns)


SQL = """
with recursive d as (
  select doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::bigint size from documents
), s as (
  select source, sum(size)::bigint source_size,
    [5, 2, 1][((row_number() over (order by source nulls last) - 1) % 3 + 1)::int] w
  from d group by source
), t as (select sum(size)::bigint total from d
), fill as (
  select 0 round, (select total from t)::double / (select sum(w) from s) level
  union all
  select round + 1,
    ((select total from t) - (select coalesce(sum(3 * source_size), 0) from s where level * w > 3 * source_size))::double
      / (select sum(w) from s where not level * w > 3 * source_size)
  from fill where round < 40
), last as (select level from fill where round = 40
), g as (
  select source, source_size, case when level * w > 3 * source_size then (3 * source_size)::double else level * w end target
  from s, last
)
select doc_id, size, source_size, target,
  least(floor(case when source_size > 0 then target / source_size else 0.0 end * size
    + ('0x' || substr(md5('7/' || coalesce(doc_id::varchar, '')), 1, 8))::bigint::double / 4294967296.0)::bigint, 3 * size) taken
from d join g on d.source is not distinct from g.source
"""
