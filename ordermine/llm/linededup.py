"""Line dedup: lines that many documents share go from all of them.

All steps are DataFrame functions. The lines are exploded and reduced to 128-bit
digests of their normalised keys; a partial aggregate counts the documents of each
digest, so a line in a third of all documents costs one row a task. Digests at or
over the limit meet the exploded positions in an equi-join (the runtime planner
broadcasts the frequent side if it is small and splits a hot digest if it is not), and
what is shuffled back to the documents is a list of positions.

Each row is one document: repeated rows count one by one, rows without a doc_id too.
Null and empty texts are one empty line. Empty keys are never dropped. An empty
table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ordermine.llm.text import documents, line_key, lines, whole
from ordermine.storage import save


def _keys(text: Column) -> Column:
    """md5 of each line's key in order; null for keys that are never dropped."""
    return F.transform(F.transform(lines(text), line_key), lambda k: F.when(k != "", F.md5(k)))


def frequent_lines(docs: DataFrame, min_docs: int = 10) -> DataFrame:
    """``line_md5`` (16 bytes), ``n_docs`` of lines found in at least ``min_docs`` documents."""
    once = docs.select(F.explode(F.array_distinct(_keys(whole()))).alias("k")).where("k is not null")
    return (
        once.select(F.unhex("k").alias("line_md5"))
        .groupBy("line_md5")
        .agg(F.count("*").alias("n_docs"))
        .where(F.col("n_docs") >= min_docs)
    )


def drop_shared_lines(docs: DataFrame, min_docs: int = 10) -> DataFrame:
    """``doc_id``, ``text`` with shared lines gone, ``n_lines``, ``n_dropped``, one row per input row."""
    docs = documents(docs, "doc_id", "text")
    at = docs.select(
        F.col("doc_id").alias("_id"),
        F.xxhash64("text").alias("_text"),
        F.posexplode(_keys(whole())).alias("_pos", "_k"),
    ).where("_k is not null")
    hits = (
        at.withColumn("line_md5", F.unhex("_k"))
        .join(save(frequent_lines(docs, min_docs).select("line_md5")), "line_md5", "left_semi")
        .groupBy("_id", "_text")
        .agg(F.collect_set("_pos").alias("_drop"))
    )
    joined = docs.join(
        hits,
        F.col("doc_id").eqNullSafe(F.col("_id")) & (F.xxhash64("text") == F.col("_text")),
        "left",
    )
    own = lines(whole())
    stay = F.array_except(F.sequence(F.lit(0), F.size(own) - 1), F.col("_drop"))
    kept = F.array_join(F.transform(stay, lambda i: F.get(own, i)), "\n")
    return joined.select(
        "doc_id",
        F.when(F.col("_drop").isNull(), whole()).otherwise(kept).alias("text"),
        F.size(own).cast("long").alias("n_lines"),
        F.coalesce(F.size("_drop"), F.lit(0)).cast("long").alias("n_dropped"),
    )


def summary(docs: DataFrame, min_docs: int = 10) -> DataFrame:
    """The digest columns of :func:`drop_shared_lines`."""
    return drop_shared_lines(docs, min_docs).select(
        "doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256")
    )


SQL = """
with l as (
  select doc_id, row_number() over (order by doc_id) rid, coalesce(text, '') t from documents
), x as (
  select doc_id, rid, unnest(string_split(t, chr(10))) line, unnest(range(len(string_split(t, chr(10))))) pos from l
), k as (
  select *, translate(trim(line, chr(32)||chr(9)||chr(10)||chr(11)||chr(12)||chr(13)),
    'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') key from x
), f as (
  select key from k where key <> '' group by key having count(distinct rid) >= 10
), m as (
  select k.*, f.key is not null gone from k left join f on k.key = f.key
)
select doc_id, count(*)::bigint n_lines, count(*) filter (where gone)::bigint n_dropped,
  sha256(coalesce(string_agg(line, chr(10) order by pos) filter (where not gone), '')) kept_sha256
from m group by doc_id, rid
"""
