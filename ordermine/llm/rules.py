"""Quality rules: counts of words, symbols and repeats, and lines that a host repeats.

A document fails the base rule by its own words. The method's verdict is about
its host (``source``): lines are hashed after normalisation, the distinct documents of
each (host, line) are counted, exact copies once, and lines found in at least ``min_docs`` of them are
removed. A document is depleted, and rejected, if fewer than ``least`` words or less than ``left`` of its
words are left. Texts are never shuffled: a line travels as a hash, its text's hash and its number of words.

Each row is a document. Null and empty texts have no words and fail. Rows with a
null source form one host. Rows equal in source and text get one verdict, whatever their doc_id; an equal text
of another host gets that host's. An empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ordermine.llm.text import documents, line_key, lines, whole, word_count
from ordermine.storage import save

SYMBOLS = b"#*$%&|<>"
_OTHERS = bytes(sorted(set(range(256)) - set(SYMBOLS)))
_INNER = bytes(range(0x80, 0xC0))


def repeated_words(ids: np.ndarray, window: int = 3) -> int:
    """Words inside windows of ``window`` words that occur twice or more, the first occurrence included."""
    n = len(ids) - window + 1
    if n < 2:
        return 0
    _, key, uses = np.unique(
        np.lib.stride_tricks.sliding_window_view(ids, window) if window != 3 else (ids[:-2] << 42) | (ids[1:-1] << 21) | ids[2:],
        axis=0 if window != 3 else None,
        return_inverse=True,
        return_counts=True,
    )
    marks = np.zeros(len(ids) + 1, np.int32)
    at = np.flatnonzero(uses[key] > 1)
    np.add.at(marks, at, 1)
    np.add.at(marks, at + window, -1)
    return int((np.cumsum(marks[:-1]) > 0).sum())


def measure(text: bytes) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of one text."""
    words = text.split()
    chars = sum(map(len, words)) - len(text.translate(None, bytes(set(range(256)) - set(_INNER))))
    symbols = len(text.translate(None, _OTHERS))
    full = [x for x in text.split(b"\n") if x.strip()]
    number: dict[bytes, int] = {}
    ids = np.array([number.setdefault(w, len(number)) for w in words], np.int64)
    if len(number) >= 1 << 21:  # three numbers no longer fit into 63 bits
        pairs = np.unique((ids[:-1] << 32) | ids[1:], return_inverse=True)[1]
        triples = np.unique((pairs[:-1] << 32) | ids[2:], return_inverse=True)[1]
        repeats = _covered(triples, len(ids))
    else:
        repeats = repeated_words(ids)
    return len(words), chars, symbols, len(full) - len(set(full)), repeats


def _covered(key: np.ndarray, n: int) -> int:
    hit = np.flatnonzero(np.bincount(key)[key] > 1)
    marks = np.zeros(n, bool)
    for k in range(3):
        marks[hit + k] = True
    return int(marks.sum())


MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


@F.arrow_udf(T.StructType([T.StructField(m, T.LongType()) for m in MEASURES]))
def _measures(texts: pa.Array) -> pa.Array:
    rows = [measure(x.as_py() or b"") for x in texts.cast(pa.large_binary())]
    table = np.array(rows, np.int64).reshape(-1, len(MEASURES))
    return pa.StructArray.from_arrays([pa.array(c) for c in table.T], names=list(MEASURES))


def _host_lines(docs: DataFrame) -> DataFrame:
    """``source``, ``of`` (hash of the text), ``line`` (hash of the key), ``words`` of every line that has a word."""
    own = docs.select("source", F.xxhash64("text").alias("of"), F.explode(lines(whole())).alias("own"))
    return own.select("source", "of", F.xxhash64(line_key(F.col("own"))).alias("line"), word_count(F.col("own")).alias("words")).where("words > 0")


def shared_host_lines(docs: DataFrame, min_docs: int = 10) -> DataFrame:
    """``source``, ``line`` (hash), ``n_docs`` of the lines found in at least ``min_docs`` distinct texts of a host."""
    seen = _host_lines(docs).groupBy("source", "line").agg(F.count_distinct("of").alias("n_docs"))
    return seen.where(F.col("n_docs") >= min_docs)


def judge(docs: DataFrame, min_docs: int = 10, left: float = 0.5, least: int = 50) -> DataFrame:
    """Per row: ``doc_id``, the five measures, ``n_removed_words``, ``base_failed``, ``kept``."""
    docs = documents(docs, "doc_id", "text", "source")
    measured = save(docs.select("doc_id", "source", F.xxhash64("text").alias("of"), _measures(F.col("text")).alias("m")).select("doc_id", "source", "of", "m.*"))
    shared = save(shared_host_lines(docs, min_docs)).select(F.col("source").alias("_host"), F.col("line").alias("_line"))
    # Rows alike in host and text add their lines to one sum; their number takes them apart again.
    times = measured.groupBy(F.col("source").alias("_host"), F.col("of").alias("_of")).agg(F.count("*").alias("times"))
    lost = (
        _host_lines(docs)
        .join(shared, F.col("source").eqNullSafe(F.col("_host")) & (F.col("line") == F.col("_line")), "left_semi")
        .groupBy("source", "of")
        .agg(F.sum("words").alias("words"))
        .join(times, F.col("source").eqNullSafe(F.col("_host")) & (F.col("of") == F.col("_of")))
        .select("_host", "_of", (F.col("words") / F.col("times")).cast("long").alias("lost"))
    )
    failed = (F.col("n_words") < 50) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 50)
    gone = F.coalesce("lost", F.lit(0)).cast("long")
    stay = F.col("n_words") - gone
    return measured.join(
        save(lost), F.col("source").eqNullSafe(F.col("_host")) & (F.col("of") == F.col("_of")), "left"
    ).select(
        "doc_id",
        *MEASURES,
        gone.alias("n_removed_words"),
        failed.alias("base_failed"),
        (~failed & (stay >= least) & (stay >= F.col("n_words") * left)).alias("kept"),
    )


SQL = """
with d as (select row_number() over (order by doc_id) rid, doc_id, source, coalesce(text, '') t from documents
), w as (
  select rid, unnest(regexp_extract_all(t, '[^\\x20\\x09-\\x0D]+')) w,
    unnest(range(len(regexp_extract_all(t, '[^\\x20\\x09-\\x0D]+')))) p from d
), g as (
  select rid, p, w || ' ' || lead(w, 1) over o || ' ' || lead(w, 2) over o k from w window o as (partition by rid order by p)
), twice as (select rid, p, count(*) over (partition by rid, k) n from g where k is not null
), marks as (
  select rid, count(distinct p + s) n from twice, (select unnest([0, 1, 2]) s) where n > 1 group by rid
), own as (
  select rid, count(*) n_words, sum(length(w)) word_chars from w group by rid
), l as (
  select rid, source, unnest(string_split(t, chr(10))) line from d
), dup as (
  select rid, count(*) - count(distinct line) n from l where regexp_matches(line, '[^\\x20\\x09-\\x0D]') group by rid
), k as (
  select rid, source, len(regexp_extract_all(line, '[^\\x20\\x09-\\x0D]+')) words,
    translate(trim(line, chr(32)||chr(9)||chr(10)||chr(11)||chr(12)||chr(13)),
      'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') key from l
), often as (
  select k.source, key from k join d using (rid) where words > 0 group by k.source, key having count(distinct d.t) >= 10
), lost as (
  select rid, sum(words) n from k join often on k.source is not distinct from often.source and k.key = often.key group by rid
), m as (
  select doc_id, coalesce(n_words, 0)::bigint n_words, coalesce(word_chars, 0)::bigint word_chars,
    length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::bigint n_symbols, coalesce(dup.n, 0)::bigint n_dup_lines,
    coalesce(marks.n, 0)::bigint n_repeat_words, coalesce(lost.n, 0)::bigint n_removed_words
  from d left join own using (rid) left join dup using (rid) left join marks using (rid) left join lost using (rid)
), b as (select *, n_words < 50 or 100 * n_repeat_words > 50 * n_words base_failed from m)
select *, not base_failed and n_words - n_removed_words >= 50 and n_words - n_removed_words >= n_words * 0.5 kept from b
"""
