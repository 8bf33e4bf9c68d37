"""Column expressions that several document operators share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The six ASCII white-space characters, as in ``[\x20\x09-\x0D]``.
BLANKS = " \t\n\x0b\x0c\r"
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


#: Characters beyond A-Z that have a lower-case form are all of these kinds.
_CASED = r"[\p{Lu}\p{Lt}\p{Nl}\p{So}&&[^A-Z]]"


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only. A text without another character that has a lower-case form takes the fast path, where both mean the same."""
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).when(~text.rlike(_CASED), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def whole(text: str = "text") -> Column:
    """The text, a null one as the empty text."""
    return F.coalesce(F.col(text), F.lit(""))


def lines(text: Column) -> Column:
    return F.split(text, "\n", -1)


def line_key(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(BLANKS)))


def word_count(text: Column) -> Column:
    return F.regexp_count(text, F.lit(WORD)).cast("long")


def digest(text: Column) -> Column:
    """128 bits that stand for a text: 16 bytes."""
    return F.unhex(F.md5(text))


def documents(df: DataFrame, *columns: str) -> DataFrame:
    """Only the named columns, so that no column that came along can clash with ours."""
    return df.select(*(F.col(f"`{c}`") for c in columns))


def packed(df: DataFrame) -> DataFrame:
    """All columns in one struct ``row``, so that no name among them can clash with a helper's."""
    return df.select(F.struct(*(F.col(f"`{c}`") for c in df.columns)).alias("row"))


def unpacked(df: DataFrame, columns: list[str]) -> DataFrame:
    """The named columns of ``row`` again."""
    return df.select(*(F.col("row").getField(c).alias(c) for c in columns))
