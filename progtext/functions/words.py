"""Word segmentation and word counts as built-in expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Letter or digit runs, joined by inner hyphens.
WORD = r"[\p{L}\p{N}]+(?:-[\p{L}\p{N}]+)*"


def words(text: str | Column) -> Column:
    """Lower-cased words; null text has none."""
    col = F.col(text) if isinstance(text, str) else text
    return F.coalesce(F.regexp_extract_all(F.lower(col), F.lit(WORD), F.lit(0)), F.array().cast("array<string>"))


def bigrams(text: str | Column) -> Column:
    """Overlapping pairs of characters of each run of letters, for scripts without blanks; a lone letter is a word."""
    runs = words(text)

    def pairs(w: Column) -> Column:
        short = F.length(w) < 2
        return F.when(short, F.array(w)).otherwise(F.transform(F.sequence(F.lit(1), F.greatest(F.length(w) - 1, F.lit(1))), lambda k: F.substring(w, k, F.lit(2))))

    return F.flatten(F.transform(runs, pairs))


def occurrences(words_col: str | Column, word: str | Column) -> Column:
    """How often a word occurs in an array of words, without a lambda, so that it stays in generated code."""
    col = F.col(words_col) if isinstance(words_col, str) else words_col
    return (F.size(col) - F.size(F.array_remove(col, word))).cast("long")


def contains(words_col: str | Column, word: str) -> Column:
    return F.array_contains(words_col, word)


def register(spark) -> None:
    """``words(text)`` and ``tf(words, w)`` and ``unit(label, key)`` as SQL functions made of built-ins."""
    quoted = WORD.replace("\\", "\\\\")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION words(t STRING) RETURNS ARRAY<STRING> RETURN coalesce(regexp_extract_all(lower(t), '{quoted}', 0), array())")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION tf(w ARRAY<STRING>, x STRING) RETURNS BIGINT RETURN cast(size(w) - size(array_remove(w, x)) AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION unit(l STRING, k STRING) RETURNS DOUBLE RETURN cast(conv(substr(md5(concat(l, ':', k)), 1, 13), 16, 10) AS DOUBLE) / 4503599627370496D")
