"""What the progressive answers are compared with."""

from __future__ import annotations

import time
from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progtext.operators.tail import inverted_index
from progtext.operators.termfreq import freq, selected


def blocking(corpus: DataFrame, words: list[str], where: str | None = None, by: list[str] | None = None) -> DataFrame:
    """One exact answer after a scan of the whole collection."""
    return freq(corpus, words, where, by)


def timed_blocking(corpus: DataFrame, words: list[str], where: str | None = None) -> tuple[dict[str, int], float]:
    begun = time.time()
    rows = blocking(corpus, words, where).collect()
    return {r["word"]: r["freq"] for r in rows}, time.time() - begun


def text_cube(corpus: DataFrame, dims: list[str]) -> DataFrame:
    """Word counts for every subset of a few dimensions, in advance; ``level`` is the grouping id."""
    df = selected(corpus, None).select(*dims, F.explode("words").alias("word"))
    base = df.groupBy(*dims, "word").agg(F.count("*").alias("cnt"))
    sets = [[*chosen, "word"] for n in range(len(dims) + 1) for chosen in combinations(dims, n)]  # none without the word
    return base.groupingSets(sets, *dims, "word").agg(F.sum("cnt").alias("freq"), F.grouping_id().alias("level"))


def lookup(cube: DataFrame, word: str, **values) -> DataFrame:
    """One cell of the cube; dimensions not named are summed over."""
    dims = [c for c in cube.columns if c not in ("word", "freq", "level")]
    level = sum(2 ** (len(dims) - k) for k, d in enumerate(dims) if d not in values)
    conditions = [F.col("word") == word, F.col("level") == level, *(F.col(d) == v for d, v in values.items())]
    return cube.where(reduce(lambda a, b: a & b, conditions))


def build_index(corpus: DataFrame, table: str, buckets: int = 64) -> None:
    """Flat postings as a table bucketed and sorted by word."""
    inverted_index(corpus, nested=False).write.mode("overwrite").bucketBy(buckets, "word").sortBy("word").saveAsTable(table)


def index_lookup(index: DataFrame, word: str) -> DataFrame:
    """Exact frequency and document frequency over the whole collection from postings."""
    return index.where(F.col("word") == word).agg(F.coalesce(F.sum("tf"), F.lit(0)).alias("freq"), F.count("*").alias("df"))
