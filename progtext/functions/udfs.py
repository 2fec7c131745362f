"""User-defined pieces for where built-ins don't reach: table functions, a pluggable tokenizer, a quantile aggregate."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from progtext.functions.words import WORD


def tokenizer(cut: Callable[[str], list[str]]) -> Callable[[Column], Column]:
    """Any Python segmenter as an Arrow-batched column function, for scripts that need a dictionary."""

    @F.pandas_udf("array<string>")
    def words(texts: pd.Series) -> pd.Series:
        return texts.map(lambda t: cut(t) if t else [])

    return words


def block_lookup(limits: list[int]) -> Callable[[Column], Column]:
    """First block whose cumulative quota lies above a position, by binary search: for quota sequences too long for an
    expression."""
    bounds = np.array(limits)

    @F.pandas_udf("int")
    def block(position: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(bounds, position.to_numpy(), side="right").astype(np.int32) + 1)

    return block


def limit_lookup(limits: list[int]) -> Callable[[Column], Column]:
    """The cumulative quota of a block, 0 for block 0, the last one beyond the list."""
    bounds = np.concatenate(([0], np.array(limits, dtype=np.int64)))

    @F.pandas_udf("long")
    def limit(block: pd.Series) -> pd.Series:
        return pd.Series(bounds[np.clip(block.to_numpy(), 0, len(bounds) - 1)])

    return limit


def quantile_of(share: float) -> Callable[[Column], Column]:
    """Grouped-aggregate quantile with linear interpolation; ``percentile`` is the fast way, this the reference."""

    @F.pandas_udf("double")
    def boot_quantile(values: pd.Series) -> float:
        return float(np.quantile(values, share))

    return boot_quantile


def register_tables(spark: SparkSession, sets: dict | None = None) -> None:
    """``tokens(text)`` and ``rounds(set, word)`` as SQL table functions. ``sets``: sample sets by name, as their block
    counts of chosen words: {(set, word): [(round, n_read, estimate), ...]}."""
    known = dict(sets or {})

    @udtf(returnType="position: int, word: string")
    class Tokens:
        def eval(self, text: str):
            import regex

            for k, word in enumerate(regex.findall(WORD, (text or "").lower())):
                yield k, word

    @udtf(returnType="round: int, n_read: bigint, estimate: double")
    class Rounds:
        def eval(self, name: str, word: str):
            yield from known.get((name, word), [])

    spark.udtf.register("tokens", Tokens)
    spark.udtf.register("rounds", Rounds)
