"""Rounds as micro-batches: block files staged in traversal order, one a trigger."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from progtext.functions.words import occurrences
from progtext.operators.samples import SampleSet


def stage(sample: SampleSet, blocks: list[int], path: str) -> None:
    """Write the blocks as single files one after another, so that file times give the order of reading."""
    for k, block in enumerate(blocks):
        sample.data.where(F.col("block") == block).coalesce(1).write.mode("append").parquet(f"{path}/round={k + 1:06d}")


def running_counts(spark: SparkSession, path: str, word: str, checkpoint: str, table: str):
    """A memory table with what each micro-batch adds: round, docs, found; running sums over it are the estimates."""
    schema = spark.read.parquet(path).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    rows = stream.select("round", occurrences("words", word).alias("f"))
    added = rows.groupBy("round").agg(F.count("*").alias("docs"), F.sum("f").alias("found"))
    return added.writeStream.outputMode("update").format("memory").queryName(table).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def counters_with_state(rows: DataFrame) -> DataFrame:
    """Arbitrary state: running (docs, found) by word, a row each time a word's counters change. rows: word, f."""

    def add(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        docs, found = state.get if state.exists else (0, 0)
        for part in parts:
            docs, found = docs + len(part), found + int(part["f"].sum())
        state.update((docs, found))
        yield pd.DataFrame({"word": [key[0]], "docs": [docs], "found": [found]})

    from pyspark.sql.streaming.state import GroupStateTimeout

    return rows.groupBy("word").applyInPandasWithState(add, "word string, docs long, found long", "docs long, found long", "update", GroupStateTimeout.NoTimeout)
