"""Sample sets kept up to date from a stream of documents."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from progtext.operators.samples import Catalog, SampleSet
from progtext.sources.corpus import normalize


def arriving(spark: SparkSession, path: str, schema, files_per_batch: int = 1) -> DataFrame:
    """A directory of parquet files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def maintain(stream: DataFrame, catalog: Catalog, name: str, append: Callable[[SampleSet, DataFrame], SampleSet], checkpoint: str, prepare: Callable[[DataFrame], DataFrame] | None = None):
    """Append each micro-batch to a saved set.

    The manifest holds the last batch of each stream (known by its checkpoint folder), so a batch that was published
    before a restart is not added again, whatever else was appended to the set.
    """

    def add(batch: DataFrame, batch_id: int) -> None:
        sample = catalog.load(name)
        if sample.batches.get(checkpoint, -1) >= batch_id:
            return
        rows = prepare(batch) if prepare else batch
        catalog.append(sample, replace(append(sample, rows), batches=sample.batches | {checkpoint: batch_id}))

    return stream.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def documents_of(batch: DataFrame) -> DataFrame:
    dated = batch.withColumn("doc_date", F.expr("date_add(DATE'2015-01-01', cast(doc_id % 365 AS INT))"))
    return normalize(dated, "doc_id", "text", ["lang", "source", "n_chars", "doc_date"])


def holding_rare_words(stream: DataFrame, words: DataFrame) -> DataFrame:
    """Stream-static join: (doc_id, word) of arriving documents with a listed word."""
    return stream.select("doc_id", F.explode(F.array_distinct("words")).alias("word")).join(words, "word")
