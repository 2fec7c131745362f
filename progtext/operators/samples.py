"""Block sample sets: rows with a block number, their manifest, files and catalog.

Weights are never stored: a row's weight is 1 over the size of its cell, read from the manifest.
"""

from __future__ import annotations

import json
from collections.abc import Callable
from dataclasses import dataclass, field
from math import ceil

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

GENERATION = "generation"


@dataclass
class SampleSet:
    """``data``: the collection's flat columns, block, cell, generation. ``cells``: cell, generation, size, d_block."""

    name: str
    kind: str
    data: DataFrame
    cols: list[str] = field(default_factory=list)
    seed: int = 42
    block_docs: float = 0
    tau: float | None = None
    overhead: float | None = None
    overhead_actual: float | None = None
    words: DataFrame | None = None
    vocabulary: DataFrame | None = None
    version: int = 0
    collection: int | None = None
    #: Share of the collection's rare words that a tail set knew when it was drawn.
    coverage_first: float | None = None
    #: Last batch taken from each stream that feeds the set.
    batches: dict[str, int] = field(default_factory=dict)
    path: str | None = None
    #: Blocks in a directory.
    shelf: int = 1

    @property
    def manifest(self) -> DataFrame:
        """block, cell, generation, the set's columns, docs: read from its file where there is one."""
        if self.path is not None:
            return published(self.data.sparkSession.read.parquet(f"{self.path}/counts"), self.version)
        return self.data.groupBy("block", "cell", GENERATION, *self.cols).agg(F.count("*").alias("docs"))

    @property
    def cells(self) -> DataFrame:
        """Whole size and last block by cell. At most (cells x generations) rows."""
        return self.manifest.groupBy("cell", GENERATION).agg(F.sum("docs").alias("size"), F.max("block").alias("d_block"))

    def population(self) -> int:
        return self.manifest.agg(F.sum("docs")).first()[0] or 0

    def read(self, blocks: list[int] | None = None) -> DataFrame:
        """Rows of some blocks, with their weights ``w``."""
        rows = self.data if blocks is None else self.data.where(F.col("block").isin(blocks))
        sizes = self.cells.groupBy("cell").agg(F.sum("size").alias("__size"))
        return rows.join(sizes, "cell").withColumn("w", 1.0 / F.col("__size")).drop("__size")

    def meta(self) -> dict:
        keep = {"name", "kind", "cols", "seed", "block_docs", "tau", "overhead", "overhead_actual", "version", "collection", "coverage_first", "batches", "shelf"}
        return {k: getattr(self, k) for k in keep}


def published(rows: DataFrame, version: int) -> DataFrame:
    """Rows of generations up to a version: files of an append that broke off before its manifest stay unseen."""
    return rows.where(F.col(GENERATION) <= version)


#: Documents of a stratified set in one file, about, and directories of its blocks.
FILE_DOCS, SHELVES = 50_000, 256


def shelf_of(docs: int, block_docs: float) -> int:
    """Blocks that share a directory: one, unless there are so many that their files would cost more than what they hold."""
    return ceil(docs / max(1, block_docs) / SHELVES) if docs else 1


def _placed(sample: SampleSet, rows: DataFrame) -> tuple[DataFrame, str]:
    """Rows and the column that their directories go by."""
    if sample.shelf == 1:
        return rows, "block"
    return rows.withColumn("shelf", F.floor((F.col("block") - 1) / sample.shelf).cast("int")), "shelf"


def _share(sample: SampleSet) -> list[Column]:
    """Parts of a directory that is too large for one file: by block, or by stratum if it has one block."""
    parts = int(sample.shelf * sample.block_docs // FILE_DOCS)
    return [F.pmod(F.xxhash64("block" if sample.shelf > 1 else "cell"), F.lit(parts))] if parts > 1 else []


class Catalog:
    """Sample sets by name, and their files: one directory a set, a directory a generation inside, then one a block
    (or some, if they are small and many).

    An append writes the directories of its own generation anew, so a retry replaces what a broken one left, and then its
    manifest; readers take the newest manifest and only generations up to its version.
    """

    def __init__(self, spark: SparkSession, path: str | None = None):
        self.spark, self.path, self.sets = spark, path, {}

    def register(self, sample: SampleSet) -> SampleSet:
        self.sets[sample.name] = sample
        return sample

    def list(self) -> list[str]:
        return sorted(self.sets)

    def save(self, sample: SampleSet, cut: Callable[[Column], Column] | None = None) -> SampleSet:
        """Write block files (sorted by the set's columns) and the manifest, then serve from them.

        ``cut``: what makes the collection's words of its texts. A stratified set is then dealt without its words, which take
        more room than the texts, and they are made where they are written; the few tasks of other sets get them made.
        """
        root = f"{self.path}/{sample.name}"
        rows, by = _placed(sample, sample.data)
        columns, later = rows.columns, cut is not None and sample.kind == "stratified"
        rows = rows.drop(*["words"] * later)
        rows = rows.repartition(by, *_share(sample)) if sample.kind == "stratified" else rows.repartition(by)
        rows = rows.sortWithinPartitions(GENERATION, *dict.fromkeys([by, "block"]), *sample.cols)
        rows = rows.withColumn("words", cut(F.col("text"))).select(*columns) if later else rows
        rows.write.mode("overwrite").partitionBy(GENERATION, by).parquet(f"{root}/rows")
        written = self.spark.read.parquet(f"{root}/rows")  # counts of what was written, not of a second run of the plan
        counted = written.groupBy("block", "cell", GENERATION, *sample.cols).agg(F.count("*").alias("docs"))
        counted.write.mode("overwrite").partitionBy(GENERATION).parquet(f"{root}/counts")
        for part, frame in (("words", sample.words), ("vocabulary", sample.vocabulary)):
            if frame is not None:
                frame.select("word", F.lit(sample.version).alias(GENERATION)).write.mode("overwrite").partitionBy(GENERATION).parquet(f"{root}/{part}")
        self._publish(sample, root, "overwrite")
        return self.register(self.load(sample.name))

    def _publish(self, sample: SampleSet, root: str, mode: str = "append") -> None:
        body = self.spark.createDataFrame([(json.dumps(sample.meta()),)], "meta string")
        body.coalesce(1).write.mode(mode).text(f"{root}/manifest")

    def append(self, sample: SampleSet, added: SampleSet) -> SampleSet:
        """Add the files of one generation, then publish the new version; files of older ones are never rewritten."""
        root, own = f"{self.path}/{sample.name}", f"{GENERATION}={added.version}"
        new = added.data.where(F.col(GENERATION) == added.version).drop(GENERATION)
        placed, by = _placed(sample, new)
        placed.repartition(by).sortWithinPartitions(by, "block").write.mode("overwrite").partitionBy(by).parquet(f"{root}/rows/{own}")
        counts = self.spark.read.schema(new.schema).parquet(f"{root}/rows/{own}").groupBy("block", "cell", *sample.cols).agg(F.count("*").alias("docs"))
        counts.write.mode("overwrite").parquet(f"{root}/counts/{own}")
        for part, before, now in (("words", sample.words, added.words), ("vocabulary", sample.vocabulary, added.vocabulary)):
            if now is not None:
                now.join(before, "word", "left_anti").select("word").write.mode("overwrite").parquet(f"{root}/{part}/{own}")
        self._publish(added, root)
        return self.register(self.load(sample.name))

    def load(self, name: str) -> SampleSet:
        root = f"{self.path}/{name}"
        metas = [json.loads(r[0]) for r in self.spark.read.text(f"{root}/manifest").collect()]  # one line a version
        meta = max(metas, key=lambda m: m["version"])
        read = lambda part: published(self.spark.read.parquet(f"{root}/{part}"), meta["version"])
        words, vocabulary = (read(part).select("word") if meta["kind"] == "tail" else None for part in ("words", "vocabulary"))
        return SampleSet(data=read("rows").drop(*["shelf"] * (meta.get("shelf", 1) > 1)), words=words, vocabulary=vocabulary, path=root, **meta)

    def block_sizes(self, name: str) -> dict[int, int]:
        """Documents by block, from the manifest alone."""
        return {r["block"]: r["n"] for r in self.load(name).manifest.groupBy("block").agg(F.sum("docs").alias("n")).collect()}
