"""Appends to sample sets without drawing them anew. Each batch is a generation; files of older ones stay as they are."""

from __future__ import annotations

from dataclasses import replace
from itertools import accumulate
from math import floor

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from progtext.functions.hashing import unit
from progtext.operators.samples import GENERATION, SampleSet
from progtext.operators.stratified import cell_of, histogram_of, limit_at, passed, quota_sequence
from progtext.operators.termfreq import document_frequency
from progtext.operators.uniform import block_of
from progtext.sources.corpus import flat


def _grown(sample: SampleSet, rows: DataFrame, **changes) -> SampleSet:
    data = sample.data.unionByName(rows.select(*sample.data.columns))
    return replace(sample, data=data, version=sample.version + 1, path=None, **changes)


def _rows(sample: SampleSet, batch: DataFrame) -> DataFrame:
    df = flat(batch) if "desc" in batch.columns else batch
    return df.withColumn(GENERATION, F.lit(sample.version + 1))


def uniform(sample: SampleSet, batch: DataFrame) -> SampleSet:
    """Each new document gets a random block of the existing ones."""
    rows = _rows(sample, batch).withColumns({"block": block_of(int(sample.block_docs), sample.seed), "cell": F.lit("all")})
    return _grown(sample, rows)


def _first_after(limits: list[int], position: Column, start: Column, step: int) -> Column:
    """First block from ``start`` on at which the quotas since then exceed the position; beyond the last quota, blocks of
    ``step`` rows follow."""
    reach = position + limit_at(limits, start - 1)
    inside = passed(limits, reach) + 1
    beyond = F.lit(len(limits)) + F.floor((reach - (limits[-1] if limits else 0)) / step).cast("int") + 1
    return F.when(inside <= len(limits), F.greatest(inside, start)).otherwise(F.greatest(beyond, start)).cast("int")


def stratified(sample: SampleSet, batch: DataFrame) -> SampleSet:
    """Quotas are recomputed on the merged sizes with as many blocks as before.

    If they grow, known strata get the growth of each block's quota and new strata the whole quota from block 1; else known
    strata go on from their last block and new ones begin at block 1.
    """
    rows = _rows(sample, batch).withColumn("cell", cell_of(sample.cols))
    old = sample.cells.groupBy("cell").agg(F.sum("size").alias("old"), F.max("d_block").alias("d_block"))
    new = rows.groupBy("cell").agg(F.count("*").alias("fresh"))
    merged = old.join(new, "cell", "full").select("cell", F.coalesce("old", F.lit(0)).alias("old"), F.coalesce("fresh", F.lit(0)).alias("fresh"), F.coalesce("d_block", F.lit(1)).alias("d_block"))
    sums = merged.agg(F.sum("old"), F.sum("fresh"), F.max("d_block")).first()
    blocks = sums[2] or 1
    before = {r["s"]: r["n"] for r in merged.where("old > 0").groupBy(F.col("old").alias("s")).agg(F.count("*").alias("n")).collect()}
    after = {r["s"]: r["n"] for r in merged.groupBy((F.col("old") + F.col("fresh")).alias("s")).agg(F.count("*").alias("n")).collect()}
    k_old = (quota_sequence(before, int(sample.block_docs)) + [0] * blocks)[:blocks]
    target = max(1, round((sums[0] + sums[1]) / blocks))
    k_new = quota_sequence(after, target)
    padded = (k_new + [k_new[-1]] * blocks)[:blocks]
    place = unit("block", sample.seed, "doc_id") * F.col("fresh")
    joined = rows.join(merged.where("fresh > 0").select("cell", "old", "fresh", "d_block"), "cell")
    whole = list(accumulate(padded))
    if sum(padded) > sum(k_old):
        extra = list(accumulate(max(0, b - a) for a, b in zip(k_old, padded, strict=True)))
        known = _first_after(extra, place, F.lit(1), padded[-1])
    else:
        known = _first_after(whole, place, F.col("d_block"), padded[-1])
    fresh = _first_after(whole, place, F.lit(1), padded[-1])
    placed = joined.withColumn("block", F.when(F.col("old") > 0, known).otherwise(fresh)).drop("old", "fresh", "d_block")
    return _grown(sample, placed, block_docs=target)


def tail(sample: SampleSet, batch: DataFrame) -> SampleSet:
    """New words that are rare in the whole join the list; documents with a listed word get a random block.

    Rare words that are overlooked only cost coverage: the planner uses the set for listed words alone.
    """
    rows = _rows(sample, batch)
    n = rows.count()
    whole = (sample.collection or 0) + n
    df = document_frequency(rows)
    unseen = df.join(sample.vocabulary, "word", "left_anti")
    words = sample.words.select("word").unionByName(unseen.where(F.col("df") <= floor(sample.tau * whole + 1e-9)).select("word")).distinct()
    holders = rows.select("doc_id", F.explode(F.array_distinct("words")).alias("word")).join(words, "word", "left_semi").select("doc_id").distinct()
    held = rows.join(holders, "doc_id", "left_semi").withColumns({"block": block_of(int(sample.block_docs), sample.seed), "cell": F.lit("all")})
    share = (sample.population() + held.count()) / max(whole, 1)
    return _grown(sample, held, words=words, vocabulary=sample.vocabulary.unionByName(unseen.select("word")), overhead_actual=share, collection=whole)


def drift(sample: SampleSet, collection: DataFrame | None = None, growth: float = 2.0, unevenness: float = 1.5, coverage: float = 0.9) -> dict:
    """What only drawing anew repairs, and whether it is time to.

    Of every set: how many times as many documents a block holds as at first (rounds get longer), and the fullest block
    against the mean (rounds get uneven; blocks that strata were appended to past the last one count too). Of a tail set
    also its share of the collection against the limit and, if the ``collection`` is given, the share of its rare words
    that the set still knows.
    """
    counts = sample.manifest
    by = counts.groupBy("block").agg(F.sum("docs").alias("docs"), F.sum(F.when(F.col(GENERATION) == 0, F.col("docs")).otherwise(0)).alias("first"))
    mean, most, first = by.agg(F.avg("docs"), F.max("docs"), F.avg(F.when(F.col("first") > 0, F.col("first")))).first()
    out = {"name": sample.name, "generations": sample.version, "growth": mean / first if first else 1.0, "unevenness": most / mean if mean else 1.0, "overhead": sample.overhead, "overhead_actual": sample.overhead_actual, "coverage": None}
    reasons = [k for k, limit in (("growth", growth), ("unevenness", unevenness)) if out[k] > limit]
    if sample.overhead is not None and (sample.overhead_actual or 0) > sample.overhead:
        reasons.append("overhead")
    if sample.kind == "tail" and collection is not None:
        n = collection.count()
        rare = document_frequency(collection).where(F.col("df") <= floor(sample.tau * n + 1e-9)).select("word")
        known = F.lit(True).alias("known")
        have, all_ = rare.join(sample.words.distinct().select("word", known), "word", "left").agg(F.count("known"), F.count("*")).first()
        out["coverage"] = have / all_ if all_ else 1.0
        listed = (sample.coverage_first or 1.0) * coverage
        if out["coverage"] < listed:
            reasons.append("coverage")
    return out | {"reasons": reasons, "rebuild_recommended": bool(reasons)}


def histogram(batch: DataFrame, cols: list[str]) -> dict[int, int]:
    return histogram_of((flat(batch) if "desc" in batch.columns else batch).withColumn("cell", cell_of(cols)))
