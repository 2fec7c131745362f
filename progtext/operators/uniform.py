"""Uniform block samples."""

from __future__ import annotations

from math import ceil

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progtext.functions.hashing import unit
from progtext.operators.samples import GENERATION, SampleSet
from progtext.sources.corpus import flat


def block_of(blocks: int, seed: int, key: str = "doc_id"):
    return (F.floor(unit("block", seed, key) * blocks) + 1).cast("int")


def build(corpus: DataFrame, blocks: int | None = None, block_docs: int | None = None, seed: int = 42, name: str = "uniform") -> SampleSet:
    """Every document gets one random block; any union of blocks is a uniform sample. One pass, no shuffle until written."""
    df = flat(corpus) if "desc" in corpus.columns else corpus
    if blocks is None:
        blocks = max(1, ceil(df.count() / block_docs))
    data = df.withColumns({"block": block_of(blocks, seed), "cell": F.lit("all"), GENERATION: F.lit(0)})
    return SampleSet(name, "uniform", data, seed=seed, block_docs=blocks)


def blocks_for_bytes(corpus: DataFrame, block_bytes: int) -> int:
    """Blocks of about so many bytes of text."""
    size = corpus.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    return max(1, ceil(size / block_bytes))
