"""Rare words: rarity, inverted index and the tail sample set."""

from __future__ import annotations

from math import floor

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from progtext.operators.samples import GENERATION, SampleSet
from progtext.operators.termfreq import document_frequency
from progtext.operators.uniform import block_of
from progtext.runtime import checkpointed
from progtext.sources.corpus import flat

_PART = 33  # monotonically_increasing_id holds the partition above these bits


def word_rarity(corpus: DataFrame) -> DataFrame:
    """word, df, rarity: the share of documents that contain the word."""
    n = corpus.count()
    return document_frequency(corpus).withColumn("rarity", F.col("df") / F.lit(n))


def doc_rarity(corpus: DataFrame) -> DataFrame:
    """doc_id, word, delta: each document's rarest word; of equally rare ones the longest, then the first."""
    pairs = corpus.select("doc_id", F.explode(F.array_distinct("words")).alias("word")).join(word_rarity(corpus), "word")
    best = F.min_by(F.struct("word", "rarity"), F.struct("df", -F.length("word"), "word"))
    return pairs.groupBy("doc_id").agg(best.alias("b")).select("doc_id", "b.word", F.col("b.rarity").alias("delta"))


def inverted_index(corpus: DataFrame, nested: bool = True) -> DataFrame:
    """word, doc_ids, df, rarity; flat: word, doc_id, tf (to be kept bucketed by word). Nested lists are for small sets."""
    if not nested:
        return corpus.select("doc_id", F.explode("words").alias("word")).groupBy("word", "doc_id").agg(F.count("*").alias("tf"))
    n = corpus.count()
    lists = corpus.select("doc_id", F.explode(F.array_distinct("words")).alias("word")).groupBy("word").agg(F.sort_array(F.collect_set("doc_id")).alias("doc_ids"))
    return lists.withColumn("df", F.size("doc_ids").cast("long")).withColumn("rarity", F.col("df") / F.lit(n))


def ranked_rare_words(corpus: DataFrame, most: int) -> DataFrame:
    """word, df, rank of words in at most ``most`` documents, ranked by (df, word).

    Ranks only keep the order: a range partition and the place in it, so no task sees all words.
    """
    rare = document_frequency(corpus).where(F.col("df") <= most)
    ordered = rare.repartitionByRange("df", "word").sortWithinPartitions("df", "word")
    return checkpointed(ordered.withColumn("rank", F.monotonically_increasing_id()))


def _cut(entries: DataFrame, room: int) -> int | None:
    """The (room+1)-th smallest entry rank, the first that no longer fits; None if all fit. One row a partition is collected."""
    by_part = sorted((r["part"], r["n"]) for r in entries.groupBy(F.shiftright("entry", _PART).alias("part")).agg(F.count("*").alias("n")).collect())
    before = 0
    for part, n in by_part:
        if before + n > room:
            inside = entries.where(F.shiftright("entry", _PART) == part).groupBy("entry").agg(F.count("*").alias("n"))
            finer = sorted((r["slice"], r["n"]) for r in inside.groupBy(F.shiftright("entry", 12).alias("slice")).agg(F.sum("n").alias("n")).collect())
            for piece, m in finer:
                if before + m > room:
                    for r in sorted(inside.where(F.shiftright("entry", 12) == piece).collect()):  # 4096 ranks at most
                        before += r["n"]
                        if before > room:
                            return r["entry"]
                before += m
        before += n
    return None


def choose(corpus: DataFrame, tau: float, overhead: float, mode: str = "exact") -> tuple[DataFrame, DataFrame, int]:
    """Rare words (word, df) and documents (doc_id) of the tail set, and the size of the collection.

    Words in order of (df, word) are taken while the documents with a taken word are at most ``overhead`` of all; a word
    that does not fit is skipped (``exact``) or ends the choice (``prefix``).
    """
    n = corpus.count()
    limit = floor(overhead * n + 1e-9)
    words = ranked_rare_words(corpus, floor(tau * n + 1e-9))
    pairs = corpus.select("doc_id", F.explode(F.array_distinct("words")).alias("word")).join(words.select("word", "rank"), "word").select("doc_id", "rank")
    pairs = checkpointed(pairs)
    entries = pairs.groupBy("doc_id").agg(F.min("rank").alias("entry"))
    stop = _cut(entries, limit)
    if stop is None:
        return words.select("word", "df"), entries.select("doc_id"), n
    taken = words.where(F.col("rank") < stop)
    docs = checkpointed(entries.where(F.col("entry") < stop).select("doc_id"))
    rest = words.where(F.col("rank") >= stop)
    while mode == "exact":
        new = checkpointed(pairs.where(F.col("rank") >= stop).join(docs, "doc_id", "left_anti"))
        marginal = checkpointed(rest.join(new.groupBy("rank").agg(F.count("*").alias("m")), "rank", "left").withColumn("m", F.coalesce("m", F.lit(0))))
        room = limit - docs.count()
        first = marginal.where((F.col("m") > 0) & (F.col("m") <= room)).agg(F.min("rank")).first()[0] if room > 0 else None
        if first is None:  # only words that add no document still fit
            return taken.unionByName(marginal.where("m = 0").select("word", "df", "rank")).select("word", "df"), docs, n
        begun = new.where(F.col("rank") >= first).groupBy("doc_id").agg(F.min("rank").alias("entry"))
        stop = _cut(begun, room)
        end = F.lit(True) if stop is None else F.col("rank") < stop
        taken = checkpointed(taken.unionByName(marginal.where((F.col("m") == 0) & (F.col("rank") < first) | (F.col("rank") >= first) & end).select("word", "df", "rank")))
        docs = checkpointed(docs.unionByName(begun.where(F.lit(True) if stop is None else F.col("entry") < stop).select("doc_id")))
        if stop is None:
            break
        rest = rest.where(F.col("rank") >= stop)
    return taken.select("word", "df"), docs, n


def build(corpus: DataFrame, tau: float = 0.01, overhead: float = 0.5, blocks: int = 10, mode: str = "exact", seed: int = 42, name: str = "tail") -> SampleSet:
    """The documents with a chosen rare word, dealt out to blocks like a uniform set. Its population is the set itself."""
    words, docs, n = choose(corpus, tau, overhead, mode)
    df = flat(corpus) if "desc" in corpus.columns else corpus
    held = df.join(docs, "doc_id", "left_semi").withColumns({"block": block_of(blocks, seed), "cell": F.lit("all"), GENERATION: F.lit(0)})
    counted = document_frequency(corpus)
    vocabulary, rare = counted.select("word"), counted.where(F.col("df") <= floor(tau * n + 1e-9)).count()
    return SampleSet(name, "tail", held, seed=seed, block_docs=blocks, tau=tau, overhead=overhead, overhead_actual=docs.count() / max(n, 1), collection=n, coverage_first=words.count() / rare if rare else 1.0, words=words.select("word"), vocabulary=vocabulary)


def holds_any(words: list[str]) -> Column:
    """Documents with any of a few words, as a filter."""
    return F.arrays_overlap("words", F.array(*(F.lit(w) for w in words)))
