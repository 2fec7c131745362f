"""The k most frequent words: exactly, and from descending lists by stratum that are read only as deep as needed."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from progtext.operators.stratified import cell_of
from progtext.operators.termfreq import selected
from progtext.runtime import written


def exact(corpus: DataFrame, k: int, where: str | None = None) -> DataFrame:
    """word, freq of the k most frequent words; ties in order of the word."""
    counts = selected(corpus, where).select(F.explode("words").alias("word")).groupBy("word").agg(F.count("*").alias("freq"))
    return counts.orderBy(F.desc("freq"), "word").limit(k)


def build_lists(corpus: DataFrame, by: list[str]) -> DataFrame:
    """cell, word, cnt, rank: each stratum's words by falling count, written in that order.

    Ranks come from a range partition: the place in the partition, after what earlier partitions hold of the stratum, so
    no task sees a stratum's whole vocabulary.
    """
    df = selected(corpus, None)
    counts = df.select(cell_of(by).alias("cell"), F.explode("words").alias("word")).groupBy("cell", "word").agg(F.count("*").alias("cnt"))
    order = [F.col("cell"), F.desc("cnt"), F.col("word")]
    dealt = written(counts.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("at", F.monotonically_increasing_id()))
    parts = dealt.groupBy("cell", F.shiftright("at", 33).alias("part")).agg(F.count("*").alias("n"), F.min("at").alias("first"))
    earlier = Window.partitionBy("cell").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each partition
    parts = parts.select(F.col("cell").alias("c"), "part", (F.coalesce(F.sum("n").over(earlier), F.lit(0)) - F.col("first") + 1).alias("shift"))
    return dealt.join(parts, (F.col("cell") == F.col("c")) & (F.shiftright("at", 33) == F.col("part"))).select("cell", "word", "cnt", (F.col("at") + F.col("shift")).alias("rank"))


def merge(lists: DataFrame, k: int, cells: list[str] | None = None, depth: int | None = None) -> DataFrame:
    """word, freq of the k most frequent words over some lists, exactly.

    Lists are read down to a depth that doubles until a word seen in none of them can no longer reach the k-th lower
    bound; then the exact counts of the words that still can are looked up. On the driver: a row for each list.
    """
    own = lists if cells is None else lists.where(F.col("cell").isin(cells))
    lengths = {r["cell"]: r["n"] for r in own.groupBy("cell").agg(F.max("rank").alias("n")).collect()}
    if not lengths:
        return own.select("word", F.col("cnt").alias("freq")).limit(0)
    depth = depth or 2 * k
    whole = max(lengths.values())
    while depth < whole / 2:
        seen = own.where(F.col("rank") <= depth)
        last = {r["cell"]: r["cnt"] for r in seen.where(F.col("rank") == depth).select("cell", "cnt").collect()}
        unseen = sum(last.values())
        ends = own.sparkSession.createDataFrame([(c, last.get(c, 0)) for c in lengths], "cell string, last long")
        words = seen.join(F.broadcast(ends), "cell").groupBy("word").agg(F.sum("cnt").alias("low"), F.sum("last").alias("met"))
        words = words.withColumn("high", F.col("low") + unseen - F.col("met"))
        top = words.orderBy(F.desc("low"), "word").limit(k).agg(F.min("low").alias("kth"), F.count("*").alias("n")).first()
        if top["n"] == k and top["kth"] > unseen:
            able = words.where(F.col("high") >= top["kth"]).select("word")
            own = own.join(able, "word", "left_semi")
            break
        depth *= 2
    return own.groupBy("word").agg(F.sum("cnt").alias("freq")).orderBy(F.desc("freq"), "word").limit(k)
