"""Exact frequencies, TF-IDF, document frequencies: the ground truth and the blocking baseline's functions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from progtext.functions.words import occurrences
from progtext.sources.corpus import flat

#: Up to so many words are counted by one expression each; more by exploding.
BY_EXPRESSION = 32


def selected(corpus: DataFrame, where: str | Column | None) -> DataFrame:
    df = flat(corpus) if "desc" in corpus.columns else corpus
    return df if where is None else df.where(where)


def freq(corpus: DataFrame, words: list[str], where: str | Column | None = None, by: list[str] | None = None) -> DataFrame:
    """word, freq (and the grouping columns): occurrences of each word over the documents that pass; absent words get 0."""
    df, by = selected(corpus, where), by or []
    if len(words) <= BY_EXPRESSION:
        sums = [F.coalesce(F.sum(occurrences("words", w)), F.lit(0)).cast("long").alias(f"f{k}") for k, w in enumerate(words)]
        totals = df.groupBy(*by).agg(*sums)
        pairs = F.array(*(F.struct(F.lit(w).alias("word"), F.col(f"f{k}").alias("freq")) for k, w in enumerate(words)))
        return totals.select(*by, F.inline(pairs))
    wanted = df.sparkSession.createDataFrame([(w,) for w in words], "word string")
    found = df.select(*by, F.explode("words").alias("word")).join(F.broadcast(wanted), "word").groupBy(*by, "word").agg(F.count("*").alias("freq"))
    return found if by else wanted.join(found, "word", "left").select("word", F.coalesce("freq", F.lit(0)).alias("freq"))


def tfidf(corpus: DataFrame, words: list[str], where: str | Column | None = None, per: str = "collection", idf: str = "plain", tf: str = "raw") -> DataFrame:
    """tf * ln(N / df) over the documents that pass; ``smooth``: ln((1+N)/(1+df)) + 1; ``log``: 1 + ln(tf) for tf.

    per="collection": word, tf, df, n, tfidf. per="doc": doc_id, word, tf, tfidf of the documents that hold the word.
    """
    df = selected(corpus, where)
    named = F.array(*(F.struct(F.lit(w).alias("word"), occurrences("words", w).alias("f")) for w in words))
    rows = df.select("doc_id", F.inline(named))
    stats = rows.groupBy("word").agg(F.sum("f").alias("tf"), F.count_if(F.col("f") > 0).alias("df"), F.count("*").alias("n"))
    weight = F.log((F.col("n") + 1) / (F.col("df") + 1)) + 1 if idf == "smooth" else F.when(F.col("df") > 0, F.log(F.col("n") / F.col("df")))
    if per == "collection":
        amount = F.when(F.col("tf") > 0, 1 + F.log("tf")).otherwise(0.0) if tf == "log" else F.col("tf")
        return stats.withColumn("tfidf", F.coalesce(amount * weight, F.lit(0.0)))
    amount = 1 + F.log("f") if tf == "log" else F.col("f")
    held = rows.where("f > 0").join(F.broadcast(stats.select("word", weight.alias("idf"))), "word")  # one row a word asked for
    return held.select("doc_id", "word", F.col("f").alias("tf"), (amount * F.col("idf")).alias("tfidf"))


def document_frequency(corpus: DataFrame) -> DataFrame:
    """word, df. Words are made distinct within the row, so nothing is shuffled for that."""
    return corpus.select(F.explode(F.array_distinct("words")).alias("word")).groupBy("word").agg(F.count("*").alias("df"))


def hit_selectivity(corpus: DataFrame, word: str, where: str | Column | None = None) -> DataFrame:
    """Share of all documents that pass the filter and contain the word."""
    df = flat(corpus) if "desc" in corpus.columns else corpus
    passes = F.lit(True) if where is None else (F.expr(where) if isinstance(where, str) else where)
    return df.agg(F.count_if(passes & F.array_contains("words", word)).alias("hits"), F.count("*").alias("docs")).withColumn("selectivity", F.try_divide(F.col("hits"), F.col("docs")))
