"""Text collections: (doc_id, text, desc struct, words array) from the given tables and from files."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from progtext.functions.words import bigrams, words
from progtext.runtime import table

TOKENIZERS: dict[str, Callable[[Column], Column]] = {"word": words, "bigram": bigrams}
FIRST_DAY = "2015-01-01"


def normalize(df: DataFrame, id_col: str, text_col: str, attrs: list[str] | dict[str, Column], tokenizer: str | Callable[[Column], Column] = "word") -> DataFrame:
    """One row a document. ``tokenizer``: a name, or any column function (a pandas UDF too). Map-only."""
    cut = TOKENIZERS[tokenizer] if isinstance(tokenizer, str) else tokenizer
    named = attrs if isinstance(attrs, dict) else {a: F.col(a) for a in attrs}
    return df.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.struct(*(c.alias(a) for a, c in named.items())).alias("desc"), cut(F.col(text_col)).alias("words"))


def flat(corpus: DataFrame) -> DataFrame:
    """Attributes beside text and words, as filters name them."""
    return corpus.select("doc_id", "text", "words", "desc.*")


def unique_ids(corpus: DataFrame) -> DataFrame:
    """Rows whose id occurs more than once; a collection must have none."""
    return corpus.groupBy("doc_id").count().where("count > 1")


def documents(spark: SparkSession, sf_dir: str, labels: bool = False) -> DataFrame:
    df = table(spark, sf_dir, "documents").withColumn("doc_date", F.expr(f"date_add(DATE'{FIRST_DAY}', cast(doc_id % 365 AS INT))"))
    attrs = ["lang", "source", "n_chars", "doc_date"]
    if labels:
        df = df.join(table(spark, sf_dir, "labels"), "doc_id", "left")
        attrs += ["quality", "toxic"]
    return normalize(df, "doc_id", "text", attrs)


def items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items with their part's name as a dated text; whole rows are unique, (orderkey, linenumber) isn't."""
    lines, parts = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "part")
    key = F.md5(F.concat_ws("|", *(F.col(c).cast("string") for c in lines.columns)))
    df = lines.withColumn("doc_id", key).join(parts, F.col("l_partkey") == F.col("p_partkey"))
    df = df.withColumn("body", F.concat_ws(" ", "p_name", "p_type")).withColumn("ship_day", F.to_date("l_shipdate"))
    return normalize(df, "doc_id", "body", ["ship_day", "l_returnflag", "l_linestatus", "p_brand"])


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "conversations").withColumn("key", F.concat_ws(":", "conv_id", "turn"))
    return normalize(df, "key", "text", ["role", "conv_id", "turn"])


def page_text(html: str | Column) -> Column:
    """Markup, scripts and styles replaced by blanks; enough for word counts."""
    col = F.col(html) if isinstance(html, str) else html
    bare = F.regexp_replace(F.regexp_replace(col, r"(?is)<(script|style)[^>]*>.*?</\1>", " "), r"<[^>]*>", " ")
    return F.trim(F.regexp_replace(bare, r"\s+", " "))


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "pages").withColumn("body", page_text("html")).withColumn("host", F.regexp_extract("url", r"://([^/]+)", 1))
    return normalize(df, "page_id", "body", ["host"])


def benchmark(spark: SparkSession, sf_dir: str) -> DataFrame:
    return normalize(table(spark, sf_dir, "benchmark"), "item_id", "text", ["item_id"])


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k").cast("long")).withColumn("day", F.to_date("ts"))
    return normalize(df, "event_id", "event_type", ["ts", "user_id", "value", "k", "day"])


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    df = df.join(table(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    df = df.withColumn("body", F.concat_ws(" ", "o_orderpriority", "c_mktsegment", "n_name")).withColumn("order_year", F.year("o_orderdate"))
    return normalize(df, "o_orderkey", "body", ["o_orderstatus", "r_name", "order_year"])


def suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "supplier").join(table(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    return normalize(df, "s_suppkey", "s_name", ["n_name"])


ADAPTERS = {"DOC": documents, "ITEM": items, "TURN": turns, "PAGE": pages, "BENCH": benchmark, "EVENT": events, "ORDER": orders, "SUPP": suppliers}


def scale(corpus: DataFrame, factor: int) -> DataFrame:
    """``factor`` copies with ids of their own, in proportion to the original."""
    copies = corpus.sparkSession.range(factor).withColumnRenamed("id", "copy")
    fresh = F.concat_ws("#", F.col("doc_id").cast("string"), F.col("copy").cast("string"))
    return corpus.crossJoin(F.broadcast(copies)).withColumn("doc_id", fresh).drop("copy")


def terms(corpus: DataFrame, *attrs: str) -> DataFrame:
    """(doc_id, attrs..., word, tf): the exploded form."""
    tokens = corpus.select("doc_id", *attrs, F.explode("words").alias("word"))
    return tokens.groupBy("doc_id", *attrs, "word").agg(F.count("*").alias("tf"))


def write_json(corpus: DataFrame, path: str) -> None:
    corpus.write.mode("errorifexists").json(path)


def read_json(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.read.schema(schema).json(path)


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema=None, **options) -> DataFrame:
    """parquet, json, csv, orc or text."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)
