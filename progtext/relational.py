"""Ordinary operators that users of the text functions need beside them, as named queries."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from progtext.functions.words import WORD, occurrences
from progtext.operators import stratified, tail, termfreq, topk, uniform
from progtext.runtime import ensure_checkpoint_dir, table
from progtext.sources import corpus
from progtext.streaming import windows


def register(add, docs, doc_sql: str) -> None:
    d = f"WITH {doc_sql} "
    t = f"WITH {doc_sql}, t AS (SELECT doc_id, lang, source, doc_date, unnest(words) AS word FROM d) "

    def flat(s, sf) -> DataFrame:
        return corpus.flat(docs(s, sf))

    def tokens(s, sf) -> DataFrame:
        return docs(s, sf).select("doc_id", "desc.lang", "desc.source", "desc.doc_date", F.explode("words").alias("word"))

    def simple(name: str, sql: str, f) -> None:
        add(name, sql)(f)

    # scans and sources
    simple("scan_documents", "SELECT doc_id, lang, source, n_chars FROM documents", lambda s, sf: table(s, sf, "documents").select("doc_id", "lang", "source", "n_chars"))
    simple("scan_embeddings", "SELECT vec_id, label, len(embedding)::INTEGER AS dims FROM embeddings", lambda s, sf: table(s, sf, "embeddings").select("vec_id", "label", F.size("embedding").alias("dims")))
    simple("corpus_turns", "SELECT role, count(*) AS turns FROM conversations GROUP BY role", lambda s, sf: corpus.flat(corpus.turns(s, sf)).groupBy("role").agg(F.count("*").alias("turns")))
    simple("corpus_benchmark", f"SELECT item_id AS doc_id, len(regexp_extract_all(lower(text), '{WORD}'))::INTEGER AS n FROM benchmark", lambda s, sf: corpus.benchmark(s, sf).select("doc_id", F.size("words").alias("n")))
    simple("corpus_events", "SELECT event_id AS doc_id, event_type AS text, (props::JSON->>'k')::BIGINT AS k FROM events", lambda s, sf: corpus.flat(corpus.events(s, sf)).select("doc_id", "text", "k"))
    simple(
        "corpus_orders",
        "SELECT r_name, year(o_orderdate)::INTEGER AS order_year, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL",
        lambda s, sf: corpus.flat(corpus.orders(s, sf)).groupBy("r_name", "order_year").agg(F.count("*").alias("orders")),
    )
    simple("corpus_suppliers", "SELECT n_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name", lambda s, sf: corpus.flat(corpus.suppliers(s, sf)).groupBy("n_name").agg(F.count("*").alias("suppliers")))
    simple("pages_text", "SELECT page_id AS doc_id, trim(regexp_replace(regexp_replace(regexp_replace(html, '(?is)<script[^>]*>.*?</script>|<style[^>]*>.*?</style>', ' ', 'g'), '<[^>]*>', ' ', 'g'), '[ \\t\\n\\x0B\\f\\r]+', ' ', 'g')) AS text FROM pages", lambda s, sf: corpus.pages(s, sf).select("doc_id", "text"))
    add("item_corpus", "SELECT l_returnflag, l_linestatus, count(*) AS items, count(*) FILTER (WHERE p_name LIKE '%blue%') AS blue FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ALL")(
        lambda s, sf: corpus.flat(corpus.items(s, sf)).groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("items"), F.count_if(F.col("text").contains("blue")).alias("blue"))
    )

    def roundtrip(fmt: str):
        def run(s, sf) -> DataFrame:
            """Written to the shared folder in another format and read again."""
            ensure_checkpoint_dir(s)
            path = f"{s.sparkContext._jsc.sc().getCheckpointDir().get()}/{fmt}-{uuid.uuid4().hex}"
            source = docs(s, sf) if fmt == "json" else flat(s, sf).select("doc_id", "lang", "n_chars")
            source.write.format(fmt).save(path)
            back = corpus.read(s, path, fmt, source.schema)
            return corpus.flat(back).select("doc_id", "lang", F.size("words").alias("n")) if fmt == "json" else back

        return run

    simple("json_roundtrip", d + "SELECT doc_id, lang, len(words)::INTEGER AS n FROM d", roundtrip("json"))
    simple("csv_roundtrip", "SELECT doc_id, lang, n_chars FROM documents", roundtrip("csv"))
    simple("orc_roundtrip", "SELECT doc_id, lang, n_chars FROM documents", roundtrip("orc"))

    def streamed(s, sf) -> DataFrame:
        """Block sizes of documents that arrive as a stream, each with its random block."""
        name = f"arrived_{uuid.uuid4().hex}"
        ensure_checkpoint_dir(s)
        path = f"{sf}/documents.parquet"
        rows = s.readStream.schema(s.read.parquet(path).schema).parquet(f"{sf}/document[s].parquet").select(uniform.block_of(20, 42).alias("block"))
        counted = rows.groupBy("block").agg(F.count("*").alias("docs"))
        at = f"{s.sparkContext._jsc.sc().getCheckpointDir().get()}/{name}"
        counted.writeStream.outputMode("complete").format("memory").queryName(name).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()
        return s.table(name)

    simple("stream_append_counts", "SELECT (floor(('0x'||substr(md5('block:42:'||doc_id),1,13))::BIGINT/4503599627370496.0 * 20) + 1)::INTEGER AS block, count(*) AS docs FROM documents GROUP BY ALL", streamed)
    simple("first_last_block", d + ", s AS (SELECT lang, doc_id, first_value(doc_id) OVER (PARTITION BY lang ORDER BY n_chars, doc_id) AS shortest, last_value(doc_id) OVER (PARTITION BY lang ORDER BY n_chars, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS longest FROM d) SELECT DISTINCT lang, shortest, longest FROM s", lambda s, sf: flat(s, sf).select("lang", F.first("doc_id").over(Window.partitionBy("lang").orderBy("n_chars", "doc_id")).alias("shortest"), F.last("doc_id").over(Window.partitionBy("lang").orderBy("n_chars", "doc_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("longest")).distinct())
    # projections and filters
    simple("proj_case", "SELECT doc_id, CASE WHEN n_chars < 1000 THEN 'short' WHEN n_chars < 5000 THEN 'middle' ELSE 'long' END AS size FROM documents", lambda s, sf: table(s, sf, "documents").select("doc_id", F.when(F.col("n_chars") < 1000, "short").when(F.col("n_chars") < 5000, "middle").otherwise("long").alias("size")))
    for name, where in {"q3_date_range": "doc_date BETWEEN DATE '2015-10-01' AND DATE '2015-10-31'", "q6_not_equal": "lang <> 'fr'", "filter_or": "lang = 'de' OR source IN ('src1', 'src2') AND NOT n_chars > 2000", "filter_like": "text LIKE '%intionon%'", "q7_short_text": "length(text) < 1000"}.items():
        simple(name, d + f"SELECT count(*) AS docs, min(doc_id) AS first_doc FROM d WHERE {where}", lambda s, sf, where=where: flat(s, sf).where(where).agg(F.count("*").alias("docs"), F.min("doc_id").alias("first_doc")))
    simple("filter_nested", d + "SELECT doc_id FROM d WHERE lang = 'es' AND n_chars < 500", lambda s, sf: docs(s, sf).where("desc.lang = 'es' AND desc.n_chars < 500").select("doc_id"))
    simple("docs_with_word", d + "SELECT doc_id FROM d WHERE list_contains(words, 'onre')", lambda s, sf: docs(s, sf).where(F.array_contains("words", "onre")).select("doc_id"))
    simple("docs_with_any", d + "SELECT doc_id FROM d WHERE list_has_any(words, ['intionon', 'haedsh'])", lambda s, sf: docs(s, sf).where(tail.holds_any(["intionon", "haedsh"])).select("doc_id"))
    # joins
    rare = f"WITH {doc_sql}, p AS (SELECT doc_id, unnest(list_distinct(words)) AS word FROM d), w AS (SELECT word FROM p GROUP BY word HAVING count(*) = 1) "
    simple("tail_semi", rare + "SELECT DISTINCT doc_id FROM p SEMI JOIN w USING (word)", lambda s, sf: tokens(s, sf).join(termfreq.document_frequency(docs(s, sf)).where("df = 1"), "word", "left_semi").select("doc_id").distinct())
    half = "doc_id < (SELECT floor(0.7 * count(*)) FROM documents)"

    def halves(s, sf):
        base = docs(s, sf)
        cut = base.count() * 7 // 10
        return base.where(F.col("doc_id") < cut), base.where(F.col("doc_id") >= cut)

    def vocabulary(df: DataFrame) -> DataFrame:
        return df.select(F.explode("words").alias("word")).distinct()

    both = f"WITH {doc_sql}, a AS (SELECT DISTINCT unnest(words) AS word FROM d WHERE {half}), b AS (SELECT DISTINCT unnest(words) AS word FROM d WHERE NOT ({half})) "
    simple("new_words_anti", both + "SELECT word FROM b ANTI JOIN a USING (word)", lambda s, sf: vocabulary(halves(s, sf)[1]).join(vocabulary(halves(s, sf)[0]), "word", "left_anti"))
    simple("w_intersect", both + "SELECT word FROM a INTERSECT SELECT word FROM b", lambda s, sf: vocabulary(halves(s, sf)[0]).intersect(vocabulary(halves(s, sf)[1])))
    simple("labels_left", "SELECT lang, count(*) AS docs, count(quality) AS labelled FROM documents LEFT JOIN labels USING (doc_id) GROUP BY lang", lambda s, sf: corpus.flat(corpus.documents(s, sf, labels=True)).groupBy("lang").agg(F.count("*").alias("docs"), F.count("quality").alias("labelled")))

    def counts(s, sf, where: str) -> DataFrame:
        return tokens(s, sf).where(where).groupBy("word").agg(F.count("*").alias("n"))

    simple("counts_full", t + "SELECT coalesce(a.word, b.word) AS word, coalesce(a.n, 0) AS n_de, coalesce(b.n, 0) AS n_fr FROM (SELECT word, count(*) AS n FROM t WHERE lang = 'de' GROUP BY word) a FULL JOIN (SELECT word, count(*) AS n FROM t WHERE lang = 'fr' GROUP BY word) b ON a.word = b.word", lambda s, sf: counts(s, sf, "lang = 'de'").withColumnRenamed("n", "n_de").join(counts(s, sf, "lang = 'fr'").withColumnRenamed("n", "n_fr"), "word", "full").select("word", F.coalesce("n_de", F.lit(0)).alias("n_de"), F.coalesce("n_fr", F.lit(0)).alias("n_fr")))
    simple("strata_size_join", d + "SELECT doc_id, count(*) OVER (PARTITION BY source) AS size FROM d", lambda s, sf: flat(s, sf).hint("merge").join(flat(s, sf).groupBy("source").agg(F.count("*").alias("size")), "source").select("doc_id", "size"))
    simple("weights_join", d + "SELECT doc_id, round(1.0 / count(*) OVER (PARTITION BY lang), 9) AS w FROM d", lambda s, sf: stratified.build(docs(s, sf), ["lang"], 100).read().select("doc_id", F.round("w", 9).alias("w")))
    simple("quota_range_join", d + "SELECT doc_id, CASE WHEN n_chars < 1000 THEN 1 WHEN n_chars < 3000 THEN 2 ELSE 3 END AS block FROM d", lambda s, sf: flat(s, sf).join(F.broadcast(s.createDataFrame([(1, 0, 1000), (2, 1000, 3000), (3, 3000, 1 << 40)], "block int, lo long, hi long")), (F.col("n_chars") >= F.col("lo")) & (F.col("n_chars") < F.col("hi"))).select("doc_id", "block"))
    simple("scale_replicate", "SELECT source, 3 * count(*) AS docs FROM documents GROUP BY source", lambda s, sf: corpus.flat(corpus.scale(docs(s, sf), 3)).groupBy("source").agg(F.count("*").alias("docs")))
    simple("token_explode", t + "SELECT lang, count(*) AS tokens, count(DISTINCT word) AS words FROM t GROUP BY lang", lambda s, sf: tokens(s, sf).groupBy("lang").agg(F.count("*").alias("tokens"), F.countDistinct("word").alias("words")))

    def interval_events(s, sf) -> DataFrame:
        ev = windows.timed(table(s, sf, "events"))
        first, then = ev.where("event_type = 'click'"), ev.where("event_type = 'purchase'")
        return windows.within(first, then).select("user_id", "first_id", "then_id")

    simple("interval_events", "SELECT a.user_id, a.event_id AS first_id, b.event_id AS then_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'", interval_events)

    def asof(s, sf) -> DataFrame:
        """The last view of a user up to a purchase: both kinds of rows in one window by user, no pairs."""
        ev = table(s, sf, "events").where("event_type IN ('view', 'purchase')")
        view = F.col("event_type") == "view"
        w = Window.partitionBy("user_id").orderBy("ts", F.when(view, 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
        return ev.withColumn("seen_id", F.last(F.when(view, F.col("event_id")), ignorenulls=True).over(w)).where(~view).select("event_id", "seen_id")

    simple("asof_events", "SELECT a.event_id, (SELECT max_by(b.event_id, (b.ts, b.event_id)) FROM events b WHERE b.event_type = 'view' AND b.user_id = a.user_id AND b.ts <= a.ts) AS seen_id FROM events a WHERE a.event_type = 'purchase'", asof)

    def asof_generation(s, sf) -> DataFrame:
        """The newest generation of a set's manifest at the time of an event; a generation a month. The manifest is small."""
        ev = table(s, sf, "events").select("event_id", "ts")
        months = ev.select(F.date_trunc("month", "ts").alias("since")).distinct()
        manifest = months.withColumn("generation", F.row_number().over(Window.orderBy("since")).cast("long"))  # a row for each generation
        both = manifest.select(F.lit(None).cast("long").alias("event_id"), F.col("since").alias("at"), "generation").unionByName(ev.select("event_id", F.col("ts").alias("at"), F.lit(None).cast("long").alias("generation")))
        day = both.withColumn("day", F.to_date("at"))  # by day, so that no task sees all events
        w = Window.partitionBy("day").orderBy("at", F.col("event_id").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
        inside = day.withColumn("here", F.last("generation", ignorenulls=True).over(w))
        before = day.groupBy("day").agg(F.max("generation").alias("newest")).withColumn("carried", F.max("newest").over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)))  # a row a day
        return inside.where("event_id is not null").join(F.broadcast(before.select("day", "carried")), "day").select("event_id", F.coalesce("here", "carried").alias("generation"))

    simple("asof_generation", "WITH m AS (SELECT since, row_number() OVER (ORDER BY since) AS generation FROM (SELECT DISTINCT date_trunc('month', ts) AS since FROM events)) SELECT event_id, generation FROM events ASOF JOIN m ON ts >= since", asof_generation)
    # aggregates
    simple("freq_stats", d + "SELECT lang, round(avg(n_chars), 6) AS mean, round(stddev_samp(n_chars), 4) AS sd, max(n_chars) AS most FROM d GROUP BY lang", lambda s, sf: flat(s, sf).groupBy("lang").agg(F.round(F.avg("n_chars"), 6).alias("mean"), F.round(F.stddev_samp("n_chars"), 4).alias("sd"), F.max("n_chars").alias("most")))
    simple("vocab_size", t + "SELECT count(DISTINCT word) AS words FROM t", lambda s, sf: tokens(s, sf).agg(F.countDistinct("word").alias("words")))
    near = "abs(approx_count_distinct(word, 0.02) - count(DISTINCT word)) <= 0.1 * count(DISTINCT word)"
    simple("vocab_size_approx", t + "SELECT count(DISTINCT word) AS words, TRUE AS near FROM t", lambda s, sf: tokens(s, sf).agg(F.countDistinct("word").alias("words"), F.expr(near).alias("near")))
    simple("ci_quantiles", d + "SELECT lang, round(quantile_cont(n_chars, 0.025), 6) AS lo, round(quantile_cont(n_chars, 0.975), 6) AS hi FROM d GROUP BY lang", lambda s, sf: flat(s, sf).groupBy("lang").agg(F.round(F.percentile("n_chars", F.lit(0.025)), 6).alias("lo"), F.round(F.percentile("n_chars", F.lit(0.975)), 6).alias("hi")))
    simple("freq_rollup", t + "SELECT lang, source, count(*) AS freq FROM t WHERE word = 'the' GROUP BY ROLLUP (lang, source)", lambda s, sf: tokens(s, sf).where("word = 'the'").rollup("lang", "source").agg(F.count("*").alias("freq")))
    simple("freq_pivot", t + "SELECT word, count(*) FILTER (WHERE lang = 'de') AS de, count(*) FILTER (WHERE lang = 'en') AS en FROM t WHERE word IN ('the', 'onre', 'der') GROUP BY word", lambda s, sf: tokens(s, sf).where("word IN ('the', 'onre', 'der')").groupBy("word").pivot("lang", ["de", "en"]).count().select("word", F.coalesce("de", F.lit(0)).alias("de"), F.coalesce("en", F.lit(0)).alias("en")))
    simple("rare_words", t + "SELECT word, count(DISTINCT doc_id) AS df FROM t GROUP BY word HAVING count(DISTINCT doc_id) <= 2", lambda s, sf: termfreq.document_frequency(docs(s, sf)).where("df <= 2"))
    simple("strata_histogram", "SELECT size, count(*) AS strata FROM (SELECT count(*) AS size FROM documents GROUP BY lang, source) GROUP BY size", lambda s, sf: flat(s, sf).groupBy("lang", "source").agg(F.count("*").alias("size")).groupBy("size").agg(F.count("*").alias("strata")))
    simple("manifest_counts", "SELECT source AS cell, count(*) AS size FROM documents GROUP BY source", lambda s, sf: stratified.build(docs(s, sf), ["source"], 100).cells.select("cell", "size"))
    # windows
    def rarity_rank(s, sf) -> DataFrame:
        """Ranks by count from how many words have each count: there are few different counts, so the window is small."""
        words = counts(s, sf, "lang = 'es'")
        sizes = words.groupBy("n").agg(F.count("*").alias("words"))
        lower = Window.orderBy("n").rowsBetween(Window.unboundedPreceding, -1)
        ranks = sizes.select("n", (F.coalesce(F.sum("words").over(lower), F.lit(0)) + 1).alias("r"), F.row_number().over(Window.orderBy("n")).cast("long").alias("dr"))
        return words.join(F.broadcast(ranks), "n").select("word", "r", "dr")

    simple("rarity_rank", t + "SELECT word, rank() OVER (ORDER BY n) AS r, dense_rank() OVER (ORDER BY n) AS dr FROM (SELECT word, count(*) AS n FROM t WHERE lang = 'es' GROUP BY word)", rarity_rank)
    simple("list_rank", t + "SELECT * FROM (SELECT lang AS cell, word, count(*) AS cnt, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, word) AS rank FROM t GROUP BY lang, word) WHERE rank <= 50", lambda s, sf: topk.build_lists(docs(s, sf), ["lang"]).where("rank <= 50").withColumn("rank", F.col("rank").cast("long")))
    simple("topk_by_lang", t + "SELECT lang, word, n FROM (SELECT lang, word, count(*) AS n, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, word) AS k FROM t GROUP BY lang, word) WHERE k <= 5", lambda s, sf: tokens(s, sf).groupBy("lang", "word").agg(F.count("*").alias("n")).withColumn("k", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word"))).where("k <= 5").drop("k"))
    simple("ntile_blocks", d + "SELECT doc_id, ntile(4) OVER (PARTITION BY lang ORDER BY doc_id) AS tile FROM d", lambda s, sf: flat(s, sf).select("doc_id", F.ntile(4).over(Window.partitionBy("lang").orderBy("doc_id")).cast("long").alias("tile")))
    simple("retention_ratio", "WITH r AS (SELECT i AS round, i * 50.0 AS n FROM range(1, 21) t(i)) SELECT round::INTEGER AS round, round(coalesce(least(1.0, 20 / sqrt(n)) / lag(least(1.0, 20 / sqrt(n))) OVER (ORDER BY round), 1.0), 9) AS kept FROM r", lambda s, sf: s.range(1, 21).select(F.col("id").cast("int").alias("round"), F.least(F.lit(1.0), 20 / F.sqrt(F.col("id") * 50.0)).alias("r")).select("round", F.round(F.coalesce(F.col("r") / F.lag("r").over(Window.orderBy("round")), F.lit(1.0)), 9).alias("kept")))
    simple("freq_moving", t + "SELECT doc_date::VARCHAR AS day, sum(n) OVER (ORDER BY doc_date RANGE BETWEEN INTERVAL 6 DAYS PRECEDING AND CURRENT ROW)::BIGINT AS week FROM (SELECT doc_date, count(*) AS n FROM t WHERE word = 'the' GROUP BY doc_date)", lambda s, sf: tokens(s, sf).where("word = 'the'").groupBy("doc_date").agg(F.count("*").alias("n")).withColumn("at", F.datediff("doc_date", F.lit("2015-01-01"))).select(F.col("doc_date").cast("string").alias("day"), F.sum("n").over(Window.orderBy("at").rangeBetween(-6, 0)).alias("week")))
    simple("replay_uniform", d + ", s AS (SELECT (floor(('0x'||substr(md5('block:42:'||doc_id),1,13))::BIGINT/4503599627370496.0 * 20) + 1)::INTEGER AS block, len(list_filter(words, lambda x: x = 'onre')) AS f FROM d) SELECT block, sum(sum(f)) OVER (ORDER BY block)::BIGINT AS so_far FROM s GROUP BY block", lambda s, sf: uniform.build(docs(s, sf), 20).data.groupBy("block").agg(F.sum(occurrences("words", "onre")).alias("f")).select("block", F.sum("f").over(Window.orderBy("block")).alias("so_far")))
    # sorts and sets
    simple("rarest_words", t + "SELECT word, n FROM (SELECT word, count(*) AS n FROM t GROUP BY word ORDER BY n, word LIMIT 20 OFFSET 10)", lambda s, sf: tokens(s, sf).groupBy("word").agg(F.count("*").alias("n")).orderBy("n", "word").offset(10).limit(20))
    simple("blocks_union", "SELECT lang, count(*) AS docs FROM documents GROUP BY lang", lambda s, sf: halves(s, sf)[0].unionByName(halves(s, sf)[1]).groupBy("desc.lang").agg(F.count("*").alias("docs")))
    simple("docs_except", "SELECT doc_id FROM documents EXCEPT SELECT doc_id FROM labels", lambda s, sf: table(s, sf, "documents").select("doc_id").exceptAll(table(s, sf, "labels").select("doc_id")))
    # scalars
    simple("tf_map", d + "SELECT doc_id, len(list_filter(words, lambda x: x = 'the'))::BIGINT AS the FROM d WHERE list_contains(words, 'the')", lambda s, sf: docs(s, sf).where(F.array_contains("words", "the")).select("doc_id", occurrences("words", "the").alias("the")))
    simple("event_json", "SELECT (props::JSON->>'k')::BIGINT AS k, count(*) AS n FROM events GROUP BY k", lambda s, sf: table(s, sf, "events").select(F.from_json("props", "k long")["k"].alias("k")).groupBy("k").agg(F.count("*").alias("n")))
    # event time, as a batch
    simple("events_tumbling", "SELECT epoch(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT AS start, event_type AS word, count(*) AS freq FROM events GROUP BY ALL", lambda s, sf: windows.tumbling(windows.timed(table(s, sf, "events"))).select(F.unix_timestamp("start").alias("start"), "word", "freq"))
    simple("events_sliding", "SELECT epoch(time_bucket(INTERVAL 15 MINUTES, ts) - k * INTERVAL 15 MINUTES)::BIGINT AS start, event_type AS word, count(*) AS freq FROM events, range(0, 4) t(k) GROUP BY ALL", lambda s, sf: windows.sliding(windows.timed(table(s, sf, "events"))).select(F.unix_timestamp("start").alias("start"), "word", "freq"))
    simple("events_sessions", "WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS new FROM events), n AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start, count(*) AS events FROM n GROUP BY user_id, k", lambda s, sf: windows.sessions(windows.timed(table(s, sf, "events"))).select("user_id", F.unix_timestamp("start").alias("start"), "events"))
