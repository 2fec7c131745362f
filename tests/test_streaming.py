from pyspark.sql import functions as F

from progtext.operators import append, tail, uniform
from progtext.operators.samples import Catalog
from progtext.runtime import table
from progtext.sources import corpus
from progtext.streaming import appends, rounds, windows


def test_appends_from_a_stream_equal_one_build(spark, sf, tmp_path):
    raw = table(spark, sf, "documents")
    raw.where("doc_id < 100").write.parquet(str(tmp_path / "base"))
    for k in (100, 150):
        raw.where(f"doc_id >= {k} and doc_id < {k + 50}").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    catalog = Catalog(spark, str(tmp_path / "sets"))
    catalog.save(uniform.build(appends.documents_of(raw.where("doc_id < 100")), 4))
    for _ in range(2):  # the second run finds nothing new
        stream = appends.arriving(spark, str(tmp_path / "in"), raw.schema)
        appends.maintain(stream, catalog, "uniform", append.uniform, str(tmp_path / "ck"), appends.documents_of).awaitTermination()
    got = catalog.load("uniform").data.select("doc_id", "block").collect()
    whole = uniform.build(corpus.documents(spark, sf), 4).data.select("doc_id", "block").collect()
    assert sorted(got) == sorted(whole)


def test_rounds_as_micro_batches(spark, sf, tmp_path):
    sample = uniform.build(corpus.documents(spark, sf), 4)
    rounds.stage(sample, [1, 2, 3, 4], str(tmp_path / "blocks"))
    rounds.running_counts(spark, str(tmp_path / "blocks"), "the", str(tmp_path / "ck"), "added").awaitTermination()
    got = {r["round"]: (r["docs"], r["found"]) for r in spark.table("added").collect()}
    assert sum(d for d, _ in got.values()) == 200
    words = spark.readStream.schema(spark.read.parquet(str(tmp_path / "blocks")).schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "blocks"))
    rows = words.select(F.lit("the").alias("word"), F.size(F.filter("words", lambda x: x == "the")).cast("long").alias("f"))
    q = rounds.counters_with_state(rows).writeStream.outputMode("update").format("memory").queryName("state").option("checkpointLocation", str(tmp_path / "ck2")).trigger(availableNow=True).start()
    q.awaitTermination()
    last = spark.table("state").orderBy(F.desc("docs")).first()
    assert (last["docs"], last["found"]) == (200, sum(f for _, f in got.values()))


def test_windows_on_a_stream(spark, sf, tmp_path):
    events = windows.timed(table(spark, sf, "events"))
    events.orderBy("ts").coalesce(1).write.parquet(str(tmp_path / "ev"))
    events.limit(50).coalesce(1).write.mode("append").parquet(str(tmp_path / "ev"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "ev"))
    once = windows.without_repeats(stream).writeStream.format("memory").queryName("once").option("checkpointLocation", str(tmp_path / "c1")).trigger(availableNow=True).start()
    once.awaitTermination()
    assert spark.table("once").count() == events.count()
    counted = windows.tumbling(stream, late="1 hour").writeStream.outputMode("complete").format("memory").queryName("counted").option("checkpointLocation", str(tmp_path / "c2")).trigger(availableNow=True).start()
    counted.awaitTermination()
    assert spark.table("counted").agg(F.sum("freq")).first()[0] == events.count() + 50


def test_stream_static_join(spark, sf, tmp_path):
    docs = corpus.documents(spark, sf)
    words, _, _ = tail.choose(docs, 0.01, 0.5)
    docs.select("doc_id", "words").coalesce(1).write.parquet(str(tmp_path / "d"))
    stream = spark.readStream.schema(docs.select("doc_id", "words").schema).parquet(str(tmp_path / "d"))
    q = appends.holding_rare_words(stream, words.select("word")).writeStream.format("memory").queryName("rare").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("rare").select("doc_id").distinct().count() == 100


def test_a_stream_adds_its_batches_whatever_was_appended_before(spark, sf, tmp_path):
    raw = table(spark, sf, "documents")
    catalog = Catalog(spark, str(tmp_path / "sets"))
    catalog.save(uniform.build(appends.documents_of(raw.where("doc_id < 80")), 4))
    for a, b, folder in ((80, 100, None), (100, 150, "in1"), (150, 200, "in2")):
        part = raw.where(f"doc_id >= {a} and doc_id < {b}")
        if folder is None:  # an append by hand
            catalog.append(catalog.load("uniform"), append.uniform(catalog.load("uniform"), appends.documents_of(part)))
            continue
        part.coalesce(1).write.parquet(str(tmp_path / folder))
        for _ in range(2):  # a checkpoint folder for each stream
            appends.maintain(appends.arriving(spark, str(tmp_path / folder), raw.schema), catalog, "uniform", append.uniform, str(tmp_path / f"ck-{folder}"), appends.documents_of).awaitTermination()
    sample = catalog.load("uniform")
    assert sorted(r[0] for r in sample.data.select("doc_id").collect()) == list(range(200))
    assert sample.version == 3 and sample.population() == 200


def test_an_append_that_broke_off_is_unseen_and_replaced(spark, sf, tmp_path, monkeypatch):
    raw = table(spark, sf, "documents")
    catalog = Catalog(spark, str(tmp_path / "sets"))
    catalog.save(uniform.build(appends.documents_of(raw.where("doc_id < 100")), 4))
    catalog.save(tail.build(appends.documents_of(raw.where("doc_id < 100")), 0.05, 0.5, 3))
    more = {"uniform": append.uniform, "tail": append.tail}
    before = {n: (catalog.load(n).population(), catalog.load(n).data.count()) for n in more}

    def broken(*_):
        raise RuntimeError("lost")

    for first, last in ((100, 160), (100, 150)):  # the retry may hold other rows
        batch = appends.documents_of(raw.where(f"doc_id >= {first} and doc_id < {last}"))
        for name, add in more.items():
            sample = catalog.load(name)
            assert (sample.population(), sample.data.count()) == before[name]
            with monkeypatch.context() as m:
                if last == 160:
                    m.setattr(Catalog, "_publish", broken)
                try:
                    catalog.append(sample, add(sample, batch))
                except RuntimeError:
                    assert last == 160
    assert sorted(r[0] for r in catalog.load("uniform").data.select("doc_id").collect()) == list(range(150))
    assert catalog.load("uniform").population() == 150
    held = catalog.load("tail")
    assert held.version == 1 and held.population() == held.data.count() == held.data.select("doc_id").distinct().count()
    assert held.vocabulary.count() == held.vocabulary.distinct().count() == raw.where("doc_id < 150").transform(appends.documents_of).select(F.explode("words")).distinct().count()
