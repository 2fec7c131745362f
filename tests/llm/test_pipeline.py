import corpus_pipeline
from progtext.llm import decontamination, near_duplicates, pii, quality
from progtext.runtime import table


def test_stages_in_a_row(spark, sf):
    docs = table(spark, sf, "documents")
    columns = docs.columns
    ids = {r["doc_id"] for r in docs.collect()}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES[:-1]):
        before = docs
        docs = spark.createDataFrame(stage(spark, before, sf).collect(), before.schema)
        assert docs.columns == columns, name
        kept = {r["doc_id"] for r in docs.collect()}
        assert kept <= ids
        if k == 0:
            scores = quality.score_documents(before, table(spark, sf, "labels")).where("predicted = 1").collect()
            assert kept == {r["doc_id"] for r in scores}
        elif k == 1:
            assert kept == {r["class_id"] for r in near_duplicates.classify(before).collect()}
        elif k == 2:
            found = decontamination.find_benchmark(before, table(spark, sf, "benchmark")).where(~decontamination.contaminated())
            assert kept == {r["doc_id"] for r in found.collect()}
        else:
            assert kept == ids and pii.find(docs).where("size(base) > 0").count() == 0
        ids = kept
    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert {r["doc_id"] for r in pieces.collect()} == ids
    assert corpus_pipeline.run(spark, sf).count() == pieces.count()


def test_empty_documents(spark, sf):
    docs = table(spark, sf, "documents").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, sf).count() == 0
