import warnings
from itertools import product
from math import sqrt

import numpy as np
import pytest
from pyspark.sql import functions as F

from progtext.functions import words as W
from progtext.operators import append, baseline, estimators, intervals, metrics, stratified, tail, termfreq, topk, uniform
from progtext.operators.samples import Catalog, SampleSet
from progtext.plans import engine, planner, sqlfront
from progtext.plans.session import TextSession
from progtext.sources import corpus
from progtext.workloads import WORKLOADS, block_sizes, bootstrap_costs, catalog_of, data_sizes, latency

warnings.filterwarnings("ignore", message="a block holds fewer")
THREE = ["what is it", "it is what it is", "it is a bank"]


def tiny(spark, texts):
    rows = spark.createDataFrame(list(enumerate(texts, 1)), "doc_id long, text string").withColumn("lang", F.when(F.col("doc_id") % 2 == 0, "en").otherwise("es"))
    return corpus.normalize(rows, "doc_id", "text", ["lang"])


@pytest.fixture(scope="module")
def docs(spark, sf2):
    return corpus.documents(spark, sf2).cache()


def test_words(spark):
    df = spark.createDataFrame([("Top-Asia, été!  a--b 日本語",), ("",), (None,)], "t string")
    got = [r[0] for r in df.select(W.words("t")).collect()]
    assert got == [["top-asia", "été", "a", "b", "日本語"], [], []]
    assert [r[0] for r in spark.createDataFrame([("日本語 x",)], "t string").select(W.bigrams("t")).collect()] == [["日本", "本語", "x"]]


def test_index_and_rarity_of_the_worked_example(spark):
    c = tiny(spark, THREE)
    index = {r["word"]: (r["doc_ids"], r["df"]) for r in tail.inverted_index(c).collect()}
    assert {w: n for w, (_, n) in index.items()} == {"a": 1, "bank": 1, "is": 3, "it": 3, "what": 2}
    assert index["what"][0] == [1, 2]
    rare = {r["doc_id"]: (r["word"], round(r["delta"], 6)) for r in tail.doc_rarity(c).collect()}
    assert rare == {1: ("what", round(2 / 3, 6)), 2: ("what", round(2 / 3, 6)), 3: ("bank", round(1 / 3, 6))}


def brute_tail(texts, tau, overhead):
    sets = [set(t.split()) for t in texts]
    df = {}
    for s in sets:
        for w in s:
            df[w] = df.get(w, 0) + 1
    n, held, words = len(sets), set(), set()
    for w in sorted((w for w in df if df[w] <= tau * n + 1e-9), key=lambda w: (df[w], w.encode())):
        more = held | {k for k, s in enumerate(sets, 1) if w in s}
        if len(more) <= overhead * n + 1e-9:
            held, words = more, words | {w}
    return words, held


@pytest.mark.parametrize(("seed", "tau", "overhead"), [(1, 0.2, 0.5), (2, 0.3, 0.3), (3, 0.1, 0.0), (4, 0.5, 1.0), (5, 0.25, 0.45)])
def test_tail_greedy_equals_brute_force(spark, seed, tau, overhead):
    rng = np.random.default_rng(seed)
    texts = [" ".join(f"w{k}" for k in np.unique((rng.pareto(0.6, 6) * 3).astype(int) % 60)) for _ in range(30)]
    words, docs, _ = tail.choose(tiny(spark, texts), tau, overhead)
    expected = brute_tail(texts, tau, overhead)
    assert {r["word"] for r in words.collect()} == expected[0]
    assert {r["doc_id"] for r in docs.collect()} == expected[1]


def test_quota_search():
    sizes = [620, 145, 129, 106]
    assert stratified.quota_sequence(dict.fromkeys(sizes, 1), 100, fold=False) == [25, 25, 25, 25, 32, 87, 100, 100, 100, 100, 1]
    assert stratified.quota_sequence(dict.fromkeys(sizes, 1), 100)[-1] == 101
    rng = np.random.default_rng(0)
    for _ in range(200):
        own = rng.integers(1, 40, rng.integers(1, 9)).tolist()
        target = int(rng.integers(1, 60))
        best = min(range(1, target + 1), key=lambda k: (abs(sum(min(c, k) for c in own) - target), k))
        assert stratified.best_quota(own, target) == best


def test_blocks_are_disjoint_and_whole(docs):
    for sample in (uniform.build(docs, 7), stratified.build(docs, ["lang"], 100), stratified.build(docs, ["lang"], 100, mode="stepwise")):
        r = sample.data.agg(F.count("*"), F.countDistinct("doc_id")).first()
        assert tuple(r) == (1000, 1000)
    ranked = stratified.build(docs, ["lang"], 100, mode="ranked").manifest.groupBy("block").agg(F.sum("docs").alias("n"))
    assert all(98 <= r["n"] <= 101 for r in ranked.collect())


def test_traversal_starts_at_the_last_block_of_the_strata(spark):
    rows = [(k, "t", ["t"], "a", b) for k, b in enumerate(range(1, 101))] + [(1000 + k, "t", ["t"], "b", b) for k, b in enumerate(range(1, 151))]
    data = spark.createDataFrame(rows, "doc_id long, text string, words array<string>, loc string, block int").withColumns({"cell": F.col("loc"), "generation": F.lit(0)})
    sample = SampleSet("s", "stratified", data, ["loc"])
    assert planner.traversal(sample, "loc IN ('a', 'b')") == list(range(150, 0, -1))
    assert planner.traversal(sample, "loc = 'a'")[0] == 100
    assert sorted(planner.traversal(sample, None, "interleaved")) == list(range(1, 151))


def test_planner(spark, docs):
    cat = Catalog(spark)
    cat.register(uniform.build(docs, 10))
    one = cat.register(stratified.build(docs, ["lang"], 100))
    cat.register(stratified.build(docs, ["lang", "source"], 200))
    rare = cat.register(tail.build(docs, 0.01, 0.5, 5))
    plan = planner.choose(planner.Query(["onre"], "lang = 'en'"), cat)
    assert plan.sample is one and plan.blocks[0] == planner.last_block(one, "lang = 'en'")
    assert planner.choose(planner.Query(["onre"]), cat).sample.kind == "uniform"
    assert planner.choose(planner.Query(["onre"], "source = 'src7'"), cat).sample.name == "strat_lang_source"
    assert planner.choose(planner.Query(["onre"], "n_chars < 9"), cat).sample.kind == "uniform"
    assert planner.choose(planner.Query(["haedsh"], "lang <> 'fr'"), cat).sample is rare
    assert planner.choose(planner.Query(["haedsh", "the"]), cat).sample.kind == "uniform"
    assert "uniform" in planner.explain(planner.Query(["onre"]), cat)
    assert 0 < planner.plan_selectivity(plan, planner.Query(["onre"], "lang = 'en'")) <= 1


@pytest.mark.parametrize("name", sorted(WORKLOADS))
def test_saved_sets_reach_the_exact_answer(spark, docs, tmp_path_factory, name):
    w = WORKLOADS[name]
    catalog = _catalogs(spark, docs, tmp_path_factory, w.catalog)
    found = latency(catalog, docs, name)
    assert found["set"] == {"uniform": "uniform", "date": "strat_doc_date", "source": "strat_source", "tail": "tail"}[w.kind]
    assert found["final"] == pytest.approx(found["truth"])
    assert found["docs_to_target"] is not None  # the last round has read all, so its interval is closed


_KEPT = {}


def _catalogs(spark, docs, factory, which):
    if which not in _KEPT:
        _KEPT[which] = catalog_of(spark, docs, which, str(factory.mktemp(which)))
    return _KEPT[which]


def test_rounds_of_the_loop_equal_a_replay(docs):
    sample = uniform.build(docs, 10)
    query = planner.Query(["onre"], "lang = 'fr'")
    loop = [b[0] for b in engine.run(planner.Plan(sample, planner.traversal(sample), ""), query, resamples=20)]
    again = sorted(engine.replay(sample, "onre", "lang = 'fr'").collect(), key=lambda r: r["round"])
    assert [(r.n_read, r.hits) for r in loop] == [(r["n_read"], r["hits"]) for r in again]
    assert [r.estimate for r in loop] == pytest.approx([r["estimate"] for r in again], abs=1e-3)
    assert loop[-1].is_exact and not loop[0].is_exact


def test_stop_rules_methods_and_groups(docs):
    sample = uniform.build(docs, 10)
    plan, query = planner.Plan(sample, planner.traversal(sample), ""), planner.Query(["the"])
    assert len([*engine.run(plan, query, engine.Stop(rounds=3), resamples=20)]) == 3
    wide = [b[0] for b in engine.run(plan, query, engine.Stop(rci=0.5), resamples=10)]
    assert wide[-1].rci < 0.5 and len(wide) < 10
    for method in engine.METHODS:
        r = [*engine.run(plan, query, engine.Stop(rounds=2), method=method, resamples=20)][-1][0]
        assert r.ci_lo < r.estimate < r.ci_hi
    scratch = [b[0].estimate for b in engine.run(plan, query, delta=False, resamples=20)]
    assert scratch == [b[0].estimate for b in engine.run(plan, query, resamples=20)]
    grown = [*engine.run(plan, query, grow=True, resamples=20)]
    assert len(grown) == 4 and grown[-1][0].is_exact
    by = [*engine.run(plan, planner.Query(["the"], None, ["lang"]), resamples=20)][-1]
    exact = {r["lang"]: r["freq"] for r in termfreq.freq(docs, ["the"], by=["lang"]).collect()}
    assert {r.group[0]: round(r.estimate) for r in by} == exact
    absent = [*engine.run(plan, planner.Query(["zzzz"]), engine.Stop(rci=0.9), resamples=20)]
    assert len(absent) == 10 and absent[-1][0].rci is None and absent[-1][0].estimate == 0
    stopped = engine.run(plan, query, resamples=20)
    next(stopped)
    stopped.close()
    table = engine.as_table(docs.sparkSession, grown)
    assert table.count() == 4


def test_unread_strata_are_flagged(docs):
    sample = stratified.build(docs, ["lang"], 100, mode="ranked")
    query = planner.Query(["the"], "lang IN ('en', 'es')")
    rounds = [b[0] for b in engine.run(planner.choose(query, _only(docs, sample)), query, resamples=10)]
    assert rounds[0].cells_unread == 1 and not rounds[0].reliable and rounds[-1].cells_unread == 0
    exact = termfreq.freq(docs, ["the"], "lang IN ('en', 'es')").first()["freq"]
    assert rounds[-1].estimate == pytest.approx(exact)


def _only(docs, *samples):
    cat = Catalog(docs.sparkSession)
    for s in samples:
        cat.register(s)
    return cat


def test_scaling_traps():
    # dividing by the selected rows' weights scales to the whole collection although a part is counted
    n, selected, found = 1000, 250, 100
    assert estimators.literal_ratio(found * (1 / n), selected / n) * n == pytest.approx(found * n / selected)
    assert estimators.total(found, n, n) == found
    assert estimators.stratified([(10, 5, 50), (0, 0, 20)]) == (10 / 5 * 50 + 10 / 5 * 20, 1)
    assert estimators.total(1, 0, 9) is None


def pool_run(retention, rounds=300, block=100, m=20, **options):
    rng = np.random.default_rng(3)
    state = intervals.Progressive(m, retention=retention, **options)
    for _ in range(rounds):
        state.update(rng.random(block), rng.poisson(2, (block, 1)), block)
    return state


def test_retention_rules():
    state = pool_run("ratio")
    assert state.counters()[0].mean() / sqrt(state.n) == pytest.approx(1.0, abs=0.1)
    linear = pool_run("linear")
    assert linear.counters()[0].mean() / sqrt(linear.n) == pytest.approx(2 / 3, abs=0.12)
    assert metrics.pool_size(state)["of_expected"] == pytest.approx(1.0, abs=0.1)


def test_rearrangement_deals_the_same_pool_anew():
    a, b = pool_run("ratio", rearrange=True), pool_run("ratio", rearrange=False)
    assert sorted(a.u) == sorted(b.u) and a.counters()[1].sum() == b.counters()[1].sum()
    assert metrics.subsample_spread(a)["cv"] > 0


def test_coverage_of_the_intervals():
    inside = 0
    for seed in range(200):
        rng = np.random.default_rng(seed)
        values = rng.poisson(1.5, (4000, 1)).astype(float)
        state = intervals.Progressive(40, seed=seed)
        for k in range(10):
            part = values[k * 100 : (k + 1) * 100]
            state.update(rng.random(100), part, 100)
        estimate = values[:1000].mean() * 4000
        lo, hi = state.bounds(estimate, 4000)
        inside += lo <= values.sum() <= hi
    assert 0.9 <= inside / 200 <= 0.99


def test_coverage_on_the_counts_of_a_word(spark, sf2):
    """Nominal 95 % on real counts, over orders of the documents and rounds; all read: no width, no error."""
    rows = corpus.documents(spark, sf2).select(W.occurrences("words", "the").alias("f")).collect()
    values = np.array([r["f"] for r in rows] * 24, float)
    n, inside, widths = len(values), [], []
    for seed in range(120):
        rng = np.random.default_rng(seed)
        order, u = rng.permutation(n), rng.random(n)
        state = intervals.Progressive(100, seed=seed)
        for k in range(10):
            part = order[k * n // 10 : (k + 1) * n // 10]
            state.update(u[part], values[part][:, None], len(part))
            lo, hi = state.bounds(values[order[: (k + 1) * n // 10]].mean() * n, n)
            widths.append(hi - lo)
            inside.append(lo - 1e-6 <= values.sum() <= hi + 1e-6)
    by_round = np.array(inside).reshape(120, 10).mean(axis=0)
    assert 0.92 <= by_round[4:9].mean() <= 0.98 and by_round[9] == 1  # rounds with a hundred subsamples of a hundred documents
    assert np.array(widths).reshape(120, 10)[:, 9].max() < 1e-6 * values.sum()


def test_quotas_of_many_blocks_equal_step_by_step():
    def slow(left, target):
        out = []
        while left:
            k = stratified.best_quota(left, target)
            out.append(k)
            after = {}
            for size, n in left.items():
                if size > k:
                    after[size - k] = after.get(size - k, 0) + n
            left = after
        return out

    rng = np.random.default_rng(1)
    for _ in range(300):
        sizes, counts = np.unique(rng.integers(1, rng.integers(2, 300), rng.integers(1, 9)), return_counts=True)
        histogram, target = dict(zip(sizes.tolist(), counts.tolist(), strict=True)), int(rng.integers(1, 150))
        assert stratified.quota_sequence(histogram, target, fold=False) == slow(histogram, target)
    assert len(stratified.quota_sequence({10**9 + k: 1 for k in range(50)}, 10_000)) == 5_000_000  # and in a blink


def test_long_quota_lists_give_the_same_blocks(spark, docs, monkeypatch):
    short = stratified.build(docs, ["lang"], 100).data.select("doc_id", "block")
    old, new = docs.where("doc_id < 700"), docs.where("doc_id >= 700")
    grown = append.stratified(stratified.build(old, ["lang"], 100), new).data.select("doc_id", "block")
    a, b = sorted(short.collect()), sorted(grown.collect())
    monkeypatch.setattr(stratified, "SHORT", 2)
    long = stratified.build(docs, ["lang"], 100).data.select("doc_id", "block")
    assert sorted(long.collect()) == a
    assert sorted(append.stratified(stratified.build(old, ["lang"], 100), new).data.select("doc_id", "block").collect()) == b


def test_block_ranges(spark):
    df = spark.range(1, 30).select(F.col("id").cast("int").alias("block"))
    for blocks in ([], [5], [9, 8, 7], [30, 1, 29, 2], list(range(1, 30, 2))):
        assert {r[0] for r in df.where(engine.in_blocks(blocks)).collect()} == set(blocks) & set(range(1, 30))


def test_interval_formulas():
    ests = np.array([8.0, 9, 10, 11, 12])
    lo, hi = intervals.interval(10, ests, 0.5)
    assert (lo, hi) == (9, 11)
    assert intervals.interval(10, ests, 0.5, 0.5) == (9.5, 10.5)
    assert intervals.clt(100, 200, 500, 1000)[0] < 2000 < intervals.clt(100, 200, 500, 1000)[1]
    assert intervals.hoeffding(100, 200, 10, 1000)[0] < intervals.clt(100, 200, 500, 1000)[0]


def test_touch_counts_grow_as_stated(docs):
    costs = bootstrap_costs(uniform.build(docs, 10), "onre", resamples=10, rounds=6)
    by = {m: [c["touches"] for c in costs if c["method"] == m] for m in ("full", "variational", "rearranged")}
    assert by["full"][-1] == 10 * by["variational"][-1]
    assert by["variational"] == sorted(by["variational"])
    assert by["rearranged"][-1] < by["variational"][-1]


def test_block_and_data_size_experiments(docs, tmp_path):
    sizes = block_sizes(docs, "the", [8, 4], 0.3, str(tmp_path), resamples=10)
    assert [s["block_docs"] for s in sizes] == [125, 250] and all(s["docs_to_target"] for s in sizes)
    data = data_sizes(docs, "the", [0.5, 1, 1.5, 2], 250, 0.3, str(tmp_path), resamples=10)
    assert data[3]["truth"] == 2 * data[1]["truth"] and 400 < data[0]["documents"] < 600 and 1350 < data[2]["documents"] < 1650
    assert all(d["curve"][-1][2] < 0.3 for d in data)


def test_top_k_merge_equals_exact(docs):
    for by, k in product((["lang"], ["source"]), (3, 40)):
        lists = topk.build_lists(docs, by)
        assert topk.merge(lists, k).collect() == topk.exact(docs, k).collect()


def test_cube_lookup_and_index(docs):
    cube = baseline.text_cube(docs, ["lang", "source"])
    got = baseline.lookup(cube, "onre", lang="fr").first()["freq"]
    assert got == termfreq.freq(docs, ["onre"], "lang = 'fr'").first()["freq"]
    whole = baseline.lookup(cube, "onre").first()["freq"]
    assert whole == baseline.index_lookup(tail.inverted_index(docs, nested=False), "onre").first()["freq"]


def test_appends_keep_answers_exact(docs, tmp_path):
    old, new = docs.where("doc_id < 700"), docs.where("doc_id >= 700")
    exact = termfreq.freq(docs, ["onre"]).first()["freq"]
    for build, add in ((lambda d: uniform.build(d, 5), append.uniform), (lambda d: stratified.build(d, ["lang"], 100), append.stratified)):
        grown = add(build(old), new)
        assert grown.data.count() == 1000 and grown.data.select("doc_id").distinct().count() == 1000
        query = planner.Query(["onre"], "lang IN ('en', 'de', 'fr', 'es')" if grown.cols else None)
        last = [*engine.run(planner.choose(query, _only(docs, grown)), query, resamples=10)][-1][0]
        assert last.estimate == pytest.approx(exact)
    rare = append.tail(tail.build(old, 0.01, 0.5, 5), new)
    words = rare.words.limit(20).toPandas()["word"].tolist()
    assert {r["word"]: r["freq"] for r in termfreq.freq(rare.data, words).collect()} == {r["word"]: r["freq"] for r in termfreq.freq(docs, words).collect()}
    assert append.drift(rare)["overhead_actual"] == rare.population() / 1000
    assert (append.drift(rare)["overhead_actual"] > 0.5) == ("overhead" in append.drift(rare)["reasons"])
    assert append.drift(rare, docs)["coverage"] == pytest.approx(rare.words.join(tail.word_rarity(docs).where("df <= 10"), "word").distinct().count() / tail.word_rarity(docs).where("df <= 10").count())
    assert append.drift(rare, docs, coverage=1.0)["reasons"] and not append.drift(append.uniform(uniform.build(old, 5), new))["rebuild_recommended"]
    small = append.uniform(uniform.build(docs.where("doc_id < 300"), 5), docs.where("doc_id >= 300"))
    assert append.drift(small)["reasons"] == ["growth"] and append.drift(small)["growth"] == pytest.approx(1000 / 300)
    cat = Catalog(docs.sparkSession, str(tmp_path))
    saved = cat.save(uniform.build(old, 5))
    again = cat.append(saved, append.uniform(saved, new))
    assert again.version == 1 and again.population() == 1000 and sum(cat.block_sizes("uniform").values()) == 1000


def test_new_stratum_on_append(docs):
    base = stratified.build(docs.where("desc.lang <> 'es'"), ["lang"], 100)
    grown = append.stratified(base, docs.where("desc.lang = 'es'"))
    assert grown.data.where("lang = 'es'").agg(F.min("block")).first()[0] == 1
    assert grown.data.count() == 1000


def test_a_small_batch_holds_each_document_once(spark, sf, tmp_path):
    from progtext.queries import append_stratified_shrink
    from progtext.runtime import table

    given = table(spark, sf, "documents")
    given.withColumn("lang", F.when(F.col("doc_id") % 7 > 0, F.col("lang"))).write.parquet(f"{tmp_path}/documents.parquet")
    table(spark, sf, "labels").write.parquet(f"{tmp_path}/labels.parquet")
    for place in (sf, str(tmp_path)):
        assert append_stratified_shrink(spark, place).agg(F.sum("docs")).first()[0] == given.count()


def test_sql_front(spark, docs, tmp_path):
    session = TextSession(spark, str(tmp_path))
    catalog = session.register("news", docs)
    catalog.register(uniform.build(docs, 5))
    catalog.register(stratified.build(docs, ["source"], 100))
    session.build_lists("news", ["lang"])
    rounds = [*session.sql("SELECT FREQ('onre') FROM news", resamples=10)]
    assert rounds[-1][0].estimate == termfreq.freq(docs, ["onre"]).first()["freq"]
    two = [*session.sql("SELECT FREQ('onre'), FREQ(text, 'the') FROM news WHERE source = 'src7'", resamples=10)][-1]
    assert [r.word for r in two] == ["onre", "the"]
    assert [*session.sql("SELECT TFIDF('onre') FROM news", resamples=10)][-1][0].tfidf == pytest.approx(termfreq.tfidf(docs, ["onre"]).first()["tfidf"])
    by = [*session.sql("SELECT lang, FREQ('the') FROM news GROUP BY lang", resamples=10)][-1]
    assert len(by) == 4
    assert session.sql("SELECT TOPK(5) FROM news").collect() == topk.exact(docs, 5).collect()
    assert session.sql("SELECT TOPK(5) FROM news WHERE lang = 'de'").collect() == topk.exact(docs, 5, "lang = 'de'").collect()
    assert session.sql("BYPASS SELECT count(*) AS n FROM news").first()["n"] == 1000
    mixed = session.sql("SELECT lang, count(*) AS n, FREQ('the') AS f FROM news WHERE text <> 'FREQ(''x'')' GROUP BY lang ORDER BY lang").collect()
    assert [r["f"] for r in mixed] == [r["freq"] for r in sorted(termfreq.freq(docs, ["the"], by=["lang"]).collect())]
    assert session.sql("SELECT max(f) AS m FROM (SELECT FREQ('the') AS f FROM news GROUP BY source)").count() == 1
    assert "uniform" in session.explain("SELECT FREQ('onre') FROM news")
    assert sqlfront.route(sqlfront.parse("SELECT FREQ('a') FROM a JOIN b"), {"a"}) == "exact"
    assert sqlfront.split_list("a, f(b, c), 'x,y'") == ["a", "f(b, c)", "'x,y'"]


def test_json_roundtrip_and_other_formats(spark, docs, tmp_path):
    some = docs.limit(20)
    corpus.write_json(some, str(tmp_path / "j"))
    back = corpus.read_json(spark, str(tmp_path / "j"), some.schema)
    assert sorted(back.select("doc_id", "text").collect()) == sorted(some.select("doc_id", "text").collect())
    flat = corpus.flat(some).select("doc_id", "lang", "n_chars")
    for fmt in ("csv", "orc"):
        flat.write.format(fmt).save(str(tmp_path / fmt))
        assert corpus.read(spark, str(tmp_path / fmt), fmt, flat.schema).count() == 20


def test_user_defined_pieces(spark, docs):
    from progtext.functions import udfs

    udfs.register_tables(spark, {("u", "the"): [(1, 10, 2.5)]})
    assert [r["word"] for r in spark.sql("SELECT * FROM tokens('Ab top-asia')").collect()] == ["ab", "top-asia"]
    assert spark.sql("SELECT * FROM rounds('u', 'the')").first()["estimate"] == 2.5
    own = corpus.normalize(spark.createDataFrame([(1, "a b"), (2, None)], "doc_id long, text string"), "doc_id", "text", [], udfs.tokenizer(str.split))
    assert [r["words"] for r in own.orderBy("doc_id").collect()] == [["a", "b"], []]
    spots = spark.range(40).select("id", udfs.block_lookup([10, 30])("id").alias("b"), stratified._first_above([10, 30], F.col("id")).alias("c"))
    assert spots.where("b <> c").count() == 0
    a = docs.agg(udfs.quantile_of(0.25)(F.col("desc.n_chars").cast("double")).alias("q")).first()["q"]
    assert a == pytest.approx(docs.agg(F.percentile("desc.n_chars", 0.25).alias("q")).first()["q"])


def test_ablations_rearrangement_and_single_answers(spark, docs):
    from progtext.workloads import ablations, rearrangement, single_answer

    got = ablations(docs)
    fr = docs.where("desc.lang = 'fr'").count() / 1000
    assert got["filter_uniform"] == pytest.approx(1 / fr) and got["documents_read"] == pytest.approx(1)
    assert got["mean_of_strata"] != pytest.approx(1, abs=0.05) and got["tail_scaled_to_collection"] == pytest.approx(2)
    sample = uniform.build(docs, 5)
    assert [r["method"] for r in rearrangement(sample, "the", seeds=1)] == ["progressive", "rearranged"]
    assert single_answer(_only(docs, sample), planner.Query(["the"]), 2, resamples=10).round == 2
    s = sqlfront.parse("SELECT FREQ('the') AS f FROM news WHERE lang = 'fr'")
    corpus.flat(docs).createOrReplaceTempView("block_view")
    assert spark.sql(sqlfront.rewrite(s, "block_view", 2000, 1000)).first()["f"] == 2 * termfreq.freq(docs, ["the"], "lang = 'fr'").first()["freq"]


def test_edges(spark):
    empty = tiny(spark, ["", "", "x"])
    assert termfreq.freq(empty, ["x", "y"]).collect()[1]["freq"] == 0
    assert termfreq.tfidf(empty, ["y"]).first()["tfidf"] == 0
    sample = uniform.build(empty, 50)
    assert [*engine.run(planner.Plan(sample, planner.traversal(sample), ""), planner.Query(["x"]), resamples=5)][-1][0].estimate == 1
    assert metrics.relative_error(1.0, 0) is None and not metrics.acceptable(None)
    none = uniform.build(tiny(spark, ["a"]).where("doc_id < 0"), 3)
    assert [*engine.run(planner.Plan(none, planner.traversal(none), ""), planner.Query(["x"]))] == []
    assert corpus.unique_ids(empty).count() == 0


def test_blocks_read_ahead_give_the_same_rounds(docs):
    sample, fields = uniform.build(docs, 40), ("round", "block", "n_read", "n_sel", "group", "estimate", "hits", "is_exact")
    plan, query = planner.Plan(sample, planner.traversal(sample), ""), planner.Query(["the"], None, ["lang"])
    told = [[[getattr(r, k) for k in fields] for batch in engine.run(plan, query, resamples=20, **options) for r in sorted(batch, key=lambda r: r.group)] for options in ({}, {"ahead": 300}, {"ahead": 300, "grow": True})]
    assert told[0] == told[1] and len(told[2]) < len(told[0])
    wanted = engine._unread([3], [4, 5, 6], {}, {3: 10, 4: 10, 5: 10, 6: 10}, 20)
    assert wanted == [3, 4, 5] and engine._unread([3], [4], {3: []}, {}, 20) == []


def test_blocks_without_documents_are_no_rounds(spark):
    rows = [(k, "t", ["t"], "a" if k % 2 else "b", 1 + k % 4) for k in range(40)]
    data = spark.createDataFrame(rows, "doc_id long, text string, words array<string>, loc string, block int").withColumns({"cell": F.col("loc"), "generation": F.lit(0)})
    sample, query = SampleSet("s", "stratified", data, ["loc"]), planner.Query(["t"], "loc = 'a'")
    rounds = [b[0] for b in engine.run(planner.Plan(sample, planner.traversal(sample, query.where), ""), query, resamples=5)]
    assert [r.block for r in rounds] == [r["block"] for r in engine.replay(sample, "t", query.where).orderBy("round").collect()] == [4, 2]
    assert [r.is_exact for r in rounds] == [False, True]


def test_a_workload_reads_its_own_set_if_the_word_is_not_rare(spark, tmp_path):
    from progtext.workloads import online, replay

    given = spark.range(200).selectExpr("id AS doc_id", "concat('haedsh common w', id) AS text", "'en' AS lang", "'src1' AS source", "20 AS n_chars")
    given.write.parquet(f"{tmp_path}/documents.parquet")
    fields = ("round", "block", "n_read", "hits")
    told = sorted(online(spark, str(tmp_path), "q6", resamples=20).select(*fields).collect())
    assert told == sorted(replay(spark, str(tmp_path), "q6").select(*fields).collect()) and told[-1]["n_read"] == 100


def test_a_small_block_of_strata_is_one_file(spark, docs, tmp_path):
    Catalog(spark, str(tmp_path)).save(stratified.build(docs, ["source"], 100, name="s"))
    files = [len([*d.glob("*.parquet")]) for d in (tmp_path / "s/rows/generation=0").iterdir() if d.is_dir()]
    assert len(files) >= 10 and set(files) == {1}


def test_many_small_blocks_share_directories(spark, docs, tmp_path):
    cat, before = Catalog(spark, str(tmp_path)), docs.where("doc_id % 5 > 0")
    made = stratified.build(before, ["lang"], 1)
    saved = cat.save(made)
    dirs = [d for d in (tmp_path / f"{made.name}/rows/generation=0").iterdir() if d.is_dir()]
    assert saved.shelf == 4 and len(dirs) <= 256 and sorted(saved.data.columns) == sorted(made.data.columns)
    fields = ["doc_id", "block", "cell"]
    assert sorted(saved.data.select(*fields).collect()) == sorted(made.data.select(*fields).collect())
    grown = append.stratified(saved, docs.where("doc_id % 5 = 0"))
    again = cat.append(saved, grown)
    assert again.shelf == 4 and sorted(again.data.select(*fields).collect()) == sorted(grown.data.select(*fields).collect()) and again.population() == 1000


@pytest.mark.parametrize("drawn", [200_000, 400, 3])
def test_stepwise_draws_pass_on_ids_and_cells_only(spark, docs, monkeypatch, drawn):
    import hashlib

    monkeypatch.setattr(stratified, "DRAWN", drawn)
    tables, keep = [], stratified.written
    monkeypatch.setattr(stratified, "written", lambda df, **options: tables.append(df.columns) or keep(df, **options))
    some = docs.where("doc_id < 150")
    cells = {r["doc_id"]: r["lang"] or "\0" for r in some.select("doc_id", "desc.lang").collect()}
    made = stratified.build(some, ["lang"], 20, mode="stepwise")
    told, left, block = {}, set(cells), 0
    while left:
        block += 1
        sizes = {c: sum(cells[d] == c for d in left) for c in set(cells.values())}
        k = stratified.best_quota([n for n in sizes.values() if n], 20)
        now = {d for d in left if int(hashlib.md5(f"step:42:{d}:{block}".encode()).hexdigest()[:13], 16) / 2**52 * sizes[cells[d]] < k}
        told |= dict.fromkeys(now, block)
        left -= now
    assert {r["doc_id"]: r["block"] for r in made.data.select("doc_id", "block").collect()} == told
    assert tables and all(set(t) <= {"doc_id", "cell", "block"} for t in tables)


def test_the_last_round_of_a_pool_row_is_searched(spark):
    rates = [1.0, 1.0, 0.7, 0.5, 0.5, 0.2]
    rows = spark.createDataFrame([(u, rates[:n]) for u in (0.0, 0.2, 0.3, 0.5, 0.7, 0.99, 1.0) for n in range(7)], "u double, rates array<double>")
    assert all(r["last"] == sum(x > r["u"] for x in r["rates"]) for r in rows.select("u", "rates", intervals._above("rates", F.col("u")).alias("last")).collect())


@pytest.mark.parametrize("method", ["rearranged", "variational"])
def test_a_round_opens_the_files_of_its_blocks_only(spark, docs, tmp_path, method):
    cat, query = Catalog(spark, str(tmp_path)), planner.Query(["the"], "lang = 'fr'")
    for made in (uniform.build(docs, 5), stratified.build(docs, ["lang"], 100)):
        saved = cat.save(made)
        plan = planner.Plan(saved, planner.traversal(saved, query.where), "")
        for other in (tmp_path / made.name / "rows/generation=0").glob("block=*/*.parquet"):
            if other.parent.name != f"block={plan.blocks[0]}":
                other.write_bytes(b"not to be read")
        (batch,) = engine.run(plan, query, engine.Stop(rounds=1), method, resamples=5)
        assert batch[0].block == plan.blocks[0] and batch[0].n_read > 0 and not batch[0].is_exact


def test_few_stratum_sizes_go_to_the_documents(spark, docs, monkeypatch):
    key, before = "spark.sql.autoBroadcastJoinThreshold", spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set(key, "-1")
    try:
        dealt, plans = [], []
        for few in (stratified.FEW, 3):
            monkeypatch.setattr(stratified, "FEW", few)
            data = stratified.build(docs, ["lang"], 100).data
            plans.append(data._jdf.queryExecution().executedPlan().toString())
            dealt.append(sorted(data.select("doc_id", "cell", "block").collect()))
    finally:
        spark.conf.set(key, before)
    assert "BroadcastHashJoin" in plans[0] and "SortMergeJoin" in plans[1]
    assert dealt[0] == dealt[1] and len(dealt[0]) == 1000


def test_texts_of_strata_are_dealt_without_their_words(spark, docs, tmp_path):
    made, cat = stratified.build(docs, ["lang"], 100), Catalog(spark, str(tmp_path))
    plain = cat.save(made).data
    made.data, made.name = made.data.withColumn("words", F.raise_error(F.lit("made too early")).cast("array<string>")), "later"
    later = cat.save(made, W.words).data
    assert later.columns == plain.columns and later.schema == plain.schema
    assert sorted(later.collect()) == sorted(plain.collect()) and plain.count() == 1000


def test_an_estimate_is_rounded_once_and_as_in_the_sql(spark):
    import duckdb

    from progtext.queries import TO_FOUR

    assert estimators.stratified([(798, 6400, 45492)]) == (5672.28375, 0)
    given = [5672.28375, 0.00005, 1.00015, 2.5, 12313.0, 1 / 3]
    got = [r[0] for r in spark.createDataFrame([(x,) for x in given], "estimate double").selectExpr(TO_FOUR).collect()]
    assert got == [duckdb.sql(f"SELECT round({x!r}::DOUBLE, 4)").fetchall()[0][0] for x in given]
