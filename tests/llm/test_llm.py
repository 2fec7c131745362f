"""The training-data operators against brute force, the tokenizer library and held-out labels."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
from progtext import _tokenizer_assets
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from progtext.llm import decontamination, fingerprints, html_text, languages, near_duplicates, packing, pii, quality, queries, repeats, token_counts
from progtext.llm.pretokens import PIECES, UNSURE
from progtext.runtime import table

ODD = [None, "", " ", "\n\n", "a", "é", "日本語 テスト", "x" * 5000, "ab " * 3000, "<|endoftext|> a<|endoftext|>", "Don't 123 $$$ !!", "tab\there  two   three"]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, n_tokens string, __key int, score string"


def frame(spark, texts, ids=None):
    ids = range(len(texts)) if ids is None else ids
    return spark.createDataFrame([(i, t, "en" if k % 2 else None, None, None, "clash", 1, "clash") for k, (i, t) in enumerate(zip(ids, texts, strict=True))], SCHEMA)


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


@pytest.fixture(scope="module")
def texts(spark, sf):
    return {r["doc_id"]: r["text"] for r in table(spark, sf, "documents").collect()}


def test_pretokens_agree_with_the_library(library):
    for c in (*range(1, 0x3000), *range(0xAC00, 0xAD00), *range(0xFF00, 0x10000), *range(0x1F600, 0x1F640)):
        z = f"a{chr(c) * 2} {chr(c)}1"
        if not UNSURE.search(z):
            assert [b - a for _, (a, b) in library.pre_tokenizer.pre_tokenize_str(z)] == [len(x) for x in PIECES.findall(z)], hex(c)


def test_token_counts(spark, library, texts):
    rows = [*ODD, *texts.values()]
    got = sorted(token_counts.count_tokens(frame(spark, rows)).collect())
    for k, t in enumerate(rows):
        n = len(library.encode(t or "", add_special_tokens=False).ids)
        assert tuple(got[k]) == (k, len((t or "").encode()), n, n > 512)
    assert token_counts.count_tokens(frame(spark, [])).count() == 0


def packed_rows(spark, library, rows, ids=None):
    got = packing.pack(frame(spark, rows, ids)).collect()
    by_doc = defaultdict(list)
    for r in got:
        by_doc[r["doc_id"]].append(r)
    for k, t in zip(range(len(rows)) if ids is None else ids, rows, strict=True):
        whole = [*library.encode(t or "", add_special_tokens=False).ids, 0]
        own = sorted(by_doc[k], key=lambda r: r["piece"])
        if ids is None:
            assert sum(r["length"] for r in own) == len(whole)
            assert all(r["length"] == 2048 for r in own[1:])
        for r in own:
            part = np.array(whole[r["start"] : r["start"] + r["length"]], "<u4").tobytes()
            assert zlib.crc32(part) == r["ids_crc32"]
    bins = defaultdict(list)
    for r in got:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for places in bins.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 2048
    return got, len(bins)


def test_packing(spark, library, texts):
    got, bins = packed_rows(spark, library, [*ODD, *texts.values()])
    assert bins <= -(-sum(r["length"] for r in got) // 2048) + 1
    packed_rows(spark, library, ["same", "same", "x"], [1, 1, 2])
    assert packing.pack(frame(spark, [])).count() == 0


def test_genetic_search_beats_or_equals_best_fit():
    rng = np.random.default_rng(5)
    counts = {int(k): int(v) for k, v in Counter(rng.integers(300, 1100, 400)).items()}
    plain = packing.best_fit(counts, 2048)
    best, better = packing.evolve(counts, 2048, 3, [], 25)
    assert better > 0
    used = Counter()
    for p, n in best:
        assert packing.fill(p) <= 2048
        for size, k in p:
            used[size] += k * n
    assert dict(used) == counts
    assert packing.cost(best, 2048) <= packing.cost(plain, 2048)


def test_islands_cross_and_migrate(spark):
    """Lengths of which best fit wastes some sequences: the search finds fewer."""
    rng = np.random.default_rng(5)
    counts = {int(k): int(v) for k, v in Counter(rng.integers(300, 1100, 400)).items()}
    found = packing.search(spark, counts, 2048, islands=3, epochs=3, generations=10)
    assert found.sequences < found.best_fit and found.sequences >= found.bound
    assert (found.crossovers, found.migrants) == (90, 6) and found.better > 0
    met = packing.search(spark, {1024: 10, 512: 8}, 2048, islands=2, generations=3)  # best fit meets the bound: still two epochs
    assert met.sequences == met.bound == met.best_fit == 7 and (met.crossovers, met.migrants) == (12, 2)


def test_ids_equal_the_library_on_whole_documents(library):
    own = packing.token_ids(_tokenizer_assets.path("byte_bpe_50k.json"))
    for r in pq.read_table("/root/testdata/sf0.1/documents.parquet", columns=["text"]).column(0).to_pylist():
        assert own.encode(r or "") == np.array(library.encode(r or "", add_special_tokens=False).ids, "<u4").tobytes()


def test_fingerprints(spark, texts):
    rows = [*ODD, *[*texts.values()][:60], "a", "a"]
    got = {r["doc_id"]: r for r in fingerprints.fingerprint_pairs(frame(spark, rows)).collect()}
    order = sorted(range(len(rows)), reverse=True)
    for at, k in enumerate(order):
        text, following = rows[k] or "", rows[order[(at + 1) % len(order)]] or ""
        n = len(text) // 3
        changed = text[: len(text) - n] + following[:n]
        r = got[k]
        assert (r["n_chars"], r["edited_sha256"]) == (len(text), hashlib.sha256(changed.encode()).hexdigest())
        assert r["fingerprint"] == fingerprints.fingerprint(text.encode()) and r["edited_fingerprint"] == fingerprints.fingerprint(changed.encode())
        assert 0 <= r["near_edited"] <= 1 and 0 <= r["near_next"] <= 1
    long = [k for k in range(12, 72) if len(rows[k]) > 300]
    assert np.mean([got[k]["near_edited"] for k in long]) > 0.6 and np.mean([got[k]["near_next"] for k in long]) < 0.1
    many = fingerprints.with_following(frame(spark, [f"t{k}" for k in range(500)], [k * k for k in range(500)]), "doc_id", "text", rows_per_bucket=20)
    assert many.where("guest = 1").count() == many.select("bucket").distinct().count() > 10
    assert fingerprints.fingerprint_pairs(frame(spark, [])).count() == 0
    twice = fingerprints.fingerprint_pairs(frame(spark, ["b", "a", "c"], [1, 1, None])).collect()
    assert len(twice) == 3


def test_common_subsequence():
    def slow(a, b):
        row = [0] * (len(b) + 1)
        for x in a:
            last = 0
            for k, y in enumerate(b, 1):
                last, row[k] = row[k], last + 1 if x == y else max(row[k], row[k - 1])
        return row[-1]

    rng = np.random.default_rng(1)
    for _ in range(100):
        a, b = ("".join(rng.choice(list("abcd"), rng.integers(0, 30))) for _ in range(2))
        assert fingerprints.common_length(a, b) == slow(a, b)


BASE = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def passes(kind, m):
    digits = re.sub("[^0-9]", "", m)
    if kind == "ip":
        return all(int(p) <= 255 for p in m.split("."))
    if kind == "phone":
        return 9 <= len(digits) <= 15
    if kind == "card":
        total = sum(int(c) if k % 2 == 0 else (int(c) * 2 - 9 if int(c) > 4 else int(c) * 2) for k, c in enumerate(reversed(digits)))
        return 13 <= len(digits) <= 19 and total % 10 == 0
    return True


def base_spans(text):
    return [(kind, m.start(), m.end()) for kind, p in BASE.items() for m in re.finditer(p, text) if passes(kind, m[0])]


HARD = [
    "a@b.c.%d@e.f x a@b.c_x@d.e", "1.2.3.4.5.6.7.8 999.1.1.1 010.001.0.255 12345.1.1.1", "4111 1111 1111 1111, 4111-1111-1111-1112 41111111111111111111111",
    "+1 (428) 555-5743 and +123456789 +1+1+2 +12345678901234567", "日本 é a.b+c@x-y.co.uk é 10.0.0.1 é", "x@y @ a@ @b.c 5 5", "9" * 3000 + " " + "a" * 3000 + " " + "0-" * 2000, "mail a@b.co " * 300,
]


def test_personal_data(spark, texts):
    rows = [*ODD, *HARD, *texts.values()]
    got = {r["doc_id"]: r for r in pii.report(pii.find(frame(spark, rows))).collect()}
    for k, t in enumerate(rows):
        spans = base_spans(t or "")
        own = ",".join(f"{a}:{b}:{c}" for a, b, c in spans)
        r = got[k]
        assert [r[f"n_{kind}"] for kind in BASE] == [sum(s[0] == kind for s in spans) for kind in BASE], k
        assert r["base_sha256"] == hashlib.sha256(own.encode()).hexdigest()
        assert set(own.split(",")) <= set(r["spans"].split(",")) or not own
    assert pii.find(frame(spark, [])).count() == 0


def test_patterns_find_unseen_identifiers(spark):
    rows = [f"Hello. Call phone: +1 (428) 555-57{k:02d} now or the {k} there" for k in range(40)] + ["Call phone: 428-555-9911 now", "The lot 428-555-9922 was sold", "Nothing here"]
    got = {r["doc_id"]: r for r in pii.report(pii.find(frame(spark, rows))).collect()}
    assert got[40]["n_added"] == 1 and got[40]["spans"] == "phone:12:24"
    assert got[41]["n_added"] == 0 and got[42]["spans"] == ""
    masked = {r["doc_id"]: r["text"] for r in pii.mask(frame(spark, rows)).collect()}
    assert masked[40] == "Call phone: [PHONE] now" and masked[41] == rows[41] and masked[0].startswith("Hello. Call phone: [PHONE] now")


def test_patterns_are_reached_over_found_identifiers(spark):
    rows = [f"Call phone: +1 (428) 555-57{k:02d} now" for k in range(40)] + [f"Call phone: 428-555-99{k} now" for k in range(11, 16)]
    rows += [f"My tel. 428-555-99{k} here" for k in range(11, 16)] + ["My tel. 428-555-9977 here", "The lot 428-555-9911 was sold", "The lot 428-555-9966 was sold"]
    got = [r["n_added"] for r in pii.report(pii.find(frame(spark, rows))).orderBy("doc_id").collect()]
    assert got == [0] * 40 + [1] * 11 + [0] * 2


def test_identifiers_of_several_words(spark):
    rows = [f"Call phone: +1 (428) 555-57{k:02d} now" for k in range(40)] + [f"Pay card: 4111 1111 1111 {k} now" for k in range(1000, 1500) if passes("card", f"411111111111{k}")]
    lone = ["1 (428) 555-9911", "(428) 555-9911", "428 555 9911", "428-555-9911"]
    texts = [f"é Call phone: {x} 5 times" for x in lone] + [f"Pay card:{' ' * 90}4111 1111 1111 1112."]
    clean = ["The lot 428 555 9911 was sold", "phone: 12 34 now", "1 22 " * 30000]
    got = [(r["spans"], r["n_added"]) for r in pii.report(pii.find(frame(spark, rows + texts + clean))).orderBy("doc_id").collect()][len(rows) :]
    assert got[:4] == [(f"phone:14:{14 + len(x)}", 1) for x in lone]
    assert got[4] == ("card:99:118", 1) and got[5:] == [("", 0)] * 3
    key = "k" * 70 + ":"
    assert pii.report(pii.find(frame(spark, [f"{key} +12345678{k}" for k in range(10, 50)] + [f"{key} 428-555-9911"]))).where("doc_id = 40 and n_added = 1").count() == 1


def test_hidden_seeds_are_discovered_by_contexts_on_both_sides(spark):
    rng = np.random.default_rng(4)
    prose = [f"w{chr(97 + k // 26)}{chr(97 + k % 26)}" for k in range(200)]
    rows, places = [], []
    for k in range(300):
        left, right = rng.choice(prose, 6), rng.choice(prose, 6)
        value = f"p{k}@mail{k % 7}.example.com" if k % 2 else f"+1 (4{k % 90 + 10}) 555-{1000 + k}"
        frame_ = ([f"call on {value}", f"{value} (mobile)", f"ring {value} please"], [f"write to {value}", f"{value} (mailbox)", f"mail {value} today"])[k % 2][k % 3]
        rows.append(" ".join([*left, frame_, *right]))
        places.append((rows[-1].index(value), len(value)))
    rows += [" ".join([*rng.choice(prose, 5), f"lot p{k}@ sold", *rng.choice(prose, 5)]) for k in range(40)]
    found = {r["doc_id"]: r for r in pii.find(frame(spark, rows), hide=0.3).collect()}
    none = {r["doc_id"]: r for r in pii.find(frame(spark, rows), hide=1.0).collect()}
    hit = {k: [x for x in found[k]["added"]] for k in found}
    hidden = [k for k in range(300) if hit[k]]
    assert 60 <= len(hidden) <= 120  # about three in ten, nearly all of them found
    assert all(abs(x["s"] - places[k][0]) <= 1 for k in hidden for x in hit[k][:1])
    assert not any(hit[k] for k in range(300, 340)) and not any(none[k]["added"] for k in none)


def test_secrets_are_found_by_their_pattern(spark):
    rng = np.random.default_rng(6)
    keys = ["".join(rng.choice(list("0123456789abcdef"), 40)) for _ in range(12)]
    rows = [f'Set api_key = "{k}" and go' for k in keys] + ['Set api_key = "Zx81kQp0vvTr55aaLmN2" and go', "Zx81kQp0vvTr55aaLmN2 alone", f"commit {keys[0][::-1]} alone", "Set nothing and go"]
    got = {r["doc_id"]: r for r in pii.report(pii.find(frame(spark, rows))).collect()}
    assert all(got[k]["spans"] == "secret:15:55" for k in range(12)) and got[12]["spans"] == "secret:15:35"
    assert [got[k]["spans"] for k in (13, 14, 15)] == [""] * 3
    hidden = pii.report(pii.find(frame(spark, rows), hide=0.5)).where("n_added > 0").count()
    assert hidden == 13


def test_mask_keeps_columns_of_any_name(spark):
    names = ["doc_id", "text", "__spans", "__d", "__t", "__f", "__masked", "spans", "masked", "n_chars", "c0"]
    rows = spark.createDataFrame([(1, "at 10.0.0.1 now", *range(7), 15, 9), (2, None, *range(7), 0, 9), (3, "none", *range(7), 4, 9)], names)
    assert [tuple(r) for r in pii.mask(rows).orderBy("doc_id").collect()] == [(1, "at [IP] now", *range(7), 11, 9), (2, None, *range(7), None, 9), (3, "none", *range(7), 4, 9)]


def test_languages_on_held_out_documents(spark, sf2):
    docs = table(spark, sf2, "documents")
    r = languages.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int")), F.count("*")).first()
    assert r[0] > 0.97 and r[1] > 200
    odd = {x["doc_id"]: x for x in languages.identify(frame(spark, ODD)).collect()}
    assert [odd[k]["lang_pred"] for k in (0, 1, 2, 3)] == ["und"] * 4 and all(0 <= x["score"] <= 1 for x in odd.values())
    assert {x["lang_pred"] for x in languages.identify(frame(spark, ODD).withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}
    assert languages.identify(frame(spark, [])).count() == 0


def test_a_rare_script_of_a_language(spark):
    rng = np.random.default_rng(3)
    alphabets = {"sr": "абвгдежзиклмно", "sr-rare": "qwxyvkzjhu", "en": "etaoinshrdlu"}
    words = {name: ["".join(rng.choice(list(x), 5)) for _ in range(60)] for name, x in alphabets.items()}
    names = ["sr-rare" if k % 50 == 0 else "sr" if k % 2 == 0 else "en" for k in range(3000)]
    rows = [(k, " ".join(rng.choice(words[n], 40)), n[:2]) for k, n in enumerate(names)]
    got = languages.identify(spark.createDataFrame(rows, "doc_id long, text string, lang string")).where("held_out").collect()
    rare = [x for x in got if names[x["doc_id"]] == "sr-rare"]
    assert len(rare) >= 10 and all(x["lang_pred"] == "sr" for x in rare) and sum(x["rejected"] for x in rare) <= 0.3 * len(rare)
    assert sum(x["lang_pred"] == names[x["doc_id"]][:2] for x in got) > 0.97 * len(got)


def test_quality_on_held_out_labels(spark, sf2):
    docs, labels = table(spark, sf2, "documents"), table(spark, sf2, "labels")
    r = quality.score_documents(docs, labels).join(labels, "doc_id").where("held_out").agg(F.avg((F.col("predicted") == F.col("quality")).cast("int")), F.min("score"), F.max("score")).first()
    assert r[0] > 0.97 and 0 <= r[1] <= r[2] <= 1
    odd = quality.score_documents(frame(spark, ODD), labels).collect()
    assert len(odd) == len(ODD) and all(0 <= x["score"] <= 1 for x in odd)
    assert {x["score"] for x in quality.score_documents(frame(spark, ["a"]), labels.limit(0)).collect()} == {0.5}
    kept = quality.keep_good(docs, labels)
    assert kept.columns == docs.columns and 0 < kept.count() < docs.count()
    scores = {x["doc_id"] for x in quality.score_documents(docs, labels).where("predicted = 1").collect()}
    assert {x["doc_id"] for x in kept.collect()} == scores


def test_quality_keeps_columns_of_any_name_ties_and_repeats(spark, sf):
    names = ["doc_id", "text", "stats", "score", "c0", "fold", "y"]
    docs = table(spark, sf, "documents").select("doc_id", "text").limit(60).collect()
    rows = [(r["doc_id"], r["text"], *range(5)) for r in docs]
    kept = quality.keep_good(spark.createDataFrame(rows + rows, names), table(spark, sf, "labels"))
    found = Counter(tuple(r) for r in kept.collect())
    assert kept.columns == names and found and set(found.values()) == {2} and set(found) <= set(rows)
    scores = quality.score_documents(spark.createDataFrame(rows + rows, names), table(spark, sf, "labels")).collect()
    assert len(scores) == 120 and len({(r["doc_id"], r["score"]) for r in scores}) == 60


def brute_scorer(stats, y, fold, turn, shift, folds=4, ridge=1e-4, bins=1000):
    """The same fit with whole matrices: standardise, waves, ridge, scores from the other folds, isotonic steps by the
    largest lower set."""
    mean, sd = stats.mean(axis=0), np.maximum(stats.std(axis=0), quality.TINY)
    z = np.clip((stats - mean) / sd, -6, 6)
    x = np.hstack((np.ones((len(z), 1)), z / len(quality.NAMES), np.sqrt(2 / len(shift)) * np.cos(z @ turn + shift)))
    width = x.shape[1]

    def solved(rows):
        penalty = np.eye(width) * ridge * max(rows.sum(), 1) / width
        penalty[0, 0] = quality.TINY
        return np.linalg.solve(x[rows].T @ x[rows] + penalty, x[rows].T @ y[rows])

    out = np.zeros(len(y))
    for k in range(folds):
        out[fold == k] = x[fold == k] @ solved(fold != k)
    at = np.clip((out + 0.5) / 2 * bins, 0, bins - 1).astype(int)
    used = np.unique(at)
    n, p = np.array([(at == b).sum() for b in used], float), np.array([y[at == b].sum() for b in used])
    shares = [max(min(p[i : j + 1].sum() / n[i : j + 1].sum() for j in range(k, len(used))) for i in range(k + 1)) for k in range(len(used))]
    return x @ solved(np.ones(len(y), bool)), (used + 0.5) / bins * 2 - 0.5, np.array(shares)


def test_quality_equals_a_fit_with_whole_matrices(spark, sf):
    docs = table(spark, sf, "documents").select("doc_id", "text").collect()
    labels = {r["doc_id"]: r["quality"] for r in table(spark, sf, "labels").collect()}
    stats = {r["doc_id"]: np.array(quality.statistics_of(r["text"] or ""), np.float32).astype(float) for r in docs}
    taught = [k for k in stats if labels.get(k) is not None and zlib.crc32(str(k).encode()) % 5]
    folds = {r[0]: r[1] for r in spark.createDataFrame([(k,) for k in taught], "k long").select("k", F.pmod(F.xxhash64("k"), F.lit(4))).collect()}
    rng = np.random.default_rng(11)
    turn, shift = rng.normal(size=(len(quality.NAMES), 192)) / 4.0, rng.uniform(0, 2 * np.pi, 192)
    raw, knots, shares = brute_scorer(np.array([stats[k] for k in taught]), np.array([float(labels[k]) for k in taught]), np.array([folds[k] for k in taught]), turn, shift)
    want = dict(zip(taught, np.interp(raw, knots, shares), strict=True))
    got = {r["doc_id"]: r["score"] for r in quality.score_documents(table(spark, sf, "documents"), table(spark, sf, "labels")).collect()}
    assert max(abs(got[k] - want[k]) for k in taught) < 1e-3


def test_isotonic():
    total, positive = np.array([1.0, 1, 1, 1]), np.array([0.0, 1, 0, 1])
    assert quality.pool_violators(total, positive).tolist() == [0, 0.5, 0.5, 1]


def brute_classes(rows):
    sets = []
    for t in rows:
        w = (t or "").split()
        sets.append(Counter(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else None)
    up = list(range(len(rows)))

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            if sets[a] is None or sets[b] is None:
                same = sets[a] is sets[b] is None and (rows[a] or "") == (rows[b] or "")
            else:
                both = sum((sets[a] & sets[b]).values())
                same = both >= 0.8 * (sum(sets[a].values()) + sum(sets[b].values()) - both) - 1e-12
            if same:
                x, y = sorted((top(a), top(b)))
                up[y] = x
    return [top(k) for k in range(len(rows))]


def test_near_duplicates(spark, texts):
    rng = np.random.default_rng(7)
    words = [f"w{k}" for k in range(400)]
    base = rng.choice(words, 120).tolist()
    group = []
    for _ in range(60):  # a chain of edits: many leaders don't reach all
        own = list(base)
        for at in rng.integers(0, 120, rng.integers(0, 4)):
            own[at] = str(rng.choice(words))
        group.append(" ".join(own))
    rows = [*ODD, "a b c", "a b c", *texts.values(), *group, group[0], " ".join(base * 3), " ".join(base * 3 + base[:20])]
    got = {r["id"]: r["class_id"] for r in near_duplicates.classify(frame(spark, rows)).collect()}
    assert [got[k] for k in range(len(rows))] == brute_classes(rows)
    kept = near_duplicates.keep_one(frame(spark, rows))
    assert {r["doc_id"] for r in kept.collect()} == set(got.values()) and kept.columns == frame(spark, []).columns
    assert near_duplicates.classify(frame(spark, [])).count() == 0
    assert near_duplicates.keep_one(frame(spark, ["s t", "s t", "s u"], [4, 4, 4])).count() == 1


def test_pairs_of_a_hot_bucket(spark):
    """Pairs of 0.80 to 0.83 among texts that share a passage, most of whose buckets are led by a third text."""
    rng = np.random.default_rng(5)
    passage = [f"p{k}" for k in range(340)]
    rows = []
    for k in range(300):
        both, own = [f"b{k}.{x}" for x in range(14)], 39 + int(rng.integers(0, 5))
        rows += [" ".join([*passage, *both, *(f"{side}{k}.{x}" for x in range(own))]) for side in "xy"]
    alike = [near_duplicates.similarity(near_duplicates.shingles(rows[k]), near_duplicates.shingles(rows[k + 1])) for k in range(0, 600, 2)]
    assert 0.8 <= min(alike) and max(alike) < 0.83
    assert near_duplicates.similarity(near_duplicates.shingles(rows[0]), near_duplicates.shingles(rows[2])) < 0.78
    got = {r["id"]: r["class_id"] for r in near_duplicates.classify(frame(spark, rows)).collect()}
    assert [got[k] for k in range(600)] == [k - k % 2 for k in range(600)]


def test_bucket_rows_are_looked_up_once_a_step(spark, monkeypatch):
    """Rows of buckets meet what is known of their bucket once in each table that is written, not again for each use of them."""
    plans, write = [], near_duplicates.written

    def spy(df, narrow=False):
        plans.append(df._jdf.queryExecution().executedPlan().toString())
        return write(df, narrow)

    monkeypatch.setattr(near_duplicates, "written", spy)
    passage = [f"p{k}" for k in range(340)]
    rows = [" ".join([*passage, *(f"b{k}.{x}" for x in range(14)), *(f"{side}{k}.{x}" for x in range(40))]) for k in range(40) for side in "xy"]
    got = {r["id"]: r["class_id"] for r in near_duplicates.classify(frame(spark, rows)).collect()}
    assert [got[k] for k in range(80)] == [k - k % 2 for k in range(80)]
    lookups = [len(re.findall(r"Join \[band#\d+L\], \[band#\d+L\], Inner(?:, Build\w+)?(?:, false)*$", p, re.MULTILINE)) for p in plans]
    assert sum(lookups) == 4 and max(lookups) == 1
    assert any("[band_#" in p for p in plans)  # the last step, pairs within narrow buckets, was reached


def test_parity_maps_bound_the_difference():
    """The maps of two multisets never differ more than the multisets, also when one map is folded to the other's length."""
    rng = np.random.default_rng(3)
    for n in (10, 300, 2040, 2100, 5000):
        x = rng.integers(0, 1 << 63, 2 * n).astype(np.uint64)
        a = (np.unique(x[:n]), rng.integers(1, 3, n))
        keep = rng.random(n) < 0.95
        b = (a[0][keep], a[1][keep])
        one, other = (np.unpackbits(near_duplicates.parity_map(s).view(np.uint8), bitorder="little") for s in (a, b))
        while len(one) > len(other):
            one = one[: len(one) // 2] ^ one[len(one) // 2 :]
        apart = int(a[1].sum() - b[1].sum())
        assert apart * 0.5 <= (one != other).sum() <= apart


def test_keep_one_keeps_columns_of_any_name(spark):
    names = ["doc_id", "text", "__key", "__th", "kept_id", "c0", "id", "node"]
    rows = spark.createDataFrame([(1, "a b c d e f", 77, 5, 6, 7, 8, 9), (2, "a b c d e f", 78, 5, 6, 7, 8, 9)], names)
    assert [tuple(r) for r in near_duplicates.keep_one(rows).collect()] == [(1, "a b c d e f", 77, 5, 6, 7, 8, 9)]


def test_bag_signatures_estimate_weighted_jaccard():
    rng = np.random.default_rng(2)
    x = np.unique(rng.integers(0, 1 << 63, 60).astype(np.uint64))
    a, b = (x[:50], rng.integers(1, 9, 50)), (x[10:60], rng.integers(1, 9, len(x[10:60])))
    truth = near_duplicates.similarity(a, b)
    s = near_duplicates.bag_signatures([a, b, (x[:0], np.zeros(0, np.int64))], size=4096)
    assert abs((s[0] == s[1]).mean() - truth) < 0.04 and not s[2].any()


def test_main_text(spark, sf):
    pages = {r["page_id"]: r["html"] for r in table(spark, sf, "pages").collect()}
    got = {r["page_id"]: r for r in html_text.extract(table(spark, sf, "pages")).collect()}
    for k, page in pages.items():
        article = re.search("<article>(.*?)</article>", page, re.S)[1]
        plain = [" ".join(html_text.html.unescape(re.sub("</?b>", "", x).replace("<br>", " ")).split()) for x in re.split("</?(?:p|h1)>", article)]
        assert got[k]["text"] == "\n\n".join(x for x in plain if x) and got[k]["n_chars"] == len(got[k]["text"])
    page = "<body><header>Top</header><div class='main'><h1>T</h1><p>One &amp; two<p>three <i>x</i>y<br>z</div><aside>side</aside><div class='sidebar'>more</div><div id='comments'><p>nice words of a reader here</p></div><div class='cookie-notice'>We use</div><form>f</form></body>"
    assert html_text.main_text(page) == "T\n\nOne & two\n\nthree xy z"
    assert html_text.main_text(None) == html_text.main_text("") == "" and html_text.main_text("plain &lt; text") == "plain < text"
    assert html_text.main_text("<p>a</div></p><") and html_text.main_text("<script>x</script>") == ""
    assert len(html_text.main_text("<div>" * 3000 + "deep" + "</div>" * 3000)) == 4
    assert html_text.extract(table(spark, sf, "pages").limit(0)).count() == 0


@pytest.mark.parametrize("name", ["content no-sidebar", "has-comments", "post-tags", "sidebar"])
def test_names_do_not_drop_the_text(name):
    inner = "<h1>T</h1><p>One two three <span class='search-term'>four</span> five.</p><p class='legal'>Six seven.</p><h2 id='related-work'>Eight</h2><figure><img src='x'><figcaption>Nine ten</figcaption></figure>"
    side = "<div class='cookie-notice'>We use</div><div id='comments'><p>nice words</p></div>"
    want = "T\n\nOne two three four five.\n\nSix seven.\n\nEight\n\nNine ten"
    for page in (f"<body><div class='{name}'>{inner}{side}</div></body>", f"<body><form><div>{inner}</div></form>{side}</body>", f"<body><article><div class='related-work'>{inner}</div>{side}</article></body>"):
        assert html_text.main_text(page) == want
    assert html_text.main_text(f"<body><div class='promo'>A</div><div>{inner}</div></body>") == want


def test_attributes_of_elements():
    words = "Plenty of words of an article, enough to be the text of the page. " * 4
    for name in ("content with-sidebar", "share-price"):
        assert html_text.main_text(f"<body id='page' class='no-comments'><div class='{name}'><p>{words}</p><p class='share-price'>Price 3</p></div></body>") == f"{words.strip()}\n\nPrice 3"
    for hidden in ("hidden", "class=x hidden", 'hidden=""', "hidden='until-found'"):
        assert html_text.main_text(f"<body><div><p>{words}</p><p {hidden}>Not shown</p></div></body>") == words.strip()
    for shown in ('title="hidden"', "data-hidden=1", "title='a hidden thing'", "class=unhidden"):
        assert html_text.main_text(f"<body><div><p>{words}</p><p {shown}>Shown</p></div></body>").endswith("Shown")
    assert html_text.main_text(f"<body><div><p>{words}<a href=/x/>more</a> there</p></div></body>") == f"{words}more there"
    assert html_text.main_text(f"<body><form action=/f/><div><p>{words}</p></div></form></body>") == words.strip()


def test_pages_with_clashing_columns_repeats_and_long_html(spark):
    long = "<html><body><article>" + "".join(f"<p>Paragraph {k} of a very long page with words.</p>" for k in range(40_000)) + "</article></body></html>"
    rows = [(1, "u", "<p>a b</p>", "x", 5), (1, "u", "<p>a b</p>", "x", 5), (2, None, None, "x", 5), (3, "u", long, "x", 5), (None, "u", "plain", "x", 5)]
    got = html_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string, text string, n_chars int")).collect()
    assert sorted((r["page_id"] or 0, r["text"][:9], r["n_chars"]) for r in got if r["page_id"] != 3) == [(0, "plain", 5), (1, "a b", 3), (1, "a b", 3), (2, "", 0)]
    assert next(r["text"] for r in got if r["page_id"] == 3).count("\n\n") == 39_999


def test_main_text_is_chosen_by_density():
    a, b, c, d = (" ".join([f"{x} words of a paragraph"] * 18) for x in "abcd")
    around = f"<body><div><p>{a}</p><p>{b}</p><article><p>{c}</p><p>{d}</p></article></div></body>"
    assert html_text.main_text(around) == "\n\n".join((a, b, c, d))
    links = "".join(f"<li><a href='/{x}'>{x} link</a></li>" for x in range(20))
    plain = f"<body><div><ul>{links}</ul></div><div><h1>T</h1><p>{a}</p><p>{b}</p></div><div><p>small print</p></div></body>"
    assert html_text.main_text(plain) == "\n\n".join(("T", a, b))


def brute_repeats(rows):
    seen, out = set(), []
    for t in rows:
        b = (t or "").encode()
        gone = bytearray(len(b))
        for k in range(len(b) - 99):
            w = b[k : k + 100]
            if w in seen:
                gone[k : k + 100] = b"\1" * 100
            else:
                seen.add(w)
        spans = sum(gone[k] and (k == 0 or not gone[k - 1]) for k in range(len(b)))
        out.append((len(b), sum(gone), spans, hashlib.sha256(bytes(x for x, y in zip(b, gone, strict=True) if not y)).hexdigest()))
    return out


@pytest.mark.parametrize("hot", [100_000, 3])
def test_repeats(spark, texts, hot):
    passage = "the common passage of many documents that goes on for well over one hundred bytes so that it counts, " * 2
    rows = [*ODD, *[*texts.values()][:70], passage + "tail one", "head " + passage, passage, "é" * 80, "x" + "é" * 80, *(f"{k} {passage}{k}" for k in range(8)), texts[3]]
    got = sorted(repeats.remove_repeats(frame(spark, rows), hot=hot).collect())
    for k, expected in enumerate(brute_repeats(rows)):
        assert tuple(got[k])[1:] == expected, k


def test_repeats_with_equal_ids_and_nulls(spark):
    p = "some passage " * 20
    got = {(r["doc_id"], r["n_bytes"], r["n_removed"]) for r in repeats.remove_repeats(frame(spark, [p, p, p + "x", "short"], [5, 5, None, 5])).collect()}
    own = brute_repeats([p + "x", p, p, "short"])  # the null id comes first, then the equal rows
    assert got == {(None, *own[0][:2]), (5, *own[1][:2]), (5, *own[2][:2]), (5, 5, 0)}
    assert repeats.remove_repeats(frame(spark, [])).count() == 0


def brute_hits(rows, items):
    def words(t):
        return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))

    patterns = defaultdict(set)
    for item, t in items:
        w = words(t)
        m = min(13, len(w))
        for k in range(len(w) - m + 1 if m else 0):
            patterns[tuple(w[k : k + m])].add(str(item))
    out = []
    for t in rows:
        w, hit, found = words(t), set(), set()
        for m in {len(p) for p in patterns}:
            for k in range(len(w) - m + 1):
                own = patterns.get(tuple(w[k : k + m]), set())
                if own:
                    hit |= set(range(k, k + m))
                    found |= own
        out.append((len(w), len(hit), sorted(found)))
    return out


@pytest.mark.parametrize("pass_bytes", [1 << 21, 300])
def test_decontamination(spark, sf, texts, pass_bytes):
    items = [(r["item_id"], r["text"]) for r in table(spark, sf, "benchmark").collect()][:12] + [(901, "Short item, three"), (902, "ONE"), (903, ""), (904, None), (905, "one two " * 9)]
    rows = [*ODD, *texts.values(), "a short ITEM three b", "one", "x one two one two one two one two one two one two one two one", items[0][1] + " " + items[0][1]]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {r["doc_id"]: r for r in decontamination.find_benchmark(frame(spark, rows), bench, pass_bytes=pass_bytes).collect()}
    for k, (n, hit, found) in enumerate(brute_hits(rows, items)):
        assert (got[k]["n_words"], got[k]["n_hit"], got[k]["items"]) == (n, hit, found), k
    clean = decontamination.decontaminate(frame(spark, rows), bench)
    assert clean.columns == frame(spark, []).columns and {r["doc_id"] for r in clean.collect()} == {k for k, (n, h, _) in enumerate(brute_hits(rows, items)) if not (h and 20 * h >= n)}
    assert decontamination.find_benchmark(frame(spark, ["a"]), bench.limit(0)).first()["n_hit"] == 0


def test_query_schemas(spark, sf):
    wanted = {
        "op1_": "doc_id bigint,n_chars bigint,edited_sha256 string,fingerprint string,edited_fingerprint string,near_edited double,near_next double",
        "op2_": "doc_id bigint,n_email bigint,n_ip bigint,n_card bigint,n_phone bigint,base_sha256 string,spans string",
        "op3_": "doc_id bigint,piece int,start bigint,length bigint,ids_crc32 bigint,sequence_id bigint,offset bigint",
        "op4_": "doc_id bigint,n_bytes bigint,n_tokens bigint,over_limit boolean",
        "op5_": "doc_id bigint,held_out boolean,lang_pred string,score double",
        "op6_": "doc_id bigint,class_id bigint",
        "op7_": "page_id bigint,url string,text string,n_chars bigint",
        "op8_": "doc_id bigint,n_bytes bigint,n_removed bigint,n_spans bigint,kept_sha256 string",
        "op9_": "doc_id bigint,n_words bigint,n_hit bigint,n_items bigint,items_sha256 string,contaminated boolean",
        "op10_": "doc_id bigint,held_out boolean,score double,predicted int",
    }
    for name, f in queries.queries().items():
        kinds = dict(f(spark, sf).dtypes)
        for part in next(v for k, v in wanted.items() if name.startswith(k)).split(","):
            column, kind = part.split(" ")
            assert kinds[column] == kind, (name, column)
