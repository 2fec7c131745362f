"""Nulls, empty and very long texts, ties, repeated rows, empty tables and clashing names, for every operator and stage."""

import hashlib
import zlib
from collections import Counter

import numpy as np
from progtext import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline
from progtext.llm import decontamination, fingerprints, languages, near_duplicates, packing, pii, quality, repeats, token_counts
from progtext.runtime import table

#: Names that operators use inside, beside those of the table.
CLASHES = ["id", "th", "node", "n", "spans", "items", "key", "stats", "score", "text_key", "base", "words", "band", "label", "own", "fold", "rank", "salt", "g", "pos", "c0", "__key", "kept_id", "masked", "bucket", "guest", "lang_pred"]
TEXTS = [(1, "Plain text of some words that goes on for a while, so that it is a text."), (2, None), (3, ""), (4, " \n"), (5, "x"), (6, "Plain text of some words that goes on for a while, so that it is a text."), (None, "Another text without an id."), (6, "Plain text of some words that goes on for a while, so that it is a text."), (7, "mail a@b.co or 10.0.0.1 now"), (8, "\u0000 control \u0001")]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"`{c}` int" for c in CLASHES)


def odd(spark, rows=TEXTS):
    return spark.createDataFrame([(i, t, "en" if k % 3 else None, None, len(t or ""), *range(len(CLASHES))) for k, (i, t) in enumerate(rows)], SCHEMA)


def applied(spark, sf):
    """Each operator over documents, and what its rows are named by."""
    labels, bench = table(spark, sf, "labels"), table(spark, sf, "benchmark")
    return {
        "op1": fingerprints.fingerprint_pairs,
        "op2": lambda d: pii.report(pii.find(d)),
        "op3": packing.pack,
        "op4": token_counts.count_tokens,
        "op5": languages.identify,
        "op6": lambda d: near_duplicates.report(near_duplicates.classify(d)),
        "op8": repeats.remove_repeats,
        "op9": lambda d: decontamination.find_benchmark(d, bench),
        "op10": lambda d: quality.score_documents(d, labels),
    }


@pytest.mark.parametrize("name", ["op1", "op2", "op3", "op4", "op5", "op6", "op8", "op9", "op10"])
def test_operators_take_any_rows(spark, sf, name):
    operator = applied(spark, sf)[name]
    rows = [tuple(r) for r in operator(odd(spark)).collect()]
    assert Counter(r[0] for r in rows) == Counter(i for i, _ in TEXTS)
    plain = [tuple(r) for r in operator(odd(spark).select("doc_id", "text", "lang")).collect()]
    if name not in ("op1", "op3"):  # these depend on the order of equal ids
        assert Counter(map(repr, rows)) == Counter(map(repr, plain))
        twice = [r for r in rows if r[0] == 6]
        assert len(twice) == 2 and (name == "op8" or len(set(map(repr, twice))) == 1 or name == "op6")
    assert operator(odd(spark, [])).count() == 0


@pytest.mark.parametrize("stage", range(4))
def test_stages_take_any_rows(spark, sf, stage):
    name, function = corpus_pipeline.STAGES[stage]
    docs = odd(spark)
    kept = function(spark, docs, sf)
    assert kept.columns == docs.columns and kept.dtypes == docs.dtypes
    given, got = Counter(map(tuple, docs.collect())), Counter(map(tuple, kept.collect()))
    unmasked = Counter({tuple([r[0], *r[5:]]): n for r, n in got.items()})
    assert all(n <= sum(m for g, m in given.items() if (g[0], *g[5:]) == r) for r, n in unmasked.items())
    if name == "near_duplicates":
        assert sorted(r[0] or 0 for r in got) == [0, 1, 2, 4, 5, 7, 8] and set(got.values()) == {1}
    elif name == "personal_data":
        assert sum(got.values()) == len(TEXTS) and any(r[1] == "mail [EMAIL] or [IP] now" and r[4] == 24 for r in got)
        assert {r[0] for r in got if r[1] is None} == {2}
    elif name == "decontamination":
        assert got == given
    else:
        assert set(got) <= set(given) and all(n == given[r] for r, n in got.items())
    assert function(spark, odd(spark, []), sf).count() == 0


def test_the_pipeline_takes_any_rows(spark, sf):
    docs = odd(spark)
    for _, function in corpus_pipeline.STAGES:
        docs = function(spark, docs, sf)
    ids = {r["doc_id"] for r in docs.collect()}
    assert ids <= {i for i, _ in TEXTS}


@pytest.fixture(scope="module")
def long_rows():
    """Texts beyond every segment: 5 MB of words, the same with edits, and 4.5 MB without a blank."""
    rng = np.random.default_rng(8)
    words = np.array(["".join(rng.choice(list("abcdefghijklmnop"), k % 9 + 1)) for k in range(4000)])
    own = words[rng.integers(0, 4000, 900_000)]
    edited = own.copy()
    edited[rng.integers(0, 900_000, 9000)] = "edited"
    return [(1, " ".join(own.tolist())), (2, " ".join(edited.tolist())), (3, "ab" * 2_250_000), (4, "short text of a few words")]


def test_very_long_texts(spark, sf, long_rows):
    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    docs = spark.createDataFrame(long_rows, "doc_id long, text string").withColumn("lang", F.lit("en"))
    texts = dict(long_rows)
    ids = {k: library.encode(t, add_special_tokens=False).ids for k, t in texts.items()}
    assert {r["doc_id"]: (r["n_bytes"], r["n_tokens"]) for r in token_counts.count_tokens(docs).collect()} == {k: (len(t), len(ids[k])) for k, t in texts.items()}
    for r in packing.pack(docs).collect():
        part = np.array([*ids[r["doc_id"]], 0][r["start"] : r["start"] + r["length"]], "<u4").tobytes()
        assert zlib.crc32(part) == r["ids_crc32"] and r["length"] <= 2048
    prints = {r["doc_id"]: r for r in fingerprints.fingerprint_pairs(docs).collect()}
    assert all(prints[k]["n_chars"] == len(t) and prints[k]["fingerprint"] == fingerprints.fingerprint(t.encode()) for k, t in texts.items())
    classes = {r["id"]: r["class_id"] for r in near_duplicates.classify(docs).collect()}
    assert near_duplicates.similarity(*(near_duplicates.shingles(texts[k]) for k in (1, 2))) > 0.8 and classes == {1: 1, 2: 1, 3: 3, 4: 4}
    assert all(r["n_words"] == len(texts[r["doc_id"]].split()) for r in decontamination.find_benchmark(docs, table(spark, sf, "benchmark")).collect())
    assert languages.identify(docs).count() == quality.score_documents(docs, table(spark, sf, "labels")).count() == 4
    assert {r["doc_id"]: r["n_added"] for r in pii.report(pii.find(docs)).collect()} == dict.fromkeys(texts, 0)


def test_repeats_in_texts_longer_than_a_buffer(spark):
    rng = np.random.default_rng(9)
    raw = rng.choice(list(b"abcdefgh \n"), 1_300_000).astype(np.uint8).tobytes().decode()
    rows = [(1, raw), (2, raw[:300_000] + "cut" + raw[400_000:]), (3, raw[1_048_500:1_048_700])]
    got = {r["doc_id"]: tuple(r)[1:] for r in repeats.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    seen: set[bytes] = set()
    for k, t in rows:
        b = np.frombuffer(t.encode(), np.uint8)
        gone = np.zeros(len(b) + 1, np.int32)
        whole = b.tobytes()
        for a in range(len(whole) - 99):
            w = hashlib.blake2b(whole[a : a + 100], digest_size=12).digest()
            if w in seen:
                gone[a] += 1
                gone[a + 100] -= 1
            else:
                seen.add(w)
        out = np.cumsum(gone)[:-1] > 0
        spans = int((out & ~np.concatenate(([False], out[:-1]))).sum())
        assert got[k] == (len(b), int(out.sum()), spans, hashlib.sha256(b[~out].tobytes()).hexdigest())
