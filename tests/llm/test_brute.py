"""Operators that SQL cannot express, against slow versions written another way."""

import math
import zlib
from collections import Counter, defaultdict

import numpy as np
from progtext import _tokenizer_assets
import pytest
import regex
from test_llm import BASE, brute_classes, brute_hits, passes
from tokenizers import Tokenizer

import corpus_pipeline
from progtext.llm import fingerprints, languages, pii, quality
from progtext.runtime import table

M32, M64 = (1 << 32) - 1, (1 << 64) - 1


def slow_fingerprint(data):
    """Byte by byte with plain numbers: a window of seven bytes, a sum of mixed hashes for each piece."""
    if not data:
        return "3:::"
    rolls, mixes = [], []
    for k in range(len(data)):
        window = [data[j] if j >= 0 else 0 for j in range(k, k - 7, -1)]
        plain = sum(window)
        weighted = sum(x * (7 - back) for back, x in enumerate(window))
        shifted = 0
        for back, x in enumerate(window):
            shifted ^= (x << 5 * back) & M32
        rolls.append((plain + weighted + shifted) & M32)
        mix = (rolls[-1] + 1) * 0x9E3779B97F4A7C15 & M64
        mix ^= mix >> 29
        mixes.append(mix * 0x9E3779B97F4A7C15 & M64)

    def letters(block):
        pieces, own = [], 0
        for k, roll in enumerate(rolls):
            own = own + mixes[k] & M64
            if (roll + 1) % (1 << 32) % block == 0 or k == len(rolls) - 1:
                pieces.append(own)
                own = 0
        if len(pieces) > 64:
            pieces = [*pieces[:63], sum(pieces[63:]) & M64]
        return "".join(fingerprints.LETTERS[(p * 0x9E3779B97F4A7C15 & M64) >> 58] for p in pieces), len(pieces)

    def count(block):
        return sum((r + 1) % (1 << 32) % block == 0 or k == len(rolls) - 1 for k, r in enumerate(rolls))

    block = 3
    while block * 64 < len(data):
        block *= 2
    while count(block) < 6 and block > 3:
        block //= 2
    return f"{block}:" + ":".join(letters(block * t)[0] for t in (1, 2, 4))


def test_fingerprints_equal_a_slow_version(spark, sf):
    texts = [r["text"] or "" for r in table(spark, sf, "documents").collect()][:60]
    rng = np.random.default_rng(2)
    texts += ["", "a", "ab" * 50, "\0" * 40, "é" * 30, *("".join(chr(c) for c in rng.integers(32, 900, n)) for n in range(1, 400, 13))]
    for t in texts:
        assert fingerprints.fingerprint(t[:3000].encode()) == slow_fingerprint(t[:3000].encode())


def test_likeness_equals_an_edit_distance():
    def distance(a, b):  # insertions and removals only
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row[0] = row[0], i
            for j, y in enumerate(b, 1):
                last, row[j] = row[j], last if x == y else 1 + min(row[j], row[j - 1])
        return row[-1]

    rng = np.random.default_rng(3)
    for _ in range(60):
        a = "".join(rng.choice(list("ABCDE"), 40))
        b = "".join(c for c in a if rng.random() < 0.9)
        common = any(a[k : k + 5] in b for k in range(len(a) - 4))
        want = 1 - distance(a, b) / (len(a) + len(b)) if common else 0.0
        assert fingerprints.likeness(f"12:{a}:x:y", f"12:{b}:z:w") == pytest.approx(1.0 if a == b else want)
    assert fingerprints.likeness("3:ABCDEFGH:A:B", "48:ABCDEFGH:A:B") == 0.0


# ------------------------------------------------------------------ languages


def slow_vector(text, idf):
    """Counts of trigrams in a dictionary, logarithms and lengths one after another."""
    low = "".join(c if ord(c) >= 128 or "a" <= c <= "z" else " " for c in text.lower())
    raw = f" {low} ".encode()
    counts = Counter()
    for k in range(len(raw) - 2):
        code = (raw[k] << 16 | raw[k + 1] << 8 | raw[k + 2]) * 0x9E3779B1 & M32
        counts[code >> 20] += 1
    v = {b: math.log1p(n) * float(idf[b]) for b, n in counts.items()}
    size = math.sqrt(sum(x * x for x in v.values())) or 1.0
    return {b: x / size for b, x in v.items()}


def test_languages_equal_a_slow_search(spark, sf):
    docs = table(spark, sf, "documents")
    rows = docs.collect()
    train = [r for r in rows if r["lang"] is not None and r["text"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 4 != 2]
    wanted = np.zeros(languages.BUCKETS)
    for r in train:
        for b in slow_vector(r["text"], np.ones(languages.BUCKETS)):
            wanted[b] += 1
    named = docs.where(~languages.held_out()).where("text is not null and lang is not null").select("doc_id", "text", "lang")
    idf, langs, centroids, reach = languages.fit(named)
    assert np.allclose(idf, np.log((1 + len(train)) / (1 + wanted)) + 1, atol=1e-5)
    got = {r["doc_id"]: r for r in languages.identify(docs).collect()}
    for r in rows[:120]:
        if not r["text"] or not regex.search(r"\p{L}", r["text"]):
            assert got[r["doc_id"]]["lang_pred"] == "und"
            continue
        v = slow_vector(r["text"], idf)
        cosines = [sum(x * float(c[b]) for b, x in v.items()) for c in centroids]
        best = {name: max(x for x, n in zip(cosines, langs, strict=True) if n == name) for name in set(langs)}
        ordered = sorted(best.values(), reverse=True)
        if len(ordered) > 1 and ordered[0] - ordered[1] < 1e-5:
            continue
        assert got[r["doc_id"]]["lang_pred"] == max(best, key=best.get)
        nearest = int(np.argmax(cosines))
        if abs(cosines[nearest] - reach[nearest]) > 1e-4:
            assert got[r["doc_id"]]["rejected"] == (cosines[nearest] < reach[nearest])
        heat = sum(math.exp((x - ordered[0]) / 0.05) for x in best.values())
        assert got[r["doc_id"]]["score"] == pytest.approx((0.5 if got[r["doc_id"]]["rejected"] else 1.0) / heat, abs=1e-3)


# ------------------------------------------------------------------ personal data

KINDS = ("email", "ip", "card", "phone", "secret")
SPACE = " \t\n\x0b\f\r"


def shape_of(v):
    out = regex.sub(r"[0-9]++\p{L}[\p{L}0-9]*+|\p{L}++[0-9][\p{L}0-9]*+", "§", v)
    return regex.sub("[0-9]++", "0", regex.sub(r"\p{L}++", "a", out)), math.floor(math.log2(len(v) + 0.5))


def mentions_of(text, pattern):
    """(start, end, value, one, two, after): what looks like an identifier, and the words around up to the next ones."""
    found = [(m.start(), m.end()) for m in regex.finditer(pattern, text)]
    edges = [0, *(x for se in found for x in se), len(text)]
    out = []
    for k, (s, e) in enumerate(found):
        before, behind = text[edges[2 * k] : s], text[e : edges[2 * k + 3]]
        one = regex.search(r"(?<!\S)(\S++)\s++[\"'<\[{(]*+$", before)
        two = regex.search(r"(?<!\S)(\S++)\s++(\S++)\s++[\"'<\[{(]*+$", before)
        after = regex.search(r"^[^\s\p{L}\p{N}]*+\s++(\S++)", behind)
        out.append((s, e, text[s:e], one[1].lower() if one else "", f"{two[1]} {two[2]}".lower() if two else "", after[1].lower() if after else ""))
    return out


def base_spans(text):
    return [(KINDS.index(kind), m.start(), m.end()) for kind, p in BASE.items() for m in regex.finditer(p, text) if passes(kind, m[0])]


def slow_spans(texts, rounds=3, least=0.6, support=3):
    """Base and added spans of every text, by dictionaries."""
    base = [base_spans(t) for t in texts]
    rest, edges = [], defaultdict(lambda: [0, False])
    forms = defaultdict(set)

    def around(one, two, after):
        parts = [("l", one)] if one else []
        parts += [("ll", two)] if two else []
        parts += [("r", after)] if after else []
        return parts + ([("lr", one, after)] if one and after else [])

    def note(parts, k, value, seed):
        for p in parts:
            edges[p, k, value][0] += 1
            edges[p, k, value][1] |= seed

    waiting = []
    for d, t in enumerate(texts):
        words = mentions_of(t, pii.MENTION)
        if regex.search(r"[0-9][().-]{0,2} [ ().-]{0,2}[0-9]{2}", t):
            for m in mentions_of(t, pii.SPACED):
                kinds = lambda v: [k for k, kind in enumerate(KINDS) if regex.search(pii.SHAPES[kind], v)]
                if " " in m[2] and kinds(m[2]) and not kinds(m[2].split(" ")[0]):
                    words.append(m)
        for s, e, v, *sides in words:
            own = [b for b in base[d] if b[1] < e and b[2] > s]
            parts = around(*sides)
            if own:
                if " " not in v:
                    for k, bs, be in own:
                        if 0 <= bs - s <= 1:
                            note(parts, k, t[bs:be], True)
                            forms[shape_of(t[bs:be]), k].add(t[bs:be])
                continue
            front = 0 if " " in v else len(regex.match(r"[\"'(<\[{]*+", v)[0])
            bare = v if " " in v else regex.sub(r"[^\p{L}\p{N}+/=_-]++$", "", v[front:])
            if not bare:
                continue
            key = bool(regex.search(pii.SECRET_SEED, bare))
            if key:
                note(parts, 4, bare, True)
                forms[shape_of(bare), 4].add(bare)
            waiting.append((d, s + front, s + front + len(bare), parts, bare, key))
    known = defaultdict(set)
    for (form, k), values in forms.items():
        if len(values) >= support:
            known[form].add(k)
    for d, s, e, parts, bare, key in waiting:
        for k in {k for k, kind in enumerate(KINDS) if regex.search(pii.SHAPES[kind], bare)} | known[shape_of(bare)]:
            rest.append((d, s, e, k, parts))
            if not (k == 4 and key):
                note(parts, k, bare, False)
    different = defaultdict(set)
    for p, k, value in edges:
        different[p, k].add(value)
    live = {x: n for x, n in edges.items() if len(different[x[0], x[1]]) >= support}
    reached = {(k, v) for (_, k, v), (_, seed) in live.items() if seed}
    for turn in range(rounds):
        near = Counter((p, k) for p, k, v in live if (k, v) in reached)
        near = {x for x, n in near.items() if n >= support}
        if turn + 1 < rounds:
            reached |= {(k, v) for p, k, v in live if (p, k) in near}
    live = {x: n for x, n in live.items() if (x[0], x[1]) in near}
    met = Counter()
    for t in texts:
        w = regex.split(f"[{SPACE}]+", t.lower())
        for k, x in enumerate(w):
            met["l", x] += 1
            if k + 1 < len(w):
                met["ll", f"{x} {w[k + 1]}"] += 1
            if k + 2 < len(w):
                met["lr", x, w[k + 2]] += 1
    score = {x: float(seed) for x, (_, seed) in live.items()}
    for turn in range(rounds):
        mass, places, good = Counter(), Counter(), Counter()
        for x, (n, _) in live.items():
            mass[x[:2]] += score[x] * n
            places[x[:2]] += n
            good[x[:2]] += score[x] >= least
        trust = {q: mass[q] / max(met[("l", *q[0][1:]) if q[0][0] == "r" else q[0]], places[q]) for q in places if good[q] >= support}
        if turn + 1 < rounds:
            doubt = defaultdict(lambda: 1.0)
            for x, (_, seed) in live.items():
                if not seed and x[:2] in trust:
                    doubt[x[1:]] *= max(1e-9, 1 - trust[x[:2]])
            score = {x: 1.0 if seed else 1 - doubt[x[1:]] for x, (_, seed) in live.items()}
    trusted = {q for q, c in trust.items() if c >= least}
    added = defaultdict(set)
    for d, s, e, k, parts in rest:
        if any((p, k) in trusted for p in parts):
            added[d].add((k, s, e))
    return [(sorted(base[d]), sorted(added[d])) for d in range(len(texts))]


def contexts_in(rng):
    """Texts with identifiers in contexts of all kinds, two hops, decoys and secrets."""
    prose = [f"w{chr(97 + k // 26)}{chr(97 + k % 26)}" for k in range(120)]
    rows = []
    for k in range(160):
        value = [f"+1 (4{k % 90 + 10}) 555-{1000 + k}", f"p{k}@mail{k % 7}.example.com", f"10.{k % 200}.{k % 7}.{k % 250}", f"428-555-9{k:03d}", f"p{k}(at)host", "".join(rng.choice(list("0123456789abcdef"), 40))][k % 6]
        frame = [["call on {}", "{} (mobile)", "tel. {}"], ["write to {}", "{} (mailbox)", "mail {} today"], ["host {} up", "from {}", "at {}"], ["call on {}", "tel. {}", "phone is {}"], ["write to {}", "{} (mailbox)", "lot {}"], ['key = "{}"', "token: {}", "commit {}"]][k % 6][int(rng.integers(3))]
        rows.append(" ".join([*rng.choice(prose, 5), frame.format(value), *rng.choice(prose, 5)]))
    return rows


@pytest.mark.parametrize("seed", [1, 2])
def test_discovered_spans_equal_a_slow_version(spark, sf, seed):
    texts = contexts_in(np.random.default_rng(seed)) + [r["text"] or "" for r in table(spark, sf, "documents").collect()][:100]
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r for r in pii.find(rows).collect()}
    want = slow_spans(texts)
    assert sum(len(a) for _, a in want) > 20
    for k, (base, added) in enumerate(want):
        assert [tuple(x) for x in got[k]["base"]] == base
        assert [tuple(x) for x in got[k]["added"]] == added, (k, texts[k])


# ------------------------------------------------------------------ the pipeline


def test_the_pipeline_equals_its_stages_by_brute_force(spark, sf):
    docs = {r["doc_id"]: r["text"] for r in table(spark, sf, "documents").collect()}
    bench = [(r["item_id"], r["text"]) for r in table(spark, sf, "benchmark").collect()]
    good = {r["doc_id"] for r in quality.score_documents(table(spark, sf, "documents"), table(spark, sf, "labels")).collect() if r["score"] >= 0.3}
    left = sorted(good)
    top = brute_classes([docs[k] for k in left])
    left = [k for at, k in enumerate(left) if top[at] == at]
    left = [k for k, (n, hit, _) in zip(left, brute_hits([docs[k] for k in left], bench), strict=True) if not (hit and 20 * hit >= n)]
    spans = slow_spans([docs[k] or "" for k in left])
    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    whole = {}
    for k, (base, added) in zip(left, spans, strict=True):
        text, out, pos = docs[k] or "", [], 0
        for s, e, kind in sorted((s, e, kind) for kind, s, e in [*base, *added]):
            if s >= pos:
                out += [text[pos:s], f"[{KINDS[kind].upper()}]"]
            pos = max(pos, e)
        whole[k] = [*library.encode("".join(out) + text[pos:], add_special_tokens=False).ids, 0]
    pieces = defaultdict(list)
    bins = defaultdict(int)
    for r in corpus_pipeline.run(spark, sf).collect():
        pieces[r["doc_id"]].append(r)
        bins[r["sequence_id"]] += r["length"]
    assert set(pieces) == set(whole)
    for k, ids in whole.items():
        own = sorted(pieces[k], key=lambda r: r["piece"])
        assert sum(r["length"] for r in own) == len(ids)
        for r in own:
            assert zlib.crc32(np.array(ids[r["start"] : r["start"] + r["length"]], "<u4").tobytes()) == r["ids_crc32"]
    assert max(bins.values()) <= 2048 and len(bins) <= -(-sum(map(len, whole.values())) // 2048) + 1
