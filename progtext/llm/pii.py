"""Personal data by bootstrapped contextual extraction, in DataFrame functions only.

Seeds are the spans of four base patterns (email, ip, card, phone) and, for a fifth kind that has no base pattern
(secret: keys and tokens), long hexadecimal words. The words around a seed give lexical patterns of several lengths: the
word before, the two words before, the word after, and the words on both sides. A pattern's confidence is the summed
score of what stands in its place over all its occurrences in the corpus; an unseen identifier-like word has the score
1 - prod(1 - confidence) over the patterns around its occurrences. Scores and confidences are computed in turn for a few
rounds; words in the place of patterns of high confidence are added to the spans, if they have the shape of an identifier
of the kind: a given loose one, or one that enough seeds have. In each round a context becomes a pattern if enough values
that are seeds or have a high score by then stand in it, so patterns are reached from seeds over several hops. Base spans
always stay; secrets are only ever found by patterns.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from progtext.runtime import scratch, written

KINDS = ("email", "ip", "card", "phone")
#: With the kind that only patterns find.
ALL_KINDS = (*KINDS, "secret")
SECRET = len(KINDS)
# The base patterns. Possessive quantifiers and look-behinds keep them linear; matches are the same.
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[ -]?[0-9]){12,}+",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
HINTS = {"email": "@", "ip": ".", "card": None, "phone": "+"}
_BYTE = "0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])"
#: A word that may be an identifier, and what unseen identifiers of each kind look like as a whole.
MENTION = r"(?<!\S)[^\s0-9@]*+[0-9@]\S*+"
#: Runs of digits with blanks, brackets, dots and hyphens between them; groups after the first have two digits at least.
SPACED = r"(?<![^\s\"'<\[{(])[(+]{0,2}+[0-9]++(?:[ ().-]{1,3}+[0-9]{2,}+)*+"
#: The last word before a mention, the last two, and the first word after it; they may be as long and as far from it as they like.
BEFORE = r"(?<!\S)(\S++)\s++[\"'<\[{(]*+$"
TWO_BEFORE = r"(?<!\S)(\S++\s++\S++)\s++[\"'<\[{(]*+$"
AFTER = r"^[^\s\p{L}\p{N}]*+\s++(\S++)"
SHAPES = {
    "email": r"^[^\s@]+@[^\s@]+$|^[^\s@]+[\[(]at[\])][^\s@]+$",
    "ip": r"^[0-9]{1,3}([.:][0-9]{1,3}){3}$|^[0-9a-fA-F]{0,4}(:[0-9a-fA-F]{0,4}){3,7}$",
    "card": r"^[0-9]([ .-]?[0-9]){11,18}$",
    "phone": r"^[(+]{0,2}[0-9]([ ().-]{0,3}[0-9]){6,14}$",
    "secret": r"^(?=[^0-9]*[0-9])(?=[^A-Za-z]*[A-Za-z])[A-Za-z0-9_+/=-]{16,}$",
}
#: Seeds of the kind without a base pattern.
SECRET_SEED = r"^(?=[^0-9]*[0-9])(?=[^A-Fa-f]*[A-Fa-f])[0-9A-Fa-f]{32,}$"
CHUNK = 64
#: So many grams are broadcast at most (8 bytes each), more are joined by a shuffle; the result is the same.
FEW = 1_000_000


def _positions(found: Column, gaps: Column) -> Column:
    """array<struct<s,e>> of matches, given the matches and the lengths of the text between them; in chunks, so that
    the cost of growing arrays stays linear."""
    empty = F.array().cast("array<struct<s:int,e:int>>")

    def chunk(c: Column) -> Column:
        m, g = F.slice(found, c * CHUNK + 1, CHUNK), F.slice(gaps, c * CHUNK + 1, CHUNK)
        zero = F.struct(F.lit(0).alias("pos"), empty.alias("out"))

        def step(acc: Column, k: Column) -> Column:
            s = acc["pos"] + F.get(g, k)
            e = s + F.length(F.get(m, k))
            return F.struct(e.alias("pos"), F.array_append(acc["out"], F.struct(s.alias("s"), e.alias("e"))).alias("out"))

        return F.aggregate(F.sequence(F.lit(0), F.size(m) - 1), zero, step)

    parts = F.transform(F.sequence(F.lit(0), F.floor((F.size(found) - 1) / CHUNK).cast("int")), chunk)
    start = F.struct(F.lit(0).alias("pos"), F.array().cast("array<array<struct<s:int,e:int>>>").alias("out"))

    def join(acc: Column, part: Column) -> Column:
        moved = F.transform(part["out"], lambda x: F.struct((x["s"] + acc["pos"]).alias("s"), (x["e"] + acc["pos"]).alias("e")))
        return F.struct((acc["pos"] + part["pos"]).alias("pos"), F.array_append(acc["out"], moved).alias("out"))

    return F.when(F.size(found) > 0, F.flatten(F.aggregate(parts, start, join)["out"])).otherwise(empty)


def _luhn(match: Column) -> Column:
    digits = F.reverse(F.regexp_replace(match, "[^0-9]", ""))

    def add(acc: Column, k: Column) -> Column:
        d = F.substring(digits, k, F.lit(1)).cast("int")
        twice = F.when(d > 4, 2 * d - 9).otherwise(2 * d)
        return acc + F.when(k % 2 == 0, twice).otherwise(d)

    n = F.length(digits)
    return n.between(13, 19) & (F.aggregate(F.sequence(F.lit(1), n), F.lit(0), add) % 10 == 0)


def _passes(kind: str, match: Column) -> Column:
    if kind == "ip":
        return match.rlike(rf"^{_BYTE}(?:\.{_BYTE}){{3}}$")
    if kind == "card":
        return _luhn(match)
    if kind == "phone":
        return F.length(F.regexp_replace(match, "[^0-9]", "")).between(9, 15)
    return F.lit(True)


def _passing(kind: str):
    return lambda x: _passes(kind, x["v"])


def _as_kind(k: int):
    return lambda x: F.struct(F.lit(k).alias("k"), x["s"].alias("s"), x["e"].alias("e"), F.xxhash64(x["v"]).alias("h"), form(x["v"]).alias("form"))


def form(value: Column) -> Column:
    """The shape of a value: mixed runs of letters and digits, letters and digits each become one sign; and its size class."""
    mixed = F.regexp_replace(value, r"(?:[0-9]++\p{L}|\p{L}++[0-9])[\p{L}0-9]*+", "\u00a7")
    return F.concat(F.regexp_replace(F.regexp_replace(mixed, r"\p{L}++", "a"), "[0-9]++", "0"), F.lit("/"), F.floor(F.log2(F.length(value) + 0.5)).cast("string"))


def _of_kind(k: int):
    return lambda x: x["k"] == k


def with_base(df: DataFrame, text: str) -> DataFrame:
    """Adds __b_<kind>: array<struct<s,e,v>> of the base spans of the text column."""
    found = df
    for kind in KINDS:
        pattern, hint = PATTERNS[kind], HINTS[kind]
        has = F.col(text).contains(hint) if hint else F.col(text).rlike("[0-9]")
        found = found.withColumns({f"__m_{kind}": F.when(has, F.regexp_extract_all(text, F.lit(pattern), F.lit(0))).otherwise(F.array().cast("array<string>"))})
    gaps = {f"__g_{kind}": F.when(F.size(f"__m_{kind}") > 0, F.transform(F.split(F.col(text), PATTERNS[kind], -1), F.length)).otherwise(F.array().cast("array<int>")) for kind in KINDS}
    found = found.withColumns(gaps)
    found = found.withColumns({f"__p_{kind}": _positions(F.col(f"__m_{kind}"), F.col(f"__g_{kind}")) for kind in KINDS})
    spans = {}
    for kind in KINDS:
        both = F.zip_with(F.col(f"__p_{kind}"), F.col(f"__m_{kind}"), lambda p, m: F.struct(p["s"].alias("s"), p["e"].alias("e"), m.alias("v")))
        spans[f"__b_{kind}"] = F.filter(both, _passing(kind))
    return found.withColumns(spans).drop(*(f"__{x}_{kind}" for x in "mgp" for kind in KINDS))


def with_mentions(df: DataFrame, text: str, pattern: str = MENTION, hint: str = "[0-9@]", name: str = "__words") -> DataFrame:
    """Adds ``name``: array<struct<s,e,v,one,two,after>> of what looks like an identifier with the lower-cased words around each."""
    found = df.withColumn("__m", F.when(F.col(text).rlike(hint), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))).otherwise(F.array().cast("array<string>")))
    found = found.withColumn("__segments", F.when(F.size("__m") > 0, F.split(F.col(text), pattern, -1)).otherwise(F.array().cast("array<string>")))
    two = lambda x: F.regexp_replace(F.lower(F.regexp_extract(x, TWO_BEFORE, 1)), r"\s++", " ")
    around = lambda x: F.struct(F.lower(F.regexp_extract(x, BEFORE, 1)).alias("one"), two(x).alias("two"), F.lower(F.regexp_extract(x, AFTER, 1)).alias("after"))
    found = found.withColumn("__around", F.transform("__segments", around))
    found = found.withColumn("__g", F.transform("__segments", F.length)).drop("__segments")
    found = found.withColumn("__p", _positions(F.col("__m"), F.col("__g")))
    sides = F.zip_with(F.slice("__around", F.lit(1), F.greatest(F.size("__m"), F.lit(0))), F.slice("__around", F.lit(2), F.greatest(F.size("__m"), F.lit(0))), lambda l, r: F.struct(l["one"].alias("one"), l["two"].alias("two"), r["after"].alias("after")))
    places = F.zip_with("__p", "__m", lambda p, m: F.struct(p["s"].alias("s"), p["e"].alias("e"), m.alias("v")))
    words = F.zip_with(places, sides, lambda p, c: F.struct(p["s"].alias("s"), p["e"].alias("e"), p["v"].alias("v"), c["one"].alias("one"), c["two"].alias("two"), c["after"].alias("after")))
    return found.withColumn(name, words).drop("__m", "__around", "__g", "__p")


def patterns_around() -> Column:
    """array<struct<p, gram, first>> of the contexts (one, two, after) of a mention: which pattern, what to count for it,
    and the first word of that. Grams are words, pairs of neighbours, and pairs with one word between."""
    one, two, after = F.col("one"), F.col("two"), F.col("after")
    head, tail = F.substring_index(two, " ", 1), F.substring_index(two, " ", -1)

    def pattern(given: Column, kind: str, gram: Column, first: Column, *words: Column) -> Column:
        return F.when(given, F.struct(F.xxhash64(F.lit(kind), *words).alias("p"), gram.alias("gram"), F.xxhash64(first).alias("first")))

    parts = [pattern(one != "", "before", F.xxhash64(one), one, one), pattern(two != "", "two before", _pair(head, tail), head, two)]
    parts += [pattern(after != "", "after", F.xxhash64(after), after, after), pattern((one != "") & (after != ""), "both sides", _around(one, after), one, one, after)]
    return F.filter(F.array(*parts), lambda x: x.isNotNull())


def _pair(a: Column, b: Column) -> Column:
    return F.xxhash64(F.lit("pair"), a, b)


def _around(a: Column, b: Column) -> Column:
    return F.xxhash64(F.lit("around"), a, b)


def count_grams(texts: DataFrame, edges: DataFrame) -> DataFrame:
    """gram, met: how often each gram of ``edges`` (gram, first) occurs in the texts.

    Words go on with their two successors only if they begin a gram.
    """
    grams, firsts = (written(edges.select(c).distinct(), narrow=True) for c in ("gram", "first"))
    few = grams.count() <= FEW
    grams, firsts = (F.broadcast(x) if few else x for x in (grams, firsts))
    words = texts.select(F.split(F.lower("text"), r"\s+").alias("w"))
    after = lambda k: F.slice("w", F.lit(k), F.size("w"))
    rows = words.select(F.inline(F.arrays_zip(F.col("w").alias("a"), after(2).alias("b"), after(3).alias("c")))).toDF("a", "b", "c")
    rows = rows.withColumn("first", F.xxhash64("a")).join(firsts, "first", "left_semi")
    met = rows.select(F.explode(F.array("first", _pair(F.col("a"), F.col("b")), _around(F.col("a"), F.col("c")))).alias("gram"))
    return met.join(grams, "gram").groupBy("gram").agg(F.count("*").alias("met"))


def _shaped(value: Column) -> Column:
    """Kinds whose shape a value has."""
    return F.filter(F.array(*(F.when(value.rlike(SHAPES[kind]), F.lit(k)) for k, kind in enumerate(ALL_KINDS))), lambda x: x.isNotNull())


def _spaced(x: Column) -> Column:
    """Whether a mention of more than one word has a shape that its first word alone has not."""
    return x["v"].contains(" ") & (F.size(_shaped(x["v"])) > 0) & (F.size(_shaped(F.substring_index(x["v"], " ", 1))) == 0)


def _all_spans() -> Column:
    return F.concat(*(F.transform(F.col(f"__b_{kind}"), _as_kind(k)) for k, kind in enumerate(KINDS)))


def trusted_patterns(mentions: DataFrame, texts: DataFrame, rounds: int, least: float, support: int) -> DataFrame:
    """(p, k): patterns of enough confidence. ``mentions``: around (see ``patterns_around``), k, value, seed; ``texts``: one column, text."""
    edges = mentions.select(F.inline("around"), "k", "value", "seed").groupBy("p", "gram", "first", "k", "value").agg(F.count("*").alias("n"), F.max(F.col("seed").cast("int")).alias("seed"))
    enough = edges.groupBy("p", "k").agg(F.count("*").alias("different")).where(F.col("different") >= support)
    edges = written(edges.join(enough.select("p", "k"), ["p", "k"], "left_semi"), narrow=True)
    # what can be reached from seeds in so many rounds: patterns around enough reached values, then the values in their places
    reached = edges.where("seed = 1").select("k", "value").distinct()
    for turn in range(rounds):
        near = edges.join(reached, ["k", "value"], "left_semi").groupBy("p", "k").agg(F.count("*").alias("different")).where(F.col("different") >= support)
        near = written(near.select("p", "k"), narrow=True)
        if turn + 1 < rounds:
            reached = written(reached.unionByName(edges.join(near, ["p", "k"], "left_semi").select("k", "value")).distinct(), narrow=True)
    edges = written(edges.join(near, ["p", "k"], "left_semi"), narrow=True)
    met = count_grams(texts, edges)
    edges = written(edges.join(met, "gram", "left").withColumn("met", F.coalesce("met", F.lit(0))), narrow=True)
    scored = edges.withColumn("score", F.col("seed").cast("double"))
    for turn in range(rounds):
        trusted = F.count_if(F.col("score") >= least) >= support
        met_all = F.greatest(F.max("met"), F.sum("n"))  # mentions of several words are not among the grams
        patterns = scored.groupBy("p", "k").agg((F.sum(F.col("score") * F.col("n")) / met_all).alias("confidence"), trusted.alias("admitted")).where("admitted")
        if turn + 1 < rounds:
            doubt = edges.where("seed = 0").join(patterns, ["p", "k"]).groupBy("k", "value").agg((1 - F.exp(F.sum(F.log(F.greatest(F.lit(1e-9), 1 - F.col("confidence")))))).alias("found"))
            scored = edges.join(doubt, ["k", "value"], "left").withColumn("score", F.when(F.col("seed") == 1, 1.0).otherwise(F.coalesce("found", F.lit(0.0))))
            scored = written(scored.select(*edges.columns, "score"), narrow=True)
    return written(patterns.where(F.col("confidence") >= least).select("p", "k"), narrow=True)


def _hidden(value: Column, share: float) -> Column:
    """Whether a seed value is held back, by its hash."""
    return F.pmod(F.xxhash64(value, F.lit("hidden")), F.lit(1000)) < round(1000 * share)


def find(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", rounds: int = 3, least: float = 0.6, support: int = 3, hide: float = 0.0) -> DataFrame:
    """doc_id, text_key, base and added: arrays of (k, s, e), k the place in ALL_KINDS, sorted, code points, end exclusive.

    Null and empty texts have no spans; rows with equal id and text get equal results; an empty table gives an empty
    result; other columns are not read. A pattern needs ``support`` different values that are seeds or were found in an
    earlier round, and so does a shape that seeds give. ``hide`` is for measuring discovery: that share of the different
    seed values is not used as seeds, and ``added`` tells which of them patterns find (base spans are the same).
    """
    source = df.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    rows = with_mentions(with_base(source, "text"), "text")
    rows = with_mentions(rows, "text", SPACED, r"[0-9][().-]{0,2} [ ().-]{0,2}[0-9]{2}", "__spaced")
    rows = rows.withColumn("base", _all_spans()).withColumn("__words", F.concat("__words", F.filter("__spaced", _spaced)))
    rows = written(rows.select("doc_id", F.xxhash64("text").alias("text_key"), F.array_sort("base").alias("base"), F.col("__words").alias("words")))
    lone = rows.where(F.size("words") > 0).select("doc_id", "text_key", "base", F.inline("words")).withColumn("around", patterns_around())
    own = F.filter("base", lambda b: (b["s"] < F.col("e")) & (b["e"] > F.col("s")) & ~_hidden(b["h"], hide))
    lone = lone.withColumn("own", own)
    # a word in which a base span begins is a seed of its kind; other words inside a base span are neither
    seeds = lone.where((F.size("own") > 0) & ~F.col("v").contains(" ")).select("around", F.explode("own").alias("b"), "s", "v", "e").where(F.col("b.s") >= F.col("s"))
    seeds = seeds.where(F.col("b.s") - F.col("s") <= 1).select("around", F.col("b.k").alias("k"), F.col("b.h").alias("value"), F.col("b.form").alias("form"), F.lit(True).alias("seed"))
    spaced = F.col("v").contains(" ")
    front = F.when(spaced, 0).otherwise(F.length(F.regexp_extract("v", r"^[\"'(<\[{]*+", 0)))
    bare = F.when(spaced, F.col("v")).otherwise(F.regexp_replace(F.regexp_replace("v", r"^[\"'(<\[{]++", ""), r"[^\p{L}\p{N}+/=_-]++$", ""))
    rest = lone.where(F.size("own") == 0).withColumn("bare", bare).withColumn("s", F.col("s") + front).withColumn("e", F.col("s") + F.length("bare")).where("bare <> ''")
    rest = rest.select("doc_id", "text_key", "s", "e", "around", F.xxhash64("bare").alias("value"), _shaped(F.col("bare")).alias("kinds"), form(F.col("bare")).alias("form"), F.col("bare").rlike(SECRET_SEED).alias("key"))
    secret_seed = F.col("key") & ~_hidden(F.col("value"), hide)
    keys = rest.where(secret_seed).select("around", F.lit(SECRET).alias("k"), "value", "form", F.lit(True).alias("seed"))
    seeds = seeds.unionByName(keys)
    shapes = seeds.select("k", "form", "value").distinct().groupBy("form", "k").agg(F.count("*").alias("different")).where(F.col("different") >= support)
    shapes = shapes.groupBy("form").agg(F.collect_set("k").alias("more"))  # at most a kind each
    rest = rest.join(shapes, "form", "left").withColumn("kinds", F.array_union("kinds", F.coalesce("more", F.array().cast("array<int>"))))
    rest = written(rest.where(F.size("kinds") > 0).select("doc_id", "text_key", "s", "e", "around", "value", F.explode("kinds").alias("k"), secret_seed.alias("key")))
    doubtful = rest.where(~((F.col("k") == SECRET) & F.col("key"))).select("around", "k", "value", F.lit(False).alias("seed"))
    mentions = seeds.drop("form").unionByName(doubtful)
    with scratch() as keep:
        trusted = keep(trusted_patterns(mentions, source.select("text"), rounds, least, support))
    hits = rest.select("doc_id", "text_key", "s", "e", "k", F.explode("around.p").alias("p")).join(trusted, ["p", "k"], "left_semi")
    added = hits.groupBy("doc_id", "text_key").agg(F.array_sort(F.collect_set(F.struct("k", "s", "e"))).alias("added"))
    out = rows.select("doc_id", "text_key", "base").join(added.withColumnsRenamed({"doc_id": "__d", "text_key": "__t"}), F.col("doc_id").eqNullSafe(F.col("__d")) & (F.col("text_key") == F.col("__t")), "left")
    bare_base = F.transform("base", lambda x: F.struct(x["k"].alias("k"), x["s"].alias("s"), x["e"].alias("e")))
    return out.select("doc_id", "text_key", bare_base.alias("base"), F.coalesce("added", F.array().cast("array<struct<k:int,s:int,e:int>>")).alias("added"))


def _written(spans: Column) -> Column:
    names = F.array(*(F.lit(kind) for kind in ALL_KINDS))
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["k"]), x["s"], x["e"])), ",")


def report(found: DataFrame) -> DataFrame:
    """Counts of base spans by kind, digest of the base spans, and all spans in writing."""
    counts = [F.size(F.filter("base", _of_kind(k))).cast("long").alias(f"n_{kind}") for k, kind in enumerate(KINDS)]
    every = F.array_sort(F.concat("base", "added"))
    return found.select("doc_id", *counts, F.sha2(_written(F.col("base")), 256).alias("base_sha256"), _written(every).alias("spans"), F.size("added").cast("long").alias("n_added"))


def mask(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``df``, columns of any names, with every span replaced by its kind in brackets; n_chars follows where there is such a column.

    Null texts and texts without spans stay as they are.
    """
    found = find(df, id_col, text_col).where((F.size("base") > 0) | (F.size("added") > 0))
    ordered = F.array_sort(F.transform(F.concat("base", "added"), lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), x["k"].alias("k"))))
    found = found.select(F.col("doc_id").alias("own_id"), F.col("text_key").alias("own_key"), ordered.alias("spans")).dropDuplicates(["own_id", "own_key"])
    numbered = [f"c{k}" for k in range(len(df.columns))]
    source = df.toDF(*numbered)
    id_, text = (F.col(numbered[df.columns.index(c)]) for c in (id_col, text_col))
    names = F.array(*(F.lit(f"[{kind.upper()}]") for kind in ALL_KINDS))
    zero = F.struct(F.lit(0).alias("pos"), F.array().cast("array<string>").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        piece = F.concat(F.substring(text, acc["pos"] + 1, F.greatest(x["s"] - acc["pos"], F.lit(0))), F.when(x["s"] >= acc["pos"], F.get(names, x["k"])).otherwise(""))
        return F.struct(F.greatest(acc["pos"], x["e"]).alias("pos"), F.array_append(acc["out"], piece).alias("out"))

    joined = source.join(found, id_.eqNullSafe(F.col("own_id")) & (F.xxhash64(F.coalesce(text, F.lit(""))) == F.col("own_key")), "left")
    folded = joined.withColumn("folded", F.when(F.size("spans") > 0, F.aggregate("spans", zero, step)))
    masked = F.when(F.col("folded").isNotNull(), F.concat(F.array_join("folded.out", ""), F.substring(text, F.col("folded.pos") + 1, F.length(text)))).otherwise(text)
    out = folded.withColumn("masked", masked)
    columns = [F.col("masked") if c == text_col else F.length("masked").cast(df.schema[c].dataType) if c == "n_chars" else F.col(n) for c, n in zip(df.columns, numbered, strict=True)]
    return out.select(*(x.alias(c) for x, c in zip(columns, df.columns, strict=True)))
