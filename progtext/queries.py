"""Registered queries: every method, baseline, measure and workload, with DuckDB SQL where it can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from progtext import relational
from progtext.functions.hashing import unit, unit_sql
from progtext.functions.words import WORD, occurrences
from progtext.operators import append, baseline, metrics, stratified, tail, termfreq, topk, uniform
from progtext.operators.intervals import pool_rounds
from progtext.plans import engine, planner
from progtext.runtime import checkpointed
from progtext.sources import corpus
from progtext.workloads import DATE_DOCS, EVERY, ITEM_DOCS, OVERHEAD, SOURCE_DOCS, TAIL_BLOCKS, TAU, UNIFORM_BLOCKS, WORKLOADS, bootstrap_costs, online, replay, replicates, sample_of, saved, session_of

Q = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Q] = {}
ORACLES: dict[str, str] = {}

# ------------------------------------------------------------------ SQL parts

DOC_SQL = f"""d AS (SELECT doc_id, text, lang, source, n_chars, (DATE '2015-01-01' + (doc_id % 365)::INTEGER) AS doc_date,
 regexp_extract_all(lower(text), '{WORD}') AS words FROM documents)"""


LINE = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")
ITEM_SQL = f"""d AS (SELECT md5(concat_ws('|', {', '.join(f'{c}::VARCHAR' for c in LINE)})) AS doc_id, l_returnflag, date_trunc('month', l_shipdate)::DATE AS ship_month,
 regexp_extract_all(lower(concat_ws(' ', p_name, p_type)), '{WORD}') AS words FROM lineitem JOIN part ON l_partkey = p_partkey)"""


def occurs(word: str, words: str = "words") -> str:
    return f"len(list_filter({words}, lambda x: x = '{word}'))"


def strata_sql(cell: str, target: int) -> str:
    """Sizes, quotas by recursion, the folded cumulative limits, and the block of each document by one pass."""
    return f"""c AS (SELECT *, ({cell})::VARCHAR AS cell FROM d),
sz AS (SELECT cell, count(*) AS n FROM c GROUP BY cell),
ks AS (SELECT unnest(range(1, {target} + 1)) AS k),
rec AS (SELECT 0 AS j, 0::BIGINT AS reach, 0::BIGINT AS took UNION ALL
  SELECT r.j + 1, r.reach + (SELECT min_by(k, (dist, k)) FROM (SELECT k, abs(sum(least(greatest(n - r.reach, 0), k)) - {target}) AS dist FROM sz, ks GROUP BY k)), 0
  FROM rec r WHERE r.reach < (SELECT max(n) FROM sz)),
lim AS (SELECT j, reach, (SELECT sum(least(n, reach)) FROM sz) - (SELECT sum(least(n, prev)) FROM sz) AS took, max(j) OVER () AS last FROM (SELECT j, reach, lag(reach) OVER (ORDER BY j) AS prev FROM rec) WHERE j > 0),
inner_lim AS (SELECT a.j, a.reach FROM lim a WHERE a.j < a.last AND NOT (a.j = a.last - 1 AND (SELECT took FROM lim b WHERE b.j = b.last) < {target} / 2.0)),
s AS (SELECT c.*, 1 + (SELECT count(*) FROM inner_lim WHERE reach <= {unit_sql('block', 42, 'doc_id')} * n) AS block FROM c JOIN sz USING (cell))"""


TAIL_SQL = f"""pairs AS (SELECT doc_id, unnest(list_distinct(words)) AS word FROM d),
rare AS (SELECT word, count(*) AS df FROM pairs GROUP BY word HAVING count(*) <= floor({TAU} * (SELECT count(*) FROM d) + 1e-9)),
ranked AS (SELECT word, df, row_number() OVER (ORDER BY df, word) AS rank FROM rare),
entry AS (SELECT doc_id, min(rank) AS entry FROM pairs JOIN ranked USING (word) GROUP BY doc_id),
cut AS (SELECT coalesce(min(entry), 9223372036854775807) AS stop FROM (SELECT entry, count(*) OVER (ORDER BY entry) AS so_far FROM entry) WHERE so_far > floor({OVERHEAD} * (SELECT count(*) FROM d) + 1e-9)),
tdocs AS (SELECT doc_id FROM entry, cut WHERE entry < stop),
marginal AS (SELECT word, count(*) FILTER (WHERE doc_id NOT IN (SELECT doc_id FROM tdocs)) AS m FROM pairs JOIN ranked USING (word) GROUP BY word),
tail AS (SELECT d.*, (floor({unit_sql('block', 42, 'doc_id')} * {TAIL_BLOCKS}) + 1)::INTEGER AS block, 'all' AS cell FROM d JOIN tdocs USING (doc_id))"""

def stepwise_sql(cell: str, target: int, steps: int = 40) -> str:
    """Bernoulli draws block by block, written out for so many blocks."""
    parts = [f"r1 AS (SELECT doc_id, ({cell})::VARCHAR AS cell FROM d)", f"ks AS (SELECT unnest(range(1, {target} + 1)) AS k)"]
    for j in range(1, steps + 1):
        parts.append(f"z{j} AS MATERIALIZED (SELECT cell, count(*) AS n FROM r{j} GROUP BY cell)")
        parts.append(f"k{j} AS MATERIALIZED (SELECT min_by(k, (dist, k)) AS k FROM (SELECT k, abs(sum(least(n, k)) - {target}) AS dist FROM z{j}, ks GROUP BY k))")
        parts.append(f"t{j} AS MATERIALIZED (SELECT doc_id, cell, {j} AS block FROM r{j} JOIN z{j} USING (cell), k{j} WHERE {unit_sql('step', 42, 'doc_id', str(j))} * n < k)")
        parts.append(f"r{j + 1} AS MATERIALIZED (SELECT * FROM r{j} ANTI JOIN t{j} USING (doc_id))")
    drawn = " UNION ALL ".join(f"SELECT * FROM t{j}" for j in range(1, steps + 1))
    return f"WITH {DOC_SQL}, {', '.join(parts)} SELECT block::INTEGER AS block, cell, count(*) AS docs FROM ({drawn}) GROUP BY block, cell"


def quotas_sql(name: str, sizes: str, target: str) -> str:
    """Table ``name`` (j, upto): cumulative quotas of strata in ``sizes`` (n), the last block folded if it is under half full."""
    return f"""{name}_k AS (SELECT unnest(range(1, ({target}) + 1)) AS k),
{name}_r AS (SELECT 0 AS j, 0::BIGINT AS reach UNION ALL
  SELECT r.j + 1, r.reach + (SELECT min_by(k, (dist, k)) FROM (SELECT k, abs(sum(least(greatest(n - r.reach, 0), k)) - ({target})) AS dist FROM {sizes}, {name}_k GROUP BY k))
  FROM {name}_r r WHERE r.reach < (SELECT max(n) FROM {sizes})),
{name}_l AS (SELECT j, reach, (SELECT sum(least(n, reach)) FROM {sizes}) - (SELECT sum(least(n, prev)) FROM {sizes}) AS took, max(j) OVER () AS last FROM (SELECT j, reach, lag(reach) OVER (ORDER BY j) AS prev FROM {name}_r) WHERE j > 0),
{name} AS (SELECT row_number() OVER (ORDER BY j) AS j, reach AS upto FROM {name}_l a WHERE NOT (a.last > 1 AND a.j = a.last - 1 AND (SELECT took FROM {name}_l b WHERE b.j = b.last) < ({target}) / 2.0))"""


def append_sql(old: str, target: int = 100) -> str:
    """A batch (the rows that are not ``old``) added to strata by language: the set before, quotas before and after, and the
    first block from a row's start whose quotas since then exceed its place."""
    def first(limits: str, start: str, reach: str, step: str) -> str:
        n, last, inside = f"(SELECT count(*) FROM {limits})", f"(SELECT max(upto) FROM {limits})", f"((SELECT count(*) FROM {limits} WHERE upto <= {reach}) + 1)"
        return f"CASE WHEN {inside} <= {n} THEN greatest({inside}, {start}) ELSE greatest({n} + floor(({reach} - {last}) / {step}) + 1, {start}) END"

    return f"""WITH RECURSIVE {DOC_SQL.replace('d AS (', 'every AS (', 1)}, d AS (SELECT * FROM every WHERE {old}), nw AS (SELECT *, lang::VARCHAR AS cell FROM every WHERE NOT ({old})),
{strata_sql('lang', target)},
a AS (SELECT cell, count(*) AS old, max(block) AS d_block FROM s GROUP BY cell), b AS (SELECT cell, count(*) AS fresh FROM nw GROUP BY cell),
merged AS (SELECT coalesce(a.cell, b.cell) AS cell, coalesce(old, 0) AS old, coalesce(fresh, 0) AS fresh, coalesce(d_block, 1) AS d_block FROM a FULL JOIN b ON a.cell = b.cell),
m AS (SELECT max(d_block) AS blocks, greatest(1, round_even(sum(old + fresh) / max(d_block), 0))::BIGINT AS target FROM merged),
before AS (SELECT old AS n FROM merged WHERE old > 0), after AS (SELECT old + fresh AS n FROM merged),
{quotas_sql('q_old', 'before', str(target))}, {quotas_sql('q_new', 'after', 'SELECT target FROM m')},
old_q AS (SELECT j, upto - coalesce(lag(upto) OVER (ORDER BY j), 0) AS k FROM q_old), new_q AS (SELECT j, upto - coalesce(lag(upto) OVER (ORDER BY j), 0) AS k FROM q_new),
both_q AS (SELECT g.j, coalesce(o.k, 0) AS k_old, coalesce(w.k, (SELECT max_by(k, j) FROM new_q)) AS k_new FROM (SELECT unnest(range(1, blocks + 1)) AS j FROM m) g LEFT JOIN old_q o USING (j) LEFT JOIN new_q w USING (j)),
step AS (SELECT max_by(k_new, j) AS step, sum(k_new) > sum(k_old) AS grows FROM both_q),
whole AS (SELECT j, sum(k_new) OVER (ORDER BY j) AS upto FROM both_q), extra AS (SELECT j, sum(greatest(0, k_new - k_old)) OVER (ORDER BY j) AS upto FROM both_q),
placed AS (SELECT nw.cell, old, d_block, {unit_sql('block', 42, 'doc_id')} * fresh AS place, {unit_sql('block', 42, 'doc_id')} * fresh + coalesce((SELECT max(upto) FROM whole WHERE j = d_block - 1), 0) AS later, step, grows FROM nw JOIN merged USING (cell), step),
dealt AS (SELECT cell, CASE WHEN old > 0 AND grows THEN {first('extra', '1', 'place', 'step')} WHEN old > 0 THEN {first('whole', 'd_block', 'later', 'step')} ELSE {first('whole', '1', 'place', 'step')} END AS block FROM placed)
SELECT block::INTEGER AS block, cell, generation, count(*) AS docs FROM (SELECT block, cell, 0 AS generation FROM s UNION ALL SELECT block, cell, 1 FROM dealt) GROUP BY ALL"""


UNIFORM_SQL = f"s AS (SELECT *, (floor({unit_sql('block', 42, 'doc_id')} * {UNIFORM_BLOCKS}) + 1)::INTEGER AS block, 'all' AS cell FROM d)"


def replay_sql(prefix: str, word: str, where: str | None, down: bool, rearrange: bool = True, m: int = 20, source: str = "s", confidence: float = 0.95, base: str = DOC_SQL) -> str:
    """All rounds: running sums, the threshold pool and its quantiles."""
    alpha = 1 - confidence
    passes = where or "TRUE"
    kept = f"WHERE {where}" if where and down else ""
    order = "DESC" if down else "ASC"
    index = unit_sql("index", 42, "doc_id", "r.round") if rearrange else unit_sql("index", 42, "doc_id")
    return f"""WITH RECURSIVE {base}, {prefix},
x AS (SELECT doc_id, block, cell, coalesce({passes}, FALSE) AS sel, CASE WHEN {passes} THEN {occurs(word)} ELSE 0 END AS f, {unit_sql('pool', 42, 'doc_id')} AS u FROM {source} {kept}),
b AS (SELECT block, count(*) AS n, count(*) FILTER (WHERE sel) AS sel, sum(f) AS f, count(*) FILTER (WHERE f > 0) AS hits FROM x GROUP BY block),
r AS (SELECT row_number() OVER (ORDER BY block {order}) AS round, block, sum(n) OVER w AS n_read, sum(sel) OVER w AS n_sel, sum(f) OVER w AS f_read, sum(hits) OVER w AS hits FROM b WINDOW w AS (ORDER BY block {order} ROWS UNBOUNDED PRECEDING)),
size AS (SELECT cell, count(*) AS size FROM x GROUP BY cell),
cr AS (SELECT cell, rr.round, count(*) AS n, sum(f) AS f FROM x JOIN r USING (block) JOIN r rr ON rr.round >= r.round GROUP BY cell, rr.round),
e AS (SELECT r.round, sum(CASE WHEN cr.n IS NULL THEN size * r.f_read / r.n_read ELSE cr.f * size / cr.n END) AS estimate, sum(size) AS population, count(*) FILTER (WHERE cr.n IS NULL) AS cells_unread FROM r CROSS JOIN size LEFT JOIN cr ON cr.cell = size.cell AND cr.round = r.round GROUP BY r.round),
p AS (SELECT r.round, floor({index} * {m}) AS j, x.f * (size.size / cr.n) * r.n_read / e.population AS v FROM x JOIN r own ON own.block = x.block JOIN r ON r.round >= own.round AND x.u < least(1.0, {float(m)} / sqrt(r.n_read)) JOIN e ON e.round = r.round JOIN size ON size.cell = x.cell JOIN cr ON cr.cell = x.cell AND cr.round = r.round),
g AS (SELECT round, j, count(*) AS drawn, sum(v) AS found FROM p GROUP BY round, j),
q AS (SELECT g.round, max(estimate) - quantile_cont(estimate - population * found / drawn, {1 - alpha / 2!r}) * sqrt(avg(drawn) / max(n_read)) * sqrt(greatest(0, 1 - max(n_read) / max(population))) AS ci_lo, max(estimate) - quantile_cont(estimate - population * found / drawn, {alpha / 2!r}) * sqrt(avg(drawn) / max(n_read)) * sqrt(greatest(0, 1 - max(n_read) / max(population))) AS ci_hi FROM g JOIN e USING (round) JOIN r USING (round) GROUP BY g.round)
SELECT r.round::INTEGER AS round, block::INTEGER AS block, n_read::BIGINT AS n_read, n_sel::BIGINT AS n_sel, '{word}' AS word, round(estimate, 4) AS estimate, round(ci_lo, 4) AS ci_lo, round(ci_hi, 4) AS ci_hi, round(CASE WHEN estimate = 0 THEN NULL ELSE abs(ci_hi - ci_lo) / 2 / estimate END, 6) AS rci, hits::BIGINT AS hits, cells_unread::INTEGER AS cells_unread, n_read = population AS is_exact
FROM r JOIN e USING (round) LEFT JOIN q USING (round)"""


PREFIX = {"uniform": (UNIFORM_SQL, "s", False), "date": (strata_sql("doc_date", DATE_DOCS), "s", True), "source": (strata_sql("source", SOURCE_DOCS), "s", True), "tail": (TAIL_SQL, "tail", False), "item_uniform": (UNIFORM_SQL, "s", False), "item_month": (strata_sql("ship_month", ITEM_DOCS), "s", True)}
#: A half in the last place goes where DuckDB's binary product puts it; Spark's round takes the decimal digits.
TO_FOUR = "round(estimate * 10000) / 10000 AS estimate"
ONLINE = "round, block, n_read, n_sel, word, round(estimate, 4) AS estimate, hits, cells_unread, is_exact"


def add(name: str, sql: str | None = None):
    """Registers a query under a name, with its SQL."""

    def keep(f: Q) -> Q:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return keep


def docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus.documents(spark, sf_dir)


def _workload(name: str) -> None:
    w = EVERY[name]
    prefix, source, down = PREFIX[w.kind]
    base, m = (ITEM_SQL, 100) if w.catalog == "I" else (DOC_SQL, 20)
    sql = replay_sql(prefix, w.word, w.where, down, source=source, base=base, m=m)
    add(name, sql)(lambda spark, sf: replay(spark, sf, name, resamples=m))
    add(f"online_{name}", f"SELECT {ONLINE} FROM ({sql})")(lambda spark, sf: online(spark, sf, name, resamples=m).selectExpr(*ONLINE.split(", ", 5)[:5], TO_FOUR, "hits", "cells_unread", "is_exact"))
    if w.catalog != "I":
        kept = f"WHERE {w.where}" if w.where else ""
        final = f"WITH {DOC_SQL} SELECT '{w.word}' AS word, coalesce(sum({occurs(w.word)}), 0)::BIGINT AS freq FROM d {kept}"
        add(f"{name}_final", final)(lambda spark, sf: termfreq.freq(docs(spark, sf), [w.word], w.where))


for _name in EVERY:
    _workload(_name)

add("q2_lang", replay_sql(UNIFORM_SQL, "onre", "lang = 'fr'", False))(lambda s, d: engine.replay(saved(s, d, "uniform"), "onre", "lang = 'fr'"))
add("boot_progressive_q1", replay_sql(UNIFORM_SQL, "onre", None, False, rearrange=False))(lambda s, d: replay(s, d, "q1", rearrange=False))
add("boot_rearranged_q1", replay_sql(UNIFORM_SQL, "onre", None, False))(lambda s, d: replay(s, d, "q1"))


# ------------------------------------------------------------------ samples

U_SQL = f"WITH {DOC_SQL}, {UNIFORM_SQL} "
L_SQL = f"WITH RECURSIVE {DOC_SQL}, {strata_sql('lang', 100)} "


@add("uniform_blocks", U_SQL + "SELECT block, count(*) AS docs FROM s GROUP BY block")
def uniform_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sample_of(docs(spark, sf_dir), "uniform").manifest.groupBy("block").agg(F.sum("docs").alias("docs"))


@add("uniform_block_scan", U_SQL + "SELECT doc_id, block, 1.0 / (SELECT count(*) FROM s) AS w FROM s WHERE block IN (3, 5)")
def uniform_block_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sample_of(docs(spark, sf_dir), "uniform").read([3, 5]).select("doc_id", "block", "w")


@add("stratified_blocks_lang", L_SQL + "SELECT block::INTEGER AS block, cell, count(*) AS docs FROM s GROUP BY block, cell")
def stratified_blocks_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stratified.build(docs(spark, sf_dir), ["lang"], 100).manifest.select("block", "cell", "docs")


@add("stratified_dblock_lang", L_SQL + "SELECT cell, count(*) AS size, max(block)::INTEGER AS d_block FROM s GROUP BY cell")
def stratified_dblock_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stratified.build(docs(spark, sf_dir), ["lang"], 100).cells.select("cell", "size", "d_block")


@add("stratified_ranked", L_SQL.replace("s AS (SELECT c.*,", "old AS (SELECT c.*,") + f", placed AS (SELECT cell, row_number() OVER (PARTITION BY cell ORDER BY {unit_sql('block', 42, 'doc_id')}, doc_id) - 1 AS p FROM c) SELECT (1 + (SELECT count(*) FROM inner_lim WHERE reach <= p))::INTEGER AS block, cell, count(*) AS docs FROM placed GROUP BY ALL")
def stratified_ranked(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stratified.build(docs(spark, sf_dir), ["lang"], 100, mode="ranked").manifest.select("block", "cell", "docs")


@add("stratified_stepwise", stepwise_sql("lang", 100))
def stratified_stepwise(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stratified.build(docs(spark, sf_dir), ["lang"], 100, mode="stepwise").manifest.select("block", "cell", "docs")


@add("stratified_quota", L_SQL + "SELECT j::INTEGER AS block, (reach - coalesce(lag(reach) OVER (ORDER BY j), 0))::BIGINT AS quota FROM lim")
def stratified_quota(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = corpus.flat(docs(spark, sf_dir)).withColumn("cell", stratified.cell_of(["lang"]))
    quotas = stratified.quota_sequence(stratified.histogram_of(df), 100, fold=False)
    return spark.createDataFrame(list(enumerate(quotas, 1)), "block int, quota long")


T_SQL = f"WITH {DOC_SQL}, {TAIL_SQL} "


@add("tail_words_prefix", T_SQL + "SELECT word, df FROM ranked, cut WHERE rank < stop")
def tail_words_prefix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tail.choose(docs(spark, sf_dir), TAU, OVERHEAD, "prefix")[0]


#: SQL for the case that the prefix leaves no room, as on the given tables; rounds after a skipped word are tested by brute force.
@add("tail_words_exact", T_SQL + "SELECT word, df FROM ranked JOIN marginal USING (word), cut WHERE rank < stop OR m = 0")
def tail_words_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tail.choose(docs(spark, sf_dir), TAU, OVERHEAD)[0]


@add("tail_docs", T_SQL + "SELECT doc_id FROM tdocs")
def tail_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tail.choose(docs(spark, sf_dir), TAU, OVERHEAD)[1]


@add("word_rarity", f"WITH {DOC_SQL}, p AS (SELECT doc_id, unnest(list_distinct(words)) AS word FROM d) SELECT word, count(*) AS df, round(count(*) / (SELECT count(*) FROM d), 9) AS rarity FROM p GROUP BY word")
def word_rarity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tail.word_rarity(docs(spark, sf_dir)).withColumn("rarity", F.round("rarity", 9))


@add("doc_rarity", f"WITH {DOC_SQL}, p AS (SELECT doc_id, unnest(list_distinct(words)) AS word FROM d), w AS (SELECT word, count(*) AS df FROM p GROUP BY word) SELECT doc_id, word, round(df / (SELECT count(*) FROM d), 9) AS delta FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY df, length(word) DESC, word) AS k FROM p JOIN w USING (word)) WHERE k = 1")
def doc_rarity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tail.doc_rarity(docs(spark, sf_dir)).withColumn("delta", F.round("delta", 9))


@add("inverted_index", f"WITH {DOC_SQL}, p AS (SELECT doc_id, unnest(list_distinct(words)) AS word FROM d) SELECT word, count(*) AS df, min(doc_id) AS first_doc, sum(doc_id)::BIGINT AS doc_sum FROM p GROUP BY word")
def inverted_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = tail.inverted_index(docs(spark, sf_dir))
    return index.select("word", "df", F.get("doc_ids", F.lit(0)).alias("first_doc"), F.aggregate("doc_ids", F.lit(0).cast("long"), lambda a, x: a + x).alias("doc_sum"))


@add("index_lookup", f"WITH {DOC_SQL} SELECT sum({occurs('onre')})::BIGINT AS freq, count(*) FILTER (WHERE list_contains(words, 'onre')) AS df FROM d")
def index_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baseline.index_lookup(tail.inverted_index(docs(spark, sf_dir), nested=False), "onre")


@add("block_disjoint", U_SQL + "SELECT count(*) AS docs, count(DISTINCT doc_id) AS different, (SELECT count(*) FROM documents) AS whole FROM s")
def block_disjoint(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = sample_of(docs(spark, sf_dir), "uniform").data.agg(F.count("*").alias("docs"), F.countDistinct("doc_id").alias("different"))
    return found.crossJoin(docs(spark, sf_dir).agg(F.count("*").alias("whole")))


# ------------------------------------------------------------------ exact answers, baselines, bounds

FEW = ["the", "onre", "intionon", "zzzz"]
ROWS_SQL = " UNION ALL ".join(f"SELECT {{by}} '{w}' AS word, coalesce(sum({occurs(w)}), 0)::BIGINT AS freq FROM d {{group}}" for w in FEW)
add("freq_exact", f"WITH {DOC_SQL} SELECT sum({occurs('the')})::BIGINT AS freq, 'the' AS word FROM d")(lambda s, d: termfreq.freq(docs(s, d), ["the"]))
add("freq_multi", f"WITH {DOC_SQL} " + ROWS_SQL.format(by="", group=""))(lambda s, d: termfreq.freq(docs(s, d), FEW))
add("freq_by_lang", f"WITH {DOC_SQL} " + ROWS_SQL.format(by="lang,", group="GROUP BY lang"))(lambda s, d: termfreq.freq(docs(s, d), FEW, by=["lang"]))
MANY = [f"w{k}" for k in range(40)] + FEW
add("freq_exploded", f"WITH {DOC_SQL} SELECT x AS word, (SELECT count(*) FROM (SELECT unnest(words) AS word FROM d) t WHERE t.word = x) AS freq FROM unnest([{', '.join(repr(w) for w in MANY)}]) u(x)")(lambda s, d: termfreq.freq(docs(s, d), MANY))
TFIDF_SQL = f"WITH {DOC_SQL}, x AS (SELECT lang, w AS word, len(list_filter(words, lambda y: y = w)) AS f FROM d, unnest(['the', 'onre', 'intionon']) u(w)) SELECT word, sum(f)::BIGINT AS tf, count(*) FILTER (WHERE f > 0) AS df, count(*) AS n, round(sum(f) * ln(count(*) / count(*) FILTER (WHERE f > 0)), 6) AS tfidf FROM x"
add("tfidf_words", TFIDF_SQL + " GROUP BY word")(lambda s, d: termfreq.tfidf(docs(s, d), FEW[:3]).withColumn("tfidf", F.round("tfidf", 6)))
add("tfidf_filtered", TFIDF_SQL + " WHERE lang = 'en' GROUP BY word")(lambda s, d: termfreq.tfidf(docs(s, d), FEW[:3], "lang = 'en'").withColumn("tfidf", F.round("tfidf", 6)))
add("tfidf_docs", f"WITH {DOC_SQL}, x AS (SELECT doc_id, {occurs('onre')} AS f FROM d) SELECT doc_id, 'onre' AS word, f::BIGINT AS tf, round((1 + ln(f)) * (ln((1.0 + (SELECT count(*) FROM x)) / (1 + (SELECT count(*) FROM x WHERE f > 0))) + 1), 6) AS tfidf FROM x WHERE f > 0")(
    lambda s, d: termfreq.tfidf(docs(s, d), ["onre"], per="doc", idf="smooth", tf="log").withColumn("tfidf", F.round("tfidf", 6))
)
TOP_SQL = f"WITH {DOC_SQL}, t AS (SELECT lang, source, unnest(words) AS word FROM d) SELECT word, count(*) AS freq FROM t"
TOP_END = " GROUP BY word ORDER BY freq DESC, word LIMIT 25"
add("topk_words", TOP_SQL + TOP_END)(lambda s, d: topk.exact(docs(s, d), 25))
add("topk_merge", TOP_SQL + TOP_END)(lambda s, d: topk.merge(checkpointed(topk.build_lists(docs(s, d), ["source"])), 25))
add("topk_merge_cells", TOP_SQL + " WHERE lang IN ('de', 'fr')" + TOP_END)(lambda s, d: topk.merge(checkpointed(topk.build_lists(docs(s, d), ["lang"])), 25, ["de", "fr"]))
add("text_cube", f"WITH {DOC_SQL}, t AS (SELECT lang, source, unnest(words) AS word FROM d) SELECT lang, source, count(*) AS freq FROM t WHERE word = 'onre' GROUP BY CUBE (lang, source)")(
    lambda s, d: baseline.text_cube(docs(s, d), ["lang", "source"]).where("word = 'onre'").select("lang", "source", "freq")
)
add("blocking_q2", f"WITH {DOC_SQL} SELECT 'onre' AS word, sum({occurs('onre')})::BIGINT AS freq FROM d WHERE source = 'src7'")(lambda s, d: baseline.blocking(docs(s, d), ["onre"], "source = 'src7'"))

HIT_SQL = " UNION ALL ".join(f"SELECT '{w.name}' AS query, count(*) FILTER (WHERE list_contains(words, '{w.word}') AND ({w.where or 'TRUE'})) AS hits, count(*) AS docs FROM d" for w in WORKLOADS.values())


@add("hit_selectivity_all", f"WITH {DOC_SQL}, x AS ({HIT_SQL}) SELECT *, round(hits / docs, 9) AS selectivity FROM x")
def hit_selectivity_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    flat = corpus.flat(docs(spark, sf_dir))
    counted = flat.agg(F.count("*").alias("docs"), *(F.count_if(F.array_contains("words", w.word) & (F.expr(w.where) if w.where else F.lit(True))).alias(w.name) for w in WORKLOADS.values()))
    rows = counted.select("docs", F.inline(F.array(*(F.struct(F.lit(n).alias("query"), F.col(n).alias("hits")) for n in WORKLOADS))))
    return rows.select("query", "hits", "docs", F.round(F.col("hits") / F.col("docs"), 9).alias("selectivity"))


RUN_SQL = U_SQL + f""", x AS (SELECT block, {occurs('onre')}::DOUBLE AS f FROM s), b AS (SELECT block, count(*) AS n, sum(f) AS f, sum(f * f) AS q, max(f) AS m FROM x GROUP BY block),
r AS (SELECT row_number() OVER w AS round, sum(n) OVER w AS n, sum(f) OVER w AS f, sum(q) OVER w AS q, max(m) OVER w AS m, (SELECT count(*) FROM s) AS pop FROM b WINDOW w AS (ORDER BY block ROWS UNBOUNDED PRECEDING)) """


def _running(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import Window

    rows = sample_of(docs(spark, sf_dir), "uniform").data.select("block", occurrences("words", "onre").cast("double").alias("f"))
    b = rows.groupBy("block").agg(F.count("*").alias("n"), F.sum("f").alias("f"), F.sum(F.col("f") * F.col("f")).alias("q"), F.max("f").alias("m"))
    w = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, 0)  # one row a block
    run = b.select(F.row_number().over(Window.orderBy("block")).alias("round"), *(F.sum(c).over(w).alias(c) for c in "nfq"), F.max("m").over(w).alias("m"))
    return run.crossJoin(F.broadcast(rows.agg(F.count("*").alias("pop"))))


@add("clt_q1", RUN_SQL + "SELECT round::INTEGER AS round, round(f / n * pop, 4) AS estimate, round(1.959963984540054 * sqrt(greatest(q - f * f / n, 0) / greatest(n - 1, 1)) / sqrt(n) * pop, 4) AS half FROM r")
def clt_q1(spark: SparkSession, sf_dir: str) -> DataFrame:
    half = 1.959963984540054 * F.sqrt(F.greatest(F.col("q") - F.col("f") * F.col("f") / F.col("n"), F.lit(0.0)) / F.greatest(F.col("n") - 1, F.lit(1))) / F.sqrt("n") * F.col("pop")
    return _running(spark, sf_dir).select("round", F.round(F.col("f") / F.col("n") * F.col("pop"), 4).alias("estimate"), F.round(half, 4).alias("half"))


@add("hoeffding_q1", RUN_SQL + "SELECT round::INTEGER AS round, round(f / n * pop, 4) AS estimate, round(m * sqrt(ln(2 / 0.05) / (2 * n)) * pop, 4) AS half FROM r")
def hoeffding_q1(spark: SparkSession, sf_dir: str) -> DataFrame:
    half = F.col("m") * F.sqrt(F.log(F.lit(2 / 0.05)) / (2 * F.col("n"))) * F.col("pop")
    return _running(spark, sf_dir).select("round", F.round(F.col("f") / F.col("n") * F.col("pop"), 4).alias("estimate"), F.round(half, 4).alias("half"))


VAR_SQL = f"WITH {DOC_SQL}, x AS (SELECT floor({unit_sql('variational', 42, 'doc_id', '0')} * sqrt((SELECT count(*) FROM d))) AS replicate, {occurs('onre')} AS f FROM d) SELECT replicate::BIGINT AS replicate, count(*) AS drawn, sum(f)::BIGINT AS found FROM x WHERE replicate < 20 GROUP BY replicate"
add("boot_variational_q1", VAR_SQL)(lambda s, d: replicates(docs(s, d), "onre", "variational"))
CDF = [0.36787944117144233, 0.7357588823428847, 0.9196986029286058, 0.9810118431238462, 0.9963401531726563, 0.9994058151824183, 0.999916758850712, 0.9999897508033253]
POI_SQL = f"WITH {DOC_SQL}, x AS (SELECT doc_id, r AS replicate, {occurs('onre')} AS f, {unit_sql('full', 42, 'doc_id', 'r')} AS u FROM d, range(1, 21) t(r)), y AS (SELECT replicate, f, CASE {' '.join(f'WHEN u < {c!r} THEN {k}' for k, c in enumerate(CDF))} ELSE 8 END AS times FROM x) SELECT replicate::INTEGER AS replicate, sum(times)::BIGINT AS drawn, sum(times * f)::BIGINT AS found FROM y GROUP BY replicate"
add("boot_poisson_q1", POI_SQL)(lambda s, d: replicates(docs(s, d), "onre", "poisson"))
MULTI_SQL = f"""WITH {DOC_SQL}, x AS (SELECT row_number() OVER (ORDER BY doc_id) - 1 AS place, {occurs('onre')} AS f FROM d),
ids AS (SELECT unnest(range(0, (SELECT count(*) FROM d))) AS id), draws AS (SELECT r AS replicate, floor({unit_sql('multi', 42, 'id', 'r')} * (SELECT count(*) FROM d))::BIGINT AS place FROM ids, range(1, 21) t(r))
SELECT replicate::INTEGER AS replicate, count(*) AS drawn, sum(f)::BIGINT AS found FROM draws JOIN x USING (place) GROUP BY replicate"""
add("boot_multinomial_q1", MULTI_SQL)(lambda s, d: replicates(docs(s, d), "onre", "multinomial"))


@add("pool_sizes_q1", U_SQL + f""", b AS (SELECT block, count(*) AS n FROM s GROUP BY block), r AS (SELECT row_number() OVER (ORDER BY block) AS round, block, sum(n) OVER (ORDER BY block) AS n_read FROM b)
SELECT r.round::INTEGER AS round, count(*) AS pool FROM s JOIN r own USING (block) JOIN r ON r.round >= own.round AND {unit_sql('pool', 42, 'doc_id')} < least(1.0, 20.0 / sqrt(r.n_read)) GROUP BY r.round""")
def pool_sizes_q1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents in the progressive pool by round: the memory measure."""
    from pyspark.sql import Window

    rows = sample_of(docs(spark, sf_dir), "uniform").data.select("doc_id", "block", "cell", F.lit(1).alias("f"))
    b = rows.groupBy("block").agg(F.count("*").alias("n"))
    rounds = b.select("block", F.row_number().over(Window.orderBy("block")).alias("round"), F.sum("n").over(Window.orderBy("block")).alias("n_read"))
    return pool_rounds(rows, rounds, 20).groupBy("round").agg(F.sum("drawn").alias("pool"))


RE_SQL = f"WITH rounds AS ({ORACLES['q1']}), truth AS (SELECT sum({occurs('onre', 'w')}) AS t FROM (SELECT regexp_extract_all(lower(text), '{WORD}') AS w FROM documents)) SELECT round, round(abs(estimate - t) / t, 6) AS re, rci, ci_lo <= t AND t <= ci_hi AS covered FROM rounds, truth"


def _accuracy(name: str) -> None:
    """Of a workload: relative error, interval and coverage by round, and the first round whose interval is narrow enough."""
    w = EVERY[name]
    base, m, target = (ITEM_SQL, 100, 0.02) if w.catalog == "I" else (DOC_SQL, 20, 0.1)
    truth = f"WITH rounds AS ({ORACLES[name]}), truth AS (WITH {base} SELECT coalesce(sum({occurs(w.word)}), 0) AS t FROM d {f'WHERE {w.where}' if w.where else ''})"
    fits = "rci < {target} AND (hits >= 30 AND n_read >= {least} OR is_exact)".format(target=target, least=m * m)

    def rounds(spark: SparkSession, sf_dir: str) -> DataFrame:
        return replay(spark, sf_dir, name, resamples=m)

    def errors(spark: SparkSession, sf_dir: str) -> DataFrame:
        from progtext.workloads import collection_of

        known = termfreq.freq(collection_of(spark, sf_dir, w.catalog), [w.word], w.where).select(F.col("freq").alias("t"))
        covered = (F.col("ci_lo") - 1e-3 <= F.col("t")) & (F.col("t") <= F.col("ci_hi") + 1e-3)
        return rounds(spark, sf_dir).crossJoin(F.broadcast(known)).select("round", F.round(F.try_divide(F.abs(F.col("estimate") - F.col("t")), F.col("t")), 6).alias("re"), "rci", covered.alias("covered"))

    def accepted(spark: SparkSession, sf_dir: str) -> DataFrame:
        return rounds(spark, sf_dir).where(fits).agg(F.min("round").alias("round"), F.min("n_read").alias("n_read"))

    add(f"accuracy_{name}", truth + " SELECT round, round(abs(estimate - t) / nullif(t, 0), 6) AS re, rci, ci_lo - 1e-3 <= t AND t <= ci_hi + 1e-3 AS covered FROM rounds, truth")(errors)
    add(f"accepted_{name}", f"SELECT min(round) AS round, min(n_read) AS n_read FROM ({ORACLES[name]}) WHERE {fits}")(accepted)


for _name in EVERY:
    _accuracy(_name)


@add("re_rci_q1", RE_SQL)
def re_rci_q1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Relative error, relative interval and coverage by round."""
    truth = termfreq.freq(docs(spark, sf_dir), ["onre"]).select(F.col("freq").alias("t"))
    rounds = replay(spark, sf_dir, "q1").crossJoin(F.broadcast(truth))
    covered = (F.col("ci_lo") <= F.col("t")) & (F.col("t") <= F.col("ci_hi"))
    return rounds.select("round", F.round(F.abs(F.col("estimate") - F.col("t")) / F.col("t"), 6).alias("re"), "rci", covered.alias("covered"))


def planner_sql() -> str:
    """By the rules: a tail set that knows the word, else strata whose columns hold the filter's, else the uniform set."""
    rows = []
    for w in WORKLOADS.values():
        strata = next((c for c in ("doc_date", "source") if c in (w.where or "") and not any(x in (w.where or "") for x in ("lang", "text"))), None)
        other = (f"'strat_{strata}'", f"(SELECT max(block) FROM {strata} WHERE {w.where})", f"(SELECT max(block) FROM {strata} WHERE {w.where})") if strata else ("'uniform'", "1", "(SELECT max(block) FROM u)")
        rare = f"'{w.word}' IN (SELECT word FROM tail_words)"
        choice = [f"CASE WHEN {rare} THEN {x} ELSE {y} END" for x, y in zip(("'tail'", "1", "(SELECT max(block) FROM tail)"), other, strict=True)]
        rows.append(f"SELECT '{w.name}' AS query, {choice[0]} AS sample, ({choice[1]})::INTEGER AS first_block, coalesce({choice[2]}, 0)::INTEGER AS blocks")

    strata = "".join(f"{name}_c AS (SELECT *, {name}::VARCHAR AS cell FROM d), {name}_z AS (SELECT cell, count(*) AS n FROM {name}_c GROUP BY cell), {quotas_sql(name + '_q', name + '_z', str(n))}, {name} AS (SELECT c.*, 1 + (SELECT count(*) FROM {name}_q WHERE j < (SELECT max(j) FROM {name}_q) AND upto <= {unit_sql('block', 42, 'doc_id')} * n) AS block FROM {name}_c c JOIN {name}_z USING (cell)), " for name, n in (("doc_date", DATE_DOCS), ("source", SOURCE_DOCS)))
    uniform_set = UNIFORM_SQL.replace("s AS (", "u AS (", 1)
    listed = "tail_words AS (SELECT word FROM ranked JOIN marginal USING (word), cut WHERE rank < stop OR m = 0)"
    return f"WITH RECURSIVE {DOC_SQL}, {uniform_set}, {TAIL_SQL}, {listed}, {strata.rstrip(', ')} " + " UNION ALL ".join(rows)


@add("planner_choice", planner_sql())
def planner_choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Set, first block and number of blocks chosen for each workload from all saved sets."""
    from progtext.operators.samples import Catalog

    catalog = Catalog(spark)
    for kind in ("uniform", "date", "source", "tail"):
        catalog.register(saved(spark, sf_dir, kind))
    rows = []
    for w in WORKLOADS.values():
        plan = planner.choose(planner.Query([w.word], w.where), catalog)
        rows.append((w.name, plan.sample.name, plan.blocks[0] if plan.blocks else None, len(plan.blocks)))
    return spark.createDataFrame(rows, "query string, sample string, first_block int, blocks int")


# ------------------------------------------------------------------ the SQL surface, stop rules, costs


def _said(text: str, which: str = "A", columns: tuple[str, ...] = ("*",)) -> Q:
    return lambda spark, sf_dir: session_of(spark, sf_dir, which).sql(text).select(*columns)


def _rounds_of(text: str, which: str = "A", until: engine.Stop | None = None, **options) -> Q:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        table = engine.as_table(spark, [*session_of(spark, sf_dir, which).sql(text, until, resamples=20, **options)])
        return table.select("round", "n_read", F.round("estimate", 4).alias("estimate"), "hits")

    return run


_Q1 = "SELECT FREQ('onre') FROM docs_a"
_Q1_ROUNDS = f"SELECT round, n_read, estimate, hits FROM ({ORACLES['q1']})"
add("sql_bypass", "SELECT lang, count(*) AS docs FROM documents GROUP BY lang")(_said("BYPASS SELECT lang, count(*) AS docs FROM docs_a GROUP BY lang"))
add("sql_exact_having", f"WITH {DOC_SQL} SELECT lang, sum({occurs('the')})::BIGINT AS freq FROM d GROUP BY lang HAVING count(*) > 20")(_said("SELECT lang, FREQ('the') AS freq FROM docs_a GROUP BY lang HAVING count(*) > 20"))
add("sql_tfidf", TFIDF_SQL.split(" SELECT word, sum(f)")[0] + " SELECT lang, round(sum(f) * ln(count(*) / count(*) FILTER (WHERE f > 0)), 6) AS score FROM x WHERE word = 'the' GROUP BY lang HAVING count(*) FILTER (WHERE f > 0) > 0")(
    lambda s, d: _said("SELECT lang, TFIDF('the') AS score FROM docs_a GROUP BY lang ORDER BY lang")(s, d).where("score <> 0").withColumn("score", F.round("score", 6))
)
add("sql_topk", TOP_SQL + TOP_END)(_said("SELECT TOPK(25) FROM docs_a"))
add("sql_topk_filtered", TOP_SQL + " WHERE lang = 'de'" + TOP_END)(_said("SELECT TOPK(25) FROM docs_a WHERE lang = 'de'"))
add("stop_after_rounds", _Q1_ROUNDS + " WHERE round <= 3")(_rounds_of(_Q1, until=engine.Stop(rounds=3)))
add("single_answer_q1", _Q1_ROUNDS + " WHERE round = 3")(lambda s, d: _rounds_of(_Q1, until=engine.Stop(rounds=3))(s, d).where("round = 3"))
add("recomputed_q1", _Q1_ROUNDS)(_rounds_of(_Q1, delta=False))
add("doubling_q1", "SELECT row_number() OVER (ORDER BY round)::INTEGER AS round, n_read, estimate, hits FROM (" + _Q1_ROUNDS + ") WHERE round IN (1, 3, 7, 15, 20)")(_rounds_of(_Q1, grow=True))


@add("sql_online_groups", f"WITH {DOC_SQL} SELECT lang, sum({occurs('the')})::DOUBLE AS freq FROM d GROUP BY lang")
def sql_online_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last round of a grouped statement is exact."""
    *_, last = session_of(spark, sf_dir, "A").sql("SELECT lang, FREQ('the') FROM docs_a GROUP BY lang", grow=True, resamples=20)
    return spark.createDataFrame([(r.group[0], float(round(r.estimate, 6))) for r in last], "lang string, freq double")


TOUCH_SQL = U_SQL + f""", b AS (SELECT block, count(*) AS n FROM s GROUP BY block), r AS (SELECT row_number() OVER (ORDER BY block) AS round, block, n, sum(n) OVER (ORDER BY block) AS n_read FROM b),
p AS (SELECT r.round, count(*) AS pool FROM s JOIN r own USING (block) JOIN r ON r.round >= own.round AND {unit_sql('pool', 42, 'doc_id')} < least(1.0, 20.0 / sqrt(r.n_read)) GROUP BY r.round)
SELECT method, round::INTEGER AS round, n_read::BIGINT AS n_read, (CASE method WHEN 'full' THEN n_read * 20 WHEN 'variational' THEN n_read ELSE pool + n END)::BIGINT AS touches FROM r JOIN p USING (round), unnest(['full', 'variational', 'progressive', 'rearranged']) m(method) WHERE round <= 3"""


@add("touches_q1", TOUCH_SQL)
def touches_q1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that the error phase of each bootstrap handles in a round."""
    rows = bootstrap_costs(saved(spark, sf_dir, "uniform"), "onre", resamples=20, rounds=3)
    return spark.createDataFrame([(r["method"], r["round"], r["n_read"], r["touches"]) for r in rows], "method string, round int, n_read long, touches long")


_Q3 = WORKLOADS["q3"].where
PLAN_SQL = f"WITH RECURSIVE {DOC_SQL}, {strata_sql('doc_date', DATE_DOCS)} SELECT coalesce(round(count(*) FILTER (WHERE {_Q3}) / nullif(count(*), 0), 9), 0) AS selectivity FROM s WHERE block <= (SELECT max(block) FROM s WHERE {_Q3})"


@add("plan_selectivity_q3", PLAN_SQL)
def plan_selectivity_q3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of the documents of the planned blocks that pass the filter."""
    w = WORKLOADS["q3"]
    sample = saved(spark, sf_dir, w.kind)
    plan = planner.Plan(sample, planner.traversal(sample, w.where), "q3")
    return spark.createDataFrame([(round(planner.plan_selectivity(plan, planner.Query([w.word], w.where)), 9),)], "selectivity double")


@add("block_balance", U_SQL + ", b AS (SELECT block, count(*) AS docs FROM s GROUP BY block) SELECT min(docs) AS least, round(avg(docs), 6) AS mean, max(docs) AS most, count(*) AS blocks FROM b")
def block_balance(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.block_balance(saved(spark, sf_dir, "uniform")).withColumn("mean", F.round("mean", 6))


@add("tail_overhead", T_SQL + ", listed AS (SELECT word FROM ranked JOIN marginal USING (word), cut WHERE rank < stop OR m = 0) SELECT round((SELECT count(*) FROM tail) / (SELECT count(*) FROM d), 9) AS docs, round((SELECT sum(strlen(text)) FROM tail) / (SELECT sum(strlen(text)) FROM d), 9) AS bytes, round((SELECT count(*) FROM listed) / (SELECT count(*) FROM ranked), 9) AS words")
def tail_overhead(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of documents and bytes that the tail set stores again, and of the rare words that it answers for."""
    held, base = saved(spark, sf_dir, "tail"), docs(spark, sf_dir)
    share = metrics.overhead(held, base)
    row = (round(share["docs"], 9), round(share["bytes"], 9), round(metrics.word_coverage(held, tail.word_rarity(base), TAU), 9))
    return spark.createDataFrame([row], "docs double, bytes double, words double")


SPREAD_SQL = U_SQL + f""", b AS (SELECT block, count(*) AS n FROM s GROUP BY block), r AS (SELECT row_number() OVER (ORDER BY block) AS round, block, sum(n) OVER (ORDER BY block) AS n_read FROM b),
p AS (SELECT r.round, floor({unit_sql('index', 42, 'doc_id', 'r.round')} * 20) AS j, {occurs('onre')} AS f FROM s JOIN r own USING (block) JOIN r ON r.round >= own.round AND {unit_sql('pool', 42, 'doc_id')} < least(1.0, 20.0 / sqrt(r.n_read))),
g AS (SELECT round, j, count(*) AS drawn, sum(f) AS found FROM p GROUP BY round, j)
SELECT round::INTEGER AS round, min(drawn) AS least, max(drawn) AS most, round(stddev_pop(found) / avg(found), 6) AS cv FROM g GROUP BY round"""


@add("subsample_spread_q1", SPREAD_SQL)
def subsample_spread_q1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes of the subsamples by round, and the variation of their counters."""
    from pyspark.sql import Window

    rows = saved(spark, sf_dir, "uniform").data.select("doc_id", "block", "cell", occurrences("words", "onre").alias("f"))
    b = rows.groupBy("block").agg(F.count("*").alias("n"))
    rounds = b.select("block", F.row_number().over(Window.orderBy("block")).alias("round"), F.sum("n").over(Window.orderBy("block")).alias("n_read"))
    drawn = pool_rounds(rows, rounds, 20).groupBy("round", "replicate").agg(F.sum("drawn").alias("drawn"), F.sum("found").alias("found"))
    return drawn.groupBy("round").agg(F.min("drawn").alias("least"), F.max("drawn").alias("most"), F.round(F.stddev_pop("found") / F.avg("found"), 6).alias("cv"))


# ------------------------------------------------------------------ appends

SPLIT = "doc_id < (SELECT floor(0.7 * count(*)) FROM documents)"


def _parts(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    base = docs(spark, sf_dir)
    cut = base.count() * 7 // 10
    return base.where(F.col("doc_id") < cut), base.where(F.col("doc_id") >= cut)


@add("append_uniform", f"WITH {DOC_SQL}, {UNIFORM_SQL} SELECT block, CASE WHEN {SPLIT} THEN 0 ELSE 1 END AS generation, count(*) AS docs FROM s GROUP BY ALL")
def append_uniform(spark: SparkSession, sf_dir: str) -> DataFrame:
    old, new = _parts(spark, sf_dir)
    grown = append.uniform(uniform.build(old, UNIFORM_BLOCKS), new)
    return grown.data.groupBy("block", "generation").agg(F.count("*").alias("docs"))


@add("drift_uniform", f"WITH {DOC_SQL}, {UNIFORM_SQL}, b AS (SELECT block, count(*) AS docs, count(*) FILTER (WHERE {SPLIT}) AS old FROM s GROUP BY block) SELECT round(avg(docs) / avg(old) FILTER (WHERE old > 0), 6) AS growth, round(max(docs) / avg(docs), 6) AS unevenness FROM b")
def drift_uniform(spark: SparkSession, sf_dir: str) -> DataFrame:
    old, new = _parts(spark, sf_dir)
    found = append.drift(append.uniform(uniform.build(old, UNIFORM_BLOCKS), new))
    return spark.createDataFrame([(round(found["growth"], 6), round(found["unevenness"], 6))], "growth double, unevenness double")


def _append_rows(sample) -> DataFrame:
    return sample.data.groupBy("block", "cell", "generation").agg(F.count("*").alias("docs"))


@add("append_stratified_grow", append_sql(SPLIT))
def append_stratified_grow(spark: SparkSession, sf_dir: str) -> DataFrame:
    old, new = _parts(spark, sf_dir)
    return _append_rows(append.stratified(stratified.build(old, ["lang"], 100), new))


@add("append_stratified_shrink", append_sql("lang IS DISTINCT FROM 'es'"))
def append_stratified_shrink(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A small batch with a language of its own."""
    base = docs(spark, sf_dir)
    fresh = F.col("desc.lang").eqNullSafe(F.lit("es"))
    old, new = base.where(~fresh), base.where(fresh)
    return _append_rows(append.stratified(stratified.build(old, ["lang"], 100), new))


@add("append_tail", T_SQL.replace("FROM documents)", f"FROM documents WHERE {SPLIT})") + f""", words_w AS (SELECT word FROM ranked JOIN marginal USING (word), cut WHERE rank < stop OR m = 0),
nd AS (SELECT doc_id, regexp_extract_all(lower(text), '{WORD}') AS words FROM documents WHERE NOT ({SPLIT})), np AS (SELECT doc_id, unnest(list_distinct(words)) AS word FROM nd),
fresh AS (SELECT word FROM np GROUP BY word HAVING word NOT IN (SELECT word FROM pairs) AND count(*) <= floor({TAU} * (SELECT count(*) FROM documents) + 1e-9)),
every AS (SELECT word FROM words_w UNION SELECT word FROM fresh)
SELECT (SELECT count(*) FROM every) AS words, (SELECT count(*) FROM tdocs) AS old_docs, (SELECT count(DISTINCT doc_id) FROM np WHERE word IN (SELECT word FROM every)) AS new_docs""")
def append_tail(spark: SparkSession, sf_dir: str) -> DataFrame:
    old, new = _parts(spark, sf_dir)
    grown = append.tail(tail.build(old, TAU, OVERHEAD, TAIL_BLOCKS), new)
    docs_ = grown.data.agg(F.count_if(F.col("generation") == 0).alias("old_docs"), F.count_if(F.col("generation") == 1).alias("new_docs"))
    return docs_.crossJoin(grown.words.agg(F.count("*").alias("words")))


@add("md5_unit", f"SELECT doc_id, round({unit_sql('block', 42, 'doc_id')}, 9) AS u FROM documents")
def md5_unit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return docs(spark, sf_dir).select("doc_id", F.round(unit("block", 42, "doc_id"), 9).alias("u"))


relational.register(add, docs, DOC_SQL)
