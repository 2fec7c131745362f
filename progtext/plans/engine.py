"""Progressive execution: one block (or some) a round, merged into what is known, scaled and bounded."""

from __future__ import annotations

import time
import uuid
from collections.abc import Iterator
from dataclasses import asdict, dataclass
from itertools import accumulate
from math import log
from threading import Event

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from progtext.functions.hashing import unit
from progtext.functions.words import occurrences
from progtext.operators import intervals
from progtext.operators.estimators import stratified as stratified_total
from progtext.operators.samples import GENERATION, SampleSet
from progtext.plans.planner import Plan, Query
from progtext.runtime import written

METHODS = ("rearranged", "progressive", "variational", "full", "clt", "hoeffding")


@dataclass
class Round:
    round: int
    block: int
    n_read: int
    n_sel: int
    word: str
    group: tuple | None
    estimate: float | None
    ci_lo: float | None
    ci_hi: float | None
    rci: float | None
    hits: int
    tfidf: float | None
    cells_unread: int
    reliable: bool
    is_exact: bool
    seconds: float
    error_seconds: float
    touches: int


@dataclass
class Stop:
    """Ends a run: by relative interval (``hold`` acceptable rounds in a row), time, rounds, or from outside."""

    rci: float | None = None
    seconds: float | None = None
    rounds: int | None = None
    cancel: Event | None = None
    min_hits: int = 30
    hold: int = 1

    def accepts(self, r: Round) -> bool:
        return self.rci is not None and r.rci is not None and r.rci < self.rci and r.reliable and (r.hits >= self.min_hits or r.is_exact)


#: A round's partial rows come from so many groups of tasks at most, so that no task gathers all candidates of a cell.
SPREAD = 16


def in_blocks(blocks: list[int]):
    """Filter on some blocks, as ranges: rounds read runs of neighbours, however many they are."""
    runs: list[list[int]] = []
    for b in sorted(blocks):
        if runs and b == runs[-1][1] + 1:
            runs[-1][1] = b
        else:
            runs.append([b, b])
    out = F.lit(False)
    for low, high in runs:
        own = F.col("block") == low if low == high else F.col("block").between(low, high)
        out = own if len(runs) == 1 else out | own
    return out


def _unread(now: list[int], following: list[int], waiting: dict[int, list], block_docs: dict[int, int], most: int) -> list[int]:
    """Blocks of a round that aren't read yet, and following ones while they have at most so many documents together."""
    out = [x for x in now if x not in waiting]
    if out:
        docs = accumulate(block_docs.get(x, 0) for x in following)
        out += [x for x, n in zip(following, docs) if n <= most and x not in waiting]
    return out


def _key(cell: str):
    return F.concat_ws("#", "cell", F.col(GENERATION).cast("string")) if cell == "generation" else F.col("cell")


def run(plan: Plan, query: Query, until: Stop | None = None, method: str = "rearranged", resamples: int = 100, confidence: float = 0.95, seed: int = 42, blocks_per_round: int = 1, grow: bool = False, delta: bool = True, cell: str = "generation", fpc: bool = True, size: str = "realized", ahead: int = 0) -> Iterator[list[Round]]:
    """Rounds, each a list with a row for each word (and group). Close the generator to stop; running jobs are cancelled.

    One job a round: partial sums by cell and the few pool candidates come back together. ``grow`` doubles the blocks of
    each round. ``delta=False`` recomputes everything read so far, for comparison. Intervals shrink with the share of the
    population that is read (``fpc``), to nothing when all is. ``ahead``: a job also reads following blocks, thrice
    what was read before and up to so many documents; rounds stay as they are, but many small blocks take few jobs.
    """
    if method not in METHODS:
        raise ValueError(method)
    sample, until = plan.sample, until or Stop()
    spark = sample.data.sparkSession
    tag = f"rounds-{uuid.uuid4().hex}"
    data, manifest = sample.data, sample.manifest.withColumn("__cell", _key(cell))
    passes = F.lit(True) if query.where is None else F.expr(query.where)
    f = [F.when(passes, occurrences("words", w)).otherwise(F.lit(0).cast("long")) for w in query.words]
    group = F.struct(*query.by) if query.by else F.lit(None).cast("struct<x:int>")
    # of a stratified set only strata that can pass are populated by the query
    if sample.kind == "stratified" and query.where is not None and query.columns(data.columns) <= set(sample.cols):
        manifest, data = manifest.where(query.where), data.where(query.where)

    def prepared(wanted: list[int]) -> DataFrame:
        """Filters stand below the task's number, past which Spark moves none: files of other blocks aren't read."""
        columns = [unit("pool", seed, "doc_id").alias("__u"), group.alias("__g"), passes.alias("__in"), *(x.alias(f"f{k}") for k, x in enumerate(f))]
        return data.where(in_blocks(wanted)).select("doc_id", "block", _key(cell).alias("__cell"), *columns, F.pmod(F.spark_partition_id(), F.lit(SPREAD)).alias("__part"))

    sizes, block_docs = {}, {}
    for r in manifest.select("__cell", "block", "docs").collect():
        sizes[r["__cell"]] = sizes.get(r["__cell"], 0) + r["docs"]
        block_docs[r["block"]] = block_docs.get(r["block"], 0) + r["docs"]
    population = sum(sizes.values())
    blocks = [x for x in plan.blocks if block_docs.get(x)]  # one without a document of the query is no round
    cells = {k: i for i, k in enumerate(sizes)}
    read, found = np.zeros(len(cells)), {}
    selected, hits = {}, {}
    state = intervals.Progressive(resamples, confidence, rearrange=method == "rearranged", seed=seed, fpc=fpc, size=size)
    squares, largest = {}, {}
    groups: dict[tuple | None, int] = {} if query.by else {None: 0}
    begun, at, turn, held, width = time.time(), 0, 0, 0, blocks_per_round
    waiting: dict[int, list] = {}  # rows of blocks that were read ahead
    try:
        while at < len(blocks):
            if until.cancel is not None and until.cancel.is_set():
                return
            now = blocks[at : at + width]
            at, turn = at + len(now), turn + 1
            if grow:
                width *= 2
            if not delta:
                read[:] = 0
                for d in (found, selected, hits, squares, largest):
                    d.clear()
            wanted = (now if delta else blocks[:at]) if not ahead or not delta else _unread(now, blocks[at : 4 * at], waiting, block_docs, ahead)
            pool = method in ("rearranged", "progressive")
            rows = []
            if wanted:
                candidate = F.col("__u") < state.rate(state.n + sum(block_docs.get(x, 0) for x in now)) if pool else F.lit(False)
                aggs = [F.count("*").alias("n"), F.count_if("__in").alias("sel")]
                for k in range(len(f)):
                    aggs += [F.sum(f"f{k}").alias(f"s{k}"), F.count_if(F.col(f"f{k}") > 0).alias(f"h{k}"), F.sum(F.col(f"f{k}") * F.col(f"f{k}")).alias(f"q{k}"), F.max(f"f{k}").alias(f"m{k}")]
                aggs.append(F.collect_list(F.when(candidate, F.struct("__u", F.array(*(F.col(f"f{k}").cast("double") for k in range(len(f)))).alias("f")))).alias("pool"))
                spark.sparkContext.setJobGroup(tag, "a round of blocks", interruptOnCancel=True)
                keys = ["__cell", "__g", "__part", *(["block"] if ahead else [])]
                rows = prepared(wanted).groupBy(*keys).agg(*aggs).collect()  # the rate falls: later rounds' candidates are among them
            if ahead and delta:
                waiting |= {x: [] for x in wanted}
                for r in rows:
                    waiting[r["block"]].append(r)
                rows = [r for x in now for r in waiting.pop(x)]
            us, fs, tags, got = [], [], [], 0
            for r in rows:
                g = None if r["__g"] is None else tuple(r["__g"])
                g_at = groups.setdefault(g, len(groups))
                c = cells[r["__cell"]]
                got += r["n"]
                read[c] += r["n"]
                selected[g] = selected.get(g, 0) + r["sel"]
                for k in range(len(f)):
                    found[g, k, c] = found.get((g, k, c), 0) + r[f"s{k}"]
                    hits[g, k] = hits.get((g, k), 0) + r[f"h{k}"]
                    squares[g, k] = squares.get((g, k), 0) + r[f"q{k}"]
                    largest[g, k] = max(largest.get((g, k), 0), r[f"m{k}"])
                for x in r["pool"]:
                    us.append(x[0])
                    fs.append(x[1])
                    tags.append((g_at, c))
            error_from = time.time()
            if pool:
                state.update(np.array(us), np.array(fs, float).reshape(len(us), len(f)), got, np.array(tags))
            else:
                state.n = int(read.sum())
            n = int(read.sum())
            weights = np.array([sizes[k] / read[i] if read[i] else 0.0 for k, i in cells.items()]) * (n / population if population else 0)
            out = []
            for g, g_at in groups.items():
                for k, word in enumerate(query.words):
                    by_cell = [(found.get((g, k, i), 0), int(read[i]), sizes[c]) for c, i in cells.items()]
                    estimate, unread = stratified_total(by_cell)
                    sums = sum(x[0] for x in by_cell)
                    bounds, touched = None, n
                    if estimate is not None and n:
                        if pool:
                            bounds, touched = state.bounds(estimate, population, k, g_at if query.by else None, weights), len(state.u) + got
                        elif method == "clt":
                            bounds = intervals.clt(n, sums, squares[g, k], population, confidence)
                        elif method == "hoeffding":
                            bounds = intervals.hoeffding(n, sums, largest[g, k], population, confidence)
                        else:
                            bounds, touched = _resampled(prepared(blocks[:at]), k, n, estimate, population, method, resamples, confidence, seed, turn)
                        if bounds and fpc and not pool:
                            bounds = intervals.finite(estimate, bounds, n, population, exact_only=method == "hoeffding")
                    rci = abs(bounds[1] - bounds[0]) / 2 / estimate if bounds and estimate else None
                    h = hits.get((g, k), 0)
                    tfidf = estimate * log(selected[g] / h) if estimate and h else None
                    out.append(Round(turn, now[-1], n, selected.get(g, 0), word, g, estimate, *(bounds or (None, None)), rci, h, tfidf, unread, unread == 0 and (not pool or state.reliable or n == population), at == len(blocks), time.time() - begun, time.time() - error_from, touched))
            yield out
            held = held + 1 if out and all(until.accepts(r) for r in out) else 0
            if until.rci is not None and held >= until.hold or until.rounds is not None and turn >= until.rounds or until.seconds is not None and time.time() - begun >= until.seconds:
                return
    finally:
        spark.sparkContext.cancelJobGroup(tag)


def _resampled(prepared: DataFrame, word: int, n: int, estimate: float, population: int, method: str, resamples: int, confidence: float, seed: int, turn: int):
    """The bootstraps that begin anew each round."""
    values = prepared.select("doc_id", F.col(f"f{word}").alias("f"))
    drawn = intervals.variational(values, n, resamples, seed, turn) if method == "variational" else intervals.full_bootstrap(values, resamples, seed)
    rows = drawn.collect()  # one row a resample
    if not rows:
        return None, n
    replicates = np.array([population * r["found"] / r["drawn"] for r in rows])
    factor = float(np.sqrt(np.mean([r["drawn"] for r in rows]) / n)) if method == "variational" else 1.0
    return intervals.interval(estimate, replicates, confidence, factor), n if method == "variational" else n * resamples


def as_table(spark, rounds: list[list[Round]]) -> DataFrame:
    """Rounds as a DataFrame."""
    rows = [tuple(None if k == "group" and v is None else (str(v) if k == "group" else v) for k, v in asdict(r).items()) for batch in rounds for r in batch]
    return spark.createDataFrame(rows, "round int, block int, n_read long, n_sel long, word string, `group` string, estimate double, ci_lo double, ci_hi double, rci double, hits long, tfidf double, cells_unread int, reliable boolean, is_exact boolean, seconds double, error_seconds double, touches long")


def replay(sample: SampleSet, word: str, where: str | None = None, blocks: list[int] | None = None, resamples: int = 20, confidence: float = 0.95, seed: int = 42, rearrange: bool = True, method: str = "pool", fpc: bool = True) -> DataFrame:
    """All rounds of a query without a driver loop: for tests, oracles and benchmarks.

    The set's blocks are read once, into a narrow table of counts by document. The manifest (a row for each block and
    cell) gives the rounds; running sums over it give what each round has read.
    """
    data = sample.data
    if sample.kind == "stratified" and where is not None:
        data = data.where(where)
    passes = F.lit(True) if where is None else F.expr(where)
    rows = data.select("doc_id", "block", "cell", passes.alias("sel"), F.when(passes, occurrences("words", word)).otherwise(F.lit(0).cast("long")).alias("f"))
    rows = written(rows)
    counts = rows.groupBy("block", "cell").agg(F.count("*").alias("n"), F.count_if("sel").alias("sel"), F.sum("f").alias("f"), F.count_if(F.col("f") > 0).alias("hits"))
    down = sample.kind == "stratified"
    order = F.col("block").desc() if down else F.col("block")
    so_far = Window.orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    blocks_read = counts.groupBy("block").agg(*(F.sum(c).alias(c) for c in ("n", "sel", "f", "hits")))
    rounds = blocks_read.select("block", F.row_number().over(Window.orderBy(order)).alias("round"), *(F.sum(c).over(so_far).alias(name) for c, name in (("n", "n_read"), ("sel", "n_sel"), ("f", "f_read"), ("hits", "hits"))))
    whole = counts.groupBy("cell").agg(F.sum("n").alias("size"))
    if down:
        grid = rounds.select("round", "block").crossJoin(F.broadcast(whole)).join(counts.select("cell", "block", "n", "f"), ["cell", "block"], "left")
        own = Window.partitionBy("cell").orderBy("round").rowsBetween(Window.unboundedPreceding, 0)
        met = grid.select("round", "cell", "size", *(F.coalesce(F.sum(c).over(own), F.lit(0)).alias(c) for c in ("n", "f")))
        read = met.groupBy("round").agg(F.sum(F.when(F.col("n") > 0, F.col("f") * F.col("size") / F.col("n"))).alias("known"), F.sum(F.when(F.col("n") == 0, F.col("size")).otherwise(0)).alias("missing"), F.count_if(F.col("n") == 0).cast("int").alias("cells_unread"), F.sum("size").alias("population"))
        estimates = rounds.join(read, "round").withColumn("estimate", F.col("known") + F.col("missing") * F.col("f_read") / F.col("n_read"))
    else:
        total = whole.agg(F.sum("size").alias("population"))
        estimates = rounds.crossJoin(F.broadcast(total)).withColumn("cells_unread", F.lit(0)).withColumn("estimate", F.col("f_read") * F.col("population") / F.col("n_read"))
    base = estimates.select("round", "block", "n_read", "n_sel", "hits", "population", "cells_unread", "estimate")
    if method == "clt":
        return base
    drawn = intervals.pool_rounds(rows.select("doc_id", "block", "cell", "f"), rounds.select("round", "block", "n_read"), resamples, seed, rearrange)
    if down:  # a document stands for the stratum's documents that are not read yet
        share = met.where("n > 0").select("round", "cell", (F.col("size") / F.col("n")).alias("share"))
        scaled = drawn.join(share, ["round", "cell"]).join(F.broadcast(base.select("round", F.col("n_read").alias("r"), F.col("population").alias("p"))), "round")
        drawn = scaled.withColumn("found", F.col("found") * F.col("share") * F.col("r") / F.col("p"))
    drawn = drawn.groupBy("round", "replicate").agg(F.sum("drawn").alias("drawn"), F.sum("found").alias("found"))
    held = drawn.join(F.broadcast(base.select("round", "estimate", "population", "n_read")), "round").withColumn("replicate_total", F.col("population") * F.col("found") / F.col("drawn"))
    alpha = 1 - confidence
    gap = F.col("estimate") - F.col("replicate_total")
    factor = F.sqrt(F.avg("drawn") / F.max("n_read"))
    if fpc:
        factor = factor * F.sqrt(F.greatest(F.lit(0.0), 1 - F.max("n_read") / F.max("population")))
    bounds = held.groupBy("round").agg((F.max("estimate") - F.percentile(gap, F.lit(1 - alpha / 2)) * factor).alias("ci_lo"), (F.max("estimate") - F.percentile(gap, F.lit(alpha / 2)) * factor).alias("ci_hi"))
    out = base.join(bounds, "round", "left").withColumn("word", F.lit(word))
    rci = F.try_divide(F.abs(F.col("ci_hi") - F.col("ci_lo")) / 2, F.col("estimate"))
    last = F.col("n_read") == F.col("population")
    return out.select("round", "block", "n_read", "n_sel", "word", F.round("estimate", 4).alias("estimate"), F.round("ci_lo", 4).alias("ci_lo"), F.round("ci_hi", 4).alias("ci_hi"), F.round(rci, 6).alias("rci"), "hits", "cells_unread", last.alias("is_exact"))
