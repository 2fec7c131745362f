"""Error bounds: empirical intervals, closed forms, and the four bootstraps."""

from __future__ import annotations

from dataclasses import dataclass
from math import log, sqrt
from statistics import NormalDist

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from progtext.functions.hashing import unit


def interval(estimate: float, replicates: np.ndarray, confidence: float = 0.95, factor: float = 1.0, method: str = "linear") -> tuple[float, float]:
    """Bounds from the quantiles of (estimate - replicate), shrunk by ``factor``: 1 for full resamples, sqrt(ns/n) for
    subsamples."""
    alpha = 1 - confidence
    low, high = np.quantile(estimate - np.asarray(replicates, float), [alpha / 2, 1 - alpha / 2], method=method)
    return float(estimate - high * factor), float(estimate - low * factor)


def finite(estimate: float, bounds: tuple[float, float], n: int, population: int, exact_only: bool = False) -> tuple[float, float]:
    """Bounds narrowed by the share of the population that is read; nothing is uncertain once all is."""
    left = max(0.0, 1 - n / population) if population else 0.0
    by = sqrt(left) if not exact_only or left == 0 else 1.0
    return estimate + (bounds[0] - estimate) * by, estimate + (bounds[1] - estimate) * by


def clt(n: int, total: float, squares: float, population: int, confidence: float = 0.95) -> tuple[float, float]:
    """Normal bounds of the population total from count, sum and sum of squares."""
    mean = total / n
    sd = sqrt(max(squares - n * mean * mean, 0.0) / max(n - 1, 1))
    half = NormalDist().inv_cdf(0.5 + confidence / 2) * sd / sqrt(n) * population
    return mean * population - half, mean * population + half


def hoeffding(n: int, total: float, largest: float, population: int, confidence: float = 0.95) -> tuple[float, float]:
    """Bounds for values in [0, largest] without any assumption on their distribution."""
    half = largest * sqrt(log(2 / (1 - confidence)) / (2 * n)) * population
    return total / n * population - half, total / n * population + half


def poisson_weight(u: Column, most: int = 8) -> Column:
    """Poisson(1) count by the inverse of its distribution function."""
    term, below, out = float(np.exp(-1)), 0.0, F.lit(most)
    steps = []
    for k in range(most):
        below += term
        steps.append((k, below))
        term /= k + 1
    for k, limit in reversed(steps):
        out = F.when(u < limit, k).otherwise(out)
    return out


def full_bootstrap(values: DataFrame, resamples: int, seed: int = 42, method: str = "poisson") -> DataFrame:
    """replicate, drawn, found: ``resamples`` full-size resamples of (doc_id, f). ``multinomial`` draws n places exactly."""
    n = values.count()
    ids = F.explode(F.sequence(F.lit(1), F.lit(resamples))).alias("replicate")
    if method == "poisson":
        dealt = values.select("doc_id", "f", ids).withColumn("times", poisson_weight(unit("full", seed, "doc_id", "replicate")))
        return dealt.groupBy("replicate").agg(F.sum("times").alias("drawn"), F.sum(F.col("times") * F.col("f")).alias("found"))
    placed = values.repartitionByRange("doc_id").sortWithinPartitions("doc_id").withColumn("key", F.monotonically_increasing_id())
    parts = {r["p"]: r["n"] for r in placed.groupBy(F.shiftright("key", 33).alias("p")).agg(F.count("*").alias("n")).collect()}
    offsets, at = {}, 0
    for p in sorted(parts):
        offsets[p], at = at, at + parts[p]
    shift = F.create_map(*(F.lit(x) for kv in (offsets or {0: 0}).items() for x in kv))
    placed = placed.withColumn("place", F.col("key").bitwiseAND((1 << 33) - 1) + F.try_element_at(shift, F.shiftright("key", 33)))
    draws = values.sparkSession.range(n).select("id", ids).withColumn("place", F.floor(unit("multi", seed, "id", "replicate") * n))
    return draws.join(placed.select("place", "f"), "place").groupBy("replicate").agg(F.count("*").alias("drawn"), F.sum("f").alias("found"))


def variational(values: DataFrame, n: int, resamples: int, seed: int = 42, turn: int = 0) -> DataFrame:
    """replicate, drawn, found: each document joins one of about sqrt(n) sized subsamples or none, afresh in each round."""
    places = max(1.0, sqrt(n))
    own = F.floor(unit("variational", seed, "doc_id", F.lit(turn)) * places).alias("replicate")
    return values.select(own, "f").where(F.col("replicate") < resamples).groupBy("replicate").agg(F.count("*").alias("drawn"), F.sum("f").alias("found"))


@dataclass
class Touches:
    """Documents handled by the error phase, for comparing costs without a clock."""

    admitted: int = 0
    pool: int = 0


class Progressive:
    """Subsamples that live on from round to round.

    ``ratio``: a document is in the pool at n documents read while its fixed variate is below min(1, m/sqrt(n)); the same
    test thins the pool (with exactly the conditional probability) and admits from the new block, so a round computed
    from scratch gives the same pool. ``linear``: survival by the share of old documents, with fresh draws; its pool
    decays to two thirds and is kept to show that. ``rearrange`` deals the pool out anew each round.
    """

    def __init__(self, resamples: int = 100, confidence: float = 0.95, retention: str = "ratio", rearrange: bool = True, size: str = "realized", fpc: bool = True, seed: int = 42):
        self.m, self.confidence, self.retention, self.rearrange, self.size, self.fpc = resamples, confidence, retention, rearrange, size, fpc
        self.rng = np.random.default_rng(seed)
        self.u = np.zeros(0)
        self.f: np.ndarray | None = None
        self.tags = np.zeros((0, 2), np.int64)
        self.index = np.zeros(0, np.int64)
        self.n = self.turn = 0
        self.touches = Touches()

    def rate(self, n: int | None = None) -> float:
        n = self.n if n is None else n
        return min(1.0, self.m / sqrt(n)) if n else 1.0

    @property
    def reliable(self) -> bool:
        return self.n >= self.m**2

    def update(self, u: np.ndarray, f: np.ndarray, read: int, tags: np.ndarray | None = None) -> None:
        """A block's candidates (variates below the new rate suffice; f: documents x words) and its number of documents.

        ``tags``: group and cell number of each candidate.
        """
        tags = np.zeros((len(u), 2), np.int64) if tags is None else np.asarray(tags, np.int64).reshape(len(u), 2)
        f = np.asarray(f, float)
        f = f.reshape(len(u), -1 if len(u) else (f.shape[1] if f.ndim == 2 else 1))
        if self.f is None:
            self.f = np.zeros((0, f.shape[1]))
        old, self.n = self.n, self.n + read
        self.turn += 1
        if self.retention == "ratio":
            stay, enter = self.u < self.rate(), u < self.rate()
        else:
            stay, enter = self.rng.random(len(self.u)) < (old / self.n if self.n else 1.0), self.rng.random(len(u)) < self.rate()
        self.touches.pool += len(self.u)
        self.touches.admitted += read
        self.u = np.concatenate((self.u[stay], u[enter]))
        self.f = np.concatenate((self.f[stay], f[enter]))
        self.tags = np.concatenate((self.tags[stay], tags[enter]))
        kept, fresh = self.index[stay], self.rng.integers(0, self.m, int(enter.sum()))
        self.index = self.rng.integers(0, self.m, len(self.u)) if self.rearrange else np.concatenate((kept, fresh))

    def counters(self, word: int = 0, group: int | None = None, weights: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Documents in each subsample, and (weighted by cell) occurrences of a word in documents of a group."""
        sizes = np.bincount(self.index, minlength=self.m)
        if self.f is None or not len(self.f):
            return sizes, np.zeros(self.m)
        value = self.f[:, word]
        if group is not None:
            value = value * (self.tags[:, 0] == group)
        if weights is not None:
            value = value * weights[self.tags[:, 1]]
        return sizes, np.bincount(self.index, weights=value, minlength=self.m)

    def bounds(self, estimate: float, population: float, word: int = 0, group: int | None = None, weights: np.ndarray | None = None) -> tuple[float, float] | None:
        sizes, found = self.counters(word, group, weights)
        full = sizes > 0
        if not full.any():
            return None
        nominal = min(sqrt(self.n), self.n / self.m)
        realized = self.size == "realized"
        replicates = population * found[full] / (sizes[full] if realized else nominal)
        factor = sqrt((sizes[full].mean() if realized else nominal) / self.n)
        if self.fpc:
            factor *= sqrt(max(0.0, 1 - self.n / population))
        return interval(estimate, replicates, self.confidence, factor)


def _above(falling: str, u: Column) -> Column:
    """How many entries of a falling array lie above a value, by binary search."""
    bits = F.array(*(F.lit(1 << k) for k in range(30, -1, -1)))
    above = lambda at, step: (at + step <= F.size(falling)) & (F.get(falling, at + step - 1) > u)
    return F.aggregate(bits, F.lit(0), lambda at, step: F.when(above(at, step), at + step).otherwise(at))


def pool_rounds(rows: DataFrame, rounds: DataFrame, resamples: int, seed: int = 42, rearrange: bool = True) -> DataFrame:
    """The progressive pool of every round in one job: round, replicate, cell, drawn, found.

    rows: doc_id, block, cell, f. rounds: round, block, n_read (a manifest, broadcast). A document is in the pool from the round
    that reads its block until the rate falls to its variate, which is a contiguous range of rounds.
    """
    m = float(resamples)
    rates = rounds.agg(F.array_sort(F.collect_list(F.struct("round", "n_read"))).alias("a")).select(F.transform("a", lambda x: F.least(F.lit(1.0), m / F.sqrt(x["n_read"]))).alias("rates"))
    own_rate = F.least(F.lit(1.0), m / F.sqrt("n_read")).alias("rate")
    dealt = rows.withColumn("u", unit("pool", seed, "doc_id")).join(F.broadcast(rounds.select("round", "block", own_rate)), "block")
    dealt = dealt.where(F.col("u") < F.col("rate")).join(F.broadcast(rates))  # few ever enter, and the rates only fall
    held = dealt.withColumn("last", _above("rates", F.col("u")))
    held = held.select("doc_id", "cell", "f", F.explode(F.sequence("round", "last")).alias("round"))
    keys = ["doc_id", "round"] if rearrange else ["doc_id"]
    own = F.floor(unit("index", seed, *keys) * m).alias("replicate")
    return held.select("round", own, "cell", "f").groupBy("round", "replicate", "cell").agg(F.count("*").alias("drawn"), F.sum("f").alias("found"))
