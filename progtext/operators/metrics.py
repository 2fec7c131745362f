"""Accuracy and cost measures over rounds."""

from __future__ import annotations

from math import sqrt

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progtext.operators.samples import SampleSet


def relative_error(estimate: float | None, truth: float) -> float | None:
    return abs(estimate - truth) / truth if truth and estimate is not None else None


def rci(lo: float | None, hi: float | None, estimate: float | None) -> float | None:
    return abs(hi - lo) / 2 / estimate if estimate and lo is not None and hi is not None else None


def acceptable(value: float | None, target: float = 0.01) -> bool:
    """Strictly below the target; an undefined interval never is."""
    return value is not None and value < target


def first_acceptable(rounds: list, target: float = 0.01, min_hits: int = 30, hold: int = 1):
    """The first round of ``hold`` acceptable and reliable ones in a row, or None. ``rounds``: one word's rounds in order."""
    run = 0
    for k, r in enumerate(rounds):
        run = run + 1 if acceptable(r.rci, target) and r.reliable and (r.hits >= min_hits or r.is_exact) else 0
        if run == hold:
            return rounds[k - hold + 1]
    return None


def first_result(rounds: list) -> float | None:
    return rounds[0].seconds if rounds else None


def update_interval(rounds: list) -> float | None:
    return (rounds[-1].seconds - rounds[0].seconds) / (len(rounds) - 1) if len(rounds) > 1 else None


def processed_within(rounds: list, seconds: float) -> int:
    """Documents read by the last round that came in time."""
    return max((r.n_read for r in rounds if r.seconds <= seconds), default=0)


def error_cost(rounds: list) -> dict[str, float]:
    each = [r.error_seconds for r in rounds]
    return {"mean_seconds": float(np.mean(each)) if each else 0.0, "touches": float(sum(r.touches for r in rounds)), "last_touches": float(rounds[-1].touches) if rounds else 0.0}


def speedup(blocking_seconds: float, rounds: list, target: float = 0.01, **options) -> float | None:
    found = first_acceptable(rounds, target, **options)
    return blocking_seconds / found.seconds if found else None


def coverage(rounds: list, truth: float) -> float | None:
    """Share of rounds whose interval contains the truth."""
    known = [r for r in rounds if r.ci_lo is not None]
    return sum(r.ci_lo <= truth <= r.ci_hi for r in known) / len(known) if known else None


def curve(rounds: list, truth: float) -> list[tuple[int, float | None, float | None]]:
    return [(r.round, relative_error(r.estimate, truth), r.rci) for r in rounds]


def overhead(sample: SampleSet, corpus: DataFrame) -> dict[str, float]:
    """Documents and bytes of a set against the collection's."""
    size = F.sum(F.octet_length("text"))
    a, b = sample.data.agg(F.count("*"), size).first(), corpus.agg(F.count("*"), size).first()
    return {"docs": a[0] / b[0] if b[0] else 0.0, "bytes": (a[1] or 0) / b[1] if b[1] else 0.0}


def word_coverage(sample: SampleSet, rarity: DataFrame, tau: float) -> float:
    """Share of the rare words that a tail set answers for."""
    rare = rarity.where(F.col("rarity") <= tau).count()
    return sample.words.count() / rare if rare else 0.0


def block_balance(sample: SampleSet) -> DataFrame:
    """Fewest, mean and most documents of a block."""
    by = sample.manifest.groupBy("block").agg(F.sum("docs").alias("docs"))
    return by.agg(F.min("docs").alias("least"), F.avg("docs").alias("mean"), F.max("docs").alias("most"), F.count("*").alias("blocks"))


def pool_size(state) -> dict[str, float]:
    """Documents in the pool, against m * sqrt(n)."""
    expected = state.m * sqrt(state.n) if state.n else 0.0
    return {"documents": float(len(state.u)), "of_expected": len(state.u) / min(expected, state.n) if expected else 0.0, "bytes": float(state.u.nbytes + (state.f.nbytes if state.f is not None else 0) + state.index.nbytes)}


def subsample_spread(state, word: int = 0) -> dict[str, float]:
    """Most over least, and the coefficient of variation, of the subsamples' counters."""
    _, found = state.counters(word)
    mean = found.mean() if len(found) else 0.0
    return {"ratio": float(found.max() / found.min()) if len(found) and found.min() > 0 else float("inf"), "cv": float(found.std() / mean) if mean else 0.0}
