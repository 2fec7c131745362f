"""Quality scores: random Fourier features of document statistics, ridge regression, isotonic calibration.

Each whole text gives a few statistics. Cosines of random projections of the standardised statistics approximate a
Gaussian kernel. Every partition of the labelled rows sums its part of the normal equations; the sums meet in two
steps, so the driver gets a fixed number of matrices, a few for each fold. Every labelled row is scored by weights that
come from the other folds (all sums less those of its own fold); these scores are counted in a fixed number of bins and
made monotone by pooling adjacent violators, which turns a score into a share of label 1. The weights in use are those of
all folds.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from progtext.llm.portions import portions
from progtext.runtime import ship_package, written

_CAPITALS = re.compile(r"[A-Z]+")
_KEEP_PUNCT = re.compile(r"[.,;:?!]+")
_SYMBOLS = re.compile(r"[^\w\s.,;:?!'\"()-]+")
_DIGITS = re.compile(r"[0-9]+")
_SYMBOL_WORD = re.compile(r"[^\w\s.,]{2,}(?=\s|$)")
NAMES = ("log_chars", "log_words", "capitals", "points", "symbols", "digits", "symbol_words", "word_mean", "word_sd", "distinct", "top_word", "top_pair", "line_dup", "log_line", "lines", "compressed", "capitalised", "stops", "single", "letters")
TINY = 1e-9


def _length(pattern: re.Pattern, text: str) -> int:
    return sum(map(len, pattern.findall(text)))


def statistics_of(text: str) -> list[float]:
    """Statistics of a whole text; all 0 for an empty one."""
    n = len(text)
    words = text.split()
    if not words:
        return [np.log1p(n), *[0.0] * (len(NAMES) - 1)]
    m = len(words)
    sizes = np.fromiter(map(len, words), dtype=np.float64, count=m)
    counts = Counter(words)
    pairs = Counter(zip(words, words[1:]))
    lines = [x for x in text.split("\n") if x.strip()] or [text]
    raw = text.encode()
    squeeze = zlib.compressobj(1)
    packed = sum(len(squeeze.compress(raw[a : a + (1 << 20)])) for a in range(0, len(raw), 1 << 20)) + len(squeeze.flush())
    return [
        np.log1p(n),
        np.log1p(m),
        _length(_CAPITALS, text) / n,
        _length(_KEEP_PUNCT, text) / m,
        _length(_SYMBOLS, text) / n,
        _length(_DIGITS, text) / n,
        len(_SYMBOL_WORD.findall(text)) / m,
        float(sizes.mean()),
        float(sizes.std()),
        len(counts) / m,
        max(counts.values()) / m,
        max(pairs.values(), default=0) / m,
        1 - len(set(lines)) / len(lines),
        np.log1p(n / len(lines)),
        len(lines) / m,
        packed / len(raw),
        sum(w[0].isupper() for w in words) / m,
        sum(v for w, v in counts.items() if len(w) <= 3) / m,
        sum(v == 1 for v in counts.values()) / m,
        float(sizes.sum()) / n,
    ]


def statistics_array(texts: list[str]) -> np.ndarray:
    return np.array([statistics_of(t) for t in texts], dtype=np.float64).reshape(len(texts), len(NAMES))


def _statistics() -> Callable[[Column], Column]:
    """Statistics of texts as a column function; the row itself stays in the JVM."""

    @F.arrow_udf("array<float>")
    def statistics(texts: pa.Array) -> pa.Array:
        batch = pa.RecordBatch.from_arrays([texts], names=["text"])
        rows = [statistics_of(t or "") for part in portions(iter([batch]), 0) for t in part.column(0).to_pylist()]
        return pa.array(list(np.array(rows, dtype=np.float32).reshape(len(rows), len(NAMES))), pa.list_(pa.float32()))

    return statistics


def _scores(model: Scorer) -> Callable[[Column], Column]:
    @F.arrow_udf("double")
    def score(stats: pa.Array) -> pa.Array:
        return pa.array(model.score(_stats_matrix(stats)), pa.float64())

    return score


@dataclass
class Scorer:
    """Everything a score needs: small arrays of fixed size."""

    mean: np.ndarray
    sd: np.ndarray
    turn: np.ndarray
    shift: np.ndarray
    weights: np.ndarray
    knots: np.ndarray
    shares: np.ndarray

    def features(self, stats: np.ndarray) -> np.ndarray:
        z = np.clip((stats - self.mean) / self.sd, -6, 6)
        waves = np.sqrt(2 / len(self.shift)) * np.cos(z @ self.turn + self.shift)
        return np.hstack((np.ones((len(z), 1)), z / len(NAMES), waves))

    def raw(self, stats: np.ndarray) -> np.ndarray:
        return self.features(stats) @ self.weights

    def score(self, stats: np.ndarray) -> np.ndarray:
        return np.interp(self.raw(stats), self.knots, self.shares) if len(stats) else np.zeros(0)


def pool_violators(total: np.ndarray, positive: np.ndarray) -> np.ndarray:
    """Monotone shares of positives for bins in order, weighted by their totals."""
    blocks: list[list[float]] = []
    for n, p in zip(total.tolist(), positive.tolist(), strict=True):
        blocks.append([n, p, 1])
        while len(blocks) > 1 and blocks[-2][1] * blocks[-1][0] >= blocks[-1][1] * blocks[-2][0]:
            n2, p2, k2 = blocks.pop()
            blocks[-1] = [blocks[-1][0] + n2, blocks[-1][1] + p2, blocks[-1][2] + k2]
    return np.concatenate([np.full(int(k), p / n) for n, p, k in blocks])


def _stats_matrix(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), len(NAMES))


def fit(stats: DataFrame, labels: DataFrame, id_col: str = "doc_id", label_col: str = "quality", waves: int = 192, scale: float = 4.0, ridge: float = 1e-4, bins: int = 1000, groups: int = 4, folds: int = 4, seed: int = 11) -> Scorer:
    """Fit on every labelled row of ``stats`` (doc_id, stats); rows with a null label or id teach nothing."""
    rng = np.random.default_rng(seed)
    turn, shift = rng.normal(size=(len(NAMES), waves)) / scale, rng.uniform(0, 2 * np.pi, waves)
    taught = labels.select(F.col(id_col).alias("doc_id"), F.col(label_col).cast("double").alias("y")).where("doc_id is not null and y is not null")
    train = stats.join(taught, "doc_id").withColumn("fold", F.pmod(F.xxhash64("doc_id"), F.lit(folds)))
    moments = train.agg(F.count("*"), F.avg("y"), *(f(F.col("stats")[k]) for k in range(len(NAMES)) for f in (F.avg, F.stddev_pop))).first()
    if not moments[0]:
        zero = np.zeros(len(NAMES))
        return Scorer(zero, zero + 1, turn, shift, np.zeros(1 + len(NAMES) + waves), np.array([0.0]), np.array([0.5]))
    mean, sd = np.array(moments[2::2], float), np.maximum(np.array(moments[3::2], float), TINY)
    model = Scorer(mean, sd, turn, shift, np.zeros(1 + len(NAMES) + waves), np.array([0.0]), np.array([0.5]))
    width = len(model.weights)

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        a = np.zeros((folds, width, width + 1))
        for batch in batches:
            x = model.features(_stats_matrix(batch.column(0)))
            xy = np.column_stack((x, batch.column(1).to_numpy(zero_copy_only=False)))
            fold = batch.column(2).to_numpy(zero_copy_only=False)
            for k in range(folds):
                a[k] += x[fold == k].T @ xy[fold == k]
        part = TaskContext.get().partitionId() % groups
        yield pa.RecordBatch.from_arrays([pa.array(range(folds), pa.int64()), pa.array([part] * folds, pa.int64()), pa.array([x.tobytes() for x in a], pa.binary())], names=["fold", "part", "sums"])

    def add(key, pdf):
        import pandas as pd

        total = sum(np.frombuffer(x, np.float64) for x in pdf["sums"])
        return pd.DataFrame({"fold": [key[0]], "sums": [total.tobytes()]})

    met = train.select("stats", "y", "fold").mapInArrow(sums, "fold long, part long, sums binary").groupBy("fold", "part").applyInPandas(add, "fold long, sums binary").collect()  # `groups` rows a fold
    by_fold = np.zeros((folds, width, width + 1))
    for r in met:
        by_fold[r["fold"]] += np.frombuffer(r["sums"], np.float64).reshape(width, width + 1)

    def solved(both: np.ndarray) -> np.ndarray:
        penalty = np.eye(width) * ridge * max(both[0, 0], 1.0) / width
        penalty[0, 0] = TINY
        return np.linalg.solve(both[:, :width] + penalty, both[:, width])

    model.weights = solved(by_fold.sum(axis=0))
    apart = np.array([solved(by_fold.sum(axis=0) - by_fold[k]) for k in range(folds)])

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, fold = model.features(_stats_matrix(batch.column(0))), batch.column(2).to_numpy(zero_copy_only=False)
            at = np.clip(((x * apart[fold]).sum(axis=1) + 0.5) / 2 * bins, 0, bins - 1).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(at), batch.column(1)], names=["bin", "y"])

    found = train.select("stats", "y", "fold").mapInArrow(scored, "bin long, y double").groupBy("bin").agg(F.count("*").alias("n"), F.sum("y").alias("p")).collect()  # at most `bins` rows
    found.sort(key=lambda r: r["bin"])
    model.knots = (np.array([r["bin"] for r in found]) + 0.5) / bins * 2 - 0.5
    model.shares = pool_violators(np.array([r["n"] for r in found], float), np.array([r["p"] for r in found], float))
    return model


def held_out(id_col: str = "doc_id") -> F.Column:
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 5 == 0, F.lit(False))


def score_documents(df: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted for every whole text; labels of held-out ids are not looked at.

    Null and empty texts have statistics of 0 and are scored like others; repeated rows are each scored; without labels
    every score is 0.5; an empty table gives an empty result; other columns are not read.
    """
    ship_package(df.sparkSession)
    source = df.select(F.col(f"`{id_col}`").alias("doc_id"), _statistics()(F.col(f"`{text_col}`")).alias("stats"))
    stats = written(source)
    model = fit(stats.where(~held_out()), labels, id_col, label_col)
    scored = stats.select("doc_id", held_out().alias("held_out"), _scores(model)(F.col("stats")).alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def keep_good(df: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", threshold: float = 0.3) -> DataFrame:
    """The rows of ``df``, all columns under any names, whose score reaches the threshold.

    Rows are written once with their statistics, so that each text is looked at once.
    """
    ship_package(df.sparkSession)
    numbered = [f"c{k}" for k in range(len(df.columns))]
    rows = df.toDF(*numbered)
    id_, text = (numbered[df.columns.index(c)] for c in (id_col, text_col))
    rows = written(rows.withColumn("stats", _statistics()(F.col(text))))
    model = fit(rows.select(F.col(id_).alias("doc_id"), "stats").where(~held_out()), labels, id_col, label_col)
    return rows.where(_scores(model)(F.col("stats")) >= threshold).select(*numbered).toDF(*df.columns)
