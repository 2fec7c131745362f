"""Language identification by nearest centroid over TF-IDF vectors of byte trigrams.

Texts are lower-cased, ASCII that isn't a letter becomes a blank, and trigrams of the bytes are hashed into a fixed
number of buckets. Document frequencies come from every training row. Each language has several centroids, found by
spherical k-means on a bounded sample of its training rows. A text takes the language of the centroid with the
largest cosine; a text farther from it than nearly all training rows is marked as rejected and its score halved.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progtext.llm.portions import portions
from progtext.runtime import ship_package

BUCKETS = 4096
LETTER = regex.compile(r"\p{L}")
_BLANKED = bytes(b if b >= 0x80 or 0x61 <= b <= 0x7A else 0x20 for b in range(256))


def trigram_counts(text: str) -> np.ndarray:
    """Counts of hashed trigrams of a whole text, a few MB at a time."""
    out = np.zeros(BUCKETS, np.float32)
    raw = np.frombuffer(b" " + text.lower().encode().translate(_BLANKED) + b" ", np.uint8)
    for a in range(0, len(raw), 1 << 22):
        x = raw[a : a + (1 << 22) + 2].astype(np.uint32)
        if len(x) > 2:
            code = (x[:-2] << np.uint32(16) | x[1:-1] << np.uint32(8) | x[2:]) * np.uint32(0x9E3779B1)
            out += np.bincount(code >> np.uint32(20), minlength=BUCKETS)
    return out


def vectors(texts: list[str], idf: np.ndarray) -> np.ndarray:
    v = np.stack([trigram_counts(t) for t in texts])
    np.log1p(v, out=v)
    v *= idf
    v /= np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-12)
    return v


def _to_the_others(v: np.ndarray) -> np.ndarray:
    """Cosine of each row to the mean of the other rows: small clusters are not taken for narrower than they are."""
    total = v.sum(axis=0)
    inner = v @ total
    return (inner - 1) / np.sqrt(np.maximum(total @ total - 2 * inner + 1, 1e-12))


def spherical_means(v: np.ndarray, k: int, rounds: int = 10) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Centroids, sizes and the cosine that 99.5 % of each cluster's rows reach. Starts are far from each other."""
    k = min(k, len(v))
    centre = v.mean(axis=0)
    starts = [int(np.argmax(v @ centre))]
    nearest = v @ v[starts[0]]
    while len(starts) < k:
        starts.append(int(np.argmin(nearest)))
        nearest = np.maximum(nearest, v @ v[starts[-1]])
    c = v[starts].copy()
    for _ in range(rounds):
        own = np.argmax(v @ c.T, axis=1)
        for j in range(k):
            if (own == j).any():
                c[j] = v[own == j].mean(axis=0)
                c[j] /= max(np.linalg.norm(c[j]), 1e-12)
    cosine = v @ c.T
    own = np.argmax(cosine, axis=1)
    sizes = np.bincount(own, minlength=k)
    reach = np.array([np.quantile(_to_the_others(v[own == j]), 0.005) if sizes[j] else 1.0 for j in range(k)])
    return c, sizes, reach


def held_out(id_col: str = "doc_id") -> F.Column:
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))


def document_frequencies(texts: DataFrame, groups: int = 16) -> tuple[int, np.ndarray]:
    """Rows, and rows with each trigram bucket, over all of ``texts``; two-step sums."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        total = np.zeros(BUCKETS + 1, np.int64)
        for batch in portions(batches, 0):
            for text in batch.column(0):
                total[:-1] += trigram_counts(text.as_py()) > 0
                total[-1] += 1
        yield pa.RecordBatch.from_arrays([pa.array([TaskContext.get().partitionId() % groups], pa.int64()), pa.array([total.tobytes()], pa.binary())], names=["part", "sums"])

    def add(pdf):
        import pandas as pd

        return pd.DataFrame({"sums": [sum(np.frombuffer(x, np.int64) for x in pdf["sums"]).tobytes()]})

    met = texts.mapInArrow(count, "part long, sums binary").groupBy("part").applyInPandas(add, "sums binary").collect()  # `groups` rows
    total = sum((np.frombuffer(r["sums"], np.int64) for r in met), np.zeros(BUCKETS + 1, np.int64))
    return int(total[-1]), total[:-1]


def fit(train: DataFrame, per_language: int = 2000, clusters: int = 4) -> tuple[np.ndarray, list[str], np.ndarray, np.ndarray]:
    """IDF, language of each centroid, centroids, reach. ``train``: doc_id, text, lang without nulls.

    k-means sees about ``per_language`` rows of each language, chosen by a hash of the id; frequencies see all rows.
    Every cluster that has rows is kept, however few: it may be a rare variety or script of its language.
    """
    n, df = document_frequencies(train.select("text"))
    idf = np.log((1 + n) / (1 + df)).astype(np.float32) + 1
    sizes = {r["lang"]: r["n"] for r in train.groupBy("lang").agg(F.count("*").alias("n")).collect()}  # one row a language
    if not sizes:
        return idf, [], np.zeros((0, BUCKETS), np.float32), np.zeros(0)
    step = F.create_map(*(F.lit(x) for lang, count in sizes.items() for x in (lang, max(1, count // per_language))))
    sample = train.where(F.pmod(F.xxhash64("doc_id"), F.try_element_at(step, F.col("lang"))) == 0).select("lang", "text")

    def to_vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in portions(batches, 1, 256):
            v = vectors(batch.column(1).to_pylist(), idf)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([x.tobytes() for x in v], pa.binary())], names=["lang", "v"])

    def cluster(pdf):  # vectors, not texts: about 2 * per_language rows of one size
        import pandas as pd

        c, counts, reach = spherical_means(np.stack([np.frombuffer(x, np.float32) for x in pdf["v"]]), clusters)
        return pd.DataFrame([(pdf["lang"].iloc[0], c[j].astype(np.float32).tobytes(), int(counts[j]), float(reach[j])) for j in range(len(c)) if counts[j]], columns=["lang", "centroid", "n", "reach"])

    sample = sample.mapInArrow(to_vectors, "lang string, v binary")
    rows = sorted(sample.groupBy("lang").applyInPandas(cluster, "lang string, centroid binary, n long, reach double").collect(), key=lambda r: (r["lang"], -r["n"]))
    return idf, [r["lang"] for r in rows], np.stack([np.frombuffer(r["centroid"], np.float32) for r in rows]), np.array([r["reach"] for r in rows])


def identify(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", warmth: float = 0.05) -> DataFrame:
    """doc_id, held_out, lang_pred, score, rejected of every whole text.

    Null texts and texts without a letter are ``und`` with score 0; so is everything if nothing can be learned. Repeated
    rows are each predicted; ties go to the alphabetically first language; an empty table gives an empty result.
    """
    spark = df.sparkSession
    ship_package(spark)
    named = df.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.col(lang_col).cast("string").alias("lang"))
    idf, langs, centroids, reach = fit(named.where(~held_out() & F.col("text").isNotNull() & F.col("lang").isNotNull() & F.col("doc_id").isNotNull()))
    names = sorted(set(langs))
    owner = np.array([names.index(x) for x in langs], dtype=np.int64)
    source = named.select("doc_id", "text")
    id_type = source.schema["doc_id"].dataType.simpleString()
    model = spark.sparkContext.broadcast((idf, centroids, reach))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        idf, centroids, reach = model.value
        for batch in portions(batches, 1):
            texts = batch.column(1).to_pylist()
            pred, score, far = ["und"] * len(texts), np.zeros(len(texts)), np.zeros(len(texts), bool)
            lettered = [k for k, t in enumerate(texts) if t and LETTER.search(t)] if names else []
            for a in range(0, len(lettered), 512):
                at = lettered[a : a + 512]
                cosine = vectors([texts[k] for k in at], idf) @ centroids.T
                best = np.stack([cosine[:, owner == j].max(axis=1) for j in range(len(names))], axis=1)
                top = best.argmax(axis=1)
                nearest = cosine.argmax(axis=1)
                heat = np.exp((best - best.max(axis=1, keepdims=True)) / warmth)
                far[at] = cosine[np.arange(len(at)), nearest] < reach[nearest]
                score[at] = 1 / heat.sum(axis=1) * np.where(far[at], 0.5, 1.0)
                for k, j in zip(at, top.tolist(), strict=True):
                    pred[k] = names[j]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(pred, pa.string()), pa.array(score, pa.float64()), pa.array(far, pa.bool_())], names=["doc_id", "lang_pred", "score", "rejected"])

    out = source.mapInArrow(run, f"doc_id {id_type}, lang_pred string, score double, rejected boolean")
    return out.select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "rejected")
