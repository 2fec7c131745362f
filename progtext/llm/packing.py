"""Best-fit packing by a grouping genetic algorithm on islands.

Pieces of one length are interchangeable, so the search never sees documents: it packs the histogram of piece
lengths, which has at most ``capacity`` entries whatever the size of the corpus. A chromosome is a list of bin
patterns (length -> how many) with multiplicities. Crossover injects whole well-filled patterns of one parent
into the other, removes what they duplicate, and best-fits the displaced lengths. Islands are Spark tasks; after
each epoch every island's elite moves to the next one. Then every piece takes the slot of its rank among pieces
of its length: a salted rank, so that a length that a third of all pieces share is no single task's work.
"""

from __future__ import annotations

import json
import zlib
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
from progtext import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from progtext.llm.portions import portions
from progtext.llm.pretokens import SPECIAL, UNSURE, tokenizer_path
from progtext.llm.token_counts import byte_letters
from progtext.runtime import ship_package, written

Pattern = tuple[tuple[int, int], ...]
Solution = list[tuple[Pattern, int]]


class TokenIds:
    """Ids of texts as little-endian unsigned 32-bit bytes.

    The merges of the tokenizer file run in the rank-table encoder, which gives the library's ids several times faster;
    a text with characters on whose class the two may disagree, and so every doubtful case, goes to the library itself.
    """

    def __init__(self, path: str):
        import tiktoken
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.special = np.array([self.library.token_to_id(SPECIAL)], "<u4").tobytes()
        byte_of = {c: b for b, c in enumerate(byte_letters())}
        ranks = {bytes(map(byte_of.__getitem__, t)): k for t, k in self.library.get_vocab(with_added_tokens=False).items() if t != SPECIAL}
        self.fast = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def _part(self, text: str) -> bytes:
        if UNSURE.search(text):
            return np.array(self.library.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        return self.fast.encode_to_numpy(text, disallowed_special=()).astype("<u4").tobytes()

    def encode(self, text: str) -> bytes:
        return self.special.join(map(self._part, text.split(SPECIAL)))


@lru_cache(maxsize=2)
def token_ids(path: str) -> TokenIds:
    return TokenIds(path)


def piece_rows(df: DataFrame, id_col: str, text_col: str, tokenizer: str, capacity: int, end_id: int) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32: each document's ids, closed by ``end_id``, cut to the capacity."""
    source = df.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    id_type = source.schema["doc_id"].dataType.simpleString()
    end = np.array([end_id], "<u4").tobytes()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = token_ids(tokenizer_path(tokenizer))
        for batch in portions(batches, 1):
            texts = batch.column(1).to_pylist()
            row, piece, start, length, crc = [], [], [], [], []
            for k, text in enumerate(texts):
                ids = own.encode(text) + end
                n = len(ids) // 4
                bounds = [0, *range(n % capacity or capacity, n + 1, capacity)]
                for p, (x, y) in enumerate(zip(bounds, bounds[1:])):
                    row.append(k)
                    piece.append(p)
                    start.append(x)
                    length.append(y - x)
                    crc.append(zlib.crc32(ids[4 * x : 4 * y]))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row, pa.int64())), pa.array(piece, pa.int32()), *(pa.array(x, pa.int64()) for x in (start, length, crc))], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return source.mapInArrow(cut, f"doc_id {id_type}, piece int, start long, length long, ids_crc32 long")


def fill(pattern: Pattern) -> int:
    return sum(size * n for size, n in pattern)


def best_fit(left: dict[int, int], capacity: int, rng: np.random.Generator | None = None) -> Solution:
    """Pack what is left: open a bin with the largest length, add what fits best, repeat it as often as counts allow."""
    left = {size: n for size, n in left.items() if n > 0}
    sizes = sorted(left)
    out: Solution = []
    while sizes:
        top = sizes[-1] if rng is None or rng.random() < 0.8 else sizes[-1 - int(rng.integers(min(8, len(sizes))))]
        used = {top: 1}
        room = capacity - top
        while room > 0:
            at = bisect_right(sizes, room) - 1
            if rng is not None and at > 0 and sizes[at] != room and rng.random() < 0.15:
                at -= 1
            while at >= 0 and left[sizes[at]] <= used.get(sizes[at], 0):
                at -= 1
            if at < 0:
                break
            size = sizes[at]
            n = min(room // size, left[size] - used.get(size, 0))
            if rng is not None and n > 1:
                n = 1
            used[size] = used.get(size, 0) + n
            room -= size * n
        times = min(left[size] // n for size, n in used.items())
        for size, n in used.items():
            left[size] -= n * times
            if not left[size]:
                sizes.remove(size)
        out.append((tuple(sorted(used.items(), reverse=True)), times))
    return out


def cost(solution: Solution, capacity: int) -> tuple[int, float]:
    """Bins, then (for ties) the emptiness that is spread rather than gathered."""
    return sum(n for _, n in solution), -sum(n * (fill(p) / capacity) ** 2 for p, n in solution)


def crossover(kept: Solution, giver: Solution, counts: dict[int, int], capacity: int, rng: np.random.Generator) -> Solution:
    left = dict(counts)
    child: dict[Pattern, int] = {}

    def take(pattern: Pattern, times: int) -> None:
        times = min([times, *(left.get(size, 0) // n for size, n in pattern)])
        if times > 0:
            child[pattern] = child.get(pattern, 0) + times
            for size, n in pattern:
                left[size] -= n * times

    full = [(p, n) for p, n in giver if fill(p) >= capacity - 1]
    for k in rng.permutation(len(full))[: max(1, len(full) // 2)]:
        take(*full[k])
    for p, n in sorted(kept, key=lambda x: -fill(x[0])):
        if fill(p) >= capacity - int(rng.integers(1, 33)):
            take(p, n)
    for p, n in best_fit(left, capacity, rng if rng.random() < 0.5 else None):
        child[p] = child.get(p, 0) + n
    return list(child.items())


def evolve(counts: dict[int, int], capacity: int, seed: int, guests: list[Solution], generations: int, population: int = 6) -> tuple[Solution, int]:
    """One island's epoch: every generation crosses two of the population, guests among them. Returns the elite and how
    many children were better than all before them."""
    rng = np.random.default_rng(seed)
    pool = [*guests, best_fit(counts, capacity)]
    pool += [best_fit(counts, capacity, rng) for _ in range(population - len(pool))]
    pool.sort(key=lambda s: cost(s, capacity))
    better = 0
    for _ in range(generations):
        a, b = rng.choice(min(len(pool), population), 2, replace=False) if len(pool) > 1 else (0, 0)
        child = crossover(pool[min(a, b)], pool[max(a, b)], counts, capacity, rng)
        better += cost(child, capacity) < cost(pool[0], capacity)
        pool.append(child)
        pool.sort(key=lambda s: cost(s, capacity))
        del pool[population:]
    return pool[0], better


@dataclass
class Search:
    """What the islands did: the packing, the least number of sequences that can do, what plain best fit needs, and how
    many crossovers were made, children were the best so far, and elites came as guests to another island."""

    solution: Solution
    bound: int
    best_fit: int
    crossovers: int = 0
    better: int = 0
    migrants: int = 0

    @property
    def sequences(self) -> int:
        return sum(n for _, n in self.solution)


def search(spark, counts: dict[int, int], capacity: int, islands: int = 4, epochs: int = 4, generations: int = 8, seed: int = 7) -> Search:
    """Islands as Spark tasks with ring migration; what moves is bounded by the number of lengths.

    Two epochs at least, so that elites migrate and are crossed; later ones only while the bound is not met.
    """
    if not counts:
        return Search([], 0, 0)
    elites: list[Solution] = [[] for _ in range(islands)]
    histogram = json.dumps(sorted(counts.items()))
    out = Search([], -(-sum(size * n for size, n in counts.items()) // capacity), cost(best_fit(counts, capacity), capacity)[0])
    for epoch in range(epochs):
        guests = [[e for e in (elites[k], elites[k - 1]) if e] for k in range(islands)]
        rows = [(k, seed * 1000 + epoch * islands + k, json.dumps(g)) for k, g in enumerate(guests)]

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            own = {int(size): int(n) for size, n in json.loads(histogram)}
            for batch in batches:
                for k, s, e in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    came = [[(tuple(map(tuple, p)), n) for p, n in g] for g in json.loads(e)]
                    best, better = evolve(own, capacity, s, came, generations)
                    yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([json.dumps(best)]), pa.array([better], pa.int32())], names=["k", "best", "better"])

        begun = spark.createDataFrame(rows, "k int, seed long, elites string").repartition(islands, "k")
        for r in begun.mapInArrow(run, "k int, best string, better int").collect():  # one row for each island
            elites[r["k"]] = [(tuple(map(tuple, p)), n) for p, n in json.loads(r["best"])]
            out.better += r["better"]
        out.crossovers += islands * generations
        out.migrants += sum(len(g) > 1 for g in guests)
        out.solution = min(elites, key=lambda s: cost(s, capacity))
        if epoch and out.sequences <= out.bound:
            break
    return out


def slots(solution: Solution) -> dict[int, tuple[np.ndarray, ...]]:
    """By length: first rank of each entry, pieces of the length in a bin, first sequence, offset of the first."""
    entries: dict[int, list[tuple[int, int, int, int]]] = {}
    first = 0
    for pattern, times in solution:
        offset = 0
        for size, n in pattern:
            entries.setdefault(size, []).append((n * times, n, first, offset))
            offset += size * n
        first += times
    out = {}
    for size, rows in entries.items():
        a = np.array(rows, dtype=np.int64)
        out[size] = (np.concatenate(([0], np.cumsum(a[:, 0])[:-1])), a[:, 1], a[:, 2], a[:, 3])
    return out


def pack(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str = "byte_bpe_50k.json", capacity: int = 2048, end_id: int = 0, rows_per_salt: int = 20_000) -> DataFrame:
    """Every piece of every document with its place in a sequence of at most ``capacity`` tokens.

    A null or empty text is one piece with the end id alone; repeated rows are packed each; an empty table gives an
    empty result; other columns are not read. A document over the capacity is cut, its first piece being the short one.
    """
    spark = df.sparkSession
    ship_package(spark)
    pieces = written(piece_rows(df, id_col, text_col, tokenizer, capacity, end_id))
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most `capacity` rows
    solution = search(spark, histogram, capacity).solution
    salts = max(8, -(-sum(histogram.values()) // rows_per_salt))
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(salts)))
    before = Window.partitionBy("length").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    base = salted.groupBy("length", "salt").agg(F.count("*").alias("n")).withColumn("base", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n")
    inside = Window.partitionBy("length", "salt").orderBy("doc_id", "piece", "start", "ids_crc32")
    ranked = salted.withColumn("rank", F.row_number().over(inside) - 1).join(base, ["length", "salt"])
    ranked = ranked.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("rank") + F.col("base")).alias("rank"))
    places = spark.sparkContext.broadcast(slots(solution))  # bounded by patterns times distinct lengths of a pattern
    id_type = pieces.schema["doc_id"].dataType.simpleString()

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by = places.value
        for batch in batches:
            size, rank = batch.column(3).to_numpy(), batch.column(5).to_numpy()
            sequence, offset = np.zeros(len(size), np.int64), np.zeros(len(size), np.int64)
            for length in np.unique(size):
                at = np.flatnonzero(size == length)
                begin, each, first, place0 = by[int(length)]
                e = np.searchsorted(begin, rank[at], side="right") - 1
                copy, inside_bin = np.divmod(rank[at] - begin[e], each[e])
                sequence[at], offset[at] = first[e] + copy, place0[e] + inside_bin * length
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(sequence), pa.array(offset)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return ranked.mapInArrow(place, f"doc_id {id_type}, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
