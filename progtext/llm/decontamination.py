"""Benchmark decontamination by Wu-Manber multi-pattern search over words.

Patterns are the windows of 13 consecutive words of each benchmark item (a shorter item is one window). For each
pattern length a table tells how far a block of two words lets the search jump; where the jump is 0, the bucket of
that last block names the patterns to compare word by word. Documents are mapped where they are read: no shuffle.

A benchmark too large for one set of tables is searched in parts, but not in all documents: a bit map of the patterns'
hashes, of a bounded size, picks the documents in one scan that may hold a pattern (none that does is missed), and the
parts are searched in these.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progtext.llm.near_duplicates import word_hashes
from progtext.llm.portions import portions
from progtext.runtime import ship_package, written

WINDOW = 13
#: Benchmark text that one set of tables holds; more takes several sets, each searched in the documents that the map picks.
PASS_BYTES = 2 << 20
#: Bits of the map that picks them, by patterns: 16 for each, so many at most (fuller maps pick more documents).
MAP_BITS, MOST_BITS = 16, 1 << 31
_WORD_BYTES = bytes(b if b >= 0x80 or 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A else 0x20 for b in range(256))


def words_of(text: str | None) -> list[bytes]:
    """Words after lower-casing A-Z: runs of digits, letters a-z and everything beyond ASCII."""
    return text.encode().lower().translate(_WORD_BYTES).split() if text else []


class WuManber:
    """All patterns of one length, in words."""

    def __init__(self, length: int):
        self.length, self.block = length, min(2, length)
        self.default = length - self.block + 1
        self.shift: dict[tuple, int] = {}
        self.bucket: dict[tuple, dict[tuple, set[str]]] = {}

    def add(self, pattern: tuple, item: str) -> None:
        m, b = self.length, self.block
        for end in range(b, m + 1):
            key = pattern[end - b : end]
            self.shift[key] = min(self.shift.get(key, self.default), m - end)
        self.bucket.setdefault(pattern[m - b :], {}).setdefault(pattern, set()).add(item)

    def search(self, words: list[bytes]) -> Iterator[tuple[int, set[str]]]:
        """First word and items of each occurrence."""
        m, b, default, shift = self.length, self.block, self.default, self.shift.get
        end, n = m, len(words)
        while end <= n:
            key = tuple(words[end - b : end])
            jump = shift(key, default)
            if jump:
                end += jump
                continue
            items = self.bucket[key].get(tuple(words[end - m : end]))
            if items:
                yield end - m, items
            end += 1


def matchers(items: list[tuple[str, str]], window: int) -> list[WuManber]:
    by_length: dict[int, WuManber] = {}
    for item, text in items:
        words = words_of(text)
        m = min(window, len(words))
        if not m:
            continue
        own = by_length.setdefault(m, WuManber(m))
        for k in range(len(words) - m + 1):
            own.add(tuple(words[k : k + m]), item)
    return list(by_length.values())


def pattern_hashes(words: list[bytes], length: int) -> np.ndarray:
    """A hash of every run of so many words."""
    h = word_hashes(words)
    n = len(h) - length + 1
    out = np.zeros(max(n, 0), np.uint64)
    for k in range(length if n > 0 else 0):
        out = (out << np.uint64(7) | out >> np.uint64(57)) + h[k : k + n] * np.uint64(2 * k + 3)
    return out


def pattern_map(items: Iterator[str], window: int, bits: int) -> tuple[np.ndarray, list[int]]:
    """Bit map of the hashes of all patterns, and the patterns' lengths."""
    marks, lengths = np.zeros(bits // 8, np.uint8), set()
    for text in items:
        words = words_of(text)
        m = min(window, len(words))
        if m:
            lengths.add(m)
            place = pattern_hashes(words, m) & np.uint64(bits - 1)
            np.bitwise_or.at(marks, (place >> np.uint64(3)).astype(np.int64), np.uint8(1) << (place & np.uint64(7)).astype(np.uint8))
    return marks, sorted(lengths)


def may_hold(words: list[bytes], marks: np.ndarray, lengths: list[int]) -> bool:
    for m in lengths:
        place = pattern_hashes(words, m) & np.uint64(len(marks) * 8 - 1)
        if (marks[(place >> np.uint64(3)).astype(np.int64)] >> (place & np.uint64(7)).astype(np.uint8) & np.uint8(1)).any():
            return True
    return False


def hits_of(words: list[bytes], search: list[WuManber]) -> tuple[list[int], list[str]]:
    """Merged word ranges and sorted items of all occurrences."""
    ranges: list[tuple[int, int]] = []
    own: set[str] = set()
    for m in search:
        for begin, which in m.search(words):
            ranges.append((begin, begin + m.length))
            own |= which
    return merged(ranges), sorted(own)


def find_benchmark(df: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", window: int = WINDOW, pass_bytes: int = PASS_BYTES, keep: list[str] | None = None) -> DataFrame:
    """Hits of benchmark windows in every whole document.

    Returns the id (and the columns named in ``keep``), n_words, ``spans`` (word ranges, end exclusive, merged),
    n_hit and sorted ``items``. Null and empty texts have no words; items with a null id or without words match
    nothing; repeated rows are each judged; an empty benchmark hits nothing; an empty table gives an empty result.
    """
    spark = df.sparkSession
    ship_package(spark)
    bench = benchmark.select(F.col(item_col).cast("string").alias("item"), F.col(item_text).alias("text")).where("item is not null and text is not null")
    size = bench.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    passes = max(1, -(-size // pass_bytes))
    others = [c for c in (keep or []) if c != id_col]
    text = F.col(f"`{text_col}`")
    source = df.select(F.col(f"`{id_col}`").alias("id"), text.alias("text"), *(F.col(f"`{c}`").alias(f"keep{k}") for k, c in enumerate(others)))
    found_type = "n long, spans array<int>, items array<string>"

    def tables(p: int):
        mine = bench.where(F.pmod(F.xxhash64("item"), F.lit(passes)) == p).collect()  # about pass_bytes of text
        return spark.sparkContext.broadcast([(r["item"], r["text"]) for r in mine])

    def scan(patterns):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            search = matchers(patterns.value if patterns is not None else [], window)
            for batch in portions(batches, 1):
                counts, spans, items = [], [], []
                for t in batch.column(1):
                    words = words_of(t.as_py())
                    ranges, own = hits_of(words, search)
                    counts.append(len(words))
                    spans.append(ranges)
                    items.append(own)
                columns = [*batch.columns, pa.array(counts, pa.int64()), pa.array(spans, pa.list_(pa.int32())), pa.array(items, pa.list_(pa.string()))]
                yield pa.RecordBatch.from_arrays(columns, names=[*batch.schema.names, "n", "spans", "items"])

        return run

    def scanned(rows: DataFrame, patterns) -> DataFrame:
        return rows.mapInArrow(scan(patterns), f"{', '.join(f'`{f.name}` {f.dataType.simpleString()}' for f in rows.schema.fields)}, {found_type}")

    if passes == 1:
        found = scanned(source, tables(0))
    else:
        bits = min(MOST_BITS, 1 << max(10, (MAP_BITS * size // 4).bit_length()))
        marks, lengths = pattern_map((r["text"] for r in bench.select("text").toLocalIterator()), window, bits)
        picking = spark.sparkContext.broadcast((marks, lengths))  # MOST_BITS / 8 bytes at most

        def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            own, sizes = picking.value
            for batch in portions(batches, 1):
                yield batch.filter(pa.array([may_hold(words_of(t.as_py()), own, sizes) for t in batch.column(1)], pa.bool_()))

        id_type = source.schema["id"].dataType.simpleString()
        key = F.xxhash64(F.coalesce("text", F.lit("")))
        picked = written(source.select("id", "text").mapInArrow(pick, f"id {id_type}, text string"))
        parts = [scanned(picked, tables(p)).where(F.size("items") > 0).select("id", key.alias("key"), "spans", "items") for p in range(passes)]
        hits = parts[0]
        for part in parts[1:]:
            hits = hits.unionByName(part)
        hits = written(hits).groupBy("id", "key").agg(F.collect_set("spans").alias("all_spans"), F.flatten(F.collect_set("items")).alias("more")).withColumnsRenamed({"id": "hit_id", "key": "hit_key"})
        rows = scanned(source, None).drop("spans", "items")
        joined = rows.join(hits, F.col("id").eqNullSafe(F.col("hit_id")) & (key == F.col("hit_key")), "left")
        found = joined.withColumn("spans", _union(F.coalesce("all_spans", F.array()))).withColumn("items", F.array_sort(F.array_distinct(F.coalesce("more", F.array().cast("array<string>")))))
    hit = F.aggregate(F.sequence(F.lit(0), F.size("spans") - 2, F.lit(2)), F.lit(0).cast("long"), lambda a, k: a + F.element_at("spans", k + 2) - F.element_at("spans", k + 1))
    n_hit = F.when(F.size("spans") > 0, hit).otherwise(F.lit(0).cast("long"))
    return found.select(F.col("id").alias(id_col), *(F.col(f"keep{k}").alias(c) for k, c in enumerate(others)), F.col("n").alias("n_words"), n_hit.alias("n_hit"), "spans", "items")


def _union(lists: F.Column) -> F.Column:
    """One flat list of merged ranges from several."""

    @F.arrow_udf("array<int>")
    def union(column: pa.Array) -> pa.Array:
        rows = [merged([(a, b) for flat in x or [] for a, b in zip(flat[::2], flat[1::2])]) for x in column.to_pylist()]
        return pa.array(rows, pa.list_(pa.int32()))

    return union(lists.cast("array<array<int>>"))


def merged(ranges: list[tuple[int, int]]) -> list[int]:
    """Flat list of the ranges' union, in order."""
    out: list[int] = []
    for a, b in sorted(ranges):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], b)
        else:
            out += [a, b]
    return out


def contaminated() -> F.Column:
    return (F.col("n_hit") > 0) & (F.col("n_hit") * 20 >= F.col("n_words"))


def decontaminate(df: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``df``, all columns under any names, that are not contaminated."""
    numbered = [f"c{k}" for k in range(len(df.columns))]
    id_, text = (numbered[df.columns.index(c)] for c in (id_col, text_col))
    found = find_benchmark(df.toDF(*numbered), benchmark, id_, text, keep=numbered).where(~contaminated())
    return found.select(*numbered).toDF(*df.columns)
