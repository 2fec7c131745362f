"""Token counts by rank-synchronous array merging.

Pre-tokens that a worker hasn't met are held together as one ragged numpy array of symbols (a flat array and
the owner of each symbol). In each step every owner applies its own lowest-ranked pair at all its places at
once; owners without a mergeable pair leave the array. The number of symbols left is the number of tokens.
Counts of distinct pre-tokens are remembered by the worker in a table of bounded size.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progtext.llm.pretokens import SPECIAL, runs, tokenizer_path
from progtext.runtime import ship_package

NEVER = np.int64(1 << 40)
REMEMBERED = 1_000_000


def byte_letters() -> list[str]:
    """The letter that byte-level vocabularies write for each byte: printable ones stand for themselves."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letters = {b: chr(b) for b in plain}
    spare = 256
    for b in range(256):
        if b not in letters:
            letters[b] = chr(spare)
            spare += 1
    return [letters[b] for b in range(256)]


class PairMerger:
    """Merge table of a byte-level BPE file, as sorted arrays."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        ids = model["vocab"]
        self.byte_id = np.array([ids[c] for c in byte_letters()], dtype=np.int64)
        merges = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        keys = np.array([ids[a] << 20 | ids[b] for a, b in merges], dtype=np.int64)
        order = np.argsort(keys)
        self.keys, self.rank = keys[order], order.astype(np.int64)
        self.made = np.array([ids[a + b] for a, b in merges], dtype=np.int64)

    def ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        key = left << 20 | right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.rank[at], NEVER)

    def counts(self, words: list[bytes]) -> np.ndarray:
        """Symbols that are left of each word."""
        sizes = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
        out = np.zeros(len(words), dtype=np.int64)
        symbol = self.byte_id[np.frombuffer(b"".join(words), dtype=np.uint8)]
        owner = np.repeat(np.arange(len(words)), sizes)
        while len(symbol):
            first = np.flatnonzero(np.concatenate(([True], owner[1:] != owner[:-1])))
            length = np.diff(np.append(first, len(owner)))
            rank = np.full(len(symbol), NEVER)
            inside = np.flatnonzero(owner[1:] == owner[:-1])
            rank[inside] = self.ranks(symbol[inside], symbol[inside + 1])
            best = np.minimum.reduceat(rank, first)
            ended = best == NEVER
            out[owner[first[ended]]] = length[ended]
            lowest = np.repeat(best, length)
            hit = np.flatnonzero((rank == lowest) & (lowest != NEVER))
            # of places that overlap (aaa), every second one from the left is merged
            run = np.concatenate(([True], np.diff(hit) != 1)) if len(hit) else np.zeros(0, bool)
            begin = np.maximum.accumulate(np.where(run, np.arange(len(hit)), 0))
            hit = hit[(np.arange(len(hit)) - begin) % 2 == 0]
            symbol[hit] = self.made[rank[hit]]
            keep = np.repeat(~ended, length)
            keep[hit + 1] = False
            symbol, owner = symbol[keep], owner[keep]
        return out


class TokenCounter:
    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.library, self.merger, self.known = Tokenizer.from_file(path), PairMerger(path), {}

    def learn(self, tokens: set[str]) -> None:
        if len(self.known) > REMEMBERED:
            self.known.clear()
        new = [t for t in tokens if t not in self.known]
        if new:
            self.known.update(zip(new, self.merger.counts([t.encode() for t in new]).tolist(), strict=True))

    def count(self, texts: list[str]) -> list[int]:
        """Tokens of each text; the texts together should be a few MB."""
        total = [0] * len(texts)
        waiting: list[tuple[int, list[str]]] = []
        for k, text in enumerate(texts):
            parts = text.split(SPECIAL)
            total[k] += len(parts) - 1
            for part in parts:
                for run in runs(part, self.library):
                    waiting.append((k, run))
                    if sum(len(r) for _, r in waiting[-1:]) >= 1 << 17:
                        self._settle(waiting, total)
        self._settle(waiting, total)
        return total

    def _settle(self, waiting: list, total: list[int]) -> None:
        self.learn({t for _, run in waiting for t in run})
        for k, run in waiting:
            total[k] += sum(map(self.known.__getitem__, run))
        waiting.clear()


@lru_cache(maxsize=2)
def counter(path: str) -> TokenCounter:
    return TokenCounter(path)


def slices(texts: list[str], chars: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about so many characters together, one text at least."""
    begin = size = 0
    for k, text in enumerate(texts):
        size += len(text)
        if size >= chars:
            yield begin, k + 1
            begin, size = k + 1, 0
    if begin < len(texts):
        yield begin, len(texts)


def count_tokens(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str = "byte_bpe_50k.json", limit: int = 512) -> DataFrame:
    """Bytes and tokens of every whole text.

    Null and empty texts have 0 bytes and 0 tokens; repeated rows are each counted; an empty table gives an empty
    result; other columns of ``df`` are not read. One map over the input, no shuffle.
    """
    ship_package(df.sparkSession)
    source = df.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    id_type = source.schema["doc_id"].dataType.simpleString()

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = counter(tokenizer_path(tokenizer))
        for batch in batches:
            texts = batch.column(1).to_pylist()
            tokens: list[int] = []
            for a, b in slices(texts):
                tokens += own.count(texts[a:b])
            size = pa.array([len(t.encode()) for t in texts], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), size, pa.array(tokens, pa.int64()), pa.array([t > limit for t in tokens], pa.bool_())], names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return source.mapInArrow(count, f"doc_id {id_type}, n_bytes long, n_tokens long, over_limit boolean")
