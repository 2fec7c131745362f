"""Document fingerprints by context-triggered piecewise hashing.

A rolling hash of the last seven bytes decides where pieces end: where it is -1 modulo the block size. Each piece
gives one of 64 letters. The block size is 3 * 2^k, chosen from the text's length, and the fingerprint holds the
letters at this block size, at twice and at four times it, so that texts of somewhat different lengths share a
block size. Likeness is the edit distance (insertions and deletions) of the letters at shared block sizes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from progtext.runtime import ship_package

LETTERS = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
WINDOW, LEAST_BLOCK, LONGEST, FEW = 7, 3, 64, 6
#: Letters in a row that two signatures must share before they count as alike at all; half of a short one.
COMMON = 5
SEGMENT = 1 << 22
_MIX = np.uint64(0x9E3779B97F4A7C15)


def _rolling(padded: np.ndarray) -> np.ndarray:
    """Rolling hash of each byte after the first WINDOW-1, which only fill the window."""
    n = len(padded) - WINDOW + 1
    plain, weighted, shifted = np.zeros(n, np.uint32), np.zeros(n, np.uint32), np.zeros(n, np.uint32)
    for back in range(WINDOW):
        x = padded[WINDOW - 1 - back : WINDOW - 1 - back + n]
        plain += x
        weighted += x * np.uint32(WINDOW - back)
        shifted ^= x << np.uint32(5 * back)
    return plain + weighted + shifted


def _pieces(data: bytes, block: int) -> tuple[np.ndarray, np.ndarray]:
    """Rolling hash and running sum of mixed hashes at each byte that ends a piece; the last byte ends one too."""
    ends, sums = [], []
    total = np.uint64(0)
    raw = np.frombuffer(data, np.uint8)
    for a in range(0, len(raw), SEGMENT):
        own = raw[max(0, a - WINDOW + 1) : a + SEGMENT]
        lead = np.zeros(max(0, WINDOW - 1 - a), np.uint8)
        roll = _rolling(np.concatenate((lead, own)).astype(np.uint32))
        mixed = (roll.astype(np.uint64) + np.uint64(1)) * _MIX
        mixed ^= mixed >> np.uint64(29)
        mixed *= _MIX
        running = np.cumsum(mixed, dtype=np.uint64) + total
        at = np.flatnonzero((roll + np.uint32(1)) % np.uint32(block) == 0)
        if a + SEGMENT >= len(raw) and (not len(at) or at[-1] != len(roll) - 1):
            at = np.append(at, len(roll) - 1)
        ends.append(roll[at])
        sums.append(running[at])
        total = running[-1]
    return np.concatenate(ends), np.concatenate(sums)


def _letters(sums: np.ndarray) -> str:
    if len(sums) > LONGEST:  # the last letter stands for all that is left
        sums = np.append(sums[: LONGEST - 1], sums[-1])
    own = np.diff(sums, prepend=np.uint64(0))
    return "".join([LETTERS[k] for k in ((own * _MIX) >> np.uint64(58)).tolist()])


def fingerprint(data: bytes) -> str:
    """``block:letters:letters at twice:letters at four times``; the empty text has no letters."""
    if not data:
        return f"{LEAST_BLOCK}:::"
    block = LEAST_BLOCK
    while block * LONGEST < len(data):
        block *= 2
    ends, sums = _pieces(data, block)
    while len(sums) < FEW and block > LEAST_BLOCK:
        block //= 2
        ends, sums = _pieces(data, block)
    parts = [_letters(sums)]
    for times in (2, 4):
        at = (ends + np.uint32(1)) % np.uint32(block * times) == 0
        at[-1] = True
        parts.append(_letters(sums[at]))
    return f"{block}:{':'.join(parts)}"


def common_length(a: str, b: str) -> int:
    """Length of the longest common subsequence, 64 letters at a time in the bits of one integer."""
    where: dict[str, int] = {}
    for k, c in enumerate(a):
        where[c] = where.get(c, 0) | 1 << k
    full = (1 << len(a)) - 1
    row = full
    for c in b:
        hit = row & where.get(c, 0)
        row = ((row + hit) | (row - hit)) & full
    return len(a) - row.bit_count()


def _alike(a: str, b: str) -> float:
    if not a or not b:
        return 0.0
    n = min(COMMON, max(1, min(len(a), len(b)) // 2))
    runs = {a[k : k + n] for k in range(len(a) - n + 1)}
    if not any(b[k : k + n] in runs for k in range(len(b) - n + 1)):
        return 0.0
    distance = len(a) + len(b) - 2 * common_length(a, b)
    return 1.0 - distance / (len(a) + len(b))


def likeness(one: str, other: str) -> float:
    """0 to 1; 1 for equal fingerprints, 0 where no block size is shared or no run of letters."""
    if one == other:
        return 1.0
    x, y = one.split(":"), other.split(":")
    a, b = ({int(f[0]) * t: s for t, s in zip((1, 2, 4), f[1:], strict=True)} for f in (x, y))
    shared = sorted(a.keys() & b.keys())
    return max((_alike(a[k], b[k]) for k in shared[:2]), default=0.0)


def edited(text: str, following: str) -> str:
    """The text with its last third replaced by as many first characters (or all) of the following text."""
    n = len(text) // 3
    return text[: len(text) - n] + following[:n]


def with_following(df: DataFrame, id_col: str, text_col: str, rows_per_bucket: int = 4096, buckets: int = 50_000) -> DataFrame:
    """Rows dealt out by ranges of descending id: bucket, guest, doc_id, text, sorted so that each row is followed
    by the next document; a bucket ends with a guest, the first row of the bucket after it.

    The split points come from at most 20 ids a bucket and only balance the work. What is collected and broadcast
    is one id a bucket, and ``buckets`` bounds their number.
    """
    spark = df.sparkSession
    low = -(1 << 63)
    keyed = df.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(id_col).cast(LongType()), F.lit(low)).alias("key"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    ids = keyed.select("key")
    n = ids.count()
    wanted = int(min(buckets, max(1, -(-n // rows_per_bucket))))
    step = max(1, n // (wanted * 20))
    sample = np.sort(np.array([r[0] for r in ids.where(F.pmod(F.xxhash64("key"), F.lit(step)) == 0).limit(wanted * 40).collect()], np.int64))
    cuts = np.unique(sample[np.linspace(0, len(sample) - 1, wanted + 1).astype(int)[1:-1]]) if wanted > 1 and len(sample) else np.zeros(0, np.int64)

    @F.pandas_udf("long")
    def bucket_of(key):
        import pandas as pd

        return pd.Series(len(cuts) - np.searchsorted(cuts, key.to_numpy(), side="left"))

    heads = sorted((r["bucket"], r["head"]) for r in ids.groupBy(bucket_of("key").alias("bucket")).agg(F.max("key").alias("head")).collect())
    guests = spark.createDataFrame([(head, heads[k - 1][0]) for k, (_, head) in enumerate(heads)], "key long, before long")
    placed = keyed.withColumn("own", bucket_of("key")).join(F.broadcast(guests), "key", "left")
    homes = F.when(F.col("before").isNull(), F.array(F.struct(F.col("own").alias("bucket"), F.lit(0).alias("guest"))))
    homes = homes.otherwise(F.array(F.struct(F.col("own").alias("bucket"), F.lit(0).alias("guest")), F.struct(F.col("before").alias("bucket"), F.lit(1).alias("guest"))))
    dealt = placed.select("doc_id", "key", "text", F.inline(homes))
    # one bucket a partition: hashing the bucket would put several into one
    return dealt.repartitionById(len(cuts) + 1, F.col("bucket").cast("int")).sortWithinPartitions("bucket", "guest", F.desc("key"), "text").select("bucket", "guest", "doc_id", "text")


def fingerprint_pairs(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprint of every whole text, of its edited text, and their likenesses.

    Null texts are empty; rows with equal ids follow each other in order of text; a null id comes last; a table of one
    row follows itself; an empty table gives an empty result; other columns are not read.
    """
    spark = df.sparkSession
    ship_package(spark)
    source = with_following(df, id_col, text_col)
    id_type = source.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
    schema = f"doc_id {id_type}, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = ended = None  # the row that waits for its follower; the bucket whose guest has come
        id_arrow = None
        for batch in batches:
            id_arrow = batch.schema.field("doc_id").type
            rows = []
            for bucket, guest, doc, text in zip(*(batch.column(k) for k in range(4)), strict=True):
                bucket, guest = bucket.as_py(), guest.as_py()
                if ended == bucket:
                    continue  # rows with the guest's own id
                text = text.as_py()
                print_ = fingerprint(text.encode())
                if held is not None and held[0] == bucket:
                    other = edited(held[2], text)
                    raw = other.encode()
                    theirs = fingerprint(raw)
                    rows.append((held[1], len(held[2]), hashlib.sha256(raw).hexdigest(), held[3], theirs, likeness(held[3], theirs), likeness(held[3], print_)))
                held, ended = (None, bucket) if guest else ((bucket, doc.as_py(), text, print_), None)
            if rows:
                columns = [*zip(*rows, strict=True)]
                kinds = [id_arrow, pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=names)

    return source.mapInArrow(run, schema)
