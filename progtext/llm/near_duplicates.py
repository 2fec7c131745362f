"""Near-duplicate classes by BagMinHash over multisets of word shingles.

Each shingle with its count is a strip of weight; a Poisson process runs over every dyadic part of the strip, its
points carry a time, a signature component and a place on the strip, and a point counts if the place lies below the
discrete weight. The earliest point of a component is its value, so two components agree with the probability of the
weighted Jaccard similarity. Points are made only up to the time by which all components are expected to be set.
Signatures are banded; texts that share a band are compared exactly.

A group of copies is never expanded into pairs. Texts with one multiset are one node. In each bucket nodes are compared
with one leader (the node that meets most others); after that, pairs whose ends are already in one class are not compared,
as they can change no class. Nodes of buckets that still hold several classes (texts that share a passage) lose those that can be like no
text of another class: too few of their shingles occur outside their class. The others are dealt anew into many narrower
bands, where again leaders come first, and in the end pairs between the classes of a narrow bucket whose sizes, shared
shingles and parity maps allow the similarity. All these bounds are exact: they drop no pair that is similar enough.
Classes are found by label propagation in DataFrames.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from progtext.llm.portions import portions
from progtext.runtime import scratch, ship_package, written

WORDS, SIMILARITY = 5, 0.8
BANDS, ROWS = 16, 4
SIZE = BANDS * ROWS
#: Narrow bands, each of components of its own (of the long signatures), so that bands are independent: at similarity 0.8 a
#: pair shares none once in 80,000 pairs.
NARROW, NARROW_ROWS = 100, 10
#: Bits of a parity map at least; longer texts have maps of the next power of two over their number of shingles.
MAP_BITS = 2048
SEGMENT_WORDS = 50_000
#: A null id, before all others.
NO_ID = -(1 << 63)
_M = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F)]


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(32))
    x = x * _M[3]
    x = x ^ (x >> np.uint64(29))
    x = x * _M[1]
    return x ^ (x >> np.uint64(32))


class _Powers:
    """Powers of an odd number and of its inverse modulo 2^64, as far as needed so far."""

    base = 0x9E3779B97F4A7C15
    up = down = np.ones(1, np.uint64)

    @classmethod
    def to(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < n:
            size = max(n, 1 << 16)
            up, down = np.full(size, cls.base, np.uint64), np.full(size, pow(cls.base, -1, 1 << 64), np.uint64)
            up[0] = down[0] = 1
            cls.up, cls.down = np.cumprod(up, dtype=np.uint64), np.cumprod(down, dtype=np.uint64)
        return cls.up, cls.down


def word_hashes(words: list[str] | list[bytes]) -> np.ndarray:
    out = []
    for a in range(0, len(words), SEGMENT_WORDS):
        part = words[a : a + SEGMENT_WORDS]
        raw = np.frombuffer(b" ".join(part) if isinstance(part[0], bytes) else " ".join(part).encode(), np.uint8)
        up, down = _Powers.to(len(raw) + 1)
        total = np.concatenate((np.zeros(1, np.uint64), np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[: len(raw)], dtype=np.uint64)))
        blank = np.flatnonzero(raw == 32)
        begin, end = np.concatenate(([0], blank + 1)), np.append(blank, len(raw))
        out.append(_mix((total[end] - total[begin]) * down[begin] + (end - begin).astype(np.uint64)))
    return np.concatenate(out) if out else np.zeros(0, np.uint64)


def shingles(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingles of five words between white space, and their counts; fewer words are one shingle."""
    h = word_hashes(text.split())
    if not len(h):
        return h, np.zeros(0, np.int64)
    n = max(1, len(h) - WORDS + 1)
    own = np.zeros(n, np.uint64)
    for k in range(min(WORDS, len(h))):
        own += (h[k : k + n] ^ _M[k]) * _M[(k + 1) % 5]
        own = own << np.uint64(7) | own >> np.uint64(57)
    return np.unique(own, return_counts=True)


def similarity(one: tuple[np.ndarray, np.ndarray], other: tuple[np.ndarray, np.ndarray]) -> float:
    """Weighted Jaccard of two multisets; 0 if either is empty."""
    if not len(one[0]) or not len(other[0]):
        return 0.0
    _, a, b = np.intersect1d(one[0], other[0], assume_unique=True, return_indices=True)
    both = int(np.minimum(one[1][a], other[1][b]).sum())
    return both / (int(one[1].sum()) + int(other[1].sum()) - both)


def bag_signatures(sets: list[tuple[np.ndarray, np.ndarray]], size: int = SIZE) -> np.ndarray:
    """One row of component values for each multiset; all 0 for an empty one."""
    out = np.zeros((len(sets), size), np.uint64)
    weight = np.array([float(c.sum()) for _, c in sets])
    todo = np.flatnonzero(weight > 0)
    reach = (np.log(size) + 3.0) / np.maximum(weight, 1.0)
    while len(todo):
        best = _points([sets[k] for k in todo], reach[todo], size)
        full = (best > 0).all(axis=1)
        out[todo[full]] = best[full]
        todo = todo[~full]
        reach[todo] *= 2
    return out


def _points(sets: list[tuple[np.ndarray, np.ndarray]], reach: np.ndarray, size: int) -> np.ndarray:
    lengths = np.array([len(s[0]) for s in sets])
    doc, item, count = np.repeat(np.arange(len(sets)), lengths), np.concatenate([s[0] for s in sets]), np.concatenate([s[1] for s in sets])
    parts = []
    low, level = 0, 0
    while True:  # dyadic parts [0,1), [1,2), [2,4), [4,8) ... of the weight
        inside = np.flatnonzero(count > low)
        if not len(inside):
            break
        width = max(1, low)
        parts.append((doc[inside], _mix(item[inside] + np.uint64(level) * _M[2]), count[inside] - low, np.full(len(inside), width)))
        low, level = low + width, level + 1
    owner, seed, room, width = (np.concatenate([p[k] for p in parts]) for k in range(4))
    time = np.zeros(len(owner))
    found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    step = 0
    while len(owner):
        step += 1
        draw = _mix(seed ^ np.uint64(step * int(_M[4]) & (1 << 64) - 1))
        time = time - np.log(((draw >> np.uint64(11)).astype(np.float64) + 0.5) / 2.0**53) / (size * width)
        live = time < reach[owner]
        owner, seed, room, width, time, draw = (x[live] for x in (owner, seed, room, width, time, draw))
        other = _mix(draw + _M[0])
        place = ((other >> np.uint64(32)).astype(np.int64) * width) >> 32
        hit = place < room
        component = (other[hit] & np.uint64(0xFFFFFFFF)).astype(np.int64) * size >> 32
        found.append((owner[hit] * size + component, time[hit], draw[hit] | np.uint64(1)))
    where, when, value = (np.concatenate([f[k] for f in found]) for k in range(3))
    order = np.argsort(when, kind="stable")[::-1]  # written last: the earliest point
    best = np.zeros(len(sets) * size, np.uint64)
    best[where[order]] = value[order]
    return best.reshape(len(sets), size)


def _content_key(own: tuple[np.ndarray, np.ndarray], text: str) -> bytes:
    import hashlib

    if not len(own[0]):
        return hashlib.blake2b(text.encode(), digest_size=16, person=b"blank").digest()
    return hashlib.blake2b(own[0].tobytes() + own[1].astype("<i8").tobytes(), digest_size=16).digest()


def parity_map(own: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """Bits that tell whether an odd number of the shingles (each copy by itself) falls on a place.

    Two maps differ in at most as many places as the multisets differ in shingles, and halves of a map added bit by bit
    are the map of half the length.
    """
    item, count = own
    total = int(count.sum())
    size = max(MAP_BITS, 1 << max(0, total - 1).bit_length())
    copy = np.arange(total) - np.repeat(np.cumsum(count) - count, count)
    place = _mix(np.repeat(item, count) + copy.astype(np.uint64) * _M[2]) & np.uint64(size - 1)
    odd = (np.bincount(place.astype(np.int64), minlength=size) & 1).astype(np.uint8)
    return np.packbits(odd, bitorder="little").view(np.int64)


def _bands(signature: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """A number for each band of a signature, which says which band it is."""
    parts = signature[:, : bands * rows].reshape(len(signature), bands, rows)
    out = np.arange(1, bands + 1, dtype=np.uint64)[None, :] * _M[0] + np.zeros((len(signature), 1), np.uint64)
    for r in range(rows):
        out = _mix(out * _M[2] ^ _mix(parts[:, :, r] + _M[r % len(_M)]))
    return out.view(np.int64)


def _sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in portions(batches, 2):
        texts = batch.column(2).to_pylist()
        sets = [shingles(t) for t in texts]
        bands = _bands(bag_signatures(sets), BANDS, ROWS)
        keys = [_content_key(s, t) for s, t in zip(sets, texts, strict=True)]
        banded = [row if len(s[0]) else [] for row, s in zip(bands, sets, strict=True)]
        weight = pa.array([int(s[1].sum()) for s in sets], pa.int64())
        maps = pa.array([parity_map(s) if len(s[0]) else [] for s in sets], pa.list_(pa.int64()))
        columns = [batch.column(0), batch.column(1), pa.array(keys, pa.binary()), weight, pa.array(banded, pa.list_(pa.int64())), maps]
        yield pa.RecordBatch.from_arrays(columns, names=["id", "th", "node", "n", "bands", "map"])


def _items(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """node, s, c: the distinct shingles of a text and their counts, from node, text."""
    for batch in portions(batches, 1):
        sets = [shingles(t) for t in batch.column(1).to_pylist()]
        s, c = (pa.array([x[k].view(np.int64) for x in sets], pa.list_(pa.int64())) for k in (0, 1))
        yield pa.RecordBatch.from_arrays([batch.column(0), s, c], names=["node", "s", "c"])


def _narrow(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """node, n, bands: the narrow bands of a text, from node, n, text."""
    for batch in portions(batches, 2, 64):
        signature = bag_signatures([shingles(t) for t in batch.column(2).to_pylist()], NARROW * NARROW_ROWS)
        yield pa.RecordBatch.from_arrays([*batch.columns[:2], pa.array(list(_bands(signature, NARROW, NARROW_ROWS)), pa.list_(pa.int64()))], names=["node", "n", "bands"])


def _compare(least: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: tuple[bytes, tuple] | None = None
        for batch in portions(batches, 3):
            a = batch.column(0).to_pylist()
            good = []
            for k in range(batch.num_rows):
                if last is None or last[0] != a[k]:
                    last = (a[k], shingles(batch.column(2)[k].as_py()))
                good.append(similarity(last[1], shingles(batch.column(3)[k].as_py())) >= least - 1e-12)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(good, pa.bool_()))

    return run


def components(links: DataFrame) -> DataFrame:
    """(node, label): the smallest node of each component of (a, b); label propagation with pointer jumping."""
    both = written(links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), narrow=True)
    labels = written(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("label")), narrow=True)
    while True:
        near = both.join(labels.select(F.col("node").alias("b"), F.col("label").alias("near")), "b").groupBy("a").agg(F.min("near").alias("near"))
        lower = labels.join(near, labels["node"] == near["a"]).select("node", F.col("label").alias("old"), F.least("label", "near").alias("label"))
        up = lower.select(F.col("node").alias("label"), F.col("label").alias("upper"))
        jumped = written(lower.join(up, "label", "left").select("node", "old", F.least("label", F.coalesce("upper", "label")).alias("label")), narrow=True)
        labels = jumped.select("node", "label")
        if not jumped.where("old <> label").limit(1).count():
            return labels


class _Classes:
    """Labels of nodes, refined as links are found."""

    def __init__(self, spark):
        self.labels: DataFrame = spark.createDataFrame([], "node binary, label binary")

    def on(self, pairs: DataFrame, *ends: str) -> DataFrame:
        """Adds l_<end>: the label of each end."""
        for end in ends:
            own = self.labels.select(F.col("node").alias(end), F.col("label").alias(f"__{end}"))
            pairs = pairs.join(own, end, "left").withColumn(f"l_{end}", F.coalesce(f"__{end}", end)).drop(f"__{end}")
        return pairs

    def named(self, rows: DataFrame) -> DataFrame:
        """Adds own: the label of the node."""
        own = self.labels.select("node", F.col("label").alias("own"))
        return rows.join(own, "node", "left").withColumn("own", F.coalesce("own", "node"))

    def add(self, links: DataFrame) -> bool:
        found = written(self.on(links, "a", "b").where("l_a <> l_b").select(F.col("l_a").alias("a"), F.col("l_b").alias("b")).distinct(), narrow=True)
        if not found.limit(1).count():
            return False
        new = components(found)
        nodes = self.labels.unionByName(new.select("node", F.col("node").alias("label"))).groupBy("node").agg(F.min("label").alias("label"))
        moved = nodes.join(new.select(F.col("node").alias("label"), F.col("label").alias("to")), "label", "left")
        self.labels = written(moved.select("node", F.coalesce("to", "label").alias("label")), narrow=True)
        self.any = True
        return True


def _may_be_similar(least: float) -> Column:
    """Whether sizes and parity maps of the nodes a and b allow the similarity; never false where it is reached."""
    half = lambda x: (F.size(x) / 2).cast("int")
    folded = lambda x: F.zip_with(F.slice(x, F.lit(1), half(x)), F.slice(x, half(x) + 1, half(x)), lambda u, v: u.bitwiseXOR(v))
    apart = lambda x, y: F.aggregate(F.zip_with(x, y, lambda u, v: F.bit_count(u.bitwiseXOR(v))), F.lit(0), lambda n, u: n + u)
    differ = F.when(F.size("map_a") == F.size("map_b"), apart(F.col("map_a"), F.col("map_b")))
    differ = differ.when(F.size("map_a") > F.size("map_b"), apart(folded(F.col("map_a")), F.col("map_b"))).otherwise(apart(F.col("map_a"), folded(F.col("map_b"))))
    return _sizes_fit(least) & (differ <= (1 - least) / (1 + least) * (F.col("n_a") + F.col("n_b")) + 1e-6)


def _sizes_fit(least: float) -> Column:
    return F.least("n_a", "n_b") >= least * F.greatest("n_a", "n_b") - 1e-6


def _end(nodes: DataFrame, end: str) -> DataFrame:
    return nodes.select(*(F.col(c).alias(end if c == "node" else f"{c}_{end}") for c in nodes.columns))


def classify(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: float = SIMILARITY, few: int = 1_000_000) -> DataFrame:
    """id, th, node, class_id of every row; class_id is the smallest id of the class.

    Ids are whole numbers. Texts without words are alike only if equal (null counts as empty); repeated rows are alike;
    a null id sorts before all; an empty table gives an empty result; other columns are not read. ``few``: so many texts
    are looked up by a broadcast of their ids at most, more by a shuffle; the result is the same.
    """
    ship_package(df.sparkSession)
    with scratch() as keep:
        signed, named = _classes(df, id_col, text_col, least, few)
        keep(signed), keep(named)
    smallest = named.groupBy("own").agg(F.min("low").alias("class_id"))
    return signed.select("id", "th", "node").join(named.join(smallest, "own").select("node", "class_id"), "node")


def _classes(df: DataFrame, id_col: str, text_col: str, least: float, few: int) -> tuple[DataFrame, DataFrame]:
    """Written tables of all rows (id, th, node, ...), and of nodes (node, own, low: the smallest id)."""
    spark = df.sparkSession
    docs = df.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).select("id", F.xxhash64("text").alias("th"), "text")
    signed = written(docs.mapInArrow(_sign, "id long, th long, node binary, n long, bands array<long>, map array<long>"))
    rows = signed.select("node", "n", F.explode("bands").alias("band")).groupBy("band", "node").agg(F.max("n").alias("n"))
    many = rows.groupBy("band").agg(F.min("node").alias("low"), F.max("node").alias("high"), F.count("*").alias("met")).where("low <> high")
    members = written(rows.join(many.select("band", "met"), "band"))
    nodes, texts = _nodes(docs, signed, members.select("node").distinct(), few)
    classes = _Classes(spark)

    def compare(pairs: DataFrame) -> DataFrame:
        near = pairs.select("a", "b").distinct().join(_end(nodes, "b"), "b").join(_end(nodes, "a"), "a").where(_may_be_similar(least)).select("a", "b")
        with_b = near.join(texts.withColumnsRenamed({"node": "b", "text": "text_b"}), "b")
        both = with_b.join(texts.withColumnsRenamed({"node": "a", "text": "text_a"}), "a")
        return written(both.select("a", "b", "text_a", "text_b").mapInArrow(_compare(least), "a binary, b binary"))

    # each node with the leaders of its buckets
    stars = _end(members, "b").withColumnRenamed("band_b", "band").join(_leaders(members), "band").where("a <> b").where(_sizes_fit(least))
    classes.add(compare(stars.select("a", "b")))
    # buckets that hold several classes: narrower ones, their leaders, then the pairs that the bounds leave
    doubtful = written(_mixed(classes.named(members.drop("met"))).select("node", "own", "n").distinct(), narrow=True)
    items = written(doubtful.join(texts, "node").select("node", "text").mapInArrow(_items, "node binary, s array<long>, c array<long>"))
    open_nodes = _strike(items, doubtful, least)
    if open_nodes.limit(1).count():
        bands = open_nodes.join(texts, "node").select("node", "n", "text").mapInArrow(_narrow, "node binary, n long, bands array<long>")
        bands = written(bands.select("node", "n", F.explode("bands").alias("band")))
        tried = written(_mixed(classes.named(bands)), narrow=True)
        tried = _end(tried, "b").withColumnRenamed("band_b", "band").join(_leaders(tried), "band").where("a <> b").where(_sizes_fit(least))
        tried = written(classes.on(tried.select("a", "b", F.col("own_b").alias("l_b")).distinct(), "a").where("l_a <> l_b").select("a", "b"), narrow=True)
        if classes.add(compare(tried)):
            open_nodes = _strike(items, classes.named(open_nodes.select("node", "n")), least)
        last = written(_in_reach(open_nodes.join(bands.select("node", "band"), "node")), narrow=True)
        last = written(_mixed(last).drop("met").join(nodes.select("node", "map"), "node"))
        one, other = _end(last, "a").withColumnRenamed("band_a", "band"), _end(last, "b").withColumnRenamed("band_b", "band_")
        fit = (F.col("own_a") < F.col("own_b")) & (F.col("n_a") <= F.col("reach_b")) & (F.col("n_b") <= F.col("reach_a"))
        pairs = one.join(other, (F.col("band") == F.col("band_")) & fit & _may_be_similar(least)).select("a", "b").distinct()
        classes.add(compare(pairs.join(tried, ["a", "b"], "left_anti")))
    return signed, written(classes.named(signed.groupBy("node").agg(F.min(F.coalesce("id", F.lit(NO_ID))).alias("low"))))


def _leaders(members: DataFrame) -> DataFrame:
    """(band, a, n_a): of each bucket the node that meets most nodes over all its buckets (``met`` in each). Copies that were
    edited apart share more with the text they come from than with each other, so it links most of them at once."""
    degree = members.groupBy("node").agg(F.sum("met").alias("degree"))
    top = members.join(degree, "node").groupBy("band").agg(F.max(F.struct("degree", "node", "n")).alias("l"))
    return top.select("band", F.col("l.node").alias("a"), F.col("l.n").alias("n_a"))


def _mixed(rows: DataFrame) -> DataFrame:
    """Rows of the bands that hold more than one class (``own``), and how many (``met``) share each band."""
    several = rows.groupBy("band").agg(F.min("own").alias("low"), F.max("own").alias("high"), F.count("*").alias("met")).where("low <> high")
    return rows.join(several.select("band", "met"), "band")


def _strike(items: DataFrame, named: DataFrame, least: float) -> DataFrame:
    """node, own, n, reach: the nodes of ``named`` (node, own, n) that may be like a node of another class.

    The overlap with any of those is at most the number of a node's shingles that occur in another class; ``reach`` is the
    size that the other may have at most.
    """
    keyed = items.join(named, "node").select("node", F.xxhash64("own").alias("ok"), F.inline(F.arrays_zip("s", "c")))
    several = keyed.groupBy("s").agg(F.min("ok").alias("low"), F.max("ok").alias("high")).where("low <> high").select("s")
    met = keyed.join(several, "s").groupBy("node").agg(F.sum("c").alias("met"))
    reach = F.floor(F.col("met") * (1 + least) / least - F.col("n") + 1e-6)
    able = (F.col("met") >= least * F.col("n") - 1e-6) & (F.col("reach") >= F.ceil(least * F.col("n") - 1e-6))
    return written(named.select("node", "own", "n").join(met, "node").withColumn("reach", reach).where(able).drop("met"), narrow=True)


def _in_reach(rows: DataFrame) -> DataFrame:
    """Rows of the bands that hold more than one class, whose size and reach fit those of some row of the band."""
    classes = F.min("own").alias("one"), F.max("own").alias("other")
    span = rows.groupBy("band").agg(*classes, F.min("n").alias("low"), F.max("reach").alias("high")).where("one <> other")
    return rows.join(span.select("band", "low", "high"), "band").where("reach >= low and n <= high").drop("low", "high")


def _nodes(docs: DataFrame, signed: DataFrame, wanted: DataFrame, few: int) -> tuple[DataFrame, DataFrame]:
    """(node, n, map) and (node, text), one text of each node. Only as many nodes as a broadcast may hold are looked up by one."""
    first = signed.groupBy("node").agg(F.min(F.coalesce("id", F.lit(NO_ID))).alias("low")).join(wanted, "node")
    one = signed.join(first, "node").where(F.coalesce("id", F.lit(NO_ID)) == F.col("low"))
    one = written(one.select("node", "n", "map", "id", "th").dropDuplicates(["node"]))
    look = F.broadcast(one.select("node", "id", "th")) if one.count() <= few else one.select("node", "id", "th")
    found = docs.join(look.withColumnsRenamed({"id": "__id", "th": "__th"}), docs["id"].eqNullSafe(F.col("__id")) & (docs["th"] == F.col("__th")))
    return one.select("node", "n", "map"), written(found.select("node", "text").dropDuplicates(["node"]))


def report(found: DataFrame) -> DataFrame:
    """doc_id, class_id, class_size, kept: one document of each class is kept."""
    sizes = found.groupBy("class_id").agg(F.count("*").alias("class_size"))
    return found.join(sizes, "class_id").select(F.col("id").alias("doc_id"), "class_id", "class_size", (F.coalesce("id", F.lit(-(1 << 63))) == F.col("class_id")).alias("kept"))


def keep_one(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``df``, all columns under any names: of each class the row with the smallest id, once."""
    found = written(classify(df, id_col, text_col))
    id_ = F.coalesce("id", F.lit(NO_ID))
    kept = found.where(id_ == F.col("class_id")).groupBy("class_id").agg(F.min("th").alias("kept_th")).withColumnRenamed("class_id", "kept_id")
    columns = [F.col(f"`{c}`").alias(f"c{k}") for k, c in enumerate(df.columns)]
    key = [F.coalesce(F.col(f"`{id_col}`").cast("long"), F.lit(NO_ID)).alias("kept_id"), F.xxhash64(F.coalesce(F.col(f"`{text_col}`"), F.lit(""))).alias("kept_th")]
    out = df.select(*key, *columns).join(kept, ["kept_id", "kept_th"])
    if found.groupBy("id", "th").agg(F.count("*").alias("n")).where("n > 1").limit(1).count():
        out = out.dropDuplicates(["kept_id", "kept_th"])
    return out.select(*(F.col(f"c{k}").alias(c) for k, c in enumerate(df.columns)))
