"""Repeated byte strings across documents by depth-limited radix sort.

Which suffixes can share their first 100 bytes with another is found first: every window of 100 bytes holds one
anchor, the leftmost smallest hash of its 24-byte strings, so equal windows have equal anchors at equal places. Rows
are anchors (a few in 100 bytes), not suffixes, and only anchors that occur in two places of different texts or of
one text go on. Their windows' suffixes are then ordered by passes over eight-byte digits, most significant first,
down to the depth of 100 bytes; groups of one leave after each pass, and the groups left are the repeated windows.
All but the earliest window of a group are removed. Exact copies of whole texts are settled by their digests.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progtext.llm.portions import portions
from progtext.runtime import ship_package, written

DEPTH, GRAM = 100, 24
BUFFER, CHUNK_ROWS, HOT = 1 << 20, 20_000, 100_000
#: Contexts among which copies are settled before any are sent on; windows that are ordered at a time; ids in a broadcast.
HELD, WINDOWS, FEW = 200_000, 1_000_000, 1_000_000
#: Anchors that a task remembers as shared; more of them meet those of other tasks row by row.
KNOWN = 500_000
_HOT_BIT = 1 << 62
_A, _B, _C = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0x165667B19E3779F9)
_POS = np.uint64(24)


def _words(raw: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on as one big-endian number; places past the end count as 0."""
    x = np.zeros(len(raw) + 8, np.uint64)
    x[: len(raw)] = raw
    for shift in (1, 2, 4):  # each step joins a number with the one `shift` bytes further
        y = x << np.uint64(8 * shift)
        y[:-shift] |= x[shift:]
        x = y
    return x[: len(raw)]


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(29))
    x = x * _B
    return x ^ (x >> np.uint64(32))


def _gram_hash(words: np.ndarray, at: np.ndarray | None = None) -> np.ndarray:
    n = len(words) - GRAM + 1
    if at is None:
        return _mix(words[:n] * _A ^ words[8 : n + 8] * _B ^ words[16 : n + 16] * _C)
    return _mix(_mix(words[at] + _C) * _A ^ _mix(words[at + 8] + _A) * _B ^ words[at + 16] * _C)


def anchors(raw: np.ndarray, begins: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, ...]:
    """Of texts laid end to end: hash, place, first and last window start of each anchor; places in the buffer."""
    none = np.zeros(0, np.int64)
    if len(raw) < DEPTH:
        return none, none, none, none
    words = _words(raw)
    key = _gram_hash(words)
    key = key >> _POS << _POS | np.arange(len(key), dtype=np.uint64)
    width = DEPTH - GRAM + 1
    low, size = key, 1
    while size * 2 <= width:
        low = np.minimum(low[:-size], low[size:])
        size *= 2
    if size < width:
        low = np.minimum(low[: len(low) - (width - size)], low[width - size :])
    valid = np.zeros(len(raw) + 1, np.int32)  # windows that lie within one text
    whole = ends - begins >= DEPTH
    np.add.at(valid, begins[whole], 1)
    np.add.at(valid, ends[whole] - DEPTH + 1, -1)
    start = np.flatnonzero(np.cumsum(valid)[: len(low)])
    if not len(start):
        return none, none, none, none
    place = (low[start] & np.uint64((1 << 24) - 1)).astype(np.int64)
    first = np.flatnonzero(np.concatenate(([True], place[1:] != place[:-1])))
    last = np.append(first[1:], len(start)) - 1
    at = place[first]
    return _gram_hash(words, at).view(np.int64), at, start[first], start[last]


def _buffers(texts: list[bytes]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Texts, or overlapping parts of long ones, laid end to end: bytes, text, begin, end, begin within the text."""
    parts: list[tuple[int, int, bytes]] = []
    size = 0
    for k, text in enumerate(texts):
        for a in range(0, max(1, len(text) - DEPTH + 1), BUFFER):
            part = text[a : a + BUFFER + DEPTH - 1]
            parts.append((k, a, part))
            size += len(part)
            if size >= BUFFER:
                yield _joined(parts)
                parts, size = [], 0
    if parts:
        yield _joined(parts)


def _joined(parts: list[tuple[int, int, bytes]]) -> tuple[np.ndarray, ...]:
    sizes = np.array([len(p[2]) for p in parts])
    ends = np.cumsum(sizes)
    return np.frombuffer(b"".join(p[2] for p in parts), np.uint8), np.array([p[0] for p in parts]), ends - sizes, ends, np.array([p[1] for p in parts])


def _anchor_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """g, id, th, pos, n, direct: pos holds the anchor's place, its place in the first window and the number of windows less one.

    An anchor that occurs twice within a task is known to be shared, so but for its first row, which tells the others, its
    rows are ``direct``: they need not meet those of other tasks. ``n`` counts the places that a row stands for; rows
    with a negative pos only bring such counts. So a line of very many documents sends a few rows a task to its meeting.
    """
    known, later = np.zeros(0, np.int64), np.zeros(0, np.int64)  # anchors known to be shared, and their places since

    def made(g, ids, th, pos, n, direct) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([*(pa.array(x) for x in (g, ids, th, pos, n)), pa.array(direct, pa.bool_())], names=["g", "id", "th", "pos", "n", "direct"])

    for batch in portions(batches, 2, 10_000, 1 << 23):
        texts = [x.as_py() for x in batch.column(2)]
        ids, th = batch.column(0).to_numpy(), batch.column(1).to_numpy()
        for raw, owner, begins, ends, offset in _buffers(texts):
            g, at, first, last = anchors(raw, begins, ends)
            if not len(g):
                continue
            part = np.searchsorted(ends, at, side="right")
            own = owner[part]
            pos = (at + (offset - begins)[part]) << 16 | (at - first) << 8 | (last - first)
            different, lead, inverse, count = np.unique(g, return_index=True, return_inverse=True, return_counts=True)
            spot = np.minimum(np.searchsorted(known, different), max(0, len(known) - 1))
            old = known[spot] == different if len(known) else np.zeros(len(different), bool)
            np.add.at(later, spot[old], count[old])
            n = np.zeros(len(g), np.int64)
            n[lead[~old]] = count[~old]
            yield made(g, ids[own], th[own], pos, n, n == 0)
            if len(known) < KNOWN:
                fresh = np.concatenate((known, different[~old & (count > 1)]))
                order = np.argsort(fresh, kind="stable")
                known, later = fresh[order], np.concatenate((later, np.zeros(len(fresh) - len(later), np.int64)))[order]
    if later.any():
        g, n = known[later > 0], later[later > 0]
        zero = np.zeros(len(g), np.int64)
        yield made(g, zero, zero, zero - 1, n, np.zeros(len(g), bool))


def _shared(hot: int):
    """g, id, th, pos of anchors with more than one place, from rows sorted by direct and g; a bit marks some row of those
    with more than ``hot`` places."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []  # rows of the last g so far, `hot` at most
        places, over = 0, False

        def out(parts: list[pa.RecordBatch], mark: bool) -> Iterator[pa.RecordBatch]:
            for part in parts:
                part = part.filter(pc.greater_equal(part.column(3), 0))
                if part.num_rows:
                    pos = part.column(3).to_numpy()
                    yield pa.RecordBatch.from_arrays([*part.columns[:3], pa.array(pos | _HOT_BIT if mark else pos)], names=["g", "id", "th", "pos"])

        for batch in batches:
            yield from out([batch.filter(batch.column(5))], False)
            batch = batch.filter(pc.invert(batch.column(5)))
            if not batch.num_rows:
                continue
            g, n = batch.column(0).to_numpy(), batch.column(4).to_numpy()
            cut = np.concatenate(([0], np.flatnonzero(g[1:] != g[:-1]) + 1, [len(g)]))
            sizes = np.add.reduceat(n, cut[:-1])
            begin = 0
            if held and held[0].column(0)[0].as_py() == int(g[0]):
                head = batch.slice(0, int(cut[1]))
                places += int(sizes[0])
                if over:
                    yield from out([head], True)
                else:
                    held.append(head)
                    if places > hot:
                        yield from out(held, True)
                        over = True
                begin = 1
                if len(cut) == 2:
                    continue
            if not over and places > 1:
                yield from out(held, False)
            for mark in (False, True):
                whole = (sizes > 1) & ((sizes > hot) == mark)
                whole[:begin] = whole[-1:] = False
                yield from out([batch.filter(pa.array(np.repeat(whole, np.diff(cut))))], mark)
            held, places, over = [batch.slice(int(cut[-2]))], int(sizes[-1]), False
            if places > hot:
                yield from out(held, True)
                over = True
        if not over and places > 1:
            yield from out(held, False)

    return run


def _contexts(batches: Iterator[pa.RecordBatch], hot: frozenset[int] = frozenset()) -> Iterator[pa.RecordBatch]:
    """kind, g, id, th, at, first, stop, context: the windows' bytes of each anchor that is left (kind 0, hot ones 1).

    Of equal contexts among those held at a time only the earliest goes on; the others are runs to remove (kind 2).
    """
    held: dict[tuple, tuple] = {}
    out: list[tuple] = []

    def settle() -> pa.RecordBatch:
        out.extend((int(key[0]), key[1], *own, key[3]) for key, own in held.items())
        kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.binary()]
        made = pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names=["kind", "g", "id", "th", "at", "first", "stop", "context"])
        held.clear()
        out.clear()
        return made

    for batch in batches:
        for doc, th, text, gs, places in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), batch.column(3).to_pylist(), batch.column(4).to_pylist(), strict=True):
            raw = text.as_py()
            for g, pos in zip(gs, places, strict=True):
                at, lead, more = pos >> 16 & 0xFFFFFFFF, pos >> 8 & 0xFF, pos & 0xFF
                first = at - lead
                stop = first + more + DEPTH
                key, own = (g in hot, g, lead, raw[first:stop]), (doc, th, at, first, stop)
                other = held.setdefault(key, own)
                if other is not own:
                    if own < other:
                        held[key], own = own, other
                    out.append((2, g, *own, None))
            if len(held) + len(out) > HELD:
                yield settle()
    if held:
        yield settle()


def _spread(lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row and place within the row for rows of these lengths."""
    row = np.repeat(np.arange(len(lengths)), lengths)
    return row, np.arange(len(row)) - np.repeat(np.cumsum(lengths) - lengths, lengths)


def radix_groups(words: np.ndarray, start: np.ndarray, group: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes that share their first DEPTH bytes with another of their group: which, and their groups."""
    left = np.arange(len(start))
    for depth in (*range(0, DEPTH - 7, 8), DEPTH - 8):
        if not len(left):
            break
        digit = words[start[left] + depth]
        order = np.lexsort((digit, group))
        d, g = digit[order], group[order]
        new = np.concatenate(([True], (d[1:] != d[:-1]) | (g[1:] != g[:-1])))
        number = np.cumsum(new) - 1
        many = (np.bincount(number) > 1)[number]
        left, group = left[order][many], number[many]
    return left, group


def repeated_runs(g: np.ndarray, ids: np.ndarray, th: np.ndarray, at: np.ndarray, first: np.ndarray, contexts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, begin, end of the runs of bytes that repeat earlier ones, for whole groups of anchors."""
    order = np.lexsort((at, th, ids))
    seen: dict[tuple, int] = {}
    copies, kept = [], []
    gl, lead = g.tolist(), (at - first).tolist()
    for k in order.tolist():
        own = (gl[k], lead[k], contexts[k])
        if seen.setdefault(own, k) == k:
            kept.append(k)
        else:  # an earlier anchor has the same windows
            copies.append(k)
    copy = np.array(copies, np.int64)
    sizes = np.array([len(contexts[k]) for k in copies], np.int64)
    out = [(copy, first[copy].astype(np.int64), first[copy] + sizes)] if copies else []
    keep = np.array(kept, np.int64)
    _, inverse, counts = np.unique(g[keep], return_inverse=True, return_counts=True)
    keep, inverse = keep[counts[inverse] > 1], inverse[counts[inverse] > 1]
    if len(keep):
        sizes = np.array([len(contexts[k]) for k in keep.tolist()], np.int64)
        words = _words(np.frombuffer(b"".join(contexts[k] for k in keep.tolist()), np.uint8))
        begin, leads, windows = np.cumsum(sizes) - sizes, at[keep] - first[keep], sizes - DEPTH + 1
        found_rows, found_places = [], []
        step = max(1, int(DEPTH * WINDOWS // max(1, windows.sum())))
        for lead in range(0, DEPTH, step):  # windows are equal only with their anchors at one place: some places at a time
            low, high = np.clip(leads - lead - step + 1, 0, windows), np.clip(leads - lead + 1, 0, windows)
            row, place = _spread(high - low)
            place += low[row]
            found, group = radix_groups(words, begin[row] + place, inverse[row] * DEPTH + leads[row] - place)
            if len(found):
                earliest = np.full(group.max() + 1, len(keep), np.int64)
                np.minimum.at(earliest, group, row[found])  # rows are in order of id and place
                again = found[row[found] != earliest[group]]
                found_rows.append(row[again])
                found_places.append(place[again])
        if found_rows:
            r, p = np.concatenate(found_rows), np.concatenate(found_places)
            order = np.lexsort((p, r))
            r, p = r[order], p[order]
            if len(r):
                cut = np.flatnonzero(np.concatenate(([True], (r[1:] != r[:-1]) | (p[1:] != p[:-1] + 1))))
                end = np.append(cut[1:], len(r)) - 1
                own = keep[r[cut]]
                out.append((own, first[own] + p[cut], first[own] + p[end] + DEPTH))
    if not out:
        none = np.zeros(0, np.int64)
        return none, none, none
    return tuple(np.concatenate([x[k] for x in out]) for k in range(3))


def _run_batch(ids: np.ndarray, th: np.ndarray, begin: np.ndarray, end: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(ids), pa.array(th), pa.array(begin.astype(np.int32)), pa.array(end.astype(np.int32))], names=["id", "th", "begin", "end"])


def _runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Runs of removed bytes; rows come sorted by g, and a chunk holds whole groups."""
    held: list[pa.RecordBatch] = []
    rows = 0

    def settle(parts: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(parts).combine_chunks()
        settled = t.column("kind").to_numpy() == 2
        for own, known in ((t.filter(pa.array(settled)), True), (t.filter(pa.array(~settled)), False)):
            if not own.num_rows:
                continue
            g, ids, th, at, first, stop = (own.column(k).to_numpy() for k in ("g", "id", "th", "at", "first", "stop"))
            if known:
                yield _run_batch(ids, th, first, stop)
                continue
            row, begin, end = repeated_runs(g, ids, th, at.astype(np.int64), first.astype(np.int64), own.column("context").to_pylist())
            if len(row):
                yield _run_batch(ids[row], th[row], begin, end)

    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows >= CHUNK_ROWS:
            g = batch.column(1).to_numpy()
            cut = np.flatnonzero(g != g[-1])  # up to the last whole group of this batch
            if len(cut):
                yield from settle([*held[:-1], batch.slice(0, int(cut[-1]) + 1)])
                held = [batch.slice(int(cut[-1]) + 1)]
                rows = held[0].num_rows
    if held:
        yield from settle(held)


def _window_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each window of hot anchors with a 128-bit digest."""
    for batch in batches:
        for k in range(0, batch.num_rows, 2000):
            part = batch.slice(k, 2000)
            contexts = part.column("context").to_pylist()
            row, place = _spread(np.array([len(c) - DEPTH + 1 for c in contexts], np.int64))
            digest = [hashlib.blake2b(contexts[r][p : p + DEPTH], digest_size=16).digest() for r, p in zip(row.tolist(), place.tolist(), strict=True)]
            begin = part.column("first").to_numpy()[row] + place
            yield pa.RecordBatch.from_arrays([pa.array(digest, pa.binary()), *(pa.array(part.column(c).to_numpy()[row]) for c in ("id", "th")), pa.array(begin.astype(np.int32))], names=["window", "id", "th", "begin"])


def _hot_runs(contexts: DataFrame) -> DataFrame:
    """The same for anchors with very many places: an aggregate and a join by window, which no hot window makes uneven."""
    windows = contexts.where("kind = 1").select("id", "th", "first", "context").mapInArrow(_window_rows, "window binary, id long, th long, begin int")
    earliest = windows.groupBy("window").agg(F.min(F.struct("id", "th", "begin")).alias("e"), F.count("*").alias("many")).where("many > 1")
    again = windows.join(earliest, "window").where(F.struct("id", "th", "begin") > F.col("e"))
    return again.select("id", "th", "begin", (F.col("begin") + DEPTH).alias("end"))


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        removed, spans, digests = [], [], []
        for text, runs in zip(batch.column(2), batch.column(3).to_pylist(), strict=True):
            raw = text.as_py()
            digest, n, pieces, done = hashlib.sha256(), 0, 0, -1
            at = 0
            for r in sorted((r["begin"], r["end"]) for r in runs):
                if r[0] > done:
                    pieces += 1
                    digest.update(raw[at : r[0]])
                    n += r[1] - r[0]
                    done = at = r[1]
                elif r[1] > done:
                    n += r[1] - done
                    done = at = r[1]
            digest.update(raw[at:])
            removed.append(n)
            spans.append(pieces)
            digests.append(digest.hexdigest())
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(digests, pa.string())], names=["id", "th", "n_removed", "n_spans", "kept_sha256"])


def remove_repeats(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", hot: int = HOT) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every whole text.

    Ids are whole numbers. Null and empty texts have 0 bytes; a null id comes before all others; of rows with one id and
    one text the first is judged as the earlier document, of rows with one id and different texts the one with the
    smaller hash;
    an empty table gives an empty result; other columns are not read.
    """
    spark = df.sparkSession
    ship_package(spark)
    low = F.lit(-(1 << 63))
    text = F.coalesce(F.col(text_col), F.lit("")).cast("binary")
    ids = F.coalesce(F.col(id_col).cast("long"), low)
    rows = df.select(ids.alias("id"), text.alias("text")).select("id", F.sha2("text", 256).alias("sha"), F.xxhash64("text").alias("th"), F.octet_length("text").cast("long").alias("n_bytes"))
    rows = written(rows.groupBy("id", "th", "sha", "n_bytes").agg(F.count("*").alias("repeats")))
    distinct_ids = not rows.groupBy("id").agg(F.sum("repeats").alias("n")).where("n > 1").limit(1).count()
    if distinct_ids:  # then the id names the row
        rows = rows.withColumn("th", F.lit(0).cast("long"))
    docs = df.select(ids.alias("id"), text.alias("text")).select("id", (F.lit(0).cast("long") if distinct_ids else F.xxhash64("text")).alias("th"), "text")
    firsts = rows.groupBy("sha").agg(F.min(F.struct("id", "th")).alias("f")).select("sha", F.col("f.id").alias("first_id"), F.col("f.th").alias("first_th"))
    judged = written(rows.join(firsts, "sha"))
    copies = judged.where("id <> first_id or th <> first_th").select("id", "th")
    once = docs.where(F.octet_length("text") >= DEPTH)
    if copies.count() <= FEW:  # left in, copies only add anchors that no other text shares
        once = once.join(F.broadcast(copies), ["id", "th"], "left_anti")
    found = once.mapInArrow(_anchor_rows, "g long, id long, th long, pos long, n long, direct boolean")
    meeting = F.when(F.col("direct"), F.xxhash64("id", "g")).otherwise(F.col("g"))
    found = found.repartition(meeting).sortWithinPartitions("direct", "g")
    shared = found.mapInArrow(_shared(hot), "g long, id long, th long, pos long")
    by_doc = shared.groupBy("id", "th").agg(F.collect_list("g").alias("gs"), F.collect_list("pos").alias("places"))
    by_doc = written(by_doc.join(judged.where("id = first_id and th = first_th").select("id", "th", "repeats"), ["id", "th"]).drop("repeats"))
    marked = by_doc.where(F.array_max("places") >= _HOT_BIT).select(F.inline(F.arrays_zip("gs", "places"))).where(F.col("places") >= _HOT_BIT)
    hot_anchors = frozenset(r["gs"] for r in marked.select("gs").distinct().collect())  # one for each `hot` places of the corpus at most
    is_hot = bool(hot_anchors)
    named = docs.join(by_doc.hint("shuffle_hash"), ["id", "th"])
    if not distinct_ids:
        named = named.dropDuplicates(["id", "th"])
    contexts = named.select("id", "th", "text", "gs", "places").mapInArrow(partial(_contexts, hot=hot_anchors), "kind int, g long, id long, th long, at int, first int, stop int, context binary")
    plain = contexts.where("kind <> 1") if is_hot else contexts
    place = F.when(F.col("kind") == 2, F.xxhash64("id", "th", "first")).otherwise(F.col("g"))  # settled runs need not meet
    runs = plain.repartition(place).sortWithinPartitions("g").mapInArrow(_runs, "id long, th long, begin int, end int")
    if is_hot:
        runs = runs.unionByName(_hot_runs(contexts))
    runs = runs.groupBy("id", "th").agg(F.collect_list(F.struct("begin", "end")).alias("runs"))
    cuts = docs.join(runs.hint("shuffle_hash"), ["id", "th"]).select("id", "th", "text", "runs").mapInArrow(_cut, "id long, th long, n_removed long, n_spans long, kept_sha256 string")
    if not distinct_ids:
        cuts = cuts.dropDuplicates(["id", "th"])
    judged = judged.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), "repeats")))
    judged = judged.withColumn("is_first", (F.col("id") == F.col("first_id")) & (F.col("th") == F.col("first_th")) & (F.col("copy") == 1))
    cuts = cuts.withColumn("is_first", F.lit(True))
    out = judged.join(cuts, ["id", "th", "is_first"], "left")
    all_of_it = ~F.col("is_first") & (F.col("n_bytes") >= DEPTH)
    zero = F.lit(0).cast("long")
    return out.select(
        F.when(F.col("id") != low, F.col("id")).alias(id_col),
        "n_bytes",
        F.when(all_of_it, F.col("n_bytes")).otherwise(F.coalesce("n_removed", zero)).alias("n_removed"),
        F.when(all_of_it, zero + 1).otherwise(F.coalesce("n_spans", zero)).alias("n_spans"),
        F.when(all_of_it, F.sha2(F.lit(""), 256)).otherwise(F.coalesce("kept_sha256", "sha")).alias("kept_sha256"),
    )
