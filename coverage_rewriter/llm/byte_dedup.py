"""Removal of repeated byte strings by blockwise difference-cover suffix sorting.

A byte goes if a string of ``length`` bytes that covers it also starts anywhere else.
Sorting all suffixes of a corpus at once is out of reach; they are sorted one bucket of a
block at a time, and only where a repeat is possible:

1. Anchors. In every string of ``length`` bytes the least hash among its ``GRAM``-byte
   substrings marks an anchor. Equal strings mark the same anchor at the same place, so a
   repeat needs an anchor that occurs twice; the others, most of the corpus, are done.
2. Contexts. All strings that hold an anchor lie in its context, the bytes around it. A
   context that occurs twice as a whole (told by a cryptographic digest of its bytes) is
   repeated throughout and needs no sorting.
3. Blocks. The other contexts of repeated anchors travel, one per distinct context, to
   blocks of a bounded number of contexts. A block is laid out as one text, anchors at
   equal columns; the suffixes at the positions of a difference cover are ranked first,
   then the suffixes of one column (bucket) at a time are sorted by the few bytes before
   the next cover position and the precomputed rank there, which settles ties of any
   length without a look at the bytes. Neighbours with a common prefix of ``length`` are
   the repeats.

An anchor shared by very many distinct contexts is split before it reaches a block: the
start columns of its strings are halved, each half regrouped by the bytes that all of its
strings share, down to single strings, which are counted. Work stays linear in the input
and no group of unbounded size meets in a task.

Texts are UTF-8 bytes; null is empty; matches never cross documents; texts shorter than
``length`` lose nothing. Rows that repeat a text (or a whole row) are documents like any
other, so both lose it. Extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_bitmap, discard, full_text, slot, slot_bitmap, written

LENGTH = 200
GRAM = 64
#: Contexts of one block, and of one anchor before it is split.
BLOCK_CONTEXTS = 16_384
HOT_CONTEXTS = 16_384
#: Documents are looked at in pieces of so many bytes (overlapping by a string).
PIECE = 1 << 20
#: A perfect difference set (every residue is a difference of two members).
PERIOD = 57
COVER = (1, 6, 7, 9, 19, 38, 42, 49)

_ODD = 0x9E3779B97F4A7C15
_MASK = (1 << 64) - 1


class _Powers:
    """Powers of an odd base modulo 2^64 and of its inverse, grown on demand."""

    def __init__(self) -> None:
        self.up = self.down = np.ones(1, np.uint64)

    def reach(self, n: int) -> None:
        if len(self.up) <= n:
            size = max(n + 1, 1 << 14, 2 * len(self.up))
            step = np.ones(size, np.uint64)
            step[1:] = np.uint64(_ODD)
            self.up = np.cumprod(step)
            step[1:] = np.uint64(pow(_ODD, -1, 1 << 64))
            self.down = np.cumprod(step)


_POWERS = _Powers()
_TABLE = np.random.default_rng(20).integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def _mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(29))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(29))


class Hashes:
    """Hashes of any substrings of a piece of text from prefix sums."""

    def __init__(self, data: np.ndarray):
        n = len(data)
        _POWERS.reach(n)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(_TABLE[data] * _POWERS.up[:n], out=self.sums[1:])

    def every(self, size: int) -> np.ndarray:
        raw = (self.sums[size:] - self.sums[:-size]) * _POWERS.down[: len(self.sums) - size]
        return _mix(raw)


def _window_least(key: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each run of ``width`` values, by block prefix and suffix minima."""
    n = len(key)
    rows = np.concatenate((key, np.full(-n % width, _MASK, np.uint64))).reshape(-1, width)
    ahead = np.minimum.accumulate(rows, axis=1).ravel()
    behind = np.minimum.accumulate(rows[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[: n - width + 1], ahead[width - 1 : n])


def _digests(data: np.ndarray, lo: np.ndarray, hi: np.ndarray, left: np.ndarray) -> np.ndarray:
    """A cryptographic 128-bit digest of each context and the anchor's place in it, as two
    signed longs: contexts of equal digests are taken as equal bytes."""
    view, digest = memoryview(data), hashlib.blake2b
    each = [digest(view[a:b], digest_size=16, salt=c).digest() for a, b, c in zip(lo.tolist(), hi.tolist(), (int(x).to_bytes(2, "little") for x in left))]
    return np.frombuffer(b"".join(each), "<i8").reshape(-1, 2)


def anchors(data: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Places of the anchors, the hashes of their grams and the digests of their contexts."""
    n, margin = len(data), length - gram
    places, grams, contexts = [], [], []
    for start in range(0, max(n - length + 1, 0), PIECE):
        lo, hi = max(0, start - margin), min(n, start + PIECE + 2 * length)
        table = Hashes(data[lo:hi])
        h = table.every(gram)
        tie = np.uint64((1 << 24) - 1)  # equal hashes: the leftmost is the anchor
        least = _window_least((h & ~tie) | np.arange(len(h), dtype=np.uint64), margin + 1)
        first, last = start - lo, min(start + PIECE, n - length + 1) - lo
        at = np.unique((least[first:last] & tie).astype(np.int64))
        a, b = np.maximum(at - margin, 0), np.minimum(at + length, hi - lo)
        places.append(at + lo)
        grams.append(h[at])
        contexts.append(_digests(data, a + lo, b + lo, at - a))
    if not places:
        return np.empty(0, np.int64), np.empty(0, np.uint64), np.empty((0, 2), np.int64)
    at = np.concatenate(places)
    at, keep = np.unique(at, return_index=True)  # an anchor next to a cut is found twice
    return at, np.concatenate(grams)[keep], np.concatenate(contexts)[keep]


def cover_ranks(text: np.ndarray, starts: np.ndarray, depth: int, period: int = PERIOD) -> list[np.ndarray]:
    """Ranks of the suffixes at ``starts`` (closed under + period inside the text) by their
    first period, 2 * period, ... bytes until ``depth`` is reached; 0 stands past the end."""
    padded = np.concatenate((text, np.zeros(period + 8, np.uint8)))
    words = []
    for off in range(0, period, 8):
        word = np.zeros(len(starts), np.uint64)
        for j in range(off, min(off + 8, period)):
            word = (word << np.uint64(8)) | padded[starts + j].astype(np.uint64)
        words.append(word)
    order = np.lexsort(words[::-1])
    new = np.zeros(len(starts), bool)
    for word in words:
        w = word[order]
        new[1:] |= w[1:] != w[:-1]
    rank = np.empty(len(starts), np.int64)
    rank[order] = np.cumsum(new) + 1
    levels, have = [rank], period
    while have < depth:
        later = np.searchsorted(starts, starts + have)
        there = np.minimum(later, len(starts) - 1)
        after = np.where((later < len(starts)) & (starts[there] == starts + have), levels[-1][there], 0)
        pair = levels[-1] * (len(starts) + 2) + after
        levels.append(np.unique(pair, return_inverse=True)[1].astype(np.int64) + 1)
        have *= 2
    return levels


def sort_block(rows: list[tuple[int, bytes, int, int]], length: int = LENGTH, gram: int = GRAM) -> np.ndarray:
    """Contexts (left bytes, context, first start column, last) -> flags [row, column]:
    whether the string that starts there has an equal one at that column of another row.

    Column ``length - gram`` is where the anchors stand."""
    margin = length - gram
    width = -(-(margin + length) // PERIOD) * PERIOD  # equal columns, equal residues
    grid = np.zeros((len(rows), width), np.uint8)
    first, last = np.empty(len(rows), np.int64), np.empty(len(rows), np.int64)
    for i, (left, context, a, b) in enumerate(rows):
        at = margin - left
        grid[i, at : at + len(context)] = np.frombuffer(context, np.uint8)
        first[i], last[i] = max(a, at), min(b, at + len(context) - length)
    flags = np.zeros((len(rows), margin + 1), bool)
    if len(rows) < 2:
        return flags
    text = grid.ravel()
    columns = np.array([c for c in range(width) if c % PERIOD in COVER])
    starts = (np.arange(len(rows))[:, None] * width + columns).ravel()
    levels = [r.reshape(len(rows), -1) for r in cover_ranks(text, starts, length)]
    for t in range(margin + 1):
        live = np.flatnonzero((first <= t) & (t <= last))
        if len(live) < 2:
            continue
        end, k = t + length, int(np.searchsorted(columns, t))
        s = int(columns[k]) if k < len(columns) else end  # the next cover position
        if s < end:  # ties past it are settled by its rank
            keys = [levels[-1][live, k]] + [grid[live, c] for c in range(s - 1, t - 1, -1)]
        else:
            s = end
            keys = [grid[live, c] for c in range(end - 1, t - 1, -1)]
        order = live[np.lexsort(keys)]
        up, down = order[:-1], order[1:]
        # neighbours agree on ``length`` bytes: those up to the cover position, ranks of
        # whole periods from there, and the few bytes that are left
        same = (grid[up, t:s] == grid[down, t:s]).all(1)
        for level in range(len(levels) - 1, -1, -1):
            while s + (PERIOD << level) <= end:
                k = int(np.searchsorted(columns, s))
                same &= levels[level][up, k] == levels[level][down, k]
                s += PERIOD << level
        if s < end:
            same[same] = (grid[up[same], s:end] == grid[down[same], s:end]).all(1)
        flags[up[same], t] = True
        flags[down[same], t] = True
    return flags


def _runs(columns: np.ndarray, length: int) -> list[tuple[int, int]]:
    """Union of [c, c + length) over sorted columns."""
    if not len(columns):
        return []
    cut = np.flatnonzero(np.diff(columns) > length)
    lo, hi = np.append(0, cut + 1), np.append(cut, len(columns) - 1)
    return [(int(columns[a]), int(columns[b]) + length) for a, b in zip(lo, hi)]


def _keyed(docs: DataFrame, text: str, id: str) -> DataFrame:
    body = full_text(text)
    return docs.select(F.coalesce(F.col(id).cast("long"), F.lit(-1)).alias("doc"), F.xxhash64(body).alias("mark"), body.alias("text"))


def _anchor_table(rows: DataFrame, length: int, gram: int) -> DataFrame:
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            docs, marks, parts, sizes = batch.column(0).to_numpy(), batch.column(1).to_numpy(), [], []
            for t in batch.column(2):
                parts.append(anchors(np.frombuffer(t.as_buffer(), np.uint8), length, gram))
                sizes.append(len(parts[-1][0]))
            if parts:
                at, h, c = (np.concatenate([p[i] for p in parts]) for i in range(3))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.repeat(docs, sizes)), pa.array(np.repeat(marks, sizes)), pa.array(at), pa.array(h.view(np.int64)), *(pa.array(np.ascontiguousarray(x)) for x in c.T)],
                    names=["doc", "mark", "at", "h", "c", "e"],
                )

    long_enough = rows.where(F.octet_length("text") >= length)
    return long_enough.mapInArrow(work, "doc long, mark long, at long, h long, c long, e long")


def _contexts(rows: DataFrame, wanted: DataFrame, length: int, gram: int) -> DataFrame:
    """The bytes around the wanted anchors: (doc, mark, at, left, bytes, lo, hi, key)."""
    margin = length - gram
    key = slot(F.col("doc"), F.col("mark"))
    texts = by_bitmap(rows.withColumn("slot", key), slot_bitmap(wanted.withColumn("slot", key))).drop("slot")
    lists = wanted.groupBy("doc", "mark").agg(F.collect_list(F.struct("at", "h")).alias("marks"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            docs, marks = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for d, m, t, found in zip(docs, marks, batch.column(2), batch.column(3).to_pylist()):
                data = t.as_buffer().to_pybytes()
                at = [f["at"] for f in found]
                lo = [max(0, a - margin) for a in at]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([d] * len(at), pa.int64()),
                        pa.array([m] * len(at), pa.int64()),
                        pa.array(at, pa.int64()),
                        pa.array([a - b for a, b in zip(at, lo)], pa.int32()),
                        pa.array([data[b : a + length] for a, b in zip(at, lo)], pa.binary()),
                        pa.array([0] * len(at), pa.int32()),
                        pa.array([margin] * len(at), pa.int32()),
                        pa.array([f["h"] for f in found], pa.int64()),
                        pa.array([0] * len(at), pa.int64()),
                    ],
                    names=_CONTEXT_NAMES,
                )

    return texts.join(lists, ["doc", "mark"]).mapInArrow(cut, _CONTEXT)


_CONTEXT = "doc long, mark long, at long, left int, bytes binary, lo int, hi int, key long, more long"
_CONTEXT_NAMES = [f.split()[0] for f in _CONTEXT.split(", ")]


def _halve(hot: DataFrame, length: int, gram: int) -> DataFrame:
    """Each context twice, for the lower and the upper half of its start columns, keyed by
    the bytes that all strings starting in that half share."""
    margin = length - gram

    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.int32(), pa.int32(), pa.int64(), pa.int64())

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple] = []
            for d, m, at, left, data, lo, hi, key, more in zip(*(c.to_pylist() for c in batch.columns)):
                shift, mid = margin - left, (lo + hi) // 2
                for a, b in ((lo, mid), (mid + 1, hi)):
                    if max(a, shift) <= min(b, shift + len(data) - length):
                        core = hashlib.blake2b(data[b - shift : a + length - shift], digest_size=16, salt=struct.pack("<qq", key, more), person=struct.pack("<q", a))
                        out.append((d, m, at, left, data, a, b, *struct.unpack("<qq", core.digest())))
            cols = zip(*out) if out else ((),) * 9
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=_CONTEXT_NAMES)

    return hot.select(*_CONTEXT_NAMES).mapInArrow(work, _CONTEXT)


def _blocks(contexts: DataFrame, length: int, gram: int) -> DataFrame:
    """Repeated spans (doc, mark, lo, hi) of sorted blocks of contexts."""
    margin = length - gram
    blocks = max(1, -(-contexts.count() // BLOCK_CONTEXTS))
    names = ["doc", "mark", "at", "left", "bytes", "lo", "hi"]

    def work(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [r for b in batches for r in zip(*(b.column(n).to_pylist() for n in names))]
        flags = sort_block([r[3:] for r in rows], length, gram)
        out = [
            (d, m, at - margin + a, at - margin + b)
            for (d, m, at, *_), hit in zip(rows, flags)
            if hit.any()
            for a, b in _runs(np.flatnonzero(hit), length)
        ]
        cols = zip(*out) if out else ((),) * 4
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["doc", "mark", "lo", "hi"])

    dealt = contexts.select(F.pmod(F.xxhash64("key", "more"), F.lit(blocks)).alias("block"), *names)
    return dealt.groupBy("block").applyInArrow(work, "doc long, mark long, lo long, hi long")


def repeated_spans(rows: DataFrame, length: int, gram: int) -> DataFrame:
    """Keyed texts -> (doc, mark, lo, hi): spans that hold all repeated strings. Spans may
    overlap and may reach past the ends of a text."""
    margin = length - gram
    every = written(_anchor_table(rows, length, gram), "anchors")
    # counts are written before they are joined: then both sides are dealt out for the join
    # itself, and a hot anchor may be split
    again = written(every.groupBy("h").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("h"), "again")
    found = written(every.join(again, "h"), "repeated")
    discard(every)
    whole = found.groupBy("h", "c", "e").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("doc", "mark", "at")).alias("one"))
    whole = written(whole, "contexts")
    twice = whole.where("n > 1").select("h", "c", "e")
    spans = found.join(twice, ["h", "c", "e"]).select(
        "doc", "mark", (F.col("at") - margin).alias("lo"), (F.col("at") + length).alias("hi")
    )
    several = written(whole.groupBy("h").agg(F.count(F.lit(1)).alias("m")).where("m > 1").select("h"), "several")
    wanted = written(whole.join(several, "h").select("one.*", "h"), "wanted")
    now = written(_contexts(rows, wanted, length, gram), "bytes")
    while True:
        key = ["key", "more"]
        hot = now.where("lo < hi").groupBy(*key).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > HOT_CONTEXTS)
        hot = written(hot.select(*key), "hot")
        if hot.isEmpty():
            break
        halves = written(_halve(now.join(hot, key), length, gram), "halves")
        shared = written(halves.groupBy(*key).agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(*key), "shared")
        after = written(now.join(hot, key, "left_anti").unionByName(halves.join(shared, key)), "bytes")
        discard(halves)
        discard(now)
        now = after
    lone = now.where("lo = hi").select(
        "doc", "mark", (F.col("at") - margin + F.col("lo")).alias("lo"), (F.col("at") - margin + F.col("lo") + length).alias("hi")
    )
    return spans.unionByName(lone).unionByName(_blocks(now.where("lo < hi"), length, gram))


def remove_repeats(
    docs: DataFrame, length: int = LENGTH, gram: int | None = None, text: str = "text", id: str = "doc_id"
) -> DataFrame:
    """(id, n_bytes, starts, ends, kept) per row: the removed byte spans, maximal and in
    order, and the bytes that stay."""
    gram = gram or max(1, min(GRAM, length // 2))
    rows = _keyed(docs, text, id)
    spans = written(repeated_spans(rows, length, gram), "spans")
    key = slot(F.col("doc"), F.col("mark"))
    bitmap = slot_bitmap(spans.withColumn("slot", key))
    given = docs.select(F.col(id).cast("long").alias("id"), full_text(text).alias("text"))
    given = given.withColumns({"doc": F.coalesce("id", F.lit(-1)), "mark": F.xxhash64("text")}).withColumn("slot", key)
    lists = spans.groupBy("doc", "mark").agg(F.collect_list("lo").alias("los"), F.collect_list("hi").alias("his"))
    longs = pa.list_(pa.int64())

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            starts, ends, kept, sizes = [], [], [], []
            for t, los, his in zip(batch.column(1), batch.column(2).to_pylist(), batch.column(3).to_pylist()):
                data = t.as_buffer().to_pybytes()
                merged: list[list[int]] = []
                for a, b in sorted((max(a, 0), min(b, len(data))) for a, b in zip(los or (), his or ())):
                    if merged and a <= merged[-1][1]:
                        merged[-1][1] = max(b, merged[-1][1])
                    else:
                        merged.append([a, b])
                edges = [0, *(x for m in merged for x in m), len(data)]
                kept.append(b"".join(data[a:b] for a, b in zip(edges[::2], edges[1::2])))
                starts.append([m[0] for m in merged])
                ends.append([m[1] for m in merged])
                sizes.append(len(data))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(sizes, pa.int64()), pa.array(starts, longs), pa.array(ends, longs), pa.array(kept, pa.binary())],
                names=["id", "n_bytes", "starts", "ends", "kept"],
            )

    touched = by_bitmap(given, bitmap).join(lists, ["doc", "mark"], "left").select("id", "text", "los", "his")
    cutted = touched.mapInArrow(cut, "id long, n_bytes long, starts array<long>, ends array<long>, kept binary")
    none = F.array().cast("array<long>")
    whole = by_bitmap(given, bitmap, hit=False).select(
        "id", F.octet_length("text").cast("long").alias("n_bytes"), none.alias("starts"), none.alias("ends"), F.col("text").cast("binary").alias("kept")
    )
    return cutted.unionByName(whole)


def digest(found: DataFrame) -> DataFrame:
    gone = F.aggregate(F.zip_with("starts", "ends", lambda a, b: b - a), F.lit(0).cast("long"), lambda s, x: s + x)
    return found.select(
        F.col("id").alias("doc_id"),
        "n_bytes",
        gone.alias("n_removed"),
        F.size("starts").cast("long").alias("n_spans"),
        F.sha2("kept", 256).alias("kept_sha256"),
    )
