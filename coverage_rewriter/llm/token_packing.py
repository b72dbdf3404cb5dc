"""Token ids and packed rows by best-fit-decreasing.

Texts are tokenised with a given vocabulary file, documents longer than a row are split
without loss, and the pieces are packed longest first into the fullest row that still
takes them. Free capacities stand at the leaves of a segment tree of maxima over
capacities, so the tightest row is found in logarithmic time and no row is ever scanned.

The corpus is dealt by a hash of id and text into shards of about a given number of bytes; a shard
is packed by itself (a few thousand documents, so that the loss against one global
packing is a part of a row per shard), which bounds memory and makes a lost task cheap.
One shuffle of the texts, nothing else.

A packed row holds its ids as a binary matrix row (little-endian, padded), the cumulative
lengths of its segments and the positions, which start anew at each segment. Null and
empty texts have no tokens and no piece; rows that repeat an id are packed as often as
they come; equal lengths are packed by id, text and piece. Extra columns are ignored.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import full_text, ship

ROW = 2_048
SHARD_BYTES = 16 << 20
VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"

#: Fixed value: how byte-level BPE of this vocabulary splits a text.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

_ENCODERS: dict[str, object] = {}


def encoder(path: str = VOCABULARY):
    """The tokenizer of a rank file (``base64 rank`` per line), once per process."""
    if path not in _ENCODERS:
        import tiktoken

        with open(path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        _ENCODERS[path] = tiktoken.Encoding("ranks", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
    return _ENCODERS[path]


class CapacityTree:
    """Rows by free capacity: leaves 0..capacity hold stacks of rows, inner nodes whether
    any leaf below is taken. ``tightest(n)`` is the least free capacity of n or more."""

    def __init__(self, capacity: int):
        self.base = 1 << capacity.bit_length()
        self.full = bytearray(2 * self.base)
        self.rows: list[list[int]] = [[] for _ in range(capacity + 1)]

    def put(self, free: int, row: int) -> None:
        self.rows[free].append(row)
        node = self.base + free
        while node and not self.full[node]:
            self.full[node] = 1
            node >>= 1

    def tightest(self, need: int) -> int:
        """The free capacity to take from, or -1."""
        full, node = self.full, self.base + need
        if full[node]:
            return need
        while node > 1:  # climb until a taken right sibling, then go down its left edge
            if not node & 1 and full[node + 1]:
                node += 1
                break
            node >>= 1
        else:
            return -1
        while node < self.base:
            node = 2 * node if full[2 * node] else 2 * node + 1
        return node - self.base

    def take(self, free: int) -> int:
        row = self.rows[free].pop()
        node = self.base + free
        if not self.rows[free]:
            self.full[node] = 0
            node >>= 1
            while node and not (self.full[2 * node] or self.full[2 * node + 1]):
                self.full[node] = 0
                node >>= 1
        return row


def best_fit_decreasing(lengths: list[int], capacity: int) -> list[list[int]]:
    """Pieces (by index, in the order given among equal lengths) -> rows of pieces."""
    tree, rows = CapacityTree(capacity), []
    for i in sorted(range(len(lengths)), key=lambda i: -lengths[i]):
        free = tree.tightest(lengths[i])
        if free < 0:
            row, free = len(rows), capacity
            rows.append([])
        else:
            row = tree.take(free)
        rows[row].append(i)
        tree.put(free - lengths[i], row)
    return rows


def split_lengths(n: int, capacity: int) -> list[tuple[int, int]]:
    """Half-open ranges of at most ``capacity`` that cover 0..n."""
    return [(a, min(a + capacity, n)) for a in range(0, n, capacity)]


SCHEMA = (
    "shard long, row long, used int, doc_ids array<long>, piece_starts array<long>, "
    "cu_seqlens array<int>, ids binary, positions binary"
)


def pack(
    docs: DataFrame,
    vocabulary: str = VOCABULARY,
    capacity: int = ROW,
    pad: int = 0,
    shard_bytes: int = SHARD_BYTES,
    text: str = "text",
    id: str = "doc_id",
) -> DataFrame:
    """Packed rows (see ``SCHEMA``): ``ids`` is uint32[capacity] and ``positions``
    uint32[capacity], ``doc_ids`` and ``piece_starts`` tell where each segment is from."""
    if capacity < 1:
        raise ValueError("capacity must be at least 1")
    ship(docs.sparkSession)
    rows = docs.select(F.col(id).cast("long").alias("id"), full_text(text).alias("text"))
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    shards = max(1, -(-size // shard_bytes))

    def work(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(vocabulary).encode_to_numpy
        found = []
        for batch in batches:
            for i, t in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                ids = encode(t, disallowed_special=()).astype(np.uint32)
                if len(ids):
                    found.append((-1 if i is None else i, ids, i))
        found.sort(key=lambda f: (f[0], f[1].tobytes()))
        pieces = [(d, a, b) for d, (_, ids, _) in enumerate(found) for a, b in split_lengths(len(ids), capacity)]
        bins = best_fit_decreasing([b - a for _, a, b in pieces], capacity)
        for at in range(0, len(bins), 256):
            out: list[list] = [[] for _ in range(6)]
            for row in bins[at : at + 256]:
                parts = [pieces[p] for p in row]
                ids = np.full(capacity, pad, "<u4")
                places = np.zeros(capacity, "<u4")
                ends = np.concatenate(([0], np.cumsum([b - a for _, a, b in parts])))
                for (d, a, b), lo in zip(parts, ends.tolist()):
                    ids[lo : lo + b - a] = found[d][1][a:b]
                    places[lo : lo + b - a] = np.arange(b - a)
                values = (int(ends[-1]), [found[d][2] for d, _, _ in parts], [a for _, a, _ in parts], ends.tolist(), ids.tobytes(), places.tobytes())
                for col, v in zip(out, values):
                    col.append(v)
            n = len(out[0])
            longs = pa.list_(pa.int64())
            kinds = (pa.int32(), longs, longs, pa.list_(pa.int32()), pa.binary(), pa.binary())
            yield pa.RecordBatch.from_arrays(
                [pa.array([key[0].as_py()] * n, pa.int64()), pa.array(range(at, at + n), pa.int64()), *(pa.array(c, k) for c, k in zip(out, kinds))],
                names=["shard", "row", "used", "doc_ids", "piece_starts", "cu_seqlens", "ids", "positions"],
            )

    dealt = rows.select(F.pmod(F.xxhash64("id", "text"), F.lit(shards)).alias("shard"), "id", "text")
    return dealt.groupBy("shard").applyInArrow(work, SCHEMA)


def write_packed(packed: DataFrame, path: str) -> None:
    """Write packed rows as Parquet with binary columns, one file set for the matrix and
    its index; readers map ``ids`` to uint32 rows of the capacity."""
    packed.write.mode("errorifexists").parquet(path)


def unpack(packed: DataFrame) -> DataFrame:
    """(doc_id, start, ids): every segment back as an array of ids (the inverse of pack)."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple] = []
            for docs, starts, cuts, ids in zip(*(batch.column(n).to_pylist() for n in ("doc_ids", "piece_starts", "cu_seqlens", "ids"))):
                line = np.frombuffer(ids, "<u4")
                rows += [(d, s, line[a:b].tolist()) for d, s, a, b in zip(docs, starts, cuts, cuts[1:])]
            d, s, i = zip(*rows) if rows else ((), (), ())
            yield pa.RecordBatch.from_pydict(
                {"doc_id": pa.array(d, pa.int64()), "start": pa.array(s, pa.int64()), "ids": pa.array(i, pa.list_(pa.int64()))}
            )

    return packed.mapInArrow(work, "doc_id long, start long, ids array<long>")


def digest(packed: DataFrame) -> DataFrame:
    """Per row: its segments, the hashes of the id matrix row and of the position resets."""
    return packed.select(
        "shard",
        "row",
        F.col("used").alias("n_tokens"),
        F.size("doc_ids").alias("n_segments"),
        "doc_ids",
        F.array_join(F.transform("piece_starts", lambda x: x.cast("string")), ",").alias("piece_starts"),
        F.array_join(F.transform("cu_seqlens", lambda x: x.cast("string")), ",").alias("cu_seqlens"),
        F.sha2("ids", 256).alias("ids_sha256"),
        F.sha2("positions", 256).alias("positions_sha256"),
    )
