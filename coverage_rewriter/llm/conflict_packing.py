"""Best-fit packing under conflicts.

Items go longest first into the bin with the least room that takes them and holds neither
an item of the same source nor one of the same duplicate cluster. Bins are kept ordered by
residual; for each residual a bitmap tells its bins, and each source and each cluster has
a bitmap of the bins that hold it. The successor search walks the residuals upward from
the item's length and at each one takes the first bin outside both conflict bitmaps, so
the bin found is the tightest compatible one; incompatible bins are passed 64 at a time.

The items (ids and lengths, no texts) are dealt by a hash of id and cluster (ids may be
null or repeat) into shards of about a given number of items, each packed by itself. A source or cluster with a third of all
rows spreads over all shards like any other; it only needs that many bins.

Null lengths count as 0; items of length 0 are packed like any other. A null source or
cluster conflicts with nothing. Items longer than a bin get a bin of their own, alone, and
are marked. Equal lengths are packed by id. Rows that repeat an id are items of their own.
Extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship

CAPACITY = 4_096
SHARD_ITEMS = 8_192


class ConflictBins:
    """Residual-ordered bins with conflict bitmaps (bit b: bin b)."""

    def __init__(self, capacity: int):
        self.capacity = capacity
        self.by_residual: dict[int, int] = {}
        self.open = 0  # bit r: some bin has residual r
        self.sources: dict = {}
        self.clusters: dict = {}
        self.residual: list[int] = []

    def find(self, size: int, source, cluster) -> int:
        """The tightest compatible bin, or -1."""
        blocked = self.sources.get(source, 0) | self.clusters.get(cluster, 0)
        rest = self.open >> size
        r = size
        while rest:
            step = (rest & -rest).bit_length() - 1
            r += step
            free = self.by_residual[r] & ~blocked
            if free:
                return (free & -free).bit_length() - 1
            rest >>= step + 1
            r += 1
        return -1

    def add(self, size: int, source, cluster) -> int:
        b = self.find(size, source, cluster) if size <= self.capacity else -1
        if b < 0:
            b = len(self.residual)
            self.residual.append(max(self.capacity - size, 0) if size <= self.capacity else -1)
            after = self.residual[b]
        else:
            before = self.residual[b]
            self.by_residual[before] &= ~(1 << b)
            if not self.by_residual[before]:
                del self.by_residual[before]
                self.open &= ~(1 << before)
            after = self.residual[b] = before - size
        if after >= 0:
            self.by_residual[after] = self.by_residual.get(after, 0) | 1 << b
            self.open |= 1 << after
            if source is not None:
                self.sources[source] = self.sources.get(source, 0) | 1 << b
            if cluster is not None:
                self.clusters[cluster] = self.clusters.get(cluster, 0) | 1 << b
        return b


def pack_items(items: list[tuple[int, object, object]], capacity: int) -> list[int]:
    """(length, source, cluster) in the order given among equal lengths -> bin of each."""
    bins, out = ConflictBins(capacity), [0] * len(items)
    for i in sorted(range(len(items)), key=lambda i: -items[i][0]):
        out[i] = bins.add(*items[i])
    return out


def pack(items: DataFrame, capacity: int = CAPACITY, shard_items: int = SHARD_ITEMS) -> DataFrame:
    """``items`` (id long, length long, source string, cluster long) ->
    (id, length, shard, bin, slot, oversize): slot is the place within the bin."""
    if capacity < 1:
        raise ValueError("capacity must be at least 1")
    ship(items.sparkSession)
    total = items.count()
    shards = max(1, -(-total // shard_items))

    def work(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [r for b in batches for r in zip(*(c.to_pylist() for c in b.columns[1:]))]
        rows.sort(key=lambda r: (r[0] is None, r[0] or 0, r[1], r[2] or "", r[3] or 0))
        bins = pack_items([r[1:] for r in rows], capacity)
        slots, filled = [], {}
        for i in sorted(range(len(rows)), key=lambda i: -rows[i][1]):
            filled[bins[i]] = filled.get(bins[i], -1) + 1
            slots.append((i, filled[bins[i]]))
        slot = dict(slots)
        yield pa.RecordBatch.from_pydict(
            {
                "id": pa.array([r[0] for r in rows], pa.int64()),
                "length": pa.array([r[1] for r in rows], pa.int64()),
                "shard": pa.array([key[0].as_py()] * len(rows), pa.int64()),
                "bin": pa.array(bins, pa.int64()),
                "slot": pa.array([slot[i] for i in range(len(rows))], pa.int64()),
                "oversize": pa.array([r[1] > capacity for r in rows], pa.bool_()),
            }
        )

    dealt = items.select(
        F.pmod(F.xxhash64("id", "cluster"), F.lit(shards)).alias("shard"),
        F.col("id").cast("long").alias("id"),
        F.greatest(F.coalesce(F.col("length").cast("long"), F.lit(0)), F.lit(0)).cast("long").alias("length"),
        F.col("source").cast("string").alias("source"),
        F.col("cluster").cast("long").alias("cluster"),
    )
    return dealt.groupBy("shard").applyInArrow(
        work, "id long, length long, shard long, bin long, slot long, oversize boolean"
    )


def items_of(docs: DataFrame, text: str = "text", source: str = "source", id: str = "doc_id") -> DataFrame:
    """Items of a document table: length in white-space words, clusters of equal texts."""
    body = F.coalesce(F.col(text), F.lit(""))
    return docs.select(
        F.col(id).cast("long").alias("id"),
        F.size(F.filter(F.split(body, r"\s+"), lambda w: w != "")).cast("long").alias("length"),
        F.col(source).cast("string").alias("source"),
        F.xxhash64(body).alias("cluster"),
    )
