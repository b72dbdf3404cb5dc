"""Exact top-k search over binary codes by incremental multi-index hashing.

A code is cut into segments, each with an index of its own. If no segment of a code is
within r of the query's, the code is at least (r + 1) * segments away; so after probing
the first j segments up to radius r and the others up to r - 1, all codes nearer than
r * segments + j are verified candidates. Radii grow segment by segment until the k-th
verified distance is below that bound: then the k nearest, ties included, are proven.

Queries are a stated set and go to the data in blocks of a checked size; each partition
of the codes indexes its own rows once and answers with at most k rows per query, which
a second step merges. Nothing the size of the data is broadcast or sent to the driver.

Rows without an embedding (null or empty) are neither queries nor answers. Ties rank by
id. Rows that repeat an id stand as one. Extra columns are ignored; a query is an answer
to itself. With fewer than k codes all are returned.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import written

#: Queries that travel to the data at once (16 bytes each).
QUERY_BLOCK = 50_000


def sign_code(embedding: Column, bits: int = 64) -> Column:
    """Bit i is 1 where component i is above zero (missing and NaN: 0); a signed long."""
    code = F.lit(0).cast("long")
    for i in range(bits):
        v = F.get(embedding, F.lit(i))
        on = (v > 0) & ~F.isnan(v)
        code = code.bitwiseOR(F.when(on, F.lit((1 << i) if i < 63 else -(1 << 63)).cast("long")).otherwise(F.lit(0).cast("long")))
    return F.when(F.size(embedding) > 0, code)


def _popcount(x: np.ndarray) -> np.ndarray:
    return np.bitwise_count(x)


class MultiIndex:
    """Segment indexes over an array of 64-bit codes."""

    def __init__(self, ids: np.ndarray, codes: np.ndarray, bits: int = 64, segments: int | None = None):
        order = np.argsort(ids, kind="stable")
        self.ids, self.codes = ids[order], codes[order]
        # segments of about log2(n) bits keep the buckets near one row each
        self.m = segments or max(1, min(bits, round(bits / max(4.0, min(16.0, np.log2(max(len(ids), 2)))))))
        cuts = [bits * i // self.m for i in range(self.m + 1)]
        self.spans = list(zip(cuts, cuts[1:]))
        self.starts, self.rows = [], []
        for a, b in self.spans:
            part = self.part(self.codes, a, b)
            rows = np.argsort(part, kind="stable")
            self.rows.append(rows)
            self.starts.append(np.searchsorted(part[rows], np.arange((1 << (b - a)) + 1)))
        self.flips = [
            [np.array([sum(1 << x for x in c) for c in combinations(range(b - a), r)], np.int64) for r in range(b - a + 1)]
            if b - a <= 12
            else None
            for a, b in self.spans
        ]

    @staticmethod
    def part(codes: np.ndarray, a: int, b: int) -> np.ndarray:
        return ((codes >> np.uint64(a)) & np.uint64((1 << (b - a)) - 1)).astype(np.int64)

    def _masks(self, j: int, r: int) -> np.ndarray:
        a, b = self.spans[j]
        if self.flips[j] is not None:
            return self.flips[j][r]
        every = np.arange(1 << (b - a), dtype=np.int64)
        return every[np.bitwise_count(every) == r]

    def search(self, query: int, k: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids and distances of the k nearest codes, by distance and then id."""
        code = np.uint64(query)
        seen = np.zeros(len(self.ids), bool)
        rows, dist = np.empty(0, np.int64), np.empty(0, np.int64)
        widest = max(b - a for a, b in self.spans)
        for r in range(widest + 1):
            for j, (a, b) in enumerate(self.spans):
                if r <= b - a:
                    keys = int(self.part(code, a, b)) ^ self._masks(j, r)
                    lo, hi = self.starts[j][keys], self.starts[j][keys + 1]
                    some = hi > lo
                    lo, n = lo[some], (hi - lo)[some]
                    at = np.repeat(lo - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum()) if len(n) else lo
                    new = self.rows[j][at]
                    new = np.unique(new[~seen[new]])
                    seen[new] = True
                    rows = np.concatenate((rows, new))
                    dist = np.concatenate((dist, _popcount(self.codes[new] ^ code).astype(np.int64)))
                    if len(rows) > k:
                        keep = np.lexsort((rows, dist))[:k]
                        rows, dist = rows[keep], dist[keep]
                # proven so far: every code nearer than r * m + j + 1
                if len(rows) == k and dist.max() <= r * self.m + j:
                    keep = np.lexsort((rows, dist))
                    return self.ids[rows[keep]], dist[keep]
        keep = np.lexsort((rows, dist))
        return self.ids[rows[keep]], dist[keep]


def top_k(codes: DataFrame, queries: DataFrame, k: int = 10, block: int = QUERY_BLOCK) -> DataFrame:
    """(query_id, rank, id, distance): codes and queries are (id, code) with 64-bit codes."""
    if k < 1:
        raise ValueError("k must be at least 1")
    spark = codes.sparkSession
    data = written(codes.where(F.col("code").isNotNull()).groupBy("id").agg(F.min("code").alias("code")), "codes")
    asked = written(queries.where(F.col("code").isNotNull()).groupBy("id").agg(F.min("code").alias("code")), "queries")
    total = asked.count()
    blocks = max(1, -(-total // block))
    parts = None
    for n in range(blocks):
        mine = asked.where(F.pmod(F.xxhash64("id"), F.lit(blocks)) == n).toPandas()
        held = spark.sparkContext.broadcast((mine["id"].to_numpy(np.int64), mine["code"].to_numpy(np.int64).view(np.uint64)))

        def work(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            got = [(b.column(0).to_numpy(), b.column(1).to_numpy().view(np.uint64)) for b in batches]
            if not got:
                return
            index = MultiIndex(np.concatenate([g[0] for g in got]), np.concatenate([g[1] for g in got]))
            ids, wanted = held.value
            for at in range(0, len(ids), 1000):
                found = [index.search(c, k) for c in wanted[at : at + 1000]]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(ids[at : at + 1000]),
                        pa.array([f[0].tolist() for f in found], pa.list_(pa.int64())),
                        pa.array([f[1].tolist() for f in found], pa.list_(pa.int64())),
                    ],
                    names=["query_id", "ids", "distances"],
                )

        part = data.mapInArrow(work, "query_id long, ids array<long>, distances array<long>")
        parts = part if parts is None else parts.unionByName(part)
    best = F.slice(F.array_sort(F.flatten(F.collect_list(F.arrays_zip(F.col("distances"), F.col("ids"))))), 1, k)
    merged = parts.groupBy("query_id").agg(best.alias("best"))
    return merged.select("query_id", F.posexplode("best").alias("at", "hit")).select(
        "query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("hit.ids").alias("id"), F.col("hit.distances").alias("distance")
    )
