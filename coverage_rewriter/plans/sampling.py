"""Uniform samples: exact size and repeatable, Bernoulli, stratified, and of joins."""

from __future__ import annotations

import math
from statistics import NormalDist

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import CoverageQuery


def row_hash(columns: list[Column], seed: int = 0) -> Column:
    return F.md5(F.concat_ws("|", F.lit(str(seed)), *[F.coalesce(c.cast("string"), F.lit("")) for c in columns]))


def uniform_sample(df: DataFrame, k: int, seed: int = 0, keys: list[Column] | None = None, rows: int | None = None) -> DataFrame:
    """Exactly min(k, all) rows without replacement: the k least by a hash of the row.

    With the table's row count given, a hash threshold lets through about twice k rows
    before the top-k; the threshold is generous, so the result is the same."""
    keys = keys or [F.col(f"`{f.name}`") for f in df.schema]
    h = row_hash(keys, seed)
    hashed = df.withColumn("__h", h)
    if rows and rows > 4 * k:
        share = min(1.0, (2 * k + 10 * math.sqrt(k) + 100) / rows)
        hashed = hashed.where(F.substring("__h", 1, 8) <= F.lit(f"{int(share * 0xFFFFFFFF):08x}"))
    return hashed.orderBy("__h", *[c.cast("string") for c in keys]).limit(k).drop("__h")


def bernoulli_sample(df: DataFrame, fraction: float, seed: int = 0) -> DataFrame:
    return df.sample(False, fraction, seed)


def stratified_sample(df: DataFrame, column: str, fractions: dict, seed: int = 0) -> DataFrame:
    """A fraction per sensitive value, so that rare values are seen."""
    return df.sampleBy(column, fractions, seed)


def join_sample(fact: DataFrame, dimensions: list[tuple[DataFrame, str, str]], k: int, seed: int = 0) -> DataFrame:
    """Sample of a foreign-key join: sample the fact rows, then join (each fact row has one
    partner, so the join of the sample is a sample of the join)."""
    out = uniform_sample(fact, k, seed)
    for dim, left, right in dimensions:
        out = out.join(dim, out[left] == dim[right])
    return out


def universe_sample(df: DataFrame, key: str, share: float, seed: int = 0) -> DataFrame:
    """All rows of a hash share of the key's values: many-to-many joins of samples made
    alike are samples (of keys) of the join."""
    cut = f"{int(share * 0xFFFFFFFF):08x}"
    return df.where(F.substring(row_hash([F.col(key)], seed), 1, 8) < F.lit(cut))


def sample_size(error: float, confidence: float, population: int | None = None, cells: int | None = None) -> int:
    """Rows for a share's absolute ``error`` at ``confidence``: z² / 4e², with the finite
    correction if the population is given; with ``cells``, Hoeffding and a union bound."""
    if cells is not None:
        return math.ceil(math.log(2 * cells / (1 - confidence)) / (2 * error**2))
    z = NormalDist().inv_cdf(0.5 + confidence / 2)
    n = z * z / (4 * error * error)
    if population is not None:
        n = n / (1 + (n - 1) / population)
    return math.ceil(round(n, 6))


def count_interval(count: int, k: int, population: int, confidence: float = 0.95) -> tuple[float, float]:
    """Wilson interval of a table count behind ``count`` of ``k`` sampled rows."""
    z = NormalDist().inv_cdf(0.5 + confidence / 2)
    p = count / k
    mid = (p + z * z / (2 * k)) / (1 + z * z / k)
    half = z * math.sqrt(p * (1 - p) / k + z * z / (4 * k * k)) / (1 + z * z / k)
    return max(0.0, mid - half) * population, min(1.0, mid + half) * population


def signature(query: CoverageQuery, tables: tuple[str, ...] = (), joins: tuple[str, ...] = ()) -> tuple:
    """Queries of equal shape: as many selections and joins over the same tables and keys."""
    return query.d, len(joins), tuple(sorted(tables)), tuple(sorted(joins))


class SampleCatalog:
    """Samples kept per query shape; a hit reads no table."""

    def __init__(self) -> None:
        self._kept: dict[tuple, DataFrame] = {}
        self.hits = 0

    def get(self, shape: tuple, make) -> DataFrame:
        if shape in self._kept:
            self.hits += 1
        else:
            self._kept[shape] = make().persist()
        return self._kept[shape]

    def clear(self) -> None:
        for df in self._kept.values():
            df.unpersist()
        self._kept.clear()
