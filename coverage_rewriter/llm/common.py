"""Shared plumbing of the training-data operators.

Scratch tables live in the shared folder that the session names in
``spark.checkpoint.dir``; only a ``local[...]`` session without that setting gets a
folder of its own (tests). A written table cuts lineage, so a lost executor costs a
re-read of shared files and never a recomputation of an earlier round.
"""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

_LOCAL: list[str] = []

_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Give the Python workers this package, once per application; where they can import
    it anyway nothing changes."""
    context = spark.sparkContext
    package = Path(__file__).resolve().parents[1]
    if context.applicationId in _SHIPPED or not package.is_dir():
        return
    made = Path(os.path.realpath(tempfile.mkdtemp(prefix="package-"))) / f"{package.name}.zip"
    with zipfile.ZipFile(made, "w") as out:
        for p in sorted(package.rglob("*.py")):
            out.write(p, p.relative_to(package.parent))
    context.addPyFile(str(made))
    _SHIPPED.add(context.applicationId)


def scratch_root(spark: SparkSession) -> str:
    """The shared folder for written tables: ``spark.checkpoint.dir``, or where that is
    unset the warehouse (cluster) or a temporary folder (``local[...]``)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_scratch"
    if not _LOCAL:
        _LOCAL.append(tempfile.mkdtemp(prefix="scratch-"))
        atexit.register(shutil.rmtree, _LOCAL[0], ignore_errors=True)
    return "file://" + _LOCAL[0]


def written(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` to the shared folder and return the table read back."""
    spark = df.sparkSession
    ship(spark)
    path = f"{scratch_root(spark)}/tables/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back.scratch_path = path
    return back


def discard(df: DataFrame) -> None:
    """Delete the files behind a table made by ``written``; a no-op for any other."""
    path = getattr(df, "scratch_path", None)
    if path:
        sc = df.sparkSession.sparkContext
        target = sc._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(sc._jsc.hadoopConfiguration()).delete(target, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z and nothing else."""
    return F.translate(text, UPPER, LOWER)


def full_text(name: str = "text") -> Column:
    """The column with null read as the empty text."""
    return F.coalesce(F.col(name), F.lit(""))


def held_out(doc_id: Column) -> Column:
    """True for the fold that training never sees: crc32 of the id as text, mod 5, is 0."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def _stars(edges: DataFrame) -> DataFrame:
    """One round of star contraction on edges (u, v) with u > v.

    First every node hands its larger neighbours to the least node it sees, then every
    node hands its smaller neighbours to their least. Both halves are an aggregate with
    map-side combine and an equi-join that adaptive execution may split, so one node
    with a third of all edges costs no single task.
    """
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    far = (
        both.where(F.col("v") > F.col("u"))
        .join(least, "u")
        .select(F.col("v").alias("u"), F.col("m").alias("v"))
        .where(F.col("u") != F.col("v"))
        .distinct()
    )
    low = far.groupBy("u").agg(F.min("v").alias("m"))
    near = far.join(low, "u").where(F.col("v") != F.col("m")).select(F.col("v").alias("u"), F.col("m").alias("v"))
    return near.unionByName(low.select("u", F.col("m").alias("v"))).distinct()


def _mark(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first()
    return tuple(row)


def connected_components(edges: DataFrame) -> DataFrame:
    """Edges (u, v) of any order -> (node, root), root the least node of its component.

    Nodes without an edge do not appear. Rounds (logarithmic in practice) each write one
    table; only a count and a checksum of it come to the driver.
    """
    now = written(
        edges.where(F.col("u") != F.col("v"))
        .select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        .distinct(),
        "edges",
    )
    mark = _mark(now)
    while mark[0]:
        after = written(_stars(now), "edges")
        mark_after = _mark(after)
        discard(now)
        now, done = after, mark_after == mark
        mark = mark_after
        if done:
            break
    nodes = now.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return nodes.unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())


#: Key space of the bitmap below; fixed, so what is broadcast never grows with the data.
SLOTS = 1 << 20


def slot(*key: Column) -> Column:
    return F.pmod(F.xxhash64(*key), F.lit(SLOTS)).cast("int")


def slot_bitmap(slots: DataFrame) -> np.ndarray:
    """Which slots occur (column ``slot``), as bits; at most SLOTS / 64 longs are collected."""
    bit = F.expr("shiftleft(1L, slot % 64)")
    words = slots.groupBy(F.floor(F.col("slot") / 64).cast("int").alias("word")).agg(F.bit_or(bit).alias("bits")).collect()
    out = np.zeros(SLOTS // 64, "<i8")
    out[[r.word for r in words]] = [r.bits for r in words]
    return out.view(np.uint8)


def by_bitmap(rows: DataFrame, bitmap: np.ndarray, hit: bool = True) -> DataFrame:
    """The rows whose ``slot`` is in the bitmap (or not). A filter before a shuffle: false
    hits cost time only, and a full bitmap lets everything through."""
    held = rows.sparkSession.sparkContext.broadcast(bitmap)
    names = [f.name for f in rows.schema]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        on = np.unpackbits(held.value, bitorder="little").astype(bool)
        for batch in batches:
            keep = on[batch.column(names.index("slot")).to_numpy()]
            yield batch.filter(pa.array(keep if hit else ~keep))

    return rows.mapInArrow(work, rows.schema)
