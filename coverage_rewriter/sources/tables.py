"""Reading the tables; synopses and samples as reusable Parquet."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = (
    "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"
).split()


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


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_tables(spark: SparkSession, sf_dir: str, names: list[str] | None = None) -> dict[str, DataFrame]:
    """All tables, also registered as temporary views."""
    out = {}
    for name in names or TABLES:
        out[name] = table(spark, sf_dir, name)
        out[name].createOrReplaceTempView(name)
    return out


def save_histogram(histogram: DataFrame, path: str, signature: str) -> None:
    """A histogram is a synopsis of a query shape: kept by signature, reused by any search."""
    histogram.withColumn("signature", F.lit(signature)).write.mode("append").partitionBy("signature").parquet(path)


def load_histogram(spark: SparkSession, path: str, signature: str) -> DataFrame:
    return spark.read.parquet(path).where(F.col("signature") == signature).drop("signature")


save_sample, load_sample = save_histogram, load_histogram


def jdbc_options(url: str, table: str, column: str, low: int, high: int, partitions: int) -> dict[str, str]:
    """Options of a partitioned relational source, for ``spark.read.format("jdbc")``."""
    return {
        "url": url,
        "dbtable": table,
        "partitionColumn": column,
        "lowerBound": str(low),
        "upperBound": str(high),
        "numPartitions": str(partitions),
        "pushDownPredicate": "true",
    }
