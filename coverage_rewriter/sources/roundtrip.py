"""Other file formats with declared schemas; files go to the session's shared folder."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_LOCAL: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; where unset, the warehouse, or in ``local[...]`` sessions a
    temporary folder."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_files"
    if not _LOCAL:
        _LOCAL.append(tempfile.mkdtemp(prefix="files-"))
        atexit.register(shutil.rmtree, _LOCAL[0], ignore_errors=True)
    return "file://" + _LOCAL[0]


def through(df: DataFrame, kind: str) -> DataFrame:
    """Write in a format and read back with the same schema, nothing inferred."""
    path = f"{shared_folder(df.sparkSession)}/{kind}-{uuid.uuid4().hex}"
    df.write.format(kind).save(path)
    return df.sparkSession.read.format(kind).schema(df.schema).load(path)
