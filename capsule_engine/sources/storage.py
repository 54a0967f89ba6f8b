"""Shared storage of the session, model persistence, and source and sink round trips."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_LOCAL: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir, which driver and executors share; on a local master that has none, a temporary folder."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not _LOCAL:
        _LOCAL.append(tempfile.mkdtemp(prefix="capsule-engine-"))
        atexit.register(shutil.rmtree, _LOCAL[0], ignore_errors=True)
        spark.sparkContext.setCheckpointDir(_LOCAL[0])
    return f"file://{_LOCAL[0]}"


def fresh_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def stored(df: DataFrame, tag: str = "table", partition_by: list[str] | None = None, rows_a_file: int | None = None) -> DataFrame:
    """Written and read again: the lineage ends here, and a lost executor costs a reread. rows_a_file: for wide rows, which a reader
    takes by thousands from one file."""
    path, schema = fresh_path(df.sparkSession, tag), df.schema
    writer = df.write.option("maxRecordsPerFile", rows_a_file) if rows_a_file else df.write
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    return df.sparkSession.read.schema(schema).parquet(path)


def round_trip(df: DataFrame, kind: str, partition_by: list[str] | None = None) -> DataFrame:
    """df written in a format and read back with its own schema; partitioned by columns where asked."""
    path, schema = fresh_path(df.sparkSession, kind), df.schema
    writer = df.write.format(kind)
    if kind == "csv":
        writer = writer.option("header", True)
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.save(path)
    reader = df.sparkSession.read.format(kind).schema(schema)
    if kind == "csv":
        reader = reader.option("header", True)
    return reader.load(path)
