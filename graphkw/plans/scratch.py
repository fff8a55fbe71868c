"""Reliable scratch tables: iterative plans cut their lineage by writing to the shared folder."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` as the cluster set it; a folder of our own only where none is set."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    import tempfile

    own = f"file://{tempfile.mkdtemp(prefix='graphkw-')}"
    spark.sparkContext.setCheckpointDir(own)
    return own


def settle(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet and read it back."""
    path = f"{shared_folder(df.sparkSession)}/graphkw/{uuid.uuid4().hex}/{name}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.settled_at = path
    return out


def discard(df: DataFrame) -> None:
    """Delete a settled table that nothing will read again."""
    at = getattr(df, "settled_at", None)
    if at:
        spark = df.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path(at)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
