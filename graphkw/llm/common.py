"""Plumbing shared by the training-data operators: scratch tables, worker caches, hashing.

Python code runs on executors that may not have this package installed, so its functions are
pickled by value; state kept between batches therefore lives in ``worker_cache`` and not in
module globals.
"""

from __future__ import annotations

import sys
import uuid

import graphkw
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

cloudpickle.register_pickle_by_value(graphkw)

#: Run-time setting: a query's shuffle files go when it ends, not when the driver next collects garbage.
DROP_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Rows in one Arrow batch: bounds a Python worker's memory when texts are long.
BATCH_ROWS = 1000


def tuned(spark: SparkSession) -> SparkSession:
    """Bound the rows of an Arrow batch for this session (a run-time setting)."""
    if int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) > BATCH_ROWS:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    return spark


def checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder the cluster names; one of our own only where none is set (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if named:
        return named.rstrip("/")
    import tempfile

    own = tempfile.mkdtemp(prefix="graphkw-")
    spark.sparkContext.setCheckpointDir(f"file://{own}")
    return f"file://{own}"


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{checkpoint_dir(spark)}/graphkw/{uuid.uuid4().hex}/{name}"


def written(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it again: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    before = spark.conf.get(DROP_SHUFFLES)
    spark.conf.set(DROP_SHUFFLES, "true")
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.set(DROP_SHUFFLES, before)
    out = spark.read.schema(df.schema).parquet(path)
    out.scratch_path = path
    return out


def forget(df: DataFrame) -> None:
    """Delete a scratch table made by ``written`` once nothing will read it again."""
    path = getattr(df, "scratch_path", None)
    if path:
        jvm = df.sparkSession._jvm
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(at, True)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def worker_cache(name: str, make=dict):
    """One object per Python worker process and name; made at first use."""
    held = sys.__dict__.setdefault("_graphkw_worker_cache", {})
    if name not in held:
        held[name] = make()
    return held[name]


def ascii_lower(col):
    """Lower-case A-Z only."""
    return F.translate(col, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def fold_of(doc_id, parts: int):
    """crc32 of the id's decimal text, modulo ``parts``."""
    return F.crc32(doc_id.cast("string")) % F.lit(parts)


def mix64(x):
    """Bijective 64-bit finaliser over a numpy uint64 array."""
    import numpy as np

    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0x9E3779B97F4A7C15)
    x = x ^ (x >> np.uint64(29))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(32))
