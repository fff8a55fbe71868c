"""Offline artefacts kept for later searches, and edge lists from files."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.model import canonical
from graphkw.operators.halo import Halo


def read_edges(spark: SparkSession, fmt: str, path: str, schema: str = "a string, b string, w long", **options) -> DataFrame:
    """Edges from CSV, JSON, ORC, Parquet or any other format, with an explicit schema, in canonical form."""
    return canonical(spark.read.format(fmt).schema(schema).options(**options).load(path))


def save_halo(halo: Halo, path: str) -> None:
    """Write blocks by block id, nodes sorted by distance so that a smaller reach skips row groups; parameters beside."""
    halo.nodes.repartition("bid").sortWithinPartitions("bid", "halo_dist").write.mode("overwrite").parquet(f"{path}/nodes")
    halo.edges.repartition("bid").sortWithinPartitions("bid").write.mode("overwrite").parquet(f"{path}/edges")
    halo.keywords.write.mode("overwrite").parquet(f"{path}/keywords")
    said = json.dumps({"tau": halo.tau, "directed": halo.directed})
    halo.nodes.sparkSession.range(1).select(F.lit(said).alias("value")).write.mode("overwrite").text(f"{path}/manifest")


def open_halo(spark: SparkSession, path: str) -> Halo:
    said = json.loads(spark.read.text(f"{path}/manifest").first()[0])
    return Halo(*(spark.read.parquet(f"{path}/{x}") for x in ("nodes", "edges", "keywords")), said["tau"], said["directed"])


def write_answers(answers: DataFrame, path: str, fmt: str = "parquet") -> None:
    answers.write.mode("overwrite").format(fmt).save(path)
