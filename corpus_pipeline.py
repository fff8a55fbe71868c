"""The corpus pipeline: toxicity, near duplicates, decontamination, mixing, token ids.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes each result as Parquet
and hands it on. All stages but the last return the columns of documents.

Null and empty texts: not toxic, near duplicates of one another (the least doc_id stays), not contaminated,
without tokens. Rows without a doc_id pass the near-duplicate stage. Rows that share a doc_id are judged
each by its own text. Extra columns are carried along. An empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from graphkw.llm import binary, common, decontaminate, mixing, simhash, toxicity


def remove_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents whose toxicity score stays under the operator's threshold."""
    return toxicity.drop_toxic(docs, common.load(spark, sf_dir, "labels"))


def remove_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document of least id of each group of texts whose five-word shingles are alike from about 0.8."""
    return simhash.keep_one(docs)


def remove_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents that hold no window of a benchmark item."""
    return decontaminate.drop_contaminated(docs, common.load(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Samples documents by calibrated probabilities."""
    return mixing.mix(docs)


def write_token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Writes token ids and returns what is read back of each document."""
    return binary.token_id_report(docs)


STAGES = [
    ("toxicity", remove_toxic),
    ("near_duplicates", remove_near_duplicates),
    ("decontamination", remove_contaminated),
    ("mixing", mix_sources),
    ("token_ids", write_token_ids),
]

#: The string kernel, XXH64 and the tokenizer are beyond SQL; tests compare the operators that the stages call.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.load(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = common.written(stage(spark, docs, sf_dir), f"stage_{name}")
    return docs
