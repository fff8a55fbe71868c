"""Ranking and merging of answers. Equal scores order by depth, then root, in every engine."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def rank_answers(df: DataFrame, k: int, ties: str = "row") -> DataFrame:
    """The first k answers of each query; ties: row, rank or dense."""
    by = {"row": F.row_number, "rank": F.rank, "dense": F.dense_rank}[ties]()
    order = ["score", "depth", "root"] if ties == "row" else ["score"]
    out = df.withColumn("rank", by.over(Window.partitionBy("qid").orderBy(*order))).where(F.col("rank") <= k)
    return out.select("qid", "rank", *[c for c in df.columns if c != "qid"])


def merge_topk(block_answers: DataFrame, k: int, distinct: str = "root") -> DataFrame:
    """Global top-k of the blocks' answers; with ``tree`` the same edge set counts once (least depth, then root)."""
    if distinct == "tree":
        once = Window.partitionBy("qid", "tree_key").orderBy("depth", "root")
        block_answers = block_answers.withColumn("nth", F.row_number().over(once)).where("nth = 1").drop("nth")
    return rank_answers(block_answers, k)


def top(df: DataFrame, k: int, offset: int = 0) -> DataFrame:
    """Global top-k of one query's answers, without a full sort."""
    return df.orderBy("score", "depth", "root").offset(offset).limit(k)
