"""Accuracy and cost measures over answers, samples, blocks and timings."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.operators.halo import Halo


def score_sums(answers: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Sum of the scores per query, averaged over the queries of each group."""
    per = answers.groupBy(*by, "qid").agg(F.sum("score").alias("total"))
    return per.groupBy(*by).agg(F.avg("total").alias("avg_total"), F.count(F.lit(1)).alias("queries"))


def compare(a: DataFrame, b: DataFrame) -> DataFrame:
    """Answers of two methods side by side: qid, root, score_a, score_b, fate (common, lost, gained)."""
    left = a.select("qid", "root", F.col("score").alias("score_a"))
    right = b.select("qid", "root", F.col("score").alias("score_b"))
    fate = F.when(F.col("score_a").isNull(), "lost").when(F.col("score_b").isNull(), "gained").otherwise("common")
    return left.join(right, ["qid", "root"], "full_outer").withColumn("fate", fate)


def accuracy(found: DataFrame, exact: DataFrame) -> DataFrame:
    """One row: queries, share with the same roots, score ratio, recall of roots."""
    side = compare(found, exact).groupBy("qid").agg(F.sum("score_a").alias("a"), F.sum("score_b").alias("b"), F.count_if(F.col("fate") == "common").alias("common"), F.count("score_b").alias("n"), F.count_if(F.col("fate") != "common").alias("odd"))
    return side.agg(F.count(F.lit(1)).alias("queries"), F.avg((F.col("odd") == 0).cast("double")).alias("identical"), (F.sum("a") / F.sum("b")).alias("ratio"), (F.sum("common") / F.sum("n")).alias("recall"))


def coverage(samples: DataFrame, tau: int) -> DataFrame:
    """(n, covered): share of held-out queries whose longest path is within the threshold."""
    return samples.agg(F.count(F.lit(1)).alias("n"), F.avg((F.col("longest") <= tau).cast("double")).alias("covered"))


def replication(halo: Halo) -> DataFrame:
    """(blocks, nodes, copies, rho, max_halo, mean_halo): how much the enlarged blocks overlap."""
    per = halo.nodes.groupBy("bid").agg(F.count(F.lit(1)).alias("size"), F.count_if(F.col("halo_dist") == 0).alias("core"))
    return per.agg(F.count(F.lit(1)).alias("blocks"), F.sum("core").alias("nodes"), F.sum("size").alias("copies"), (F.sum("size") / F.sum("core")).alias("rho"), F.max("size").alias("max_halo"), F.avg("size").alias("mean_halo"))


def dispatched(halo: Halo) -> DataFrame:
    """(objects, bytes): what goes from the map side to the blocks."""
    n = halo.nodes.select(F.octet_length("node").alias("b"))
    e = halo.edges.select((F.octet_length("a") + F.octet_length("b")).alias("b"))
    return n.union(e).agg(F.count(F.lit(1)).alias("objects"), F.sum(F.col("b") + 12).alias("bytes"))


def normality(samples: DataFrame) -> DataFrame:
    """(n, skewness, kurtosis, within1, within2, within3) of the sample values."""
    mu, sd = samples.agg(F.avg("longest"), F.stddev_samp("longest")).first()
    inside = lambda z: F.avg((F.abs(F.col("longest") - F.lit(mu)) <= F.lit(z * (sd or 0.0))).cast("double")).alias(f"within{z}")
    return samples.agg(F.count(F.lit(1)).alias("n"), F.skewness("longest").alias("skewness"), F.kurtosis("longest").alias("kurtosis"), inside(1), inside(2), inside(3))


def ks_distance(samples: DataFrame) -> float:
    """Largest gap between the samples' distribution and the normal of the same mean and deviation."""
    from math import erf

    from graphkw.operators.threshold import cumulative

    mu, sd = samples.agg(F.avg("longest"), F.stddev_samp("longest")).first()
    below, worst = 0.0, 0.0
    for r in cumulative(samples).orderBy("longest").toLocalIterator():
        at = 0.5 * (1 + erf((r["longest"] - mu) / ((sd or 1.0) * 2**0.5)))
        worst = max(worst, abs(at - below), abs(at - r["share"]))
        below = r["share"]
    return worst


def stage_split(rounds: DataFrame) -> DataFrame:
    """(rounds, initial_s, growth_s) of a growth run."""
    return rounds.agg(F.max("round").alias("rounds"), F.sum(F.when(F.col("round") == 0, F.col("seconds")).otherwise(0.0)).alias("initial_s"), F.sum(F.when(F.col("round") > 0, F.col("seconds")).otherwise(0.0)).alias("growth_s"))


def timed(action) -> tuple[float, object]:
    """(seconds, result) of a call."""
    began = time.time()
    out = action()
    return time.time() - began, out


def consume(df: DataFrame) -> DataFrame:
    """Run a plan to its end without keeping the rows."""
    df.write.format("noop").mode("overwrite").save()
    return df


def report(df: DataFrame, by: list[str], mode: str = "cube") -> DataFrame:
    """Average total per combination of the groups and of their subsets: cube, rollup or sets (each group alone)."""
    agg = [F.avg("total").alias("avg_total"), F.count(F.lit(1)).alias("n")]
    if mode == "sets":
        return df.groupingSets([[F.col(c)] for c in by], *(F.col(c) for c in by)).agg(*agg)
    return (df.cube if mode == "cube" else df.rollup)(*by).agg(*agg)


def side_by_side(df: DataFrame, by: list[str], methods: list[str]) -> DataFrame:
    """One column of average totals per method."""
    return df.groupBy(*by).pivot("method", methods).agg(F.avg("total"))
