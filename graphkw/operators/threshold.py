"""The reach threshold: sample queries, the longest path of their k-th answers, mean plus three deviations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphkw.functions.keys import hex_number
from graphkw.model import AnnotatedGraph
from graphkw.operators.dense import MOST_SHIPPED, Shipped, dense_topk, ship_graph
from graphkw.operators.halo import build_halo
from graphkw.operators.overlap import overlap_search
from graphkw.operators.relax import MOST_EDGES, Numbered, array_paths_topk, keyword_distances, number_graph, packed_paths_topk, paths_topk
from graphkw.plans.scratch import settle


def sample_queries(graph: AnnotatedGraph, m: int, s: int = 1000, seed: int = 42, dist: str = "uniform", first_qid: int = 0) -> DataFrame:
    """s random queries of m distinct keywords: queries(qid, slot, kw).

    Draws are hashes of (seed, query, draw), so the same queries come at every run. ``uniform`` draws
    from the distinct keywords, ``frequency`` from the annotations. Each query draws 4 m times and keeps
    its first m distinct words; a query that cannot fill m slots is left out.
    """
    # One row per keyword: a vocabulary, not the graph. A keyword takes the places [at, until) of the draw.
    vocabulary = graph.keywords.groupBy("kw").agg((F.count(F.lit(1)) if dist == "frequency" else F.lit(1).cast("long")).alias("times"))
    until = F.sum("times").over(Window.orderBy("kw").rowsBetween(Window.unboundedPreceding, 0))
    ranked = settle(vocabulary.select("kw", (until - F.col("times")).alias("begin"), until.alias("until")), "vocabulary")
    n = ranked.agg(F.max("until")).first()[0] or 0
    spark = graph.keywords.sparkSession
    draws = spark.range(first_qid, first_qid + s).select(F.col("id").alias("qid"), F.explode(F.sequence(F.lit(0), F.lit(4 * m - 1))).alias("j"))
    draws = draws.withColumn("at", hex_number(F.concat_ws("/", F.lit(str(seed)), "qid", "j")) % max(n, 1))
    place = (F.col("at") == F.col("begin")) if dist == "uniform" else (F.col("at") >= F.col("begin")) & (F.col("at") < F.col("until"))
    drawn = draws.join(F.broadcast(ranked) if dist == "frequency" else ranked, place).groupBy("qid", "kw").agg(F.min("j").alias("j"))
    slots = drawn.withColumn("slot", F.row_number().over(Window.partitionBy("qid").orderBy("j")) - 1).where(F.col("slot") < m)
    return slots.withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("qid"))).where(F.col("n") == m).select("qid", F.col("slot").cast("int").alias("slot"), "kw")


def portion(graph: AnnotatedGraph, cores: DataFrame, bids: list[int]) -> AnnotatedGraph:
    """The part of the graph inside some blocks, for cheaper samples."""
    keep = cores.where(F.col("bid").isin(bids)).select("node")
    a, b = keep.withColumnRenamed("node", "a"), keep.withColumnRenamed("node", "b")
    return AnnotatedGraph(graph.nodes.join(keep, "node", "left_semi"), graph.edges.join(a, "a", "left_semi").join(b, "b", "left_semi"), graph.keywords.join(keep, "node", "left_semi"), graph.directed)


def longest_path(answers: DataFrame, k: int, longest_of: str = "kth") -> DataFrame:
    """(qid, longest): depth of the k-th answer, or the greatest depth of the first k; short queries are absent."""
    if longest_of == "kth":
        return answers.where(F.col("rank") == k).select("qid", F.col("depth").alias("longest"))
    return answers.where(F.col("rank") <= k).groupBy("qid").agg(F.max("depth").alias("longest"), F.max("rank").alias("n")).where(F.col("n") == k).drop("n")


def as_numbers(graph: AnnotatedGraph, most: int = MOST_EDGES, most_shipped: int = MOST_SHIPPED) -> Numbered | Shipped | None:
    """The graph as samples are evaluated on it: whole in every task, in blocks, or None for joins."""
    return number_graph(graph, most) or ship_graph(graph, most_shipped)


def joined_topk(graph: AnnotatedGraph, queries: DataFrame, k: int, engine: str = "packed") -> DataFrame:
    """``paths_topk`` of distances that are relaxed by joins."""
    distances = keyword_distances(graph.arcs, graph.keywords, queries.select("kw"))
    return (packed_paths_topk if engine == "packed" else paths_topk)(settle(distances, "distances"), queries, k)


def sample_longest(graph: AnnotatedGraph, queries: DataFrame, k: int, longest_of: str = "kth", score: str = "paths", engine: str = "packed", max_rows: int = 5_000_000, numbered: Numbered | Shipped | None = None) -> DataFrame:
    """samples(qid, longest) of queries evaluated over a whole graph or portion.

    For ``paths`` every distinct keyword is relaxed once, whatever the number of queries: by engine packed in
    arrays while the graph is small enough to be broadcast (``array_paths_topk``; larger, in blocks, ``dense_topk``), else
    by joins; packed then adds distances up in groups of nodes, engine relational does all by joins. ``tree`` answers come from the whole graph as
    one block, which is refused beyond ``max_rows`` nodes and edges: evaluate on a ``portion`` then.
    """
    if score == "tree":
        rows = graph.nodes.count() + graph.edges.count()
        if rows > max_rows:
            raise ValueError(f"{rows} rows are too many for one block; evaluate the samples on a portion")
        one = build_halo(graph, graph.nodes.select("node", F.lit(0).alias("bid")), 0, None, persist=False)
        answers = overlap_search(one, queries, k, score)
    else:
        numbered = numbered or as_numbers(graph) if engine == "packed" else None
        if isinstance(numbered, Shipped):
            answers, rest = dense_topk(graph, numbered, queries, k)
            if rest or answers is None:  # rare keywords
                others = joined_topk(graph, queries.where(F.col("qid").isin(rest)), k, engine).select("qid", "rank", "score", "depth")
                answers = others if answers is None else answers.unionByName(others)
        elif numbered is not None:
            answers = array_paths_topk(graph, queries, k, numbered=numbered)
        else:
            answers = joined_topk(graph, queries, k, engine)
    return longest_path(answers, k, longest_of)


def sample_sizes(graph: AnnotatedGraph, sizes: tuple[int, ...], k: int, s: int = 1000, first_qid: int = 0, longest_of: str = "kth", seed: int = 42, numbered: Numbered | Shipped | None = None) -> DataFrame:
    """samples(m, qid, longest) for several query sizes: one relaxation for the keywords of all of them.

    Query qid of size m is kept apart as m * 2**32 + qid while it is evaluated.
    """
    out = None
    for m in sizes:
        q = sample_queries(graph, m, s, seed, first_qid=first_qid).select((F.col("qid") + F.lit(m << 32)).alias("qid"), "slot", "kw")
        out = q if out is None else out.unionByName(q)
    got = sample_longest(graph, settle(out, "sampled"), k, longest_of, numbered=numbered)
    return got.select(F.shiftright("qid", 32).cast("int").alias("m"), F.col("qid").bitwiseAND((1 << 32) - 1).alias("qid"), "longest")


def reach_threshold(samples: DataFrame, z: float = 3.0, ddof: int = 1, rule: str = "sigma", p: float = 0.997, by: tuple[str, ...] = ()) -> DataFrame:
    """thresholds(by, n, mu, sigma, tau): mean + z deviations, or the p-quantile (our ablation); tau rounds up."""
    dev = F.stddev_samp("longest") if ddof else F.stddev_pop("longest")
    out = samples.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), F.avg("longest").alias("mu"), F.coalesce(dev, F.lit(0.0)).alias("sigma"), F.percentile("longest", p).alias("q"))
    tau = F.col("q") if rule == "quantile" else F.col("mu") + F.lit(z) * F.col("sigma")
    return out.withColumn("tau", F.ceil(tau).cast("long")).drop("q")


def longest_histogram(samples: DataFrame, buckets: int = 20, smooth: int = 3) -> DataFrame:
    """(bucket, n, ratio, smoothed): equal widths between least and greatest; ratios sum to 1."""
    lo, hi, total = samples.agg(F.min("longest"), F.max("longest"), F.count(F.lit(1))).first()
    if not total:
        return samples.select(F.lit(0).alias("bucket"), F.lit(0).cast("long").alias("n"), F.lit(0.0).alias("ratio"), F.lit(0.0).alias("smoothed")).limit(0)
    at = F.least(F.lit(buckets - 1), F.floor((F.col("longest") - lo) * buckets / F.lit(max(1, hi - lo)))).cast("int")
    counts = samples.groupBy(at.alias("bucket")).agg(F.count(F.lit(1)).alias("n"))
    every = samples.sparkSession.range(buckets).select(F.col("id").cast("int").alias("bucket"))
    h = every.join(counts, "bucket", "left").select("bucket", F.coalesce("n", F.lit(0)).cast("long").alias("n")).withColumn("ratio", F.col("n") / total)
    half = smooth // 2
    return h.withColumn("smoothed", F.avg("ratio").over(Window.orderBy("bucket").rowsBetween(-half, half)))  # one row per bucket


def cumulative(samples: DataFrame) -> DataFrame:
    """(longest, share): empirical distribution of the samples."""
    return samples.groupBy("longest").agg(F.count(F.lit(1)).alias("n")).select("longest", (F.sum("n").over(Window.orderBy("longest").rangeBetween(Window.unboundedPreceding, 0)) / F.sum("n").over(Window.partitionBy())).alias("share"))
