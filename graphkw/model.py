"""The annotated graph and the relations around it.

A graph is three DataFrames: ``nodes(node, kind, ord)``, ``edges(a, b, w)`` with a < b, no loops or
parallels and integer micro-weights, and ``keywords(node, kw)``. ``ord`` is a locality key (time,
document order) for range blocks; it may be null. Directed graphs keep ``edges`` as (a -> b).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphkw.functions.keys import fold_accents, slot_bit


@dataclass(frozen=True)
class AnnotatedGraph:
    nodes: DataFrame
    edges: DataFrame
    keywords: DataFrame
    directed: bool = False

    @property
    def arcs(self) -> DataFrame:
        """(src, dst, w) along which a search relaxes: from a keyword towards its roots."""
        return to_arcs(self.edges, self.directed)


def canonical(edges: DataFrame) -> DataFrame:
    """Undirected pairs once each, a < b, loops dropped; of parallels the lightest."""
    return edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "w").groupBy("a", "b").agg(F.min("w").alias("w"))


def to_arcs(edges: DataFrame, directed: bool = False) -> DataFrame:
    back = edges.select(F.col("b").alias("src"), F.col("a").alias("dst"), "w")
    return back if directed else edges.select(F.col("a").alias("src"), F.col("b").alias("dst"), "w").unionByName(back)


def annotations(keywords: DataFrame) -> DataFrame:
    """Nested view: node, sorted array of its keywords."""
    return keywords.groupBy("node").agg(F.array_sort(F.collect_set("kw")).alias("kws"))


def check_graph(graph: AnnotatedGraph) -> DataFrame:
    """(problem, n): counts of violated rules; all zero for a sound graph."""
    e, ids = graph.edges, graph.nodes.select("node")
    ends = e.select(F.col("a").alias("node")).union(e.select(F.col("b").alias("node")))
    one = lambda df, name: df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("problem"), "n")
    order = "a = b" if graph.directed else "a >= b"
    return one(e.where("w <= 0 or w is null"), "weight").union(one(e.where(order), "order")).union(one(e.groupBy("a", "b").count().where("count > 1"), "parallel")).union(one(ends.join(ids, "node", "left_anti"), "dangling edge")).union(one(graph.keywords.join(ids, "node", "left_anti"), "dangling keyword")).union(one(ids.groupBy("node").count().where("count > 1"), "repeated node"))


def queries_from(spark, texts: list[str] | dict[int, str]) -> DataFrame:
    """Query texts, keywords between blanks, as queries(qid, slot, kw); repeated words count once."""
    items = texts.items() if isinstance(texts, dict) else enumerate(texts)
    rows = [(q, s, kw) for q, t in items for s, kw in enumerate(dict.fromkeys(t.lower().split()))]
    return spark.createDataFrame(rows, "qid long, slot int, kw string")


def match_slots(keywords: DataFrame, queries: DataFrame, mode: str = "exact") -> DataFrame:
    """seeds(qid, slot, node): the nodes that carry each query keyword.

    mode: exact; prefix (the query word begins the keyword); fold (case and accents aside).
    """
    q = F.broadcast(queries)  # queries come from a person or a sample of bounded size
    if mode == "prefix":
        hit = keywords.join(q.withColumnRenamed("kw", "ask"), F.col("kw").startswith(F.col("ask")))
    elif mode == "fold":
        hit = keywords.withColumn("kw", fold_accents(F.col("kw"))).join(q.withColumn("kw", fold_accents(F.col("kw"))), "kw")
    else:
        hit = keywords.join(q, "kw")
    return hit.select("qid", "slot", "node").distinct()


def full_masks(queries: DataFrame) -> DataFrame:
    """(qid, m, full): size of each query and the mask of all its slots."""
    return queries.groupBy("qid").agg(F.count(F.lit(1)).cast("int").alias("m"), F.bit_or(slot_bit(F.col("slot"))).alias("full"))


def covers(mask: Column, full: Column) -> Column:
    return mask.bitwiseAND(full) == full


def within(distance: Column, bound: int | None) -> Column:
    return F.lit(True) if bound is None else distance <= bound


def describe_graph(graph: AnnotatedGraph) -> DataFrame:
    """(measure, value): size, degrees, hubs and vocabulary."""
    degree = graph.arcs.groupBy("src").agg(F.count(F.lit(1)).alias("d"))
    n = graph.nodes.agg(F.count(F.lit(1)).cast("long").alias("nodes"))
    d = degree.agg(F.sum("d").alias("arcs"), F.max("d").alias("max_degree"), F.count_if(F.col("d") > 100).alias("hubs"))
    k = graph.keywords.agg(F.countDistinct("kw").alias("keywords"), F.count(F.lit(1)).alias("annotations"))
    stack = lambda df: df.select(F.explode(F.map_from_arrays(F.array(*(F.lit(c) for c in df.columns)), F.array(*(F.col(c).cast("long") for c in df.columns)))).alias("measure", "value"))
    return stack(n).union(stack(d)).union(stack(k))
