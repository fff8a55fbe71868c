"""Overlapping blocks: every core enlarged by all nodes within the reach threshold.

Shortest distances run from all cores at once, keyed by (bid, node). Only border nodes seed the first
frontier: the way out of a core leads through one.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.model import AnnotatedGraph, full_masks
from graphkw.functions.keys import slot_bit
from graphkw.operators.relax import Numbered, array_outside, relax
from graphkw.plans.scratch import settle


@dataclass(frozen=True)
class Halo:
    """halo_nodes(bid, node, halo_dist), halo_edges(bid, a, b, w), the graph's keywords, the reach."""

    nodes: DataFrame
    edges: DataFrame
    keywords: DataFrame
    tau: int
    directed: bool = False


class TooMuchOverlap(ValueError):
    """The enlarged blocks would hold more copies of the graph than allowed."""


def keep_inner_edges(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Edges of which a block holds both ends; two equi-joins."""
    left = nodes.select("bid", F.col("node").alias("a"))
    right = nodes.select("bid", F.col("node").alias("b"))
    return edges.join(left, "a").join(right, ["bid", "b"]).select("bid", "a", "b", "w")


def build_halo(graph: AnnotatedGraph, cores: DataFrame, tau: int, max_replication: float | None = 3.0, persist: bool = True, numbered: Numbered | None = None) -> Halo:
    """Enlarge each core by tau; raises ``TooMuchOverlap`` before edges are copied if nodes repeat too often.

    With ``numbered``, the same undirected graph as numbers, a task relaxes each core as an array instead of rounds of
    joins, and the edges are not written: who searches a part of the blocks copies only that part's.

    For directed graphs the halo runs along the edges, away from the core: the nodes a root can reach.
    """
    ahead = graph.edges.select(F.col("a").alias("src"), F.col("b").alias("dst"), "w") if graph.directed else graph.arcs
    at = lambda n, c: cores.select(F.col("node").alias(n), F.col("bid").alias(c))
    core_nodes = cores.select("bid", "node", F.lit(0).cast("long").alias("dist"))
    if tau > 0 and numbered is not None and not graph.directed:
        core_nodes = core_nodes.unionByName(array_outside(numbered, cores, tau))
    elif tau > 0:
        border = ahead.join(at("src", "from_bid"), "src").join(at("dst", "to_bid"), "dst").where("from_bid <> to_bid")
        first = border.where(F.col("w") <= tau).select(F.col("from_bid").alias("bid"), F.col("dst").alias("node"), F.col("w").alias("dist"))
        outside = relax(ahead, first, ("bid",), tau)
        core_nodes = core_nodes.unionByName(outside).groupBy("bid", "node").agg(F.min("dist").alias("dist"))
    nodes = core_nodes.withColumnRenamed("dist", "halo_dist")
    nodes = settle(nodes, "halo_nodes") if persist else nodes
    if max_replication is not None:
        copies, n = nodes.count(), graph.nodes.count()
        if copies > max_replication * n:
            raise TooMuchOverlap(f"{copies / max(n, 1):.2f} copies of each node; at most {max_replication} are allowed")
    edges = keep_inner_edges(graph.edges, nodes)
    return Halo(nodes, settle(edges, "halo_edges") if persist and numbered is None else edges, graph.keywords, tau, graph.directed)


def restrict_halo(halo: Halo, tau: int, edges: DataFrame | None = None) -> Halo:
    """The blocks of a smaller reach, from the same build; the distance predicate reaches the scan. edges: the graph's, if at hand."""
    nodes = halo.nodes.where(F.col("halo_dist") <= tau)
    return Halo(nodes, keep_inner_edges(halo.edges.select("a", "b", "w").distinct() if edges is None else edges, nodes), halo.keywords, tau, halo.directed)


def part_of_halo(graph: AnnotatedGraph, halo: Halo, tau: int, near: DataFrame, most: int) -> Halo:
    """The blocks of a smaller reach, of the nodes near(node) and the edges among them no heavier than ``most`` alone."""
    some = near.select("node").distinct()
    nodes = settle(halo.nodes.where(F.col("halo_dist") <= tau).join(some, "node", "left_semi").select(*halo.nodes.columns), "near_nodes")
    edges = graph.edges.where(F.col("w") <= most)
    for end in ("a", "b"):
        edges = edges.join(some.withColumnRenamed("node", end), end, "left_semi")
    keywords = halo.keywords.join(some, "node", "left_semi")
    return Halo(nodes, keep_inner_edges(edges.select("a", "b", "w"), nodes), keywords, tau, halo.directed)


def candidate_blocks(halo: Halo, queries: DataFrame) -> DataFrame:
    """(qid, bid) of blocks whose nodes carry every keyword of the query."""
    q = queries.join(full_masks(queries), "qid")
    has = halo.nodes.join(halo.keywords, "node").select("bid", "kw").distinct().join(F.broadcast(q), "kw")
    return has.groupBy("qid", "full", "bid").agg(F.bit_or(slot_bit(F.col("slot"))).alias("mask")).where("mask = full").select("qid", "bid")


def stale_blocks(halo: Halo, changed_edges: DataFrame) -> DataFrame:
    """(bid): blocks that a changed edge can touch: one of its ends lies in the block's halo."""
    ends = changed_edges.select(F.col("a").alias("node")).union(changed_edges.select("b")).distinct()
    return halo.nodes.join(ends, "node", "left_semi").select("bid").distinct()
