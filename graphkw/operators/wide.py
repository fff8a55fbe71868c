"""Exact search of graphs too large for one worker, in blocks, by an upper bound of each query's k-th score.

A search inside disjoint blocks gives such bounds: its answers exist, if perhaps cheaper ones do too. Every answer
within a bound lies within that distance of its root, so blocks enlarged by the bound, of edges no heavier than it,
hold all of them. Where fewer than k came back, the bound is raised.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.model import AnnotatedGraph, match_slots
from graphkw.operators.blocks import range_blocks
from graphkw.operators.growth import answerable, growth_search
from graphkw.operators.halo import TooMuchOverlap, build_halo
from graphkw.operators.overlap import block_answers, disjoint_search, kth_scores
from graphkw.operators.rank import merge_topk
from graphkw.plans.scratch import settle

#: Nodes and edges of a block, about: what a worker holds in some 100 MB.
BLOCK_ROWS = 250_000
#: Copies of a node in enlarged blocks beyond which queries of rare keywords go to the growth search.
MOST_COPIES = 8.0


def wide_search(graph: AnnotatedGraph, queries: DataFrame, k: int = 5, score: str = "tree", distinct: str = "root", n: int = 64) -> DataFrame:
    """The exact top k as ``central_search`` gives them, from n blocks: qid, rank, root, score, depth, matches, tree.

    Rare keywords may need bounds at which the blocks would hold ``MOST_COPIES`` of the graph: growth answers then,
    without trees; it cannot tell distinct trees apart, so ``TooMuchOverlap`` is raised for these.
    """
    cores = settle(range_blocks(graph, n), "cores")
    asked, out = answerable(match_slots(graph.keywords, queries), queries), None
    some = queries.where(F.col("qid").isin(asked))
    bounds = kth_scores(disjoint_search(graph, cores, some, k, score, distinct), k) if asked else {}
    total, mean = graph.edges.agg(F.sum("w"), F.avg("w")).first()
    bounds = {q: min(bounds.get(q) or max([int(mean or 0), 1, *bounds.values()]), total or 0) for q in asked}
    while bounds:
        tau = max(bounds.values())
        light = AnnotatedGraph(graph.nodes, graph.edges.where(F.col("w") <= tau), graph.keywords, graph.directed)
        some = queries.where(F.col("qid").isin(list(bounds)))
        try:
            near = build_halo(light, cores, tau, MOST_COPIES)
        except TooMuchOverlap:
            if distinct == "tree":
                raise
            rest = growth_search(graph, cores, some, k, score)[0]
            out = rest if out is None else out.unionByName(rest, allowMissingColumns=True)
            break
        found = settle(merge_topk(block_answers(near, some, k, score, distinct, bounds=bounds), k, distinct).drop("bid", "explored"), "answers")
        sure = kth_scores(found, k)
        sure = [q for q, most in bounds.items() if q in sure or most >= (total or 0)]
        part = found.where(F.col("qid").isin(sure))
        out = part if out is None else out.unionByName(part)
        bounds = {q: min(4 * most, total) for q, most in bounds.items() if q not in sure}
    if out is None:
        out = merge_topk(block_answers(build_halo(graph, cores, 0, None), some, k, score, distinct), k, distinct).drop("bid", "explored")
    return out
