"""The whole method, step by step: cores, reach thresholds from samples, overlapping blocks, search.

    s = KeywordSearch(graph).blocks(64).thresholds(sizes=(2, 4), k=5)
    s.search(queries)

Everything offline is done once per graph and kept: the thresholds are a table by query size, the blocks are
enlarged by the largest of them, and a query is searched in the blocks cut back to its own size's threshold.

A graph of at most ``relax.MOST_EDGES`` edges is numbered once and shipped as arrays: samples, halos and a bound on
each query's k-th score come from these, and of the blocks only the nodes and edges are dealt that an answer within
the bound can hold. The answers are those of the whole blocks; larger and directed graphs go by joins.
"""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.model import AnnotatedGraph
from graphkw.operators import blocks as partitioning
from graphkw.operators.growth import growth_search
from graphkw.operators.halo import Halo, TooMuchOverlap, build_halo, part_of_halo, restrict_halo
from graphkw.operators.overlap import overlap_search
from graphkw.operators.relax import MOST_EDGES, Numbered, array_candidates, full_masks, number_graph
from graphkw.operators.threshold import reach_threshold, sample_sizes
from graphkw.plans import planner
from graphkw.plans.scratch import settle


class KeywordSearch:
    def __init__(self, graph: AnnotatedGraph, max_replication: float = 3.0, max_edges: int = MOST_EDGES):
        self.graph, self.max_replication, self.max_edges = graph, max_replication, max_edges
        self.cores: DataFrame | None = None
        self.reach: dict[int, int] = {}
        self.halo: Halo | None = None
        self.refused: str | None = None
        self.decision: planner.Decision | None = None

    @cached_property
    def numbered(self) -> Numbered | None:
        """The graph as arrays; None if it has too many edges."""
        return number_graph(self.graph, self.max_edges)

    def blocks(self, n: int, how: str = "range", **more) -> "KeywordSearch":
        self.cores, self.halo = settle(partitioning.assign_blocks(self.graph, n, how, **more), "cores"), None
        return self

    def thresholds(self, sizes: tuple[int, ...], k: int = 5, s: int = 1000, z: float = 3.0, rule: str = "sigma") -> "KeywordSearch":
        """Estimate the reach for each query size from s samples of it; ``self.table`` has m, n, mu, sigma, tau."""
        self.k, self.halo = k, None
        self.samples = settle(sample_sizes(self.graph, sizes, k, s, numbered=self.numbered), "samples")
        self.table = settle(reach_threshold(self.samples, z, rule=rule, by=("m",)), "thresholds")
        self.reach = {r["m"]: r["tau"] for r in self.table.collect()}  # a row per query size
        return self

    def enlarge(self) -> Halo | None:
        """The blocks at the largest threshold; None (and ``refused``) if they would overlap too much."""
        if self.halo is None and self.refused is None:
            try:
                self.halo = build_halo(self.graph, self.cores, max(self.reach.values()), self.max_replication, numbered=self.numbered)
            except TooMuchOverlap as e:
                self.refused = str(e)
        return self.halo

    def plan(self, m: int, local_rows: int = 0) -> planner.Decision:
        """Which engine searches queries of m keywords: see ``planner.choose``."""
        halo = self.enlarge()
        nodes, edges = self.graph.nodes.count(), self.graph.edges.count()
        if halo is None:
            return planner.Decision("growth", self.refused)
        copies, largest = halo.nodes.groupBy("bid").count().agg(F.sum("count"), F.max("count")).first()
        return planner.choose(nodes, edges, copies / max(1, nodes), largest or 0, m, self.max_replication, local_rows=local_rows)

    def reach_of(self, m: int) -> int:
        """The threshold of a size; sizes between or beyond those sampled take the next larger, else the largest."""
        return self.reach[min((x for x in self.reach if x >= m), default=max(self.reach))]

    def search(self, queries: DataFrame, k: int | None = None, score: str = "tree", distinct: str = "root") -> DataFrame:
        """Answers of a batch of queries of any sizes: qid, rank, root, score, depth, and ``reach`` they were found within."""
        k = k or self.k
        sizes = [r["m"] for r in full_masks(queries).select("m").distinct().orderBy("m").collect()]
        out, near, bounds = None, None, {}
        for m in sizes:
            some = queries.join(full_masks(queries).where(F.col("m") == m).select("qid"), "qid", "left_semi")
            self.decision = self.plan(m)
            if self.decision.method == "growth":
                found, tau = growth_search(self.graph, self.cores, some, k, score)[0], None
            else:
                tau = self.reach_of(m)
                engine = "relational" if self.decision.method == "overlap-relational" else "kernel"
                if near is None:
                    near, bounds = self.candidates(queries, k, distinct)
                ids = [r["qid"] for r in some.select("qid").distinct().collect()]
                found = None
                for part in ([q for q in ids if q in bounds], [q for q in ids if q not in bounds]):
                    if not part:
                        continue
                    limits = {q: bounds[q] for q in part if q in bounds}
                    halo = part_of_halo(self.graph, self.halo, tau, near.where(F.col("qid").isin(part)), max(limits.values())) if limits else restrict_halo(self.halo, tau, self.graph.edges)
                    got = overlap_search(halo, some.where(F.col("qid").isin(part)), k, score, distinct, engine=engine, bound=max(limits.values(), default=None), bounds=limits)
                    got = got.select("qid", "rank", "root", "score", "depth")
                    found = got if found is None else found.unionByName(got)
            found = found.select("qid", "rank", "root", "score", "depth", F.lit(tau).cast("long").alias("reach"))
            out = found if out is None else out.unionByName(found)
        return out

    def candidates(self, queries: DataFrame, k: int, distinct: str) -> tuple[DataFrame | None, dict[int, int]]:
        """(qid, node) that answers can hold, and bounds on the k-th scores: see ``relax.array_candidates``."""
        if self.numbered is None or self.graph.directed or distinct != "root":
            return None, {}
        reach = {r["qid"]: self.reach_of(r["m"]) for r in full_masks(queries).collect()}
        near = settle(array_candidates(self.graph, self.numbered, queries, k, reach), "near")
        return near, {r["qid"]: r["most"] for r in near.groupBy("qid").agg(F.max("most").alias("most")).collect()}  # a row per query

    def certified(self, answers: DataFrame, k: int | None = None) -> DataFrame:
        """(qid, worst, n, certified) of answers that ``search`` gave; growth answers (no reach) are exact."""
        k = k or self.k
        by = answers.groupBy("qid").agg(F.max("score").alias("worst"), F.count(F.lit(1)).alias("n"), F.max("reach").alias("reach"))
        return by.select("qid", "worst", "n", (F.col("reach").isNull() | (F.col("worst") <= F.col("reach")) & (F.col("n") >= k)).alias("certified"))
