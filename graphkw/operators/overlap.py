"""Online search over overlapping blocks: one pass, no iteration.

Blocks and their edges are dealt by block id and searched alone; a block reports only answers rooted in
its core, so no answer is reported twice; the merge keeps the best of at most k rows per block.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.functions.keys import slot_bit
from graphkw.model import AnnotatedGraph, full_masks, match_slots
from graphkw.operators.halo import Halo, build_halo, candidate_blocks
from graphkw.operators.kernel import INF, Block
from graphkw.operators.rank import merge_topk, rank_answers
from graphkw.operators.relax import relax, steiner_states
from graphkw.plans.scratch import settle

ANSWER = "qid long, bid int, root string, score long, depth long, explored long, tree_key string, matches array<struct<slot:int,node:string,dist:long>>, tree array<struct<a:string,b:string>>"


def query_list(queries: DataFrame) -> list[tuple[int, list[str]]]:
    """The batch of queries as [(qid, keywords by slot)]; a batch is bounded by who asks."""
    out: dict[int, list] = {}
    for r in queries.orderBy("qid", "slot").collect():
        out.setdefault(r["qid"], []).append(r["kw"])
    return list(out.items())


def block_search(queries: list[tuple[int, list[str]]], k: int, score: str, distinct: str, emit: str = "topk", directed: bool = False, bounds: dict[int, int] | None = None):
    """Kernel over (nodes and their keywords, edges) of one block; a pandas function for a cogroup.

    bounds: by query, a score that its answers may not exceed.
    """
    bounds = bounds or {}
    limit = max(bounds.values()) if all(q in bounds for q, _ in queries) and bounds else INF

    def run(nodes, edges):
        import pandas as pd

        names = [c.split()[0] for c in ANSWER.split(", ")]
        if not len(nodes):
            return pd.DataFrame([], columns=names)
        plain = nodes[nodes["kw"].isna()]
        block = Block(plain["node"], edges["a"], edges["b"], edges["w"].tolist(), directed)
        owned_list = sorted(block.at[n] for n in plain["node"][plain["halo_dist"] == 0])
        owned = set(owned_list)
        of_kw: dict[str, list[int]] = {}
        tagged = nodes[nodes["kw"].notna()]
        for n, w in zip(tagged["node"], tagged["kw"]):
            of_kw.setdefault(w, []).append(block.at[n])
        bid, reach, rows = int(nodes["bid"].iloc[0]), {}, []
        most = k if emit == "topk" else 1 << 60
        for qid, kws in queries:
            if not owned or any(w not in of_kw for w in kws):
                continue
            if score == "paths":
                for w in kws:
                    if w not in reach:
                        reach[w] = block.distances(of_kw[w], limit)
                for s, d, v, src in block.best_paths([reach[w] for w in kws], most, owned_list, bounds.get(qid, INF)):
                    rows.append((qid, bid, block.ids[v], s, d, len(block.ids), None, [{"slot": i, "node": block.ids[u], "dist": x} for i, (x, u) in enumerate(src)], []))
            else:
                found, explored = block.best_trees([of_kw[w] for w in kws], most, owned, distinct, bounds.get(qid, INF))
                for s, d, v, es, ms in found:
                    pairs = sorted((*sorted((block.ids[i], block.ids[j])),) for i, j in es)
                    key = ";".join(f"{a}-{b}" for a, b in pairs) or block.ids[v]
                    rows.append((qid, bid, block.ids[v], s, d, explored, key, [{"slot": i, "node": block.ids[u], "dist": None} for i, u in ms], [{"a": a, "b": b} for a, b in pairs]))
        return pd.DataFrame(rows, columns=names)

    return run


def dispatch(halo: Halo, kws: list[str]) -> tuple[DataFrame, DataFrame]:
    """The two relations that are dealt by block id: nodes with the asked keywords, and edges."""
    tagged = halo.nodes.join(halo.keywords.where(F.col("kw").isin(kws)), "node").select("bid", "node", "halo_dist", "kw")
    return halo.nodes.select("bid", "node", "halo_dist", F.lit(None).cast("string").alias("kw")).unionByName(tagged), halo.edges


def block_answers(halo: Halo, queries: DataFrame, k: int, score: str = "tree", distinct: str = "root", emit: str = "topk", prune: bool = False, bounds: dict[int, int] | None = None) -> DataFrame:
    asked = query_list(queries)
    nodes, edges = dispatch(halo, sorted({w for _, ws in asked for w in ws}))
    if prune:
        some = candidate_blocks(halo, queries).select("bid").distinct()
        nodes, edges = nodes.join(some, "bid", "left_semi"), edges.join(some, "bid", "left_semi")
    # The relations may share their lineage; a fresh alias keeps the two block ids apart.
    edges = edges.select(F.col("bid").alias("bid"), "a", "b", "w")
    return nodes.groupBy("bid").cogroup(edges.groupBy("bid")).applyInPandas(block_search(asked, k, score, distinct, emit, halo.directed, bounds), ANSWER)


def overlap_search(halo: Halo, queries: DataFrame, k: int = 5, score: str = "tree", distinct: str = "root", emit: str = "topk", prune: bool = False, engine: str = "kernel", bound: int | None = None, bounds: dict[int, int] | None = None) -> DataFrame:
    """Top-k answers per query: qid, rank, root, score, depth (and, from the kernel, matches and tree).

    bounds: by query, a score that its answers may not exceed (kernel); bound: one for all (relational).

    engine: kernel (one pass, Python per block) or relational (rounds of joins keyed by block, no Python).
    """
    if engine == "relational":
        return _relational(halo, queries, k, score, bound)
    return merge_topk(block_answers(halo, queries, k, score, distinct, emit, prune, bounds), k, distinct).drop("bid", "explored")


def _relational(halo: Halo, queries: DataFrame, k: int, score: str, bound: int | None) -> DataFrame:
    e = halo.edges
    back = e.select("bid", F.col("b").alias("src"), F.col("a").alias("dst"), "w")
    arcs = back if halo.directed else e.select("bid", F.col("a").alias("src"), F.col("b").alias("dst"), "w").unionByName(back)
    seeds = halo.nodes.select("bid", "node").join(match_slots(halo.keywords, queries), "node")
    owned = halo.nodes.where("halo_dist = 0").select("bid", "node")
    full = full_masks(queries)
    states = steiner_states(arcs, seeds, bound, ("bid",)) if score == "tree" else _block_distances(arcs, seeds, bound)
    if score == "tree":
        hit = states.join(F.broadcast(full), "qid").where("mask = full").select("qid", "bid", "node", F.col("cost").alias("score"), "depth")
    else:
        hit = states.groupBy("qid", "bid", "node").agg(F.sum("cost").alias("score"), F.max("depth").alias("depth"), F.bit_or("mask").alias("mask")).join(F.broadcast(full), "qid").where("mask = full")
    return rank_answers(hit.join(owned, ["bid", "node"]).select("qid", F.col("node").alias("root"), "score", "depth"), k)


def _block_distances(arcs: DataFrame, seeds: DataFrame, bound: int | None) -> DataFrame:
    """Per (qid, bid, node, mask) distances; arcs carry bid, so keys and node are joined into one id for the relaxation."""
    sep = F.lit("\u0001")
    a = arcs.select(F.concat_ws("\u0001", F.col("bid").cast("string"), "src").alias("src"), F.concat_ws("\u0001", F.col("bid").cast("string"), "dst").alias("dst"), "w")
    s = seeds.select("qid", slot_bit(F.col("slot")).alias("mask"), F.concat(F.col("bid").cast("string"), sep, F.col("node")).alias("node"), F.lit(0).cast("long").alias("dist"))
    got = relax(a, s, ("qid", "mask"), bound)
    part = F.split("node", "\u0001")
    return got.select("qid", part[0].cast("int").alias("bid"), part[1].alias("node"), "mask", F.col("dist").alias("cost"), F.col("dist").alias("depth"))


def disjoint_search(graph, cores: DataFrame, queries: DataFrame, k: int = 5, score: str = "tree", distinct: str = "root") -> DataFrame:
    """One pass over blocks that do not overlap: misses every answer that crosses a border."""
    return overlap_search(build_halo(graph, cores, 0, None), queries, k, score, distinct)


def kth_scores(answers: DataFrame, k: int) -> dict[int, int]:
    """Score of the k-th answer, for queries that have k."""
    return {r["qid"]: r["score"] for r in answers.where(F.col("rank") == k).select("qid", "score").collect()}  # one row per query


def bounded_overlap(graph, cores: DataFrame, queries: DataFrame, tau: int, k: int, bounds: dict[int, int], score: str = "tree", max_replication: float | None = 3.0) -> DataFrame:
    """``overlap_search`` with reach tau where upper bounds of the k-th scores are known from inside the blocks.

    Within a bound that tau covers, blocks enlarged by the bound, of edges no heavier, hold the same answers; they are
    built only as wide as the largest bound. A query without a bound, or one beyond tau, needs blocks of the whole reach.
    """
    ids = [r["qid"] for r in queries.select("qid").distinct().collect()]  # one row per query
    near = {q: bounds[q] for q in ids if q in bounds and bounds[q] <= tau}
    parts = []
    if near:
        most = max(near.values())
        light = AnnotatedGraph(graph.nodes, graph.edges.where(F.col("w") <= most), graph.keywords, graph.directed)
        some = queries.where(F.col("qid").isin(list(near)))
        parts.append(merge_topk(block_answers(build_halo(light, cores, most, max_replication), some, k, score, bounds=near), k).drop("bid", "explored"))
    if len(near) < len(ids):
        some = queries.where(~F.col("qid").isin(list(near)))
        parts.append(overlap_search(build_halo(graph, cores, tau, max_replication), some, k, score))
    return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])


def certify(answers: DataFrame, tau: int, k: int) -> DataFrame:
    """(qid, worst, n, certified): exact for sure if k answers came back and the k-th costs no more than the reach."""
    return answers.groupBy("qid").agg(F.max("score").alias("worst"), F.count(F.lit(1)).alias("n")).withColumn("certified", (F.col("worst") <= tau) & (F.col("n") >= k))


def adaptive_search(graph, cores: DataFrame, queries: DataFrame, tau: int, k: int = 5, score: str = "tree", max_replication: float | None = None, most: int = 4) -> tuple[DataFrame, int, DataFrame]:
    """Overlap search, rerun with the reach of the worst uncertified answer; (answers, final reach, certificate).

    Exact after one rerun for distinct roots once k answers came back; queries with fewer stay uncertified, and so
    does what is uncertain after ``most`` reruns: the certificate (see ``certify``) says which.
    """
    used = tau
    for _ in range(most):
        used = tau
        answers = settle(overlap_search(build_halo(graph, cores, used, max_replication), queries, k, score), "answers")
        proof = certify(answers, used, k)
        worst = proof.where("not certified and n >= %d" % k).agg(F.max("worst")).first()[0]
        if worst is None:
            break
        tau = worst
    return answers, used, proof


def central_search(graph, queries: DataFrame, k: int = 5, score: str = "tree", distinct: str = "root", max_rows: int = 5_000_000, bound=INF) -> DataFrame:
    """Best-first search on one machine; beyond ``max_rows`` nodes and edges the same answers come from blocks."""
    rows = graph.nodes.count() + graph.edges.count()
    if rows > max_rows:
        from graphkw.operators.wide import BLOCK_ROWS, wide_search  # which builds on this module

        return wide_search(graph, queries, k, score, distinct, max(2, -(-rows // BLOCK_ROWS)))
    one = build_halo(graph, graph.nodes.select("node", F.lit(0).alias("bid")), 0, None, persist=False)
    return overlap_search(one, queries, k, score, distinct)
