"""The iterative baseline: search disjoint blocks, ship partial answers over cut edges, grow them again.

Round 0 closes every block on its own. A later round sends improved states at border nodes along the
cut edges to the neighbouring block, which merges them with its states and closes again. It ends when
nothing is shipped, which makes the answers exact. With ``bound`` partial answers dearer than the
current k-th answer are not carried on (ties are kept); this never changes the answers of distinct roots. The
first such answers come before round 0, from a search inside the blocks that stops at the k-th, so that round 0
closes only what can still matter.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphkw.functions.keys import slot_bit
from graphkw.model import AnnotatedGraph, full_masks, match_slots
from graphkw.operators.kernel import INF, Block
from graphkw.operators.overlap import disjoint_search, kth_scores
from graphkw.operators.rank import rank_answers
from graphkw.plans.scratch import discard, settle

STATE = "qid long, bid int, node string, mask int, cost long, depth long, fresh boolean"
ROUNDS = "round int, new_full long, partials long, shipped long, seconds double"


def cut_edges(arcs: DataFrame, cores: DataFrame) -> DataFrame:
    """(src, dst, w, from_bid, to_bid) for arcs between different blocks."""
    at = lambda n, c: cores.select(F.col("node").alias(n), F.col("bid").alias(c))
    return arcs.join(at("src", "from_bid"), "src").join(at("dst", "to_bid"), "dst").where("from_bid <> to_bid")


def _local_round(fulls: dict[int, int], bounds: dict[int, int], merge: bool):
    """Kernel over (states and messages, edges) of one block: merge what arrived, close, mark what improved."""
    def run(states, edges):
        import pandas as pd

        names = [c.split()[0] for c in STATE.split(", ")]
        if not len(states):
            return pd.DataFrame([], columns=names)
        # Search direction is already in the arcs: relaxation goes from src to dst, which Block walks from b to a.
        block = Block(sorted({*states["node"], *edges["src"], *edges["dst"]}), edges["dst"], edges["src"], edges["w"].tolist(), True)
        bid, out = int(states["bid"].iloc[0]), []
        for qid, part in states.groupby("qid"):
            best, arrived = {}, {}
            for n, m, c, d, f in zip(part["node"], part["mask"].tolist(), part["cost"].tolist(), part["depth"].tolist(), part["fresh"].tolist()):
                into = arrived if f else best
                key = (block.at[n], m)
                into[key] = min((c, d), into.get(key, (INF, INF)))
            improved = block.close(best, arrived, fulls[qid], merge, bounds.get(qid, INF))
            out += [(qid, bid, block.ids[v], m, c, d, (v, m) in improved) for (v, m), (c, d) in best.items()]
        return pd.DataFrame(out, columns=names)

    return run


def full_answers(states: DataFrame, full: DataFrame, score: str) -> DataFrame:
    """(qid, root, score, depth) of the roots whose states cover the query."""
    q = F.broadcast(full)
    if score == "tree":
        return states.join(q, "qid").where("mask = full").select("qid", F.col("node").alias("root"), F.col("cost").alias("score"), "depth")
    return states.groupBy("qid", "node").agg(F.sum("cost").alias("score"), F.max("depth").alias("depth"), F.bit_or("mask").alias("mask")).join(q, "qid").where("mask = full").select("qid", F.col("node").alias("root"), "score", "depth")


def current_bounds(states: DataFrame, full: DataFrame, score: str, k: int) -> dict[int, int]:
    """Cost of the k-th answer so far, for queries that have k."""
    nth = full_answers(states, full, score).withColumn("n", F.row_number().over(Window.partitionBy("qid").orderBy("score"))).where(F.col("n") == k)
    return {r["qid"]: r["score"] for r in nth.collect()}  # one row per query


def answerable(seeds: DataFrame, queries: DataFrame) -> list[int]:
    """The queries of whose keywords each has a node among seeds(qid, slot, node); the others have no answer."""
    found = seeds.groupBy("qid").agg(F.countDistinct("slot").alias("n"))
    return [r["qid"] for r in full_masks(queries).join(found, "qid").where("n = m").collect()]


def _first_bounds(states: DataFrame, inner: DataFrame, full: DataFrame, score: str, k: int, asked: list[int]) -> dict[int, int]:
    """Cost of the k-th answer inside the blocks by joins: closed within a cost that grows until all queries have k."""
    total, mean = inner.agg(F.sum("w"), F.avg("w")).first()
    most, bounds = max(1, int(mean or 0) // 16), {}
    while len(bounds) < len(asked) and most < (total or 0):
        some = [q for q in asked if q not in bounds]
        within = _close_relationally(states.where(F.col("qid").isin(some)), inner.where(F.col("w") <= most), {q: most for q in some}, score == "tree")
        bounds |= current_bounds(within, full, score, k)
        discard(within)
        if most > 8 * mean:  # rare keywords: the rounds find their bounds
            break
        most *= 2
    return bounds


def growth_search(graph: AnnotatedGraph, cores: DataFrame, queries: DataFrame, k: int = 5, score: str = "tree", bound: bool = True, max_rounds: int | None = None, engine: str = "kernel", first: dict[int, int] | None = None) -> tuple[DataFrame, DataFrame]:
    """(answers, rounds). rounds: round, new_full, partials, shipped, seconds; round 0 is the initial stage.

    first: upper bounds of the k-th scores by query, where they are known already.

    engine ``relational`` closes blocks by joins instead of the Python kernel.
    """
    spark = graph.nodes.sparkSession
    began, bounds = time.time(), {}
    full = settle(full_masks(queries), "masks")
    fulls = {r["qid"]: r["full"] for r in full.collect()}
    at = lambda n, c: cores.select(F.col("node").alias(n), F.col("bid").alias(c))
    arcs = graph.arcs
    inner = settle(arcs.join(at("src", "bid"), "src").join(at("dst", "to_bid"), "dst").where("bid = to_bid").select("bid", "src", "dst", "w"), "inner_arcs")
    cut = settle(cut_edges(arcs, cores), "cut_arcs")
    zero = F.lit(0).cast("long")
    seeds = settle(match_slots(graph.keywords, queries), "seeds")
    asked = answerable(seeds, queries)
    arriving = seeds.where(F.col("qid").isin(asked)).join(cores, "node").select("qid", "bid", "node", slot_bit(F.col("slot")).alias("mask"), zero.alias("cost"), zero.alias("depth"), F.lit(True).alias("fresh")).distinct()
    if bound and asked:
        if first is not None:
            bounds = {q: first[q] for q in asked if q in first}
        elif engine == "relational":
            bounds = _first_bounds(arriving, inner, full, score, k, asked)
        else:
            bounds = kth_scores(disjoint_search(graph, cores, queries.where(F.col("qid").isin(asked)), k, score), k)
        if len(bounds) == len(asked):  # no answer within the bounds holds a heavier edge
            inner, cut = (arcs.where(F.col("w") <= max(bounds.values())) for arcs in (inner, cut))
    states, waiting, rest, log, seen_full, n = arriving, None, None, [], 0, 0
    while True:
        # Only blocks that received something are dealt and closed again; the states of the others stay as they are.
        live = inner if waiting is None else inner.join(waiting.select("bid").distinct(), "bid", "left_semi")
        nxt = _close_relationally(states, live, bounds, score == "tree") if engine == "relational" else states.groupBy("bid").cogroup(live.select(F.col("bid").alias("bid"), "src", "dst", "w").groupBy("bid")).applyInPandas(_local_round(fulls, bounds, score == "tree"), STATE)
        if waiting is not None:
            nxt = nxt.select(*rest.columns).unionByName(rest)
        nxt = settle(nxt, "growth")
        if n:
            discard(previous)
        previous = nxt
        if bound:
            bounds = current_bounds(nxt, full, score, k)
        ship = nxt.where("fresh").join(cut, (F.col("node") == F.col("src")) & (F.col("bid") == F.col("from_bid"))).select("qid", F.col("to_bid").alias("bid"), F.col("dst").alias("node"), "mask", (F.col("cost") + F.col("w")).alias("cost"), (F.col("depth") + F.col("w")).alias("depth"))
        if bounds:
            most = spark.createDataFrame(list(bounds.items()), "qid long, most long")
            ship = ship.join(F.broadcast(most), "qid", "left").where("most is null or cost <= most").drop("most")
        ship = ship.groupBy("qid", "bid", "node", "mask").agg(F.min(F.struct("cost", "depth")).alias("best")).select("qid", "bid", "node", "mask", "best.cost", "best.depth")
        known = nxt.select("qid", "bid", "node", "mask", F.struct("cost", "depth").alias("have"))
        ship = settle(ship.join(known, ["qid", "bid", "node", "mask"], "left").where(F.col("have").isNull() | (F.struct("cost", "depth") < F.col("have"))).drop("have"), "shipped")
        counts = nxt.join(F.broadcast(full), "qid").agg(F.count_if(F.col("mask") == F.col("full")), F.count_if(F.col("mask") != F.col("full"))).first()
        sent = ship.count()
        log.append((n, counts[0] - seen_full, counts[1], sent, time.time() - began))
        seen_full, began = counts[0], time.time()
        if not sent or max_rounds is not None and n >= max_rounds:
            break
        waiting, old = ship, nxt.withColumn("fresh", F.lit(False))
        touched = ship.select("bid").distinct()
        states = old.join(touched, "bid", "left_semi").unionByName(ship.withColumn("fresh", F.lit(True)))
        rest = old.join(touched, "bid", "left_anti")
        n += 1
    return rank_answers(full_answers(nxt, full, score), k), spark.createDataFrame(log, ROUNDS)


def _close_relationally(states: DataFrame, inner: DataFrame, bounds: dict[int, int], merge: bool) -> DataFrame:
    """The local closure by rounds of joins keyed by (qid, bid, node, mask)."""
    key = ["qid", "bid", "node", "mask"]
    best = F.struct("cost", "depth")
    spark = inner.sparkSession
    limit = F.broadcast(spark.createDataFrame(list(bounds.items()) or [(-1, 0)], "qid long, most long"))
    old = states.where("not fresh").groupBy(*key).agg(F.min(best).alias("old"))
    new = states.where("fresh").groupBy(*key).agg(F.min(best).alias("new"))
    start = old.join(new, key, "full_outer")
    better = F.col("new").isNotNull() & (F.col("old").isNull() | (F.col("new") < F.col("old")))
    now = settle(start.select(*key, F.when(better, F.col("new")).otherwise(F.col("old")).alias("best"), better.alias("fresh"), better.alias("ever")), "closure")
    while not now.where("fresh").isEmpty():  # ends: costs only fall, and weights are positive
        f = now.where("fresh")
        arcs = inner.withColumnRenamed("bid", "arc_bid")
        cand = f.join(arcs, (F.col("bid") == F.col("arc_bid")) & (F.col("node") == F.col("src"))).select("qid", "bid", F.col("dst").alias("node"), "mask", F.struct((F.col("best.cost") + F.col("w")).alias("cost"), (F.col("best.depth") + F.col("w")).alias("depth")).alias("cand"))
        if merge:
            other = now.select("qid", "bid", "node", F.col("mask").alias("mask2"), F.col("best").alias("best2"))
            cand = cand.unionByName(f.join(other, ["qid", "bid", "node"]).where(F.col("mask").bitwiseAND(F.col("mask2")) == 0).select("qid", "bid", "node", F.col("mask").bitwiseOR(F.col("mask2")).alias("mask"), F.struct((F.col("best.cost") + F.col("best2.cost")).alias("cost"), F.greatest("best.depth", "best2.depth").alias("depth")).alias("cand")))
        cand = cand.join(limit, "qid", "left").where("most is null or cand.cost <= most").groupBy(*key).agg(F.min("cand").alias("cand"))
        both = now.drop("fresh").join(cand, key, "full_outer")
        up = F.col("cand").isNotNull() & (F.col("best").isNull() | (F.col("cand") < F.col("best")))
        nxt = settle(both.select(*key, F.when(up, F.col("cand")).otherwise(F.col("best")).alias("best"), up.alias("fresh"), (up | F.coalesce("ever", F.lit(False))).alias("ever")), "closure")
        discard(now)
        now = nxt
    out = now.select(*key, F.col("best.cost").alias("cost"), F.col("best.depth").alias("depth"), F.col("ever").alias("fresh"))
    out.settled_at = now.settled_at
    return out
