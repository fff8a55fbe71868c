"""Bounded multi-source relaxation and the subset program, as joins and aggregates.

A round joins the improved states (the frontier) with the arcs and takes the minimum per key with map-side
combining. Candidates that a known state already equals or beats are dropped, and only what improved is
written: states are the union of the rounds' tables, merged now and then, so a round moves the frontier and
reads, but never rewrites, the rest. Lineage stays flat and a lost executor costs one round at most.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphkw.functions.keys import slot_bit
from graphkw.model import full_masks, match_slots
from graphkw.operators.kernel import INF, Block
from graphkw.operators.rank import rank_answers
from graphkw.plans.scratch import discard, settle


#: Rounds' tables that are read side by side before they are merged into one.
TABLES = 12


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _rounds(start: DataFrame, step, keys: list[str], value: str, name: str) -> DataFrame:
    """Least ``value`` per keys once ``step(frontier, states)`` -> (keys, cand) improves nothing more.

    Ends by itself: values never fall below zero and weights are positive. States may hold superseded values;
    the frontier holds the newest.
    """
    frontier = settle(start, name)
    parts, old = [frontier], []
    while not frontier.isEmpty():
        states = _union(parts)
        cand = step(frontier, states)
        # The side of the candidates is the small one: the states are only probed, and need no exchange then.
        beaten = states.join(cand, keys).where(F.col(value) <= F.col("cand")).select(*keys)
        nxt = settle(cand.join(beaten, keys, "left_anti").select(*keys, F.col("cand").alias(value)), name)
        parts.append(nxt)
        frontier = nxt
        if len(parts) > TABLES:
            merged = settle(_union(parts).groupBy(*keys).agg(F.min(value).alias(value)), name)
            for done in [*old, *parts[:-1]]:
                discard(done)
            parts, old = [merged], [nxt]  # the frontier stays readable until the next merge
    best = settle(_union(parts).groupBy(*keys).agg(F.min(value).alias(value)), name)
    for done in [*old, *parts]:
        discard(done)
    return best


def relax(arcs: DataFrame, seeds: DataFrame, keys: tuple[str, ...] = ("label",), limit: int | None = None, tag: str | None = None) -> DataFrame:
    """seeds(keys, node, dist[, tag]) -> least dist per (keys, node), walking arcs(src, dst, w).

    With ``tag`` the least (dist, tag) wins and tag travels along: which source reached the node.
    """
    value = F.struct(F.col("dist"), *([F.col(tag)] if tag else [])).alias("best")
    at = [*keys, "node"]
    start = seeds.groupBy(*at).agg(F.min(value).alias("best"))

    def step(frontier: DataFrame, states: DataFrame) -> DataFrame:
        hop = frontier.join(arcs, F.col("node") == F.col("src"))
        far = F.col("best.dist") + F.col("w")
        hop = hop if limit is None else hop.where(far <= limit)
        moved = F.struct(far.alias("dist"), *([F.col(f"best.{tag}").alias(tag)] if tag else []))
        return hop.select(*keys, F.col("dst").alias("node"), moved.alias("cand")).groupBy(*at).agg(F.min("cand").alias("cand"))

    done = _rounds(start, step, at, "best", "relax")
    return done.select(*at, F.col("best.dist").alias("dist"), *([F.col(f"best.{tag}").alias(tag)] if tag else []))


def keyword_distances(arcs: DataFrame, keywords: DataFrame, kws: DataFrame, limit: int | None = None) -> DataFrame:
    """(label, node, dist) from every keyword of kws(kw); queries that share a keyword share the work."""
    seeds = keywords.join(F.broadcast(kws.select("kw").distinct()), "kw").select(F.col("kw").alias("label"), "node", F.lit(0).cast("long").alias("dist"))
    return relax(arcs, seeds, ("label",), limit)


def dealt_distances(graph, kws: DataFrame, max_rows: int = 1_000_000) -> DataFrame:
    """``keyword_distances`` of a small graph: keywords are dealt to tasks, each of which holds the whole graph.

    The edges are collected and broadcast, so they are counted first; None if there are more than ``max_rows``.
    """
    if graph.edges.count() > max_rows:
        return None
    arcs = graph.arcs.select("src", "dst", "w").toPandas()  # at most 2 * max_rows rows
    shipped = graph.edges.sparkSession.sparkContext.broadcast((arcs["src"].tolist(), arcs["dst"].tolist(), arcs["w"].tolist()))

    def run(pdf):
        import pandas as pd

        src, dst, w = shipped.value
        # Relaxation goes from src to dst, which a block walks from b to a.
        block = Block({*src, *dst, *pdf["node"]}, dst, src, w, True)
        dist, _ = block.distances(sorted({block.at[n] for n in pdf["node"]}))
        rows = [(pdf["label"].iloc[0], n, d) for n, d in zip(block.ids, dist) if d < INF]
        return pd.DataFrame(rows, columns=["label", "node", "dist"])

    seeds = graph.keywords.join(F.broadcast(kws.select("kw").distinct()), "kw").select(F.col("kw").alias("label"), "node")
    return seeds.groupBy("label").applyInPandas(run, "label string, node string, dist long")


def paths_topk(distances: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """Answers by the sum of root-to-keyword distances: qid, rank, root, score, depth."""
    q = queries.join(full_masks(queries).select("qid", "m"), "qid")
    per = distances.join(F.broadcast(q), F.col("label") == F.col("kw")).groupBy("qid", "m", "node").agg(F.count(F.lit(1)).alias("n"), F.sum("dist").alias("score"), F.max("dist").alias("depth"))
    return rank_answers(per.where("n = m").select("qid", F.col("node").alias("root"), "score", "depth"), k)


def packed_paths_topk(distances: DataFrame, queries: DataFrame, k: int, nodes_per_group: int = 4096) -> DataFrame:
    """``paths_topk`` for very many queries over few keywords: qid, rank, root, score, depth.

    Nodes are dealt to groups of about ``nodes_per_group``; a group lays its distances out as one row of numbers per
    keyword, adds them up query by query and reports its k best roots of each, so that at most k rows per query
    and group are shuffled. The batch of queries is collected: it is bounded by who asks.
    """
    asked: dict[int, list[str]] = {}
    for r in queries.select("qid", "kw").collect():
        asked.setdefault(r["qid"], []).append(r["kw"])
    groups = max(1, distances.select("node").distinct().count() // nodes_per_group)

    def best(pdf):
        import numpy as np
        import pandas as pd

        names, at = np.unique(pdf["node"].to_numpy().astype(str), return_inverse=True)
        rows = {}
        far = np.int64(1) << np.int64(50)
        for label, part in pd.DataFrame({"label": pdf["label"], "at": at, "dist": pdf["dist"]}).groupby("label"):
            rows[label] = np.full(len(names), far)
            rows[label][part["at"].to_numpy()] = part["dist"].to_numpy()
        out = []
        for qid, kws in asked.items():
            if any(w not in rows for w in kws):
                continue
            score, depth = sum(rows[w] for w in kws), np.maximum.reduce([rows[w] for w in kws])
            some = np.flatnonzero(score <= min(far - 1, int(np.partition(score, min(k, len(score)) - 1)[min(k, len(score)) - 1])))
            for i in some[np.lexsort((some, depth[some], score[some]))[:k]]:
                out.append((qid, str(names[i]), int(score[i]), int(depth[i])))
        return pd.DataFrame(out, columns=["qid", "root", "score", "depth"])

    dealt = distances.select("label", "node", "dist", F.pmod(F.xxhash64("node"), F.lit(groups)).alias("deal"))
    return rank_answers(dealt.groupBy("deal").applyInPandas(best, "qid long, root string, score long, depth long"), k)


#: Edges up to which a graph is shipped to every task as numbers: 20 bytes an arc.
MOST_EDGES = 4_000_000


@dataclass(frozen=True)
class Numbered:
    """A graph as numbers: node ids in order, and as a broadcast (ids, begin, dst, w), the arcs of node i from begin[i]."""

    ids: object
    sent: object

    def number(self, names):
        """Numbers of some node ids; -1 for one that has neither an edge nor a keyword."""
        import pyarrow.compute as pc

        return pc.fill_null(pc.index_in(names, value_set=self.ids), -1).to_numpy().astype("int32")


def number_graph(graph, max_rows: int = MOST_EDGES) -> Numbered | None:
    """The graph's nodes numbered and its arcs broadcast; edges are counted first, None if there are more than ``max_rows``."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    if graph.edges.count() > max_rows:
        return None
    edges, tagged = graph.edges.select("a", "b", "w").toArrow(), graph.keywords.select("node").distinct().toArrow()
    ids = pc.unique(pa.chunked_array([*edges["a"].chunks, *edges["b"].chunks, *tagged["node"].chunks], pa.string()))
    ids = ids.take(pc.sort_indices(ids))
    number = lambda names: pc.index_in(names, value_set=ids).to_numpy().astype(np.int32)
    a, b, w = number(edges["a"]), number(edges["b"]), edges["w"].to_numpy().astype(np.int64)
    src, dst, w = (b, a, w) if graph.directed else (np.r_[a, b], np.r_[b, a], np.r_[w, w])
    order = np.argsort(src, kind="stable")
    begin = np.searchsorted(src[order], np.arange(len(ids) + 1)).astype(np.int64)
    return Numbered(ids, graph.edges.sparkSession.sparkContext.broadcast((ids, begin, dst[order], w[order])))


#: A distance beyond all others.
FAR = 1 << 50


def array_distances(begin, dst, w, seeds, limit: int = FAR - 1):
    """Least distance of every node from some seeds, as an array; FAR beyond ``limit``."""
    import numpy as np

    d = np.full(len(begin) - 1, FAR, np.int64)
    live = np.unique(seeds)
    d[live] = 0
    while len(live):  # ends: distances only fall, and weights are positive
        many = begin[live + 1] - begin[live]
        arc = np.repeat(begin[live] - np.r_[0, np.cumsum(many)[:-1]], many) + np.arange(many.sum())
        to, cand = dst[arc], np.repeat(d[live], many) + w[arc]
        better = (cand < d[to]) & (cand <= limit)
        to, cand = to[better], cand[better]
        np.minimum.at(d, to, cand)
        live = np.unique(to)
    return d


def array_seeds(graph, numbered: Numbered, kws: DataFrame) -> tuple[list[str], list]:
    """The keywords of kws(kw) that some node carries, in order, and the numbers of the nodes of each."""
    tagged = graph.keywords.join(F.broadcast(kws.select("kw").distinct()), "kw").select("kw", "node").toArrow()
    words, at = tagged["kw"].to_numpy().astype(str), numbered.number(tagged["node"])
    labels = sorted(set(words.tolist()))
    return labels, [at[words == label] for label in labels]


def array_paths_topk(graph, queries: DataFrame, k: int, max_rows: int = MOST_EDGES, nodes_per_group: int = 16384, numbered: Numbered | None = None) -> DataFrame | None:
    """``paths_topk`` of very many queries by arrays: qid, rank, score, depth; ties of both fall as node ids do.

    Nodes are numbered in the order of their ids and the arcs shipped as numbers. A task relaxes one keyword over the
    whole graph and cuts its distances into groups of nodes; a group then adds up all its keywords' distances query by
    query. The edges are counted first; None if there are more than ``max_rows``.
    """
    import numpy as np
    import pyarrow as pa

    numbered = numbered or number_graph(graph, max_rows)
    if numbered is None:
        return None
    spark = graph.edges.sparkSession
    asked: dict[int, list[str]] = {}
    for r in queries.select("qid", "kw").collect():
        asked.setdefault(r["qid"], []).append(r["kw"])
    n, (labels, seeds), graph_sent = len(numbered.ids), array_seeds(graph, numbered, queries), numbered.sent
    seeds_sent = spark.sparkContext.broadcast(seeds)
    asked_sent = spark.sparkContext.broadcast([(q, [labels.index(x) for x in ws]) for q, ws in asked.items() if set(ws) <= set(labels)])
    far = FAR

    def relaxed(batches):
        _, begin, dst, w = graph_sent.value
        for batch in batches:
            for label in batch.column(0).to_pylist():
                d = array_distances(begin, dst, w, seeds_sent.value[label])
                cuts = range(0, n, nodes_per_group)
                yield pa.RecordBatch.from_arrays([pa.array([label] * len(cuts), pa.int64()), pa.array(range(len(cuts)), pa.int64()), pa.array([d[c : c + nodes_per_group].tobytes() for c in cuts], pa.binary())], names=["label", "part", "dist"])

    def best(pdf):
        import pandas as pd

        part = int(pdf["part"].iloc[0])
        rows = {label: np.frombuffer(x, np.int64) for label, x in zip(pdf["label"].tolist(), pdf["dist"])}
        out = []
        for qid, ws in asked_sent.value:
            score = rows[ws[0]].copy()
            for x in ws[1:]:
                score += rows[x]
            nth = min(k, len(score)) - 1
            some = np.flatnonzero(score <= min(far - 1, int(np.partition(score, nth)[nth])))
            depth = np.maximum.reduce([rows[x][some] for x in ws])
            for i in np.lexsort((some, depth, score[some]))[:k]:
                out.append((qid, part * nodes_per_group + int(some[i]), int(score[some[i]]), int(depth[i])))
        return pd.DataFrame(out, columns=["qid", "root", "score", "depth"])

    if not labels:
        return spark.createDataFrame([], "qid long, rank int, score long, depth long")
    groups = -(-n // nodes_per_group)
    cut = spark.range(0, len(labels), 1, len(labels)).mapInArrow(relaxed, "label long, part long, dist binary")
    found = cut.repartition(groups, "part").groupBy("part").applyInPandas(best, "qid long, root long, score long, depth long")
    return rank_answers(found, k).select("qid", "rank", "score", "depth")


def array_candidates(graph, numbered: Numbered, queries: DataFrame, k: int, reach: dict[int, int]) -> DataFrame:
    """(qid, most, node): of each query a bound on its k-th score in blocks of its reach, and the nodes answers need.

    A root that has all keywords within the reach finds its shortest paths inside its block, so that the k-th least sum
    of these roots bounds the k-th score. All nodes of an answer within the bound have each keyword within the bound,
    as an undirected tree costs the same from any of its nodes. A query with fewer than k such roots is absent.
    """
    import pyarrow as pa

    spark = graph.edges.sparkSession
    asked: dict[int, list[str]] = {}
    for r in queries.select("qid", "kw").collect():
        asked.setdefault(r["qid"], []).append(r["kw"])
    labels, seeds = array_seeds(graph, numbered, queries)
    whole = sorted((sorted(labels.index(x) for x in ws), q, reach[q]) for q, ws in asked.items() if set(ws) <= set(labels))
    sent, seeds_sent, graph_sent = spark.sparkContext.broadcast(whole), spark.sparkContext.broadcast(seeds), numbered.sent

    def run(batches):
        import numpy as np

        ids, begin, dst, w = graph_sent.value
        kept: dict[int, object] = {}
        for batch in batches:
            for i in batch.column(0).to_pylist():
                words, qid, tau = sent.value[i]
                kept = {x: kept[x] if x in kept else array_distances(begin, dst, w, seeds_sent.value[x]) for x in words}
                total, depth = sum(kept[x] for x in words), np.maximum.reduce([kept[x] for x in words])
                near = total[depth <= tau]
                if len(near) < k:
                    continue
                most = int(np.partition(near, k - 1)[k - 1])
                some = np.flatnonzero(depth <= most)
                for c in range(0, len(some), 65536):
                    part = some[c : c + 65536]
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), qid, np.int64)), pa.array(np.full(len(part), most, np.int64)), ids.take(pa.array(part))], names=["qid", "most", "node"])

    tasks = max(1, min(len(whole), 2 * spark.sparkContext.defaultParallelism))
    return spark.range(0, len(whole), 1, tasks).mapInArrow(run, "qid long, most long, node string")


def array_outside(numbered: Numbered, cores: DataFrame, tau: int) -> DataFrame:
    """(bid, node, dist) of the nodes outside each core within tau of it: a task relaxes a core over the whole graph."""
    import numpy as np
    import pyarrow as pa

    spark = cores.sparkSession
    dealt = cores.select("node", "bid").toArrow()
    at, of = numbered.number(dealt["node"]), dealt["bid"].to_numpy()
    home = np.full(len(numbered.ids), -1, np.int32)
    home[at[at >= 0]] = of[at >= 0]
    bids = np.unique(of).astype(int).tolist()
    home_sent, bids_sent, graph_sent = spark.sparkContext.broadcast(home), spark.sparkContext.broadcast(bids), numbered.sent

    def run(batches):
        ids, begin, dst, w = graph_sent.value
        for batch in batches:
            for i in batch.column(0).to_pylist():
                bid = bids_sent.value[i]
                inside = home_sent.value == bid
                d = array_distances(begin, dst, w, np.flatnonzero(inside), tau)
                some = np.flatnonzero((d <= tau) & ~inside)
                for c in range(0, len(some), 65536):
                    part = some[c : c + 65536]
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), bid, np.int32)), ids.take(pa.array(part)), pa.array(d[part])], names=["bid", "node", "dist"])

    return spark.range(0, len(bids), 1, max(1, len(bids))).mapInArrow(run, "bid int, node string, dist long")


def steiner_states(arcs: DataFrame, seeds: DataFrame, bound: int | None = None, extra: tuple[str, ...] = ()) -> DataFrame:
    """Subset program: seeds(qid, slot, node) -> least (cost, depth) per (qid, [extra], node, mask).

    A state grows along an arc or merges with a state of disjoint mask at its node. ``extra`` keys, such
    as a block id, must be columns of seeds and arcs; states then never leave their block.
    """
    at = ["qid", *extra, "node", "mask"]
    zero = F.struct(F.lit(0).cast("long").alias("cost"), F.lit(0).cast("long").alias("depth"))
    start = seeds.select("qid", *extra, "node", slot_bit(F.col("slot")).alias("mask")).distinct().select(*at, zero.alias("best"))

    def step(f: DataFrame, states: DataFrame) -> DataFrame:
        on = F.col("node") == F.col("src")
        a = arcs
        for x in extra:
            a = a.withColumnRenamed(x, f"arc_{x}")
            on = on & (F.col(x) == F.col(f"arc_{x}"))
        grow = f.join(a, on).select("qid", *extra, F.col("dst").alias("node"), "mask", F.struct((F.col("best.cost") + F.col("w")).alias("cost"), (F.col("best.depth") + F.col("w")).alias("depth")).alias("cand"))
        other = states.select("qid", *extra, "node", F.col("mask").alias("mask2"), F.col("best").alias("best2"))
        both = F.struct((F.col("best.cost") + F.col("best2.cost")).alias("cost"), F.greatest("best.depth", "best2.depth").alias("depth"))
        merge = f.join(other, ["qid", *extra, "node"]).where(F.col("mask").bitwiseAND(F.col("mask2")) == 0).select("qid", *extra, "node", F.col("mask").bitwiseOR(F.col("mask2")).alias("mask"), both.alias("cand"))
        out = grow.unionByName(merge)
        out = out if bound is None else out.where(F.col("cand.cost") <= bound)
        return out.groupBy(*at).agg(F.min("cand").alias("cand"))

    done = _rounds(start, step, at, "best", "steiner")
    return done.select(*at, F.col("best.cost").alias("cost"), F.col("best.depth").alias("depth"))


def tree_topk(graph, queries: DataFrame, k: int, bound: int | None = None) -> DataFrame:
    """Exact answers by tree cost, one per root: qid, rank, root, score, depth."""
    states = steiner_states(graph.arcs, match_slots(graph.keywords, queries), bound)
    full = states.join(F.broadcast(full_masks(queries)), "qid").where("mask = full")
    return rank_answers(full.select("qid", F.col("node").alias("root"), F.col("cost").alias("score"), "depth"), k)


def match_topk(arcs: DataFrame, keywords: DataFrame, queries: DataFrame, k: int, limit: int) -> DataFrame:
    """Answers told apart by root and keyword nodes together, within a reach; score is the sum of distances.

    Distances are kept per keyword node. Slots are joined one at a time at their root, and after each join
    a query keeps the k best partial matches of a root, which the rest of the match cannot reorder.
    """
    seeds = match_slots(keywords, queries).withColumnRenamed("node", "source")
    dist = relax(arcs, seeds.select("source", F.col("source").alias("node"), F.lit(0).cast("long").alias("dist")).distinct(), ("source",), limit)
    per = settle(seeds.join(dist, "source").select("qid", "slot", F.col("node").alias("root"), "source", "dist"), "match")
    sizes = {r["qid"]: r["m"] for r in full_masks(queries).collect()}
    part = per.where("slot = 0").select("qid", "root", F.col("dist").alias("score"), F.col("dist").alias("depth"), F.col("source").alias("matched"))
    best = Window.partitionBy("qid", "root").orderBy("score")
    done = None
    for s in range(max(sizes.values())):
        if s:
            nxt = per.where(F.col("slot") == s).select("qid", "root", "source", "dist")
            part = part.join(nxt, ["qid", "root"]).select("qid", "root", (F.col("score") + F.col("dist")).alias("score"), F.greatest("depth", "dist").alias("depth"), F.concat_ws(",", "matched", "source").alias("matched"))
        part = part.withColumn("nth", F.rank().over(best)).where(F.col("nth") <= k).drop("nth") if s else part
        whole = part.where(F.col("qid").isin([q for q, m in sizes.items() if m == s + 1]))
        done = whole if done is None else done.unionByName(whole)
    order = Window.partitionBy("qid").orderBy("score", "depth", "root", "matched")
    return done.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("qid", "rank", "root", "score", "depth", "matched")
