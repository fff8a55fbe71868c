"""Disjoint cores: a block id for every node. Range blocks where a locality key exists, else balls."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.functions.keys import hex_number
from graphkw.model import AnnotatedGraph
from graphkw.operators.relax import relax
from graphkw.plans.scratch import discard, settle


def hash_blocks(graph: AnnotatedGraph, n: int) -> DataFrame:
    return graph.nodes.select("node", (hex_number(F.col("node")) % n).cast("int").alias("bid"))


def locate(key, bounds: list):
    """Block of a key among ascending inner bounds; the bounds are a literal of n - 1 values."""
    if not bounds:
        return F.lit(0)
    return F.size(F.filter(F.array(*(F.lit(b) for b in bounds)), lambda b: b <= key))


def range_blocks(graph: AnnotatedGraph, n: int, cut: str = "width", order_by: str = "ord") -> DataFrame:
    """Blocks of consecutive keys: equal key widths, or quantiles ('quantile', approximate beyond memory)."""
    key = F.col(order_by)
    if cut == "width":
        lo, hi = graph.nodes.agg(F.min(key), F.max(key)).first()
        bid = F.floor((key - lo) * n / (hi - lo + 1)) if lo is not None else F.lit(0)
    else:
        cuts = graph.nodes.select(F.percentile_approx(key, [i / n for i in range(1, n)], 10 * n)).first()[0] if n > 1 else []
        bid = locate(key, sorted(set(cuts or [])))
    return graph.nodes.select("node", F.coalesce(bid, hex_number(F.col("node")) % n).cast("int").alias("bid"))


def ball_blocks(graph: AnnotatedGraph, n: int, seeds_per_block: int = 8) -> DataFrame:
    """Multi-source regions around many seeds, packed into n blocks of nearly equal size.

    Seeds are the nodes of least hash; each node joins its nearest seed (ties: least seed). Regions are
    packed in descending size to the lightest block on the driver: there are n * seeds_per_block of them.
    """
    seeds = graph.nodes.select("node").orderBy(F.md5("node"), "node").limit(n * seeds_per_block)
    start = seeds.select("node", F.lit(0).cast("long").alias("dist"), F.col("node").alias("seed"))
    near = settle(relax(graph.arcs, start, (), tag="seed"), "balls")
    load, home = [0] * n, {}
    for r in near.groupBy("seed").count().orderBy(F.desc("count"), "seed").collect():  # at most n * seeds_per_block rows
        b = min(range(n), key=lambda i: (load[i], i))
        home[r["seed"]] = b
        load[b] += r["count"]
    packed = graph.nodes.sparkSession.createDataFrame(list(home.items()) or [("", 0)], "seed string, home int")
    out = graph.nodes.join(near, "node", "left").join(F.broadcast(packed), "seed", "left")
    return out.select("node", F.coalesce("home", hex_number(F.col("node")) % n).cast("int").alias("bid"))


def components(graph: AnnotatedGraph, most: int = 200) -> DataFrame:
    """(node, component): least node id of each connected component, by label spreading with shortcuts."""
    arcs = graph.arcs if not graph.directed else graph.arcs.unionByName(graph.arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
    now = settle(graph.nodes.select("node", F.col("node").alias("component"), F.lit(True).alias("fresh")), "components")
    for _ in range(most):
        if now.where("fresh").isEmpty():
            return now.select("node", "component")
        near = now.select(F.col("node").alias("src"), "component").join(arcs, "src").groupBy(F.col("dst").alias("node")).agg(F.min("component").alias("c"))
        hooked = now.join(near, "node", "left").select("node", F.least("component", F.coalesce("c", "component")).alias("c1"), F.col("component").alias("old"))
        jump = hooked.select(F.col("node").alias("c1"), F.col("c1").alias("c2"))
        nxt = settle(hooked.join(jump, "c1").select("node", F.least("c1", "c2").alias("component"), (F.least("c1", "c2") < F.col("old")).alias("fresh")), "components")
        discard(now)
        now = nxt
    raise RuntimeError("components: too many rounds")


def component_blocks(graph: AnnotatedGraph, n: int) -> DataFrame:
    """Whole components, dealt to n blocks by hash of their least node."""
    return components(graph).select("node", (hex_number(F.col("component")) % n).cast("int").alias("bid"))


def assign_blocks(graph: AnnotatedGraph, n: int, how: str = "range", **more) -> DataFrame:
    """cores(node, bid): every node in exactly one block."""
    return {"hash": hash_blocks, "range": range_blocks, "ball": ball_blocks, "components": component_blocks}[how](graph, n, **more)
