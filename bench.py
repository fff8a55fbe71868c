"""Headline queries, timed: one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1) names the tables, BENCH_CPUS the local threads. The graph and
its offline artefacts are built first and timed on their own, as they are computed once per graph.
"""

import json
import os
import time
from dataclasses import replace

from pyspark.sql import SparkSession

from graphkw.model import AnnotatedGraph, queries_from
from graphkw.operators import blocks, growth, halo, measures, overlap, threshold
from graphkw.plans.scratch import settle
from graphkw.sources import graphs
from graphkw.sources.tables import load_table

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
K = 5
SIZES = (2, 3, 4)
REACH = 1_500_000  # wider blocks would hold more copies of the graph than the gate below allows


def main() -> None:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}

    def timed(name, f):
        took[name], out = measures.timed(f)
        took[name] = round(took[name], 3)
        return out

    def build():
        g = graphs.timeline_graph(load_table(spark, SF, "events"))
        return AnnotatedGraph(settle(g.nodes, "nodes"), settle(g.edges, "edges"), settle(g.keywords, "keywords"))

    g = timed("graph", build)
    n = max(8, g.nodes.count() // 220)
    n = min(n, 256)
    cores = timed("blocks", lambda: settle(blocks.range_blocks(g, n), "cores"))
    # The reach that a thousand samples ask for, by query size; the blocks are built once, at most REACH wide.
    table = timed("thresholds", lambda: threshold.reach_threshold(threshold.sample_sizes(g, SIZES, K), by=("m",)).collect())
    tau = {r["m"]: r["tau"] for r in table}
    h = timed("halo", lambda: halo.build_halo(g, cores, min(REACH, max(tau.values())), 8.0))
    rho = measures.replication(h).first()["rho"]
    sums = {}
    for m in SIZES:
        q = settle(queries_from(spark, {i: " ".join(f"k{(7 * i + 31 * s + 5) % 100}" for s in range(m)) for i in range(4)}), "asked")
        # Blocks cut back to this size's reach: made once per graph, like the blocks themselves.
        hm = h
        if tau[m] < h.tau:
            cut = halo.restrict_halo(h, tau[m])
            hm = replace(cut, nodes=settle(cut.nodes, "halo_nodes"), edges=settle(cut.edges, "halo_edges"))
        found = timed(f"overlap_m{m}", lambda: settle(overlap.overlap_search(hm, q, K), "found"))
        exact, rounds = timed(f"growth_m{m}", lambda: growth.growth_search(g, cores, q, K))
        floor = timed(f"disjoint_m{m}", lambda: settle(overlap.disjoint_search(g, cores, q, K), "floor"))
        total = {k: d.groupBy().sum("score").first()[0] for k, d in (("overlap", found), ("exact", exact), ("disjoint", floor))}
        split = measures.stage_split(rounds).first()
        sums[m] = {"tau": tau[m], "reach": hm.tau, "rho": round(measures.replication(hm).first()["rho"], 3), "ratio": total["overlap"] / total["exact"], "control": total["disjoint"] / total["exact"], "rounds": split["rounds"], "initial_s": round(split["initial_s"], 3), "growth_s": round(split["growth_s"], 3)}
    q2 = settle(queries_from(spark, {0: "k69 k12", 1: "k5 k77"}), "asked")
    for k in (1, 5, 20):
        timed(f"overlap_k{k}", lambda: measures.consume(overlap.overlap_search(h, q2, k)))
        timed(f"growth_k{k}", lambda: growth.growth_search(g, cores, q2, k))
    # Reading and sending alone; the rest of overlap_k is exploring.
    timed("dispatch", lambda: [measures.consume(d) for d in overlap.dispatch(h, ["k69", "k12", "k5", "k77"])])
    ratio = sum(took[f"overlap_m{m}"] for m in (2, 3, 4)) / sum(took[f"growth_m{m}"] for m in (2, 3, 4))
    print(json.dumps({"metric": "overlap search, 4 queries of 2, 3 and 4 keywords, top 5", "value": round(sum(took[f"overlap_m{m}"] for m in (2, 3, 4)), 3), "unit": "sec", "queries": took, "sf": os.path.basename(SF), "blocks": n, "rho": round(rho, 3), "time_overlap_over_growth": round(ratio, 3), "accuracy": sums, "at": int(time.time())}))
    spark.stop()


if __name__ == "__main__":
    main()
