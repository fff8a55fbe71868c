"""The hand-checked graph: expected answers worked by brute force over all edge subsets."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from graphkw.model import AnnotatedGraph, check_graph, queries_from
from graphkw.operators import blocks, dense, growth, halo, overlap, relax, threshold
from graphkw.operators.search import KeywordSearch
from graphkw.operators.wide import wide_search
from graphkw.plans.planner import choose
from graphkw.sources.graphs import TOY_EDGES, TOY_KEYWORDS, toy_graph

ASKED = ["red blue", "red green blue", "alpha omega", "green", "unknown red"]
TREE = {0: [(3, "a2"), (3, "c2"), (3, "a1"), (3, "a3"), (3, "c1")], 1: [(3, "c2"), (3, "c1"), (3, "c3"), (6, "b3"), (7, "c4")], 2: [(18, "b3"), (18, "b1"), (18, "c1"), (18, "c2"), (18, "a3")], 3: [(0, "b2"), (0, "c3"), (1, "b1"), (1, "c2"), (3, "b3")]}
PATHS = TREE | {1: [(3, "c3"), (4, "c2"), (6, "c1"), (8, "a3"), (9, "b3")]}


@pytest.fixture(scope="module")
def toy(spark):
    g = toy_graph(spark)
    return g, g.nodes.select("node", F.col("ord").cast("int").alias("bid")), queries_from(spark, ASKED)


def got(answers):
    out = {}
    for r in answers.orderBy("qid", "rank").collect():
        out.setdefault(r["qid"], []).append((r["score"] // 100_000, r["root"]))
    return out


def brute(asked: str) -> dict[str, int]:
    """Least tree cost per root over all edge subsets, as connected sets that hold the root and every keyword."""
    edges = [(e[:2], e[2:], w) for e, w in TOY_EDGES.items()]
    words = asked.split()
    best: dict[str, int] = {}
    for n in range(6):
        for some in itertools.combinations(edges, n):
            cost = sum(w for _, _, w in some)
            ids = {x for a, b, _ in some for x in (a, b)}
            sets = [{x} for x in TOY_KEYWORDS] if not some else [ids]
            for s in sets:
                if len(s) != n + 1:
                    continue
                seen, todo = set(), [next(iter(s))]
                while todo:
                    v = todo.pop()
                    if v not in seen:
                        seen.add(v)
                        todo += [b if a == v else a for a, b, _ in some if v in (a, b)]
                if seen == s and all(any(w in TOY_KEYWORDS.get(x, "").split() for x in s) for w in words):
                    for r in s:
                        best[r] = min(cost, best.get(r, 1 << 30))
    return best


def test_exact_engines_agree_with_the_worked_answers(toy):
    g, cores, q = toy
    assert got(relax.tree_topk(g, q, 5)) == TREE
    assert got(overlap.central_search(g, q)) == TREE
    assert got(relax.paths_topk(relax.keyword_distances(g.arcs, g.keywords, q), q, 5)) == PATHS
    assert got(overlap.central_search(g, q, score="paths")) == PATHS


def test_brute_force(toy):
    for qid in (0, 1, 3):
        best = sorted(brute(ASKED[qid]).values())[:5]
        assert best == [s for s, _ in TREE[qid]]


def test_growth_needs_a_round_per_border(toy):
    g, cores, q = toy
    answers, rounds = growth.growth_search(g, cores, q)
    assert got(answers) == TREE
    assert rounds.agg(F.max("round")).first()[0] == 2  # rooted in an end block: three blocks, two rounds
    assert got(growth.growth_search(g, cores, q, score="paths", bound=False)[0]) == PATHS
    assert 2 not in got(growth.growth_search(g, cores, q, max_rounds=0)[0])


def test_growth_closes_no_more_than_its_first_bounds_allow(toy):
    g, cores, _ = toy
    q = queries_from(g.nodes.sparkSession, ["green", "red blue"])
    exact = {0: TREE[3][:2], 1: TREE[0][:2]}
    free = growth.growth_search(g, cores, q, 2, bound=False)[1].collect()[0]
    for engine in ("kernel", "relational"):
        answers, rounds = growth.growth_search(g, cores, q, 2, engine=engine)
        first = rounds.orderBy("round").collect()[0]
        assert got(answers) == exact
        assert first["new_full"] + first["partials"] < free["new_full"] + free["partials"]


def test_overlap_errs_to_one_side_and_adapts(toy):
    g, cores, q = toy
    at4 = overlap.overlap_search(halo.build_halo(g, cores, 400_000), q)
    assert got(at4)[1] == [(3, "c2"), (3, "c1"), (3, "c3"), (7, "c4"), (9, "b3")]
    certified = {r["qid"]: r["certified"] for r in overlap.certify(at4, 400_000, 5).collect()}
    assert certified == {0: True, 1: False, 3: True}
    h7 = halo.build_halo(g, cores, 700_000)
    assert got(overlap.overlap_search(h7, q))[1] == TREE[1]
    assert got(overlap.overlap_search(h7, q, engine="relational")) == got(overlap.overlap_search(h7, q, prune=True))
    answers, reach, proof = overlap.adaptive_search(g, cores, q, 400_000)
    assert got(answers)[1] == TREE[1] and reach == 900_000
    sure = {r["qid"] for r in proof.where("certified").collect()}
    assert {0, 1, 3} <= sure and all(got(answers)[i] == TREE[i] for i in sure)


def test_bounded_overlap_equals_the_whole_reach(toy):
    g, cores, q = toy
    whole = got(overlap.overlap_search(halo.build_halo(g, cores, 700_000), q))
    bounds = overlap.kth_scores(overlap.disjoint_search(g, cores, q), 5)
    assert 3 in bounds and 2 not in bounds
    assert got(overlap.bounded_overlap(g, cores, q, 700_000, 5, bounds)) == whole


def test_disjoint_blocks_miss_crossing_answers(toy):
    g, cores, q = toy
    d = got(overlap.disjoint_search(g, cores, q))
    assert d[1] == [(3, "c2"), (3, "c1"), (3, "c3"), (7, "c4")] and 2 not in d and 4 not in d


def test_distinct_trees(toy):
    g, _, q = toy
    assert got(overlap.central_search(g, q, distinct="tree"))[1][0] == (3, "c2")
    trees = overlap.central_search(g, q, distinct="tree").where("qid = 1")
    assert trees.select("tree_key").distinct().count() == trees.count()


def test_central_search_beyond_one_worker(toy):
    g, _, q = toy
    wide = lambda **more: overlap.central_search(g, q, max_rows=5, **more)
    assert got(wide()) == TREE
    assert got(wide(score="paths")) == PATHS
    one = overlap.central_search(g, q, distinct="tree")
    key = lambda df: sorted((r["qid"], r["rank"], r["root"], r["score"], r["depth"], r["tree_key"]) for r in df.collect())
    assert key(wide(distinct="tree")) == key(one)
    assert wide_search(g, queries_from(g.nodes.sparkSession, ["unknown red"]), 5, n=3).isEmpty()


def test_array_halos_agree_with_joins(toy):
    g, cores, _ = toy
    numbered = relax.number_graph(g)
    rows = lambda df: sorted(map(tuple, df.collect()))
    for tau in (0, 400_000, 700_000):
        joined, arrays = halo.build_halo(g, cores, tau), halo.build_halo(g, cores, tau, numbered=numbered)
        assert rows(arrays.nodes) == rows(joined.nodes) and rows(arrays.edges) == rows(joined.edges)
    with pytest.raises(halo.TooMuchOverlap):
        halo.build_halo(g, cores, 700_000, 1.5, numbered=numbered)
    assert relax.number_graph(g, max_rows=3) is None


def test_halos(toy):
    g, cores, _ = toy
    h = halo.build_halo(g, cores, 700_000)
    outside = {(r["bid"], r["node"]): r["halo_dist"] // 100_000 for r in h.nodes.where("halo_dist > 0").collect()}
    assert outside == {(0, "b1"): 4, (0, "b2"): 5, (0, "b3"): 6, (1, "a1"): 7, (1, "a2"): 5, (1, "a3"): 4, (1, "a4"): 7, (1, "c1"): 3, (1, "c2"): 5, (1, "c3"): 6, (2, "b1"): 5, (2, "b2"): 6, (2, "b3"): 3, (2, "b4"): 6}
    small = halo.restrict_halo(h, 400_000)
    assert small.nodes.count() == halo.build_halo(g, cores, 400_000).nodes.count()
    with pytest.raises(halo.TooMuchOverlap):
        halo.build_halo(g, cores, 700_000, 1.5)


def test_blocks_partition_the_nodes(toy):
    g, _, _ = toy
    for how in ("hash", "range", "ball", "components"):
        c = blocks.assign_blocks(g, 3, how)
        assert c.count() == 12 and c.select("node").distinct().count() == 12
        assert c.where("bid < 0 or bid > 2").isEmpty()


def test_graph_rules(toy):
    assert check_graph(toy[0]).agg(F.sum("n")).first()[0] == 0


def test_planner():
    assert choose(10, 10, 1.0, 5, 2).method == "exact"
    assert choose(10**7, 10**7, 9.0, 5, 2).method == "growth"
    assert choose(10**7, 10**7, 1.5, 10**5, 2).method == "overlap-kernel"
    assert choose(10**7, 10**7, 1.5, 10**8, 2).method == "overlap-relational"


def test_packed_samples_agree_with_joins(toy):
    g, cores, q = toy
    joined = relax.keyword_distances(g.arcs, g.keywords, q)
    dealt = relax.dealt_distances(g, q)
    assert sorted(map(tuple, dealt.collect())) == sorted((r["label"], r["node"], r["dist"]) for r in joined.collect())
    assert relax.dealt_distances(g, q, max_rows=3) is None
    for group in (3, 4096):
        assert got(relax.packed_paths_topk(dealt, q, 5, group)) == PATHS
    whole = threshold.sample_longest(g, q, 5)
    assert sorted(map(tuple, whole.collect())) == sorted(map(tuple, threshold.sample_longest(g, q, 5, engine="relational").collect()))
    part = threshold.portion(g, cores, [0, 1])
    assert part.nodes.count() == 8 and check_graph(part).agg(F.sum("n")).first()[0] == 0
    assert threshold.sample_longest(part, q, 1, "max_topk").count() >= 1
    with pytest.raises(ValueError):
        threshold.sample_longest(g, q, 5, score="tree", max_rows=3)


def test_array_samples_agree_with_joins(toy):
    g, _, q = toy
    want = {i: [s for s, _ in rows] for i, rows in PATHS.items()}
    for group in (3, 4096):
        rows = relax.array_paths_topk(g, q, 5, nodes_per_group=group).orderBy("qid", "rank").collect()
        assert {i: [r["score"] // 100_000 for r in rows if r["qid"] == i] for i in want} == want and {r["qid"] for r in rows} == set(want)
    one = AnnotatedGraph(g.nodes, g.edges, g.keywords, True)
    joined = relax.paths_topk(relax.keyword_distances(one.arcs, one.keywords, q), q, 5)
    keep = lambda df: sorted((r["qid"], r["rank"], r["score"], r["depth"]) for r in df.collect())
    assert keep(relax.array_paths_topk(one, q, 5)) == keep(joined)
    assert relax.array_paths_topk(g, q, 5, max_rows=3) is None


def scattered(spark, n=240):
    """A ring with chords, six keywords of which the last two are rare, and one node that has no edge."""
    draw = random.Random(5)
    name = lambda i: f"n{i:03d}"
    pairs = {(i, (i + 1) % n) for i in range(n)} | {tuple(draw.sample(range(n), 2)) for _ in range(n // 6)}
    edges = {(min(name(a), name(b)), max(name(a), name(b))): draw.randint(1, 1000) for a, b in pairs}
    kws = [(name(i), draw.choice("pqrs")) for i in range(n) if draw.random() < 0.3] + [(name(3), "t"), (name(n // 2), "u"), ("alone", "p"), ("alone", "q")]
    nodes = spark.createDataFrame([(name(i), "x", i) for i in range(n)] + [("alone", "x", n)], "node string, kind string, ord long")
    return AnnotatedGraph(nodes, spark.createDataFrame([(a, b, w) for (a, b), w in edges.items()], "a string, b string, w long"), spark.createDataFrame(kws, "node string, kw string"))


@pytest.mark.parametrize("score", ["tree", "paths"])
def test_search_deals_only_what_answers_can_hold(spark, score):
    g = scattered(spark)
    q = queries_from(spark, {0: "p", 1: "p q", 2: "q r s", 3: "t u", 4: "p t", 5: "p none"})
    rows = lambda df: sorted(map(tuple, df.collect()))
    tells = []
    for reach in ({1: 300, 2: 900, 3: 900}, {1: 100, 2: 2500, 3: 2500})[score == "paths" :]:
        found = {}
        for most in (0, 10_000):  # by joins over whole blocks, and by arrays
            s = KeywordSearch(g, max_replication=100.0, max_edges=most).blocks(12)
            s.k, s.reach = 4, reach
            found[most] = rows(s.search(q, score=score))
        assert found[0] == found[10_000]
        near, bounds = s.candidates(q, 4, "root")
        tells.append(set(bounds))
        assert all(bounds[r[0]] >= r[3] for r in found[0] if r[0] in bounds)
        part = halo.part_of_halo(g, s.halo, reach[2], near.where("qid = 1"), bounds[1])
        assert 0 < part.nodes.count() < s.halo.nodes.count() // 4 and part.edges.count() < s.halo.edges.count() // 4
    assert {0, 1} <= tells[0] and 5 not in tells[-1] and (score == "paths" or tells[0] < tells[1])  # some have no bound


def test_threshold_feeds_the_blocks_that_are_searched(toy):
    g, cores, q = toy
    s = KeywordSearch(g, max_replication=4.0).blocks(3).thresholds((1, 2, 3), k=2, s=40)
    assert set(s.reach) == {1, 2, 3} and s.reach[1] <= s.reach[3] and s.reach_of(5) == s.reach[3]
    answers = s.search(q, k=2)
    exact = {k: v[:2] for k, v in TREE.items()}
    for qid, rows in got(answers).items():
        assert all(a >= b for (a, _), (b, _) in zip(rows, exact[qid]))
    sure = {r["qid"] for r in s.certified(answers).where("certified").collect()}
    assert sure and all(got(answers)[i] == exact[i] for i in sure)
    tight = KeywordSearch(g, max_replication=1.01).blocks(3).thresholds((2, 3), k=2, s=40)
    refused = got(tight.search(q, k=2))
    assert tight.decision.method == "growth" and refused == {k: v for k, v in exact.items()}


def test_samples_in_blocks_agree_with_joins(toy, spark):
    g, _, q = toy
    keep = lambda df: sorted((r["qid"], r["rank"], r["score"], r["depth"]) for r in df.collect())
    ring = scattered(spark)
    asked = queries_from(spark, {0: "p", 1: "p q", 2: "q r s", 3: "t u", 4: "p q r s", 5: "p none"})
    for graph, ask, k in ((g, q, 2), (ring, asked, 4)):
        want = keep(relax.paths_topk(relax.keyword_distances(graph.arcs, graph.keywords, ask), ask, k))
        for block, first in ((5, 1), (40, 2), (1000, 12)):
            shipped = dense.ship_graph(graph, span=16)
            found, rest = dense.dense_topk(graph, shipped, ask, k, block, first)
            got = [] if found is None else keep(found)
            assert got == [r for r in want if r[0] not in rest]
            assert block < 1000 or not [r for r in want if r[0] in rest and r[1] == k]
    whole = threshold.sample_longest(ring, asked, 4)
    assert sorted(map(tuple, whole.collect())) == sorted(map(tuple, threshold.sample_longest(ring, asked, 4, numbered=dense.ship_graph(ring)).collect()))
    assert dense.ship_graph(g, max_rows=3) is None
