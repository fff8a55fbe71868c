"""The registered queries: every method, variant, baseline, measure and workload on fixed inputs.

Times are taken by ``bench.py``. ``REGISTRY`` maps a name to its callable and its DuckDB SQL (None where
SQL does not express it; such queries are covered by tests).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphkw import oracles as o
from graphkw.functions.keys import display_weight
from graphkw.model import AnnotatedGraph, describe_graph, match_slots, queries_from
from graphkw.operators import blocks, growth, halo, measures, overlap, rank, relax, threshold
from graphkw.operators.search import KeywordSearch
from graphkw.plans.scratch import settle
from graphkw.sources import graphs, markup
from graphkw.sources.tables import load_table

K = 5
BLOCKS = 64
REACH = 1_500_000
NEAR = 300_000
ASKED = {0: "k69 k12", 1: "k69 k12 k33", 2: "k5 k77", 3: "k1 k42 k7"}
PAIR = {0: "k69 k12", 2: "k5 k77"}
SAMPLES = 1000
#: Query sizes whose thresholds are estimated.
SIZES = (2, 4, 6, 8)

REGISTRY: dict[str, tuple] = {}


def registered(sql: str | None = None, name: str | None = None):
    def keep(f):
        REGISTRY[name or f.__name__] = (f, sql)
        return f

    return keep


def timeline(spark: SparkSession, sf: str, **more) -> AnnotatedGraph:
    """The flagship graph with its parts written once, so that loops do not rebuild them."""
    g = graphs.timeline_graph(load_table(spark, sf, "events"), **more)
    return AnnotatedGraph(settle(g.nodes, "nodes"), settle(g.edges, "edges"), settle(g.keywords, "keywords"), g.directed)


def range_cores(g: AnnotatedGraph, n: int = BLOCKS) -> DataFrame:
    return settle(blocks.range_blocks(g, n), "cores")


def flat(answers: DataFrame) -> DataFrame:
    return answers.select("qid", F.col("rank").cast("int").alias("rank"), "root", "score", "depth")


# ---- graphs -------------------------------------------------------------------------------------


@registered(o.sql(o.G1, body="select node, kind, ord from nodes"))
def g1_nodes(spark, sf):
    return graphs.timeline_graph(load_table(spark, sf, "events")).nodes


@registered(o.sql(o.G1, body="select a, b, w from edges"))
def g1_edges(spark, sf):
    return graphs.timeline_graph(load_table(spark, sf, "events")).edges


@registered(o.sql(o.G1, body="select node, kw from kws"))
def g1_keywords(spark, sf):
    return graphs.timeline_graph(load_table(spark, sf, "events")).keywords


@registered(o.sql(o.G1B, body="select a, b, w from edges"))
def g1b_edges(spark, sf):
    return graphs.timeline_graph(load_table(spark, sf, "events"), user_days=False).edges


@registered(o.sql(o.G2, body="select a, b, w from edges"))
def g2_edges(spark, sf):
    return graphs.trade_graph(spark, sf).edges


@registered(o.sql(o.G3, body="select a, b, w from edges"))
def g3_edges(spark, sf):
    return graphs.trade_graph(spark, sf, fine=True).edges


@registered(o.sql(o.G5, body="select a, b, w from edges"))
def g5_edges(spark, sf):
    return graphs.link_graph(load_table(spark, sf, "pages")).edges


@registered(o.sql(o.G6, body="select a, b, w from edges"))
def g6_edges(spark, sf):
    return graphs.thread_graph(load_table(spark, sf, "conversations"), load_table(spark, sf, "documents")).edges


@registered()
def g4_elements(spark, sf):
    return markup.elements(load_table(spark, sf, "pages")).select("page_id", "pos", "parent", "tag", "href")


@registered()
def g7_edges(spark, sf):
    return graphs.vector_graph(load_table(spark, sf, "embeddings")).edges


@registered(o.sql(o.G1, body="select count(*) n, min(w) lightest, max(w) heaviest, cast(sum(w) as bigint) total, cast(cast(max(w) as decimal(18, 6)) / 1000000 as varchar) shown from edges").replace("cast(cast(max(w) as decimal(18, 6)) / 1000000 as varchar)", "printf('%.6f', max(w) / 1000000.0)"))
def weights_check(spark, sf):
    e = graphs.timeline_graph(load_table(spark, sf, "events")).edges
    return e.agg(F.count(F.lit(1)).alias("n"), F.min("w").alias("lightest"), F.max("w").alias("heaviest"), F.sum("w").alias("total"), F.max(display_weight(F.col("w"))).cast("string").alias("shown"))


@registered(o.sql(o.G1, "dg as (select src, count(*) d from arcs group by 1)", body="select 'nodes' measure, count(*)::bigint value from nodes union all select 'arcs', sum(d)::bigint from dg union all select 'max_degree', max(d) from dg union all select 'hubs', count(*) filter (d > 100) from dg union all select 'keywords', count(distinct kw) from kws union all select 'annotations', count(*) from kws"))
def degree_stats(spark, sf):
    return describe_graph(graphs.timeline_graph(load_table(spark, sf, "events")))


# ---- exact searches -----------------------------------------------------------------------------


@registered(o.sql(o.G1, o.asked(PAIR), o.distances(limit=NEAR), body="select label, node, dist from d"))
def x1_distances(spark, sf):
    g = timeline(spark, sf)
    return relax.keyword_distances(g.arcs, g.keywords, queries_from(spark, PAIR), NEAR)


@registered(o.sql(o.G1, o.asked(PAIR), o.steiner(K, 500_000), body=o.ANSWERS))
def x2_tree_topk(spark, sf):
    return flat(relax.tree_topk(timeline(spark, sf), queries_from(spark, PAIR), K, 500_000))


@registered(o.sql(o.G1, o.asked(PAIR), o.distances(limit=500_000), o.paths(K), body=o.ANSWERS))
def x3_paths_topk(spark, sf):
    g, q = timeline(spark, sf), queries_from(spark, PAIR)
    return flat(relax.paths_topk(relax.keyword_distances(g.arcs, g.keywords, q, 500_000), q, K))


@registered(o.sql(o.G1, o.asked(ASKED), o.steiner(1), body=o.ANSWERS))
def m23_min_answer(spark, sf):
    return flat(overlap.central_search(timeline(spark, sf), queries_from(spark, ASKED), 1))


@registered()
def m22_distinct_tree(spark, sf):
    return overlap.central_search(timeline(spark, sf), queries_from(spark, ASKED), K, distinct="tree").select("qid", "rank", "root", "score", "depth", "tree_key")


@registered(o.sql(o.G1, o.asked(PAIR), "sd(label, source, node, dist) using key (label, source, node) as (select kw, node, node, 0::bigint from kws where kw in (select kw from q) union select n.label, n.source, n.node, n.dist from (select sd.label, sd.source, arcs.dst node, min(sd.dist + arcs.w) dist from sd join arcs on sd.node = arcs.src group by 1, 2, 3) n left join recurring.sd r on r.label = n.label and r.source = n.source and r.node = n.node where (r.dist is null or n.dist < r.dist) and n.dist <= 300000)", "mt as (select a.qid, x.node root, x.dist + y.dist score, greatest(x.dist, y.dist) depth, x.source || ',' || y.source matched from q a join q b on a.qid = b.qid and a.slot = 0 and b.slot = 1 join sd x on x.label = a.kw join sd y on y.label = b.kw and y.node = x.node)", body=f"select * from (select qid, cast(row_number() over (partition by qid order by score, depth, root, matched) as integer) rank, root, score, depth, matched from mt) where rank <= {K}"))
def m22_match(spark, sf):
    g = timeline(spark, sf)
    return relax.match_topk(g.arcs, g.keywords, queries_from(spark, PAIR), K, NEAR)


@registered(o.sql(o.G1, "q(qid, slot, kw) as (values (0, 0, 'k6'), (0, 1, 'k12'))", "m as (select qid, count(*) m, bit_or(1 << slot) full_mask from q group by 1)", o.steiner(K, 100_000, "select distinct q.qid, kws.node, 1 << q.slot mask from kws join q on starts_with(kws.kw, q.kw)"), body=o.ANSWERS))
def p8_prefix_search(spark, sf):
    g, q = timeline(spark, sf), queries_from(spark, {0: "k6 k12"})
    states = relax.steiner_states(g.arcs, match_slots(g.keywords, q, "prefix"), 100_000)
    return flat(rank.rank_answers(growth.full_answers(states, relax.full_masks(q), "tree"), K))


# ---- offline: samples, threshold, blocks, halos ---------------------------------------------------


@registered(o.sql(o.G1, o.samples(3, 50), body="select qid, cast(slot as integer) slot, kw from q"))
def m1_sample_queries(spark, sf):
    return threshold.sample_queries(timeline(spark, sf), 3, 50)


def _samples(spark, sf, m=2, s=SAMPLES, first=0):
    g = timeline(spark, sf)
    q = threshold.sample_queries(g, m, s, first_qid=first)
    return settle(threshold.sample_longest(g, settle(q, "samples_asked"), K), "samples")


def _sampled(*more: str, body: str, m: int = 2) -> str:
    return o.sql(o.G1, o.samples(m, SAMPLES), o.distances(), o.paths(K), f"sm as (select qid, depth longest from ans where rank = {K})", *more, body=body)


@registered(_sampled(body="select qid, longest from sm"))
def m4_longest(spark, sf):
    return _samples(spark, sf)


@registered(_sampled(body="select count(*) n, round(avg(longest), 3) mu, round(stddev_samp(longest), 3) sigma, cast(ceil(avg(longest) + 3 * stddev_samp(longest)) as bigint) tau from sm"))
def m5_threshold(spark, sf):
    return threshold.reach_threshold(_samples(spark, sf)).select("n", F.round("mu", 3).alias("mu"), F.round("sigma", 3).alias("sigma"), "tau")


@registered(_sampled("r as (select min(longest) lo, greatest(1, max(longest) - min(longest)) wide, count(*) n from sm)", "c as (select cast(least(9, floor((longest - lo) * 10 / wide)) as integer) bucket, count(*) n from sm, r group by 1)", "f as (select cast(i as integer) bucket, coalesce(c.n, 0) n, coalesce(c.n, 0) / (select n from r) ratio from range(10) t(i) left join c on c.bucket = i)", body="select bucket, n, round(ratio, 9) ratio, round(avg(ratio) over (order by bucket rows between 1 preceding and 1 following), 9) smoothed from f"))
def m6_histogram(spark, sf):
    return threshold.longest_histogram(_samples(spark, sf), 10).select("bucket", "n", F.round("ratio", 9).alias("ratio"), F.round("smoothed", 9).alias("smoothed"))


@registered(_sampled("z as (select avg(longest) mu, stddev_samp(longest) sd from sm)", body="select count(*) n, round(avg((abs(longest - mu) <= sd)::int), 6) within1, round(avg((abs(longest - mu) <= 2 * sd)::int), 6) within2, round(avg((abs(longest - mu) <= 3 * sd)::int), 6) within3 from sm, z"))
def c10_normality(spark, sf):
    return measures.normality(_samples(spark, sf)).select("n", *(F.round(f"within{z}", 6).alias(f"within{z}") for z in (1, 2, 3)))


@registered(_sampled(body="select longest, round(count(*) over (order by longest range between unbounded preceding and current row) / (select count(*) from sm), 9) share from sm").replace("select longest, round", "select distinct longest, round"))
def n5_cumulative(spark, sf):
    return threshold.cumulative(_samples(spark, sf)).select("longest", F.round("share", 9).alias("share"))


TAU = "cast(ceil(avg(longest) + 3 * stddev_samp(longest)) as bigint) tau"


def _per_size(body: str, *more: str, first: int = 0, sizes: tuple[int, ...] = SIZES) -> str:
    """One select per query size over sm(qid, longest), all united; ``{m}`` stands for the size."""
    one = lambda m: o.sql(o.G1, o.samples(m, SAMPLES, first), o.distances(), o.paths(K), f"sm as (select qid, depth longest from ans where rank = {K})", *more, body=body.replace("{m}", str(m)))
    return " union all ".join(f"select * from ({one(m)})" for m in sizes)


def _sizes(spark, sf, sizes=SIZES, first=0):
    return settle(threshold.sample_sizes(timeline(spark, sf), sizes, K, SAMPLES, first), "samples")


@registered(_per_size(f"select {{m}} m, count(*) n, round(avg(longest), 3) mu, round(stddev_samp(longest), 3) sigma, {TAU} from sm"))
def w1_threshold(spark, sf):
    """The reach by query size, from a thousand samples each."""
    t = threshold.reach_threshold(_sizes(spark, sf), by=("m",))
    return t.select("m", "n", F.round("mu", 3).alias("mu"), F.round("sigma", 3).alias("sigma"), "tau")


@registered(_per_size("select {m} m, bucket, n, round(ratio, 9) ratio, round(avg(ratio) over (order by bucket rows between 1 preceding and 1 following), 9) smoothed from f", "r as (select min(longest) lo, greatest(1, max(longest) - min(longest)) wide, count(*) n from sm)", "c as (select cast(least(19, floor((longest - lo) * 20 / wide)) as integer) bucket, count(*) n from sm, r group by 1)", "f as (select cast(i as integer) bucket, coalesce(c.n, 0) n, coalesce(c.n, 0) / (select n from r) ratio from range(20) t(i) left join c on c.bucket = i)"))
def w1_hist(spark, sf):
    """Distribution of the longest paths for each query size."""
    s, out = _sizes(spark, sf), None
    for m in SIZES:
        h = threshold.longest_histogram(s.where(F.col("m") == m)).select(F.lit(m).alias("m"), "bucket", "n", F.round("ratio", 9).alias("ratio"), F.round("smoothed", 9).alias("smoothed"))
        out = h if out is None else out.unionByName(h)
    return out


@registered(_per_size("select {m} m, count(*) n, round(avg(p3) / pow(avg(p2), 1.5), 6) skewness, round(avg(p4) / pow(avg(p2), 2) - 3, 6) kurtosis, round(avg((abs(longest - mu) <= sd)::int), 6) within1, round(avg((abs(longest - mu) <= 2 * sd)::int), 6) within2, round(avg((abs(longest - mu) <= 3 * sd)::int), 6) within3 from (select longest, mu, sd, pow(longest - mu, 2) p2, pow(longest - mu, 3) p3, pow(longest - mu, 4) p4 from sm, z)", "z as (select avg(longest) mu, stddev_samp(longest) sd from sm)"))
def w1_normality(spark, sf):
    """How normal the longest paths are: skewness, excess kurtosis, shares within 1, 2 and 3 deviations."""
    s, out = _sizes(spark, sf), None
    for m in SIZES:
        n = measures.normality(s.where(F.col("m") == m)).select(F.lit(m).alias("m"), "n", *(F.round(c, 6).alias(c) for c in ("skewness", "kurtosis", "within1", "within2", "within3")))
        out = n if out is None else out.unionByName(n)
    return out


@registered()
def m17_from_threshold(spark, sf):
    """Overlap search with the reach that the samples of each query size ask for, and what is certain of it."""
    s = KeywordSearch(timeline(spark, sf), 8.0).blocks(BLOCKS).thresholds((2, 3), K)
    answers = settle(s.search(queries_from(spark, ASKED)), "answers")
    return answers.join(s.certified(answers).select("qid", "certified"), "qid").select("qid", F.col("rank").cast("int").alias("rank"), "root", "score", "depth", "reach", "certified")


@registered()
def w1_ks(spark, sf):
    """Largest distance of each size's samples from the normal of the same mean and deviation."""
    s = _sizes(spark, sf)
    return spark.createDataFrame([(m, measures.ks_distance(s.where(F.col("m") == m))) for m in SIZES], "m int, ks double")


HELD = " union all ".join(f"select {m} m, tau, n, covered from (with a as ({o.sql(o.G1, o.samples(m, SAMPLES), o.distances(), o.paths(K), body=f'select {TAU} from ans_k').replace('ans_k', f'(select depth longest from ans where rank = {K})')}), h as ({o.sql(o.G1, o.samples(m, SAMPLES, SAMPLES), o.distances(), o.paths(K), body=f'select depth longest from ans where rank = {K}')}) select max(tau) tau, count(*) n, round(avg((longest <= tau)::int), 6) covered from a, h)" for m in (2, 4))


@registered(HELD)
def c6_heldout(spark, sf):
    """Coverage of the estimated reach on a thousand other queries of the same size (nominal 0.997)."""
    g, out = timeline(spark, sf), None
    numbered = threshold.as_numbers(g)
    learnt = settle(threshold.sample_sizes(g, (2, 4), K, SAMPLES, numbered=numbered), "samples")
    held = settle(threshold.sample_sizes(g, (2, 4), K, SAMPLES, SAMPLES, numbered=numbered), "samples")
    for r in threshold.reach_threshold(learnt, by=("m",)).collect():  # a row per size
        row = measures.coverage(held.where(F.col("m") == r["m"]), r["tau"]).select(F.lit(r["m"]).alias("m"), F.lit(r["tau"]).alias("tau"), "n", F.round("covered", 6).alias("covered"))
        out = row if out is None else out.unionByName(row)
    return out


@registered(o.sql(o.G1, body=f"select node, cast({o.hexnum('node')} % {BLOCKS} as integer) bid from nodes"))
def m7_hash_blocks(spark, sf):
    return blocks.hash_blocks(timeline(spark, sf), BLOCKS)


@registered(o.sql(o.G1, o.cores(BLOCKS), body="select node, bid from cores"))
def m8_range_blocks(spark, sf):
    return blocks.range_blocks(timeline(spark, sf), BLOCKS)


@registered()
def m9_ball_blocks(spark, sf):
    return blocks.ball_blocks(timeline(spark, sf), 8)


@registered(o.sql(o.G1, "cp(node, c) using key (node) as (select node, node from nodes union select n.node, n.c from (select arcs.dst node, min(cp.c) c from cp join arcs on cp.node = arcs.src group by 1) n join recurring.cp r on r.node = n.node where n.c < r.c)", body="select node, c component from cp"))
def m10_components(spark, sf):
    return blocks.components(timeline(spark, sf))


@registered(o.sql(o.G1, o.cores(BLOCKS), o.halo(REACH), body="select bid, node, dist halo_dist from h"))
def m11_halo(spark, sf):
    g = timeline(spark, sf)
    return halo.build_halo(g, range_cores(g), REACH, 8.0).nodes


@registered(o.sql(o.G1, o.cores(BLOCKS), o.halo(500_000), "he as (select x.bid, a, b, w from edges join h x on x.node = a join h y on y.node = b and y.bid = x.bid)", body="select bid, a, b, w from he"))
def m12_restrict(spark, sf):
    g = timeline(spark, sf)
    return halo.restrict_halo(halo.build_halo(g, range_cores(g), REACH, 8.0), 500_000).edges


# ---- online -------------------------------------------------------------------------------------


def _halo(spark, sf, reach=REACH, n=BLOCKS):
    g = timeline(spark, sf)
    return g, range_cores(g, n), halo.build_halo(g, range_cores(g, n), reach, 8.0)


BLOCK_SQL = (o.G1, o.asked(ASKED), o.cores(BLOCKS), o.halo(REACH), o.BARCS)


@registered(o.sql(o.G1, o.cores(BLOCKS), o.halo(REACH), "he as (select x.bid, a, b from edges join h x on x.node = a join h y on y.node = b and y.bid = x.bid)", body="select (select count(*) from h) + (select count(*) from he) objects, cast((select sum(strlen(node) + 12) from h) + (select sum(strlen(a) + strlen(b) + 12) from he) as bigint) bytes"))
def m13_dispatch_counts(spark, sf):
    return measures.dispatched(_halo(spark, sf)[2])


@registered(o.sql(*BLOCK_SQL, o.block_steiner(K), body=o.ANSWERS))
def m17_overlap_tree(spark, sf):
    return flat(overlap.overlap_search(_halo(spark, sf)[2], queries_from(spark, ASKED), K))


@registered(o.sql(*BLOCK_SQL, o.block_paths(K), body=o.ANSWERS))
def m17_overlap_paths(spark, sf):
    return flat(overlap.overlap_search(_halo(spark, sf)[2], queries_from(spark, ASKED), K, "paths"))


@registered(o.sql(o.G1, o.asked(PAIR), o.cores(BLOCKS), o.halo(500_000), o.BARCS, o.block_steiner(K, 400_000), body=o.ANSWERS))
def m18_overlap_relational(spark, sf):
    return flat(overlap.overlap_search(_halo(spark, sf, 500_000)[2], queries_from(spark, PAIR), K, engine="relational", bound=400_000))


@registered(o.sql(*BLOCK_SQL, o.block_steiner(K), body=f"select qid, max(score) worst, count(*) n, max(score) <= {REACH} and count(*) >= {K} certified from ans group by 1"))
def m19_certified(spark, sf):
    return overlap.certify(overlap.overlap_search(_halo(spark, sf)[2], queries_from(spark, ASKED), K), REACH, K)


@registered(o.sql(o.G1, o.asked(ASKED), o.steiner(K), body=o.ANSWERS))
def m19_adaptive(spark, sf):
    g = timeline(spark, sf)
    return flat(overlap.adaptive_search(g, range_cores(g), queries_from(spark, ASKED), 500_000, K)[0])


@registered(o.sql(*BLOCK_SQL, "cb as (select q.qid, bid, bit_or(1 << slot) mask from h join kws using (node) join q using (kw) group by 1, 2)", body="select qid, bid from cb join m using (qid) where mask = full_mask").replace("q.qid, bid, bit_or", "cast(q.qid as bigint) qid, bid, bit_or"))
def m20_candidates(spark, sf):
    return halo.candidate_blocks(_halo(spark, sf)[2], queries_from(spark, ASKED))


@registered(o.sql(*BLOCK_SQL, o.block_steiner(K), body="select cast(m.m as integer) m, count(*) answers, cast(sum(score) as bigint) total from ans join m using (qid) group by 1"))
def m21_batch(spark, sf):
    q = queries_from(spark, ASKED)
    ans = overlap.overlap_search(_halo(spark, sf)[2], q, K, prune=True)
    return ans.join(relax.full_masks(q), "qid").groupBy("m").agg(F.count(F.lit(1)).alias("answers"), F.sum("score").alias("total"))


@registered(o.sql("ev as (select 'e' || event_id node, event_id, ts, event_type, json_extract_string(props, '$.k') k, 'u' || user_id || '_' || strftime(ts, '%Y%m%d') ud from events)", "p as (select node x, lead(node) over (order by ts, event_id) y from ev union all select node, ud from ev)", f"edges as (select distinct x a, y b, {o.hexnum("least(x, y) || '|' || greatest(x, y)")} % 1000000 + 1 w from p where y is not null)", "kws as (select node, 'k' || k kw from ev where k is not null)", "arcs as (select b src, a dst, w from edges)", o.asked(PAIR), o.steiner(K), body=o.ANSWERS))
def m24_directed(spark, sf):
    return flat(overlap.central_search(timeline(spark, sf, directed=True), queries_from(spark, PAIR), K))


# ---- baselines ----------------------------------------------------------------------------------


@registered(o.sql(o.G1, o.asked(ASKED), o.cores(BLOCKS), "h as (select bid, node, 0::bigint dist from cores)", o.BARCS, o.block_steiner(K), body=o.ANSWERS))
def b1_disjoint(spark, sf):
    g = timeline(spark, sf)
    return flat(overlap.disjoint_search(g, range_cores(g), queries_from(spark, ASKED), K))


@registered(o.sql(o.G1, o.asked(ASKED), o.steiner(K), body=o.ANSWERS))
def b2_growth_tree(spark, sf):
    g = timeline(spark, sf)
    return flat(growth.growth_search(g, range_cores(g), queries_from(spark, ASKED), K)[0])


@registered(o.sql(o.G1, o.asked(ASKED), o.distances(), o.paths(K), body=o.ANSWERS))
def b2_growth_paths(spark, sf):
    g = timeline(spark, sf)
    return flat(growth.growth_search(g, range_cores(g), queries_from(spark, ASKED), K, "paths")[0])


@registered()
def b2c_rounds(spark, sf):
    g = timeline(spark, sf)
    return growth.growth_search(g, range_cores(g), queries_from(spark, ASKED), K)[1]


@registered(o.sql(o.G1, o.asked(PAIR), o.steiner(2), body=o.ANSWERS))
def b2b_growth_relational(spark, sf):
    g = timeline(spark, sf)
    return flat(growth.growth_search(g, range_cores(g, 8), queries_from(spark, PAIR), 2, engine="relational")[0])


@registered(o.sql(o.G1, o.asked(ASKED), o.steiner(K), body=o.ANSWERS))
def b3_central(spark, sf):
    return flat(overlap.central_search(timeline(spark, sf), queries_from(spark, ASKED), K))


# ---- measures and workloads -----------------------------------------------------------------------


@registered(o.sql(o.G1, o.asked(ASKED), o.steiner(K), body="select round(avg(t), 3) avg_total, count(*) queries from (select qid, sum(score) t from ans group by 1)"))
def c1_score_sums(spark, sf):
    return measures.score_sums(overlap.central_search(timeline(spark, sf), queries_from(spark, ASKED), K)).select(F.round("avg_total", 3).alias("avg_total"), "queries")


def _both(spark, sf, reach=REACH):
    g, q = timeline(spark, sf), queries_from(spark, ASKED)
    c = range_cores(g)
    bounds = overlap.kth_scores(overlap.disjoint_search(g, c, q, K), K)
    return settle(flat(overlap.bounded_overlap(g, c, q, reach, K, bounds, max_replication=8.0)), "found"), settle(flat(overlap.central_search(g, q, K)), "exact")


def _both_sql(body: str, reach: int = REACH) -> str:
    exact = o.steiner(K).replace("s(qid, node", "sx(qid, node").replace("from s join arcs on s.node", "from sx s join arcs on s.node").replace("from s join recurring.s o", "from sx s join recurring.sx o").replace("left join recurring.s r", "left join recurring.sx r").replace("ans as", "ax as").replace("from s join m", "from sx s join m")
    return o.sql(o.G1, o.asked(ASKED), o.cores(BLOCKS), o.halo(reach), o.BARCS, o.block_steiner(K), exact, "sd2 as (select coalesce(a.qid, x.qid) qid, coalesce(a.root, x.root) root, a.score score_a, x.score score_b from ans a full join ax x on a.qid = x.qid and a.root = x.root)", body=body)


@registered(_both_sql("select count(*) queries, round(avg((odd = 0)::int), 6) identical, round(sum(a) / sum(b), 9) ratio, round(sum(common) / sum(n), 9) recall from (select qid, sum(score_a) a, sum(score_b) b, count(*) filter (score_a is not null and score_b is not null) common, count(score_b) n, count(*) filter (score_a is null or score_b is null) odd from sd2 group by 1)", 500_000))
def c2_accuracy(spark, sf):
    a = measures.accuracy(*_both(spark, sf, 500_000))
    return a.select("queries", F.round("identical", 6).alias("identical"), F.round("ratio", 9).alias("ratio"), F.round("recall", 9).alias("recall"))


@registered(_both_sql("select qid, root, score_a, score_b, case when score_a is null then 'lost' when score_b is null then 'gained' else 'common' end fate from sd2", 500_000))
def j6_outer(spark, sf):
    return measures.compare(*_both(spark, sf, 500_000))


@registered(_both_sql("select qid, root from ans intersect select qid, root from ax", 500_000))
def t2_agreed(spark, sf):
    a, b = _both(spark, sf, 500_000)
    return a.select("qid", "root").intersect(b.select("qid", "root"))


@registered(_both_sql("select qid, root from ax except select qid, root from ans", 500_000))
def t2_lost(spark, sf):
    a, b = _both(spark, sf, 500_000)
    return b.select("qid", "root").exceptAll(a.select("qid", "root"))


@registered(o.sql(o.G1, o.cores(BLOCKS), o.halo(REACH), body="select count(*) blocks, cast(sum(core) as bigint) nodes, cast(sum(size) as bigint) copies, round(sum(size) / sum(core), 9) rho, max(size) max_halo, round(avg(size), 6) mean_halo from (select bid, count(*) size, count(*) filter (dist = 0) core from h group by 1)"))
def c7_replication(spark, sf):
    r = measures.replication(_halo(spark, sf)[2])
    return r.select("blocks", "nodes", "copies", F.round("rho", 9).alias("rho"), "max_halo", F.round("mean_halo", 6).alias("mean_halo"))


@registered(" union all ".join(f"select {z} reach, * from (" + o.sql(o.G1, o.cores(BLOCKS), o.halo(z), body="select count(*) copies, round(count(*) / (select count(*) from nodes), 9) rho from h") + ")" for z in (0, 500_000, 1_000_000)))
def w9_replication(spark, sf):
    g = timeline(spark, sf)
    c, n = range_cores(g), g.nodes.count()
    full = halo.build_halo(g, c, 1_000_000, 8.0).nodes
    one = lambda z: full.where(F.col("halo_dist") <= z).agg(F.lit(z).alias("reach"), F.count(F.lit(1)).alias("copies"), F.round(F.count(F.lit(1)) / n, 9).alias("rho"))
    return one(0).union(one(500_000)).union(one(1_000_000))


@registered(_sampled("z as (select avg(longest) mu, stddev_samp(longest) sd from sm)", body="select cast(i as integer) z, round((select avg((longest <= ceil(mu + i * sd))::int) from sm, z), 6) covered from range(4) t(i)"))
def w9_coverage(spark, sf):
    s = _samples(spark, sf)
    out = None
    for z in range(4):
        tau = threshold.reach_threshold(s, z=float(z)).first()["tau"]
        row = measures.coverage(s, tau).select(F.lit(z).alias("z"), F.round("covered", 6).alias("covered"))
        out = row if out is None else out.union(row)
    return out


W2 = {10 + m: " ".join(f"k{(7 * m + 13 * i) % 100}" for i in range(m)) for m in range(2, 9)}
#: The part of it that the report operators are shown on.
TABLE = {10 + m: W2[10 + m] for m in (2, 3, 4)}


def _scores_sql(asked: dict[int, str]) -> str:
    return " union all ".join("select * from (" + o.sql(o.G1, o.asked(asked), *ctes, body=f"select '{name}' as method, cast(m.m as integer) m, cast(sum(score) as bigint) total from ans join m using (qid) group by 2") + ")" for name, ctes in {"exact": (o.steiner(K),), "overlap": (o.cores(BLOCKS), o.halo(REACH), o.BARCS, o.block_steiner(K)), "disjoint": (o.cores(BLOCKS), "h as (select bid, node, 0::bigint dist from cores)", o.BARCS, o.block_steiner(K))}.items())


def _scores(spark, sf, asked: dict[int, str]):
    """method, m, total of the exact, the overlap and the disjoint search."""
    g = timeline(spark, sf)
    c, q = range_cores(g), queries_from(spark, asked)
    apart = settle(flat(overlap.disjoint_search(g, c, q, K)), "apart")
    bounds = overlap.kth_scores(apart, K)
    size = relax.full_masks(q)
    total = lambda name, ans: ans.join(size, "qid").groupBy(F.lit(name).alias("method"), "m").agg(F.sum("score").alias("total"))
    return total("exact", growth.growth_search(g, c, q, K, first=bounds)[0]).union(total("overlap", overlap.bounded_overlap(g, c, q, REACH, K, bounds, max_replication=8.0))).union(total("disjoint", apart))


@registered(_scores_sql(W2))
def w2_scores(spark, sf):
    """Sums of the top scores by query size, two to eight keywords."""
    return _scores(spark, sf, W2)


@registered(" union all ".join("select * from (" + o.sql(o.G1, o.asked(PAIR), *ctes, body=f"select '{name}' as method, k.k, cast(sum(score) as bigint) total from ans join (values (1), (2), (5), (10), (20)) k(k) on rank <= k.k group by 2") + ")" for name, ctes in {"exact": (o.steiner(20),), "overlap": (o.cores(BLOCKS), o.halo(REACH), o.BARCS, o.block_steiner(20))}.items()))
def w3_scores(spark, sf):
    g, _, h = _halo(spark, sf)
    q = queries_from(spark, PAIR)
    ks = F.explode(F.array(*(F.lit(k) for k in (1, 2, 5, 10, 20)))).alias("k")
    total = lambda name, ans: ans.select("rank", "score", ks).where("rank <= k").groupBy(F.lit(name).alias("method"), "k").agg(F.sum("score").alias("total"))
    return total("exact", overlap.central_search(g, q, 20)).union(total("overlap", overlap.overlap_search(h, q, 20)))


# ---- engine surface -----------------------------------------------------------------------------


def _table(spark, sf):
    """method, m, total for the report operators."""
    return _scores(spark, sf, TABLE)


@registered("select method, m, round(avg(total), 3) avg_total, count(*) n from (" + _scores_sql(TABLE) + ") group by cube (method, m)")
def a8_cube(spark, sf):
    return measures.report(settle(_table(spark, sf), "table"), ["method", "m"]).select("method", "m", F.round("avg_total", 3).alias("avg_total"), "n")


@registered("select m, round(avg(total) filter (method = 'exact'), 3) exact, round(avg(total) filter (method = 'overlap'), 3) overlap, round(avg(total) filter (method = 'disjoint'), 3) disjoint from (" + _scores_sql(TABLE) + ") group by 1")
def a9_pivot(spark, sf):
    t = measures.side_by_side(settle(_table(spark, sf), "table"), ["m"], ["exact", "overlap", "disjoint"])
    return t.select("m", *(F.round(c, 3).alias(c) for c in ("exact", "overlap", "disjoint")))


@registered(o.sql(o.G1, o.asked(ASKED), o.steiner(K), body="select qid, root, cast(rank() over (partition by qid order by score) as integer) rk, cast(dense_rank() over (partition by qid order by score) as integer) dense from ans"))
def n2_ties(spark, sf):
    a = overlap.central_search(timeline(spark, sf), queries_from(spark, ASKED), K)
    w = Window.partitionBy("qid").orderBy("score")
    return a.select("qid", "root", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dense"))


@registered("select event_id, nxt next_key from (select event_id, lead(event_id) over (order by ts, event_id) nxt from events) where nxt is not null")
def n3_succession(spark, sf):
    e = load_table(spark, sf, "events").select("event_id", "ts", F.to_date("ts").alias("day"))
    return graphs.successors(e, "day", ["ts", "event_id"], "event_id")


@registered("select o.event_id, p.event_id before from events o asof left join (select event_id, user_id, ts + interval 1 microsecond ts from events where event_type = 'purchase') p on o.user_id = p.user_id and o.ts >= p.ts")
def j9_asof(spark, sf):
    """Each event with its user's last purchase strictly before it, by one window instead of a range join."""
    e = load_table(spark, sf, "events")
    before = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, -1)
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    e = e.select("event_id", "user_id", us.alias("ts"), F.when(F.col("event_type") == "purchase", F.col("event_id")).alias("bought"))
    return e.select("event_id", F.last("bought", True).over(before).alias("before"))


@registered("select time_bucket(interval 1 hour, ts) start, event_type kw, count(*) n from events where event_type is not null group by 1, 2")
def r3_windows(spark, sf):
    e = load_table(spark, sf, "events").where("event_type is not null")
    return e.groupBy(F.window("ts", "1 hour"), F.col("event_type").alias("kw")).agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "kw", "n")
