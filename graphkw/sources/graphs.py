"""Graphs built from the given tables, all by joins, unions and windows inside the JVM."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphkw.functions.keys import edge_weight, words
from graphkw.model import AnnotatedGraph
from graphkw.plans.scratch import settle
from graphkw.sources.tables import load_table

#: Vectors in a packed block, and the session's setting for rows in an Arrow batch.
VECTORS = 4096
BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


def _weighted(pairs: DataFrame, seed: str = "") -> DataFrame:
    """Distinct canonical edges of (x, y) pairs, weighted."""
    p = pairs.where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    return p.withColumn("w", edge_weight(F.col("a"), F.col("b"), seed))


def _pair(x, y):
    return F.concat(*x).alias("x"), F.concat(*y).alias("y")


def successors(events: DataFrame, day: str, order: list[str], key: str) -> DataFrame:
    """(key, next_key): each row's successor in a global order, without a global window.

    Windows run inside a day; the last row of a day is then stitched to the first of the next day
    that has rows, over one row per day.
    """
    inside = Window.partitionBy(day).orderBy(*order)
    near = events.withColumn("next_key", F.lead(key).over(inside))
    ends = events.groupBy(day).agg(F.min_by(key, F.struct(*order)).alias("first_key"), F.max_by(key, F.struct(*order)).alias("last_key"))
    days = ends.withColumn("after", F.lead("first_key").over(Window.orderBy(day)))
    stitched = days.where("after is not null").select(F.col("last_key").alias(key), F.col("after").alias("next_key"))
    return near.where("next_key is not null").select(key, "next_key").unionByName(stitched)


def timeline_graph(events: DataFrame, user_days: bool = True, directed: bool = False) -> AnnotatedGraph:
    """Events in time order; with ``user_days`` each is tied to its user's day, else to the user's next event."""
    e = events.select("event_id", "ts", "user_id", "event_type", F.get_json_object("props", "$.k").alias("k"), F.to_date("ts").alias("day"), F.concat(F.lit("e"), F.col("event_id")).alias("node"))
    follow = successors(e, "day", ["ts", "event_id"], "event_id").select(*_pair((F.lit("e"), F.col("event_id")), (F.lit("e"), F.col("next_key"))))
    nodes = e.select("node", F.lit("event").alias("kind"), F.col("event_id").alias("ord"))
    if user_days:
        ud = e.select("node", "event_id", F.concat(F.lit("u"), F.col("user_id"), F.lit("_"), F.date_format("ts", "yyyyMMdd")).alias("ud"))
        tie = ud.select(F.col("node").alias("x"), F.col("ud").alias("y"))
        nodes = nodes.unionByName(ud.groupBy(F.col("ud").alias("node")).agg(F.min("event_id").alias("ord")).select("node", F.lit("user_day").alias("kind"), "ord"))
    else:
        mine = Window.partitionBy("user_id").orderBy("ts", "event_id")
        tie = e.withColumn("nxt", F.lead("node").over(mine)).where("nxt is not null").select(F.col("node").alias("x"), F.col("nxt").alias("y"))
    kws = e.select("node", F.col("event_type").alias("kw")).union(e.where("k is not null").select("node", F.concat(F.lit("k"), F.col("k")))).distinct()
    if directed:
        edges = follow.unionByName(tie).distinct().select(F.col("x").alias("a"), F.col("y").alias("b"), edge_weight(F.col("x"), F.col("y")).alias("w"))
    else:
        edges = _weighted(follow.unionByName(tie))
    return AnnotatedGraph(nodes, edges, kws, directed)


def trade_graph(spark: SparkSession, sf_dir: str, fine: bool = False) -> AnnotatedGraph:
    """Orders, customers, parts, suppliers, nations, regions; ``fine`` adds a node per distinct order line."""
    t = {n: load_table(spark, sf_dir, n) for n in ("orders", "customer", "part", "supplier", "nation", "region", "lineitem")}
    o, c, p, s, n, r = (F.lit(x) for x in "ocpsnr")
    line = t["lineitem"].select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber").distinct()
    pairs = t["orders"].select(*_pair((o, F.col("o_orderkey")), (c, F.col("o_custkey")))).union(t["customer"].select(*_pair((c, F.col("c_custkey")), (n, F.col("c_nationkey"))))).union(t["supplier"].select(*_pair((s, F.col("s_suppkey")), (n, F.col("s_nationkey"))))).union(t["nation"].select(*_pair((n, F.col("n_nationkey")), (r, F.col("n_regionkey")))))
    if fine:
        li = (F.lit("l"), F.concat_ws("_", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"))
        pairs = pairs.union(line.select(*_pair((o, F.col("l_orderkey")), li))).union(line.select(*_pair(li, (p, F.col("l_partkey"))))).union(line.select(*_pair(li, (s, F.col("l_suppkey")))))
    else:
        pairs = pairs.union(line.select(*_pair((o, F.col("l_orderkey")), (p, F.col("l_partkey"))))).union(line.select(*_pair((o, F.col("l_orderkey")), (s, F.col("l_suppkey")))))
    none = F.lit(None).cast("long")
    node = lambda tab, tag, key, kind: t[tab].select(F.concat(F.lit(tag), F.col(key)).alias("node"), F.lit(kind).alias("kind"), none.alias("ord"))
    nodes = node("orders", "o", "o_orderkey", "order").union(node("customer", "c", "c_custkey", "customer")).union(node("part", "p", "p_partkey", "part")).union(node("supplier", "s", "s_suppkey", "supplier")).union(node("nation", "n", "n_nationkey", "nation")).union(node("region", "r", "r_regionkey", "region"))
    if fine:
        nodes = nodes.union(line.select(F.concat(F.lit("l"), F.concat_ws("_", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")), F.lit("line"), none))
    kw = lambda tab, tag, key, col: t[tab].select(F.concat(F.lit(tag), F.col(key)).alias("node"), F.lower(col).alias("kw"))
    name = lambda col: F.regexp_replace(F.col(col), " ", "_")
    parts = t["part"].select(F.concat(p, F.col("p_partkey")).alias("node"), F.explode(F.split(F.lower("p_name"), " ")).alias("word"), F.lower("p_brand").alias("brand"))
    kws = parts.select("node", F.col("word").alias("kw")).union(parts.select("node", F.concat_ws("/", "word", "brand"))).union(kw("part", "p", "p_partkey", name("p_brand"))).union(kw("part", "p", "p_partkey", name("p_type"))).union(kw("customer", "c", "c_custkey", name("c_mktsegment"))).union(kw("customer", "c", "c_custkey", name("c_name"))).union(kw("orders", "o", "o_orderkey", name("o_orderpriority"))).union(kw("supplier", "s", "s_suppkey", name("s_name"))).union(kw("nation", "n", "n_nationkey", name("n_name"))).union(kw("region", "r", "r_regionkey", name("r_name"))).where("kw <> ''").distinct()
    return AnnotatedGraph(nodes, _weighted(pairs), kws)


def link_graph(pages: DataFrame) -> AnnotatedGraph:
    """Pages, their link targets and hosts; words of five letters or more of the visible text."""
    g = F.concat(F.lit("g"), F.col("page_id"))
    refs = pages.select(g.alias("x"), F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), F.lit(1)))).alias("h"))
    host = pages.select(g.alias("x"), F.regexp_extract("url", r"://([^/]*)", 1).alias("h"))
    pairs = refs.select("x", F.concat(F.lit("h"), F.col("h")).alias("y")).union(host.select("x", F.concat(F.lit("d"), F.col("h"))))
    none = F.lit(None).cast("long")
    nodes = pages.select(g.alias("node"), F.lit("page").alias("kind"), F.col("page_id").alias("ord")).union(pairs.select(F.col("y"), F.when(F.col("y").startswith("h"), "target").otherwise("host"), none)).distinct()
    kws = pages.select(g.alias("node"), F.explode(words(F.regexp_replace("html", "<[^>]*>", " "), 5)).alias("kw")).distinct()
    return AnnotatedGraph(nodes, _weighted(pairs), kws)


def thread_graph(conversations: DataFrame, documents: DataFrame) -> AnnotatedGraph:
    """Turns in sequence and under their conversation; documents under their source; words, role and language."""
    t = conversations.select(F.concat_ws("_", F.concat(F.lit("t"), F.col("conv_id")), F.col("turn")).alias("node"), F.concat(F.lit("v"), F.col("conv_id")).alias("up"), "conv_id", "turn", "role", "text")
    nxt = t.withColumn("y", F.lead("node").over(Window.partitionBy("conv_id").orderBy("turn"))).where("y is not null").select(F.col("node").alias("x"), "y")
    d = documents.select(F.concat(F.lit("x"), F.col("doc_id")).alias("node"), F.concat(F.lit("y"), F.col("source")).alias("up"), "lang", "text", "doc_id")
    pairs = nxt.union(t.select("node", "up")).union(d.select("node", "up"))
    none = F.lit(None).cast("long")
    nodes = t.select("node", F.lit("turn").alias("kind"), none.alias("ord")).union(t.select("up", F.lit("conversation"), none)).union(d.select("node", F.lit("document"), "doc_id")).union(d.select("up", F.lit("source"), none)).distinct()
    kws = t.select("node", F.explode(words(F.col("text"))).alias("kw")).union(t.select("node", "role")).union(d.select("node", F.explode(words(F.col("text"))).alias("kw"))).union(d.select("node", "lang")).where("kw is not null").distinct()
    return AnnotatedGraph(nodes, _weighted(pairs), kws)


def _packed(vectors: DataFrame, size: int) -> DataFrame:
    """block, ids (long), e (float): about ``size`` vectors in a row, ids ascending. Null ids and vectors are left out."""
    v = vectors.where("vec_id is not null and embedding is not null").select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<float>").alias("e"))
    blocks = max(1, -(-v.count() // size))

    def pack(pdf):
        import numpy as np
        import pandas as pd

        pdf = pdf.sort_values("vec_id")
        return pd.DataFrame([(int(pdf["block"].iloc[0]), pdf["vec_id"].to_numpy(np.int64).tobytes(), np.stack(pdf["e"].to_list()).astype(np.float32).tobytes())], columns=["block", "ids", "e"])

    return v.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks))).groupBy("block").applyInPandas(pack, "block long, ids binary, e binary")


def similar_pairs(vectors: DataFrame, k: int = 8, size: int = VECTORS) -> DataFrame:
    """(x, y, cosine): each vector's k nearest among all others; of equal cosines (12 decimals) the least id.

    Every block of vectors meets every other as two packed rows; a task keeps the best k of a block's
    vectors while that block stays, so few rows leave it. A zero vector has cosine 0 with all.
    """
    def best(batches):
        import numpy as np
        import pyarrow as pa

        def opened(ids, e):
            i = np.frombuffer(ids, np.int64)
            x = np.frombuffer(e, np.float32).reshape(len(i), -1).astype(np.float64)
            n = np.sqrt((x * x).sum(1, keepdims=True))
            return i, x / np.where(n > 0, n, 1)

        def first(row, j, c):
            order = np.lexsort((j, -c, row))
            row, j, c = row[order], j[order], c[order]
            start = np.flatnonzero(np.r_[True, row[1:] != row[:-1]][: len(row)])
            nth = np.arange(len(row)) - np.repeat(start, np.diff(np.r_[start, len(row)]))
            return row[nth < k], j[nth < k], c[nth < k]

        def out():
            row, j, c = held
            return pa.RecordBatch.from_arrays([pa.array(i[row]), pa.array(j), pa.array(c)], names=["i", "j", "cosine"])

        now, held = None, None
        for b in batches:
            for at in range(b.num_rows):
                block, ids, e, other_ids, other_e = (b.column(n)[at].as_py() for n in ("block", "ids", "e", "other_ids", "other_e"))
                if block != now:
                    if now is not None:
                        yield out()
                    now, (i, x), held = block, opened(ids, e), (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))
                o, y = opened(other_ids, other_e)
                for lo in range(0, len(i), 512):
                    c = np.round(x[lo : lo + 512] @ y.T, 12)
                    c[i[lo : lo + 512, None] == o[None, :]] = -np.inf
                    least = np.partition(c, -k, axis=1)[:, -k, None] if len(o) > k else -np.inf
                    row, col = np.nonzero((c >= least) & (c > -np.inf))
                    row, j, c = first(row + lo, o[col], c[row, col])
                    held = tuple(np.concatenate(z) for z in zip(held, (row, j, c)))
                held = first(*held)
        if now is not None:
            yield out()

    spark = vectors.sparkSession
    packed = settle(_packed(vectors, size), "vectors")
    pairs = packed.repartition("block").crossJoin(packed.select(F.col("ids").alias("other_ids"), F.col("e").alias("other_e")))
    before = spark.conf.get(BATCH)
    spark.conf.set(BATCH, "8")  # a pair of blocks is a few MB
    try:
        near = settle(pairs.mapInArrow(best, "i long, j long, cosine double"), "near_vectors")
    finally:
        spark.conf.set(BATCH, before)
    top = Window.partitionBy("i").orderBy(F.desc("cosine"), "j")
    return near.withColumn("nth", F.row_number().over(top)).where(F.col("nth") <= k).select(F.concat(F.lit("q"), F.col("i")).alias("x"), F.concat(F.lit("q"), F.col("j")).alias("y"), "cosine")


def vector_graph(vectors: DataFrame, k: int = 8) -> AnnotatedGraph:
    pairs = similar_pairs(vectors, k)
    w = F.greatest(F.lit(1), F.least(F.lit(1_000_000), F.round((1 - F.col("cosine")) * 500_000))).cast("long")
    edges = pairs.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), w.alias("w")).groupBy("a", "b").agg(F.min("w").alias("w"))
    q = F.concat(F.lit("q"), F.col("vec_id"))
    return AnnotatedGraph(vectors.select(q.alias("node"), F.lit("vector").alias("kind"), F.lit(None).cast("long").alias("ord")), edges, vectors.select(q.alias("node"), F.concat(F.lit("label"), F.col("label")).alias("kw")).distinct())


#: The hand-checked graph: weights are multiples of 100,000; blocks by first letter.
TOY_EDGES = {"a1a2": 2, "a2a3": 1, "a1a4": 5, "a3a4": 3, "a3b1": 4, "b3c1": 3, "b1b2": 1, "b1b3": 2, "b3b4": 3, "b2b4": 6, "c1c2": 2, "c2c3": 1, "c2c4": 4, "c3c4": 5}
TOY_KEYWORDS = {"a1": "alpha red", "a3": "blue", "b2": "green", "b4": "red", "c1": "blue", "c3": "green red", "c4": "omega"}


def toy_graph(spark: SparkSession) -> AnnotatedGraph:
    ids = sorted({e[i : i + 2] for e in TOY_EDGES for i in (0, 2)})
    nodes = spark.createDataFrame([(x, "toy", "abc".index(x[0])) for x in ids], "node string, kind string, ord long")
    edges = spark.createDataFrame([(e[:2], e[2:], w * 100_000) for e, w in TOY_EDGES.items()], "a string, b string, w long")
    kws = spark.createDataFrame([(n, k) for n, ks in TOY_KEYWORDS.items() for k in ks.split()], "node string, kw string")
    return AnnotatedGraph(nodes, edges, kws)
