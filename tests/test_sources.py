import re

from graphkw.model import check_graph, queries_from
from graphkw.operators import halo, overlap
from graphkw.sources import artifacts, markup
from graphkw.sources.graphs import similar_pairs, toy_graph
from graphkw.streaming import feeds
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"


def test_markup_graph(spark):
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    g = markup.dom_graph(pages)
    tags = sum(len(re.findall(r"<[a-zA-Z]", r["html"])) for r in pages.collect())
    assert 0 < g.nodes.where("kind <> 'target'").count() <= tags
    assert check_graph(g).agg(F.sum("n")).first()[0] == 0


def test_halo_round_trip(spark, tmp_path):
    g = toy_graph(spark)
    cores = g.nodes.select("node", F.col("ord").cast("int").alias("bid"))
    h = halo.build_halo(g, cores, 700_000)
    artifacts.save_halo(h, str(tmp_path / "halo"))
    back = artifacts.open_halo(spark, str(tmp_path / "halo"))
    q = queries_from(spark, ["red green blue"])
    assert overlap.overlap_search(back, q).select("root", "score").collect() == overlap.overlap_search(h, q).select("root", "score").collect()
    g.edges.write.csv(str(tmp_path / "edges"))
    assert artifacts.read_edges(spark, "csv", str(tmp_path / "edges")).count() == g.edges.count()


def test_stream_equals_batch(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet")
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    q = feeds.user_day_edges(feeds.event_stream(spark, str(tmp_path / "in"), "3650 days")).writeStream.format("memory").queryName("fed").option("checkpointLocation", str(tmp_path / "cp")).start()
    q.processAllAvailable()
    q.stop()
    batch = feeds.user_day_edges(events.withColumn("ts", F.col("ts").cast("timestamp")))
    assert sorted(map(tuple, spark.table("fed").collect())) == sorted(map(tuple, batch.collect()))


def test_nearest_vectors_are_exact(spark):
    import numpy as np

    rows = spark.read.parquet(f"{SF}/embeddings.parquet").orderBy("vec_id").limit(300)
    got = rows.collect()
    ids, x = [r["vec_id"] for r in got], np.array([r["embedding"] for r in got], np.float64)
    ids, x = [*ids, 10**6, 10**6 + 1], np.vstack([x, x[:1], x[:1]])  # copies: equal cosines go to the least id
    c = np.round(x @ x.T / np.outer(*[np.sqrt((x * x).sum(1))] * 2), 12)
    want = {(f"q{ids[i]}", f"q{ids[j]}") for i in range(len(ids)) for j in sorted((j for j in range(len(ids)) if j != i), key=lambda j: (-c[i, j], ids[j]))[:8]}
    table = spark.createDataFrame([(i, v) for i, v in zip(ids, x.tolist())], "vec_id long, embedding array<float>")
    for size in (64, 4096):
        assert {(r["x"], r["y"]) for r in similar_pairs(table, size=size).collect()} == want
