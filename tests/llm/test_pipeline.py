"""The whole pipeline on a small folder of awkward rows."""

import pytest

pytest.importorskip("graphkw.llm")

import corpus_pipeline  # noqa: E402

FOLDER = "/root/testdata/sf0.001"


def test_stages_chain(spark, tmp_path):
    for name in ("labels", "benchmark"):
        spark.read.parquet(f"{FOLDER}/{name}.parquet").write.parquet(str(tmp_path / f"{name}.parquet"))
    docs = spark.read.parquet(f"{FOLDER}/documents.parquet")
    odd = spark.createDataFrame([(10**9, None), (10**9 + 1, ""), (10**9 + 2, ""), (None, "no id here"), (10**9 + 3, "short"), (10**9 + 3, "short")], "doc_id long, text string")
    odd.unionByName(docs, allowMissingColumns=True).select(*docs.columns).write.parquet(str(tmp_path / "documents.parquet"))
    now, seen = corpus_pipeline.common.load(spark, str(tmp_path), "documents"), []
    for name, stage in corpus_pipeline.STAGES:
        now = corpus_pipeline.common.written(stage(spark, now, str(tmp_path)), name)
        seen.append([r["doc_id"] for r in now.select("doc_id").collect()])
        if name != "token_ids":
            assert now.columns == docs.columns
    assert all(len(a) >= len(b) for a, b in zip(seen, seen[1:]))
    assert {10**9, 10**9 + 1, None} <= set(seen[0])
    assert 10**9 in seen[1] and not {10**9 + 1, 10**9 + 2} & set(seen[1]) and seen[1].count(10**9 + 3) == 1 and None in seen[1]
    assert sorted(map(str, seen[-1])) == sorted(map(str, seen[-2]))


def test_empty_documents(spark, tmp_path):
    for name in ("labels", "benchmark"):
        spark.read.parquet(f"{FOLDER}/{name}.parquet").write.parquet(str(tmp_path / f"{name}.parquet"))
    spark.read.parquet(f"{FOLDER}/documents.parquet").limit(0).write.parquet(str(tmp_path / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
