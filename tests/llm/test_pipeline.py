import pytest
from pyspark.sql import functions as F
from test_neardup import brute

import corpus_pipeline as cp
from hubwalk.llm import toxicity


def test_stages(spark):
    d = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    labels = spark.read.parquet(f"{d}/labels.parquet")
    seen = {}
    for name, stage in cp.STAGES:
        out = cp.saved(stage(spark, docs, d), f"test-{name}")
        seen[name] = docs, out
        if name != cp.STAGES[-1][0]:
            assert out.columns == docs.columns and out.dtypes == docs.dtypes
        docs = out
    before, after = seen["toxicity"]
    gone = before.join(after, "doc_id", "left_anti").join(labels, "doc_id").collect()
    assert gone and all(r["toxic"] == 1 for r in gone)
    lex = toxicity.learn(toxicity.labelled_sample(before, labels)).ready()
    assert {r["doc_id"] for r in after.collect()} == {r["doc_id"] for r in before.collect() if lex.score(r["text"]) < 0.5}
    before, after = seen["line_dedup"]
    assert after.count() == before.count()
    assert after.filter(F.length("text") != F.col("n_chars")).count() == before.filter(F.length("text") != F.col("n_chars")).count()
    before, after = seen["near_dedup"]
    heads = brute([(r["doc_id"], r["text"]) for r in before.collect()], 5)
    assert {r["doc_id"] for r in after.collect()} == {k for k, h in heads.items() if k == h}
    before, after = seen["mixing"]
    own = {r["doc_id"]: r["n"] for r in after.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).collect()}
    want = {r["doc_id"]: r["copies"] for r in cp.mixing.select(before).collect() if r["copies"]}
    assert own == want
    before, after = seen["bpe"]
    assert after.count() == before.count() and after.filter(F.size("ids") != F.col("n_tokens")).count() == 0
    assert after.join(before.select("doc_id", F.sha2("text", 256).alias("h")), "doc_id").filter("h <> decoded_sha256").count() == 0


def test_odd_rows_pass_all_stages(spark, odd_rows, no_rows, tmp_path):
    spark.createDataFrame([(1, 1, 0), (2, 0, 1)], "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    for start in (odd_rows, no_rows):
        docs = start
        for name, stage in cp.STAGES:
            docs = cp.saved(stage(spark, docs, str(tmp_path)), f"test-{name}")
            if name in ("toxicity", "line_dedup"):
                assert docs.count() == start.count() and docs.columns == start.columns


@pytest.mark.parametrize("name", [n for n, _ in cp.STAGES])
def test_stage_names(name):
    assert name.isidentifier()
