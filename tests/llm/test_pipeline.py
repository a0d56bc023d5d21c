import re

import pytest
from oracle import compare, views
from pyspark.sql import functions as F

import corpus_pipeline as cp
from cube_explorer.llm import near_dedup, toxicity
from cube_explorer.llm.registry import ORACLES, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_against_sql(spark, name):
    sf = "/root/testdata/sf0.01"
    compare(QUERIES[name](spark, sf), views(sf), ORACLES[name])


def test_every_operator_has_a_query():
    assert [k.split("_")[0] for k in QUERIES] == [*(f"op{n}" for n in range(1, 11)), "pipeline"]


def test_stages_take_effect(spark, sf):
    raw = spark.read.parquet(f"{sf}/documents.parquet")
    docs, seen = raw, {}
    for name, stage in cp.STAGES:
        out = stage(spark, docs, sf)
        out.cache()
        seen[name] = (docs, out)
        if name != "byte_level_bpe":
            assert out.columns == raw.columns and [f.dataType for f in out.schema] == [f.dataType for f in raw.schema]
        docs = out
    before, after = seen["toxicity"]
    model = toxicity.fit(before, spark.read.parquet(f"{sf}/labels.parquet"))
    want = {r.doc_id for r in toxicity.score(before, model).where("score < 0.7").collect()}
    assert {r.doc_id for r in after.collect()} == want
    before, after = seen["minhash_near_dedup"]
    groups = near_dedup.near_duplicates(before)
    assert {r.doc_id for r in after.collect()} == {r.doc_id for r in groups.where("kept").collect()}
    before, after = seen["secret_scans"]
    assert before.count() == after.count()
    assert not any(re.search("AKIA[A-Z0-9]{14,}|[0-9a-f]{16,}", r.text) for r in after.collect())
    before, after = seen["mixing"]
    copies = {r.doc_id: r.n for r in after.groupBy("doc_id").agg(F.count("*").alias("n")).collect()}
    assert set(copies) <= {r.doc_id for r in before.collect()} and max(copies.values()) <= 3
    before, after = seen["byte_level_bpe"]
    assert after.count() == before.count()
    whole = cp.run(spark, sf)
    assert sorted(map(tuple, whole.collect())) == sorted(map(tuple, after.collect()))
