import os

import pytest

import corpus_pipeline
from triplegrid.llm import decontamination, near_dup
from triplegrid.llm.common import fresh_path

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")


def test_stages_apply_their_decisions(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns = docs.columns
    counts = [docs.count()]
    for name, stage in corpus_pipeline.STAGES:
        before, path = docs, fresh_path(spark, "stage")
        stage(spark, docs, SF).write.parquet(path)
        docs = spark.read.parquet(path)
        counts.append(docs.count())
        if name != "token-ID / binary output":
            assert docs.columns == columns
        if name == "MinHash near-dedup":
            kept = {r.doc_id for r in near_dup.groups(before).where("kept").collect()}
            assert {r.doc_id for r in docs.select("doc_id").collect()} == kept
        if name == "benchmark decontamination":
            found = decontamination.judged(decontamination.hits(docs, spark.read.parquet(f"{SF}/benchmark.parquet")))
            assert found.where("contaminated").count() == 0
    assert counts[0] > counts[1] >= counts[2] >= counts[3] > 0 and counts[4] == counts[5] > 0
