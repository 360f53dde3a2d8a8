"""The corpus pipeline on a small table."""

import shutil
from pathlib import Path

import llm_data
import pytest

SF = Path("/root/testdata/sf0.001")


def test_stages(spark, tmp_path):
    import corpus_pipeline

    docs = llm_data.frame(spark).select("doc_id", "text", "lang", "source", "n_chars")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(0, 0, 0), (12, 1, 1)], "doc_id bigint, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([(1, " ".join(llm_data.rows()[7][1].split()[3:30]))], "item_id bigint, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    now = spark.read.parquet(str(tmp_path / "documents.parquet"))
    assert 4 <= len(corpus_pipeline.STAGES) <= 5
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, now, str(tmp_path))
        out.write.parquet(str(tmp_path / f"out{i}"))
        if i < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == docs.columns
            now = spark.read.parquet(str(tmp_path / f"out{i}"))
    assert {r["doc_id"] for r in spark.read.parquet(str(tmp_path / "out4")).collect()} == {r["doc_id"] for r in now.collect()}


def test_near_copies_need_few_jobs(spark):
    """The driver keeps the plan and the classes of each job for long, and a run of the pipeline has a bounded driver."""
    import corpus_pipeline

    sc = spark.sparkContext
    sc.setJobGroup("jobs-of-near-copies", "")
    try:
        kept = corpus_pipeline.drop_near_copies(spark, llm_data.frame(spark), "").count()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    jobs = len(sc.statusTracker().getJobIdsForGroup("jobs-of-near-copies"))
    assert kept and jobs < 140, jobs


@pytest.mark.skipif(not SF.exists(), reason="needs the given tables")
def test_run_is_the_chain(spark, tmp_path):
    import corpus_pipeline

    rows = corpus_pipeline.run(spark, str(SF)).select("doc_id", "start", "length", "ids_crc32").collect()
    now = spark.read.parquet(f"{SF}/documents.parquet")
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, now, str(SF)).write.parquet(str(tmp_path / f"{i}"))
        now = spark.read.parquet(str(tmp_path / f"{i}"))
    want = {}
    for r in now.collect():
        want[r["doc_id"]] = r["doc_tokens"]
    total = {}
    for r in rows:
        total[r["doc_id"]] = total.get(r["doc_id"], 0) + r["length"]
    assert total == want
    shutil.rmtree(tmp_path, ignore_errors=True)
