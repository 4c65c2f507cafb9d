"""The pipeline against a plain version on small data, and its odd cases."""

import shutil

import pytest

import corpus_pipeline
from cuberange.llm import toxicity

from .test_copies import lines_truth, truth

SF = "/root/testdata/sf0.001"


def plain(spark, sf_dir):
    """Documents left before packing, in plain Python; only the learned lexicon is shared."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    lexicon, curve = toxicity.learn(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    rows = [(d, t) for d, t in rows if lexicon.probability(t or "", curve) < toxicity.PREDICT_AT]
    lines = lines_truth(rows, 50)
    rows = [(d, None if t is None else lines[d]) for d, t in rows if not t or lines[d]]
    low = {d: c for d, _, c in truth(rows)}
    rows = [(d, t) for d, t in rows if low[d] == d]
    items = [r.text.lower() for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    return {d: t for d, t in rows if not any(i in (t or "").lower() for i in items)}


@pytest.mark.parametrize("odd", [False, True])
def test_stages_equal_plain_version(spark, tmp_path, odd):
    sf = SF
    if odd:
        sf = str(tmp_path)
        for t in ("labels", "benchmark"):
            shutil.copy(f"{SF}/{t}.parquet", f"{sf}/{t}.parquet")
        docs = spark.read.parquet(f"{SF}/documents.parquet")
        more = spark.createDataFrame([(90001, None, None, None, None), (90002, "", "", "", 0), (90003, "one two", "en", "s", 7)], docs.schema)
        docs.where("doc_id % 2 = 0").unionByName(more).write.parquet(f"{sf}/documents.parquet")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        docs = spark.createDataFrame(docs.collect(), docs.schema)
    kept = {r.doc_id: r.text for r in docs.collect()}
    assert kept == plain(spark, sf)
    packed = corpus_pipeline.run(spark, sf)
    assert {r.doc_id for r in packed.select("doc_id").distinct().collect()} == set(kept)


def test_empty_table_passes_through(spark, tmp_path):
    for t in ("documents", "labels", "benchmark"):
        spark.read.parquet(f"{SF}/{t}.parquet").limit(0).write.parquet(f"{tmp_path}/{t}.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
