"""The pipeline's stages, each on its predecessor's output."""

import corpus_pipeline

def test_stages(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    kept = {r.doc_id: r.text for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf)
        out.write.parquet(f"{tmp_path}/{name}")
        out = spark.read.parquet(f"{tmp_path}/{name}")
        ids = {r.doc_id for r in out.select("doc_id").collect()}
        assert ids and ids <= set(kept)
        if name != "packing":
            assert out.columns == columns
            assert all(r.n_chars == len(r.text) for r in out.collect())
            kept = {i: kept[i] for i in ids}
        docs = out
    assert docs.columns[0] == "doc_id" and docs.count()
