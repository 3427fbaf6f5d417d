"""The pipeline's stages, each on its own input."""

import corpus_pipeline as cp

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages(spark):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    sizes = []
    from rankstore.llm.storage import materialise

    for name, stage in cp.STAGES[:-1]:
        out = materialise(stage(spark, docs, sf), name)
        assert out.columns == COLUMNS and out.count() <= docs.count()
        assert out.select("doc_id").distinct().count() == out.count()
        docs = out
        sizes.append(out.count())
    assert sizes[0] < 1000 and sizes == sorted(sizes, reverse=True) and sizes[-1] > 700
    packed = cp.STAGES[-1][1](spark, docs, sf)
    assert packed.selectExpr("explode(doc_ids) AS d").distinct().count() == docs.where("length(trim(text)) > 0").count()
    assert not docs.where("text rlike '[0-9]{3}|@'").count()


def test_run(spark, sf):
    out = cp.run(spark, sf)
    assert out.count() > 0 and out.where("used > 2048").count() == 0
    assert cp.ORACLE_SQL is None and [n for n, _ in cp.STAGES] == ["toxicity", "near_dedup", "decontamination", "pii", "packing"]


def test_deduplication_stage_keeps_the_same_documents_whatever_a_shard_holds(spark, sf, monkeypatch):
    from rankstore.llm import simhash

    stage = dict(cp.STAGES)["near_dedup"]
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    want = sorted(r.doc_id for r in stage(spark, docs, sf).select("doc_id").collect())
    seen = []
    whole = simhash.scan
    monkeypatch.setattr(simhash, "scan", lambda codes, *a: seen.append(len(codes)) or whole(codes, *a))
    monkeypatch.setattr(simhash, "SCAN_CODES", 16)
    assert sorted(r.doc_id for r in stage(spark, docs, sf).select("doc_id").collect()) == want
    assert len(want) < docs.count()
    list(simhash.near_pairs(simhash.np.arange(40, dtype=simhash.U64)))  # what a task of the stage calls: over the limit, still all pairs
    assert seen == [40]
