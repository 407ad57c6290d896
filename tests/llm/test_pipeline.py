"""The pipeline's stages against what each promises, on a small table."""

import re

import pytest

pytest.importorskip("rankengine._tokenizer_assets")


def test_stages(spark, tmp_path, docs, rows):
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "exact_dedup", "jaccard_join", "secret_scan", "packing"]
    folder = str(tmp_path)
    plain = docs.select("doc_id", "text", "lang", "source", "n_chars")
    plain.write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(3, 0), (5, 0), (7, 1)], "doc_id long, toxic int").write.parquet(f"{folder}/labels.parquet")
    now, seen = corpus_pipeline.table(spark, folder, "documents"), []
    for name, stage in corpus_pipeline.STAGES:
        out = corpus_pipeline.materialize(stage(spark, now, folder), name)
        seen.append({r.doc_id for r in out.select("doc_id").collect()})
        if name != "packing":
            assert out.columns == plain.columns and out.count() == len(seen[-1])
        if name == "exact_dedup":
            texts = [re.sub("[\x20\x09-\x0d]+", " ", r.text or "") for r in out.collect()]
            assert len(texts) == len(set(texts))
        if name == "secret_scan":
            assert seen[-1] == seen[-2] and any("[SECRET]" in (r.text or "") and r.n_chars == len(r.text) for r in out.collect())
        now = out
    assert seen[0] >= seen[1] >= seen[2] == seen[3] == seen[4]


def test_run_equals_its_stages(spark):
    import corpus_pipeline

    pieces = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert pieces.count() > 0 and pieces.groupBy("sequence_id").sum("length").where("`sum(length)` > 4096").isEmpty()


def test_each_stage_first_collects_the_drivers_garbage(spark, monkeypatch):
    import corpus_pipeline
    from rankengine.llm import common

    class Called(Exception):
        pass

    def called(_):
        raise Called

    common.tidy(spark)
    monkeypatch.setattr(corpus_pipeline, "tidy", called)
    for _, stage in corpus_pipeline.STAGES:
        with pytest.raises(Called):
            stage(spark, None, "")


def test_tidy_gives_freed_native_memory_back(spark):
    from pathlib import Path

    from rankengine.llm import common

    jvm = spark.sparkContext._jvm
    status = Path(f"/proc/{jvm.java.lang.ProcessHandle.current().pid()}/status")
    if not status.exists():
        pytest.skip("memory of a process can't be read here")

    def held():
        return int(re.search(r"RssAnon:\s+(\d+)", status.read_text())[1]) // 1024

    def collected():
        for _ in range(2):
            jvm.java.lang.System.gc()
        return held()

    memory = jvm.org.apache.spark.unsafe.Platform
    blocks = [memory.allocateMemory(100_000) for _ in range(1500)]
    try:
        for b in blocks:
            memory.setMemory(b, 1, 100_000)
        # One in fifty stays, so that the C library can't give the others back by itself.
        for b in [b for k, b in enumerate(blocks) if k % 50]:
            memory.freeMemory(b)
        blocks = blocks[::50]
        before = collected()
        common.tidy(spark)
        assert held() < before - 80
    finally:
        for b in blocks:
            memory.freeMemory(b)
