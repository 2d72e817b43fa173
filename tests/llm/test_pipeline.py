import corpus_pipeline


def test_stages_on_the_small_tables(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    names = docs.columns
    before = docs.count()
    for _, stage in corpus_pipeline.STAGES[:2]:
        docs = stage(spark, docs, small)
        assert docs.columns == names
    assert 0 < docs.count() < before
    final = corpus_pipeline.run(spark, small)
    rows = final.collect()
    assert {"mix_rate", "mix_copies"} <= set(final.columns) and all(r.mix_copies > 0 for r in rows)
    assert len({r.doc_id for r in rows}) == len(rows) < before


def test_near_copies_and_leaks_go(spark, small):
    text = " ".join(f"word{i} stays" for i in range(60))
    leak = spark.read.parquet(f"{small}/benchmark.parquet").first().text
    rows = [(1, text + " end one"), (2, text + " end two"), (3, " ".join(f"other{i}" for i in range(90)) + " " + leak), (4, " ".join(f"fine{i}" for i in range(90)))]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    assert {r.doc_id for r in corpus_pipeline.near_dedup(spark, docs, small).collect()} == {1, 3, 4}
    assert {r.doc_id for r in corpus_pipeline.decontamination(spark, docs, small).collect()} == {1, 2, 4}


def test_empty_and_odd_tables(spark, small, tmp_path):
    import shutil

    for t in ("benchmark", "labels"):
        shutil.copy(f"{small}/{t}.parquet", tmp_path)
    schema = "doc_id long, text string, lang string, source string, n_chars long, removed_lines string, mix_rate int"
    spark.createDataFrame([], schema).write.parquet(f"{tmp_path}/documents.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
    shutil.rmtree(f"{tmp_path}/documents.parquet")
    text = spark.read.parquet(f"{small}/documents.parquet").filter("n_chars > 900").first().text
    rows = [(1, text), (1, text), (None, text + " more"), (2, None), (3, "")]
    spark.createDataFrame([(i, t, "en", "s", len(t or ""), "x", 1) for i, t in rows], schema).write.parquet(f"{tmp_path}/documents.parquet")
    assert {r.doc_id for r in corpus_pipeline.run(spark, str(tmp_path)).collect()} <= {1}
