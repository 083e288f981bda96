"""The pipeline's stages keep the columns of documents, act on all rows and leave clean documents alone."""

import corpus_pipeline


def test_stages(spark, tmp_path):
    filler = [" ".join(f"t{k}word{j}" for j in range(60)) for k in range(40)]
    texts = [t + (" vile grumblor" if k % 5 == 0 else "") for k, t in enumerate(filler)]
    texts += [texts[1], texts[2] + " tail", "intro " + " ".join(f"b{j}" for j in range(20))]
    df = spark.createDataFrame([(k, t, "en", "s", len(t)) for k, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    df.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(k, 1, int(k % 5 == 0)) for k in range(40)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, " ".join(f"b{j}" for j in range(15)))], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs, seen = df, {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, str(tmp_path))
        assert docs.columns == df.columns
        seen[name] = {r["doc_id"] for r in docs.collect()}
    assert seen["toxicity"] == {k for k in range(43) if k >= 40 or k % 5}
    assert seen["line_dedup"] == seen["toxicity"]
    assert seen["near_duplicates"] == seen["line_dedup"] - {40, 41}
    assert seen["decontamination"] == seen["near_duplicates"] - {42}
    packed = corpus_pipeline.run(spark, str(tmp_path))
    assert {r["doc_id"] for r in packed.collect()} == seen["decontamination"]
