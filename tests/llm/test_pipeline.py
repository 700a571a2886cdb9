import corpus_pipeline


def test_stages_and_run(spark, tmp_path):
    words = [f"word{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(300)]
    passage = " ".join(words[200:240])
    rows, labels = [], []
    for i in range(60):
        text = " ".join(words[(i * 7 + k * (i + 3)) % 200] for k in range(40))
        toxic = i % 4 == 0
        rows.append((i, text + (" idiot scum idiot " if toxic else " ") + (passage if i % 5 == 1 else ""), "en", "s", 10))
        labels.append((i, 1, int(toxic)))
    rows += [(60, rows[1][1], "en", "s", 10), (61, "12 34", "en", "s", 10), (62, None, None, None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    before = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, before, str(tmp_path))
        assert after.columns == docs.columns, name
        after.write.parquet(f"{tmp_path}/{name}")
        before = spark.read.parquet(f"{tmp_path}/{name}")
    ids = {r["doc_id"] for r in before.collect()}
    assert not ids & {i for i in range(60) if i % 4 == 0} and not ids & {60, 61, 62} and 1 in ids
    texts = {r["doc_id"]: r["text"] for r in before.collect()}
    assert texts[1] == rows[1][1] and passage not in texts[11]
    pieces = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert {r["doc_id"] for r in pieces} == ids
