from netknn.llm import language_id


def test_rare_language_keeps_its_share(spark, monkeypatch):
    monkeypatch.setattr(language_id, "SAMPLE", 24)
    rows = [(k * 1000 + i, f"text{k} word{k} number{i}", f"l{k}") for k in range(6) for i in range(300 if k else 4)]
    model = language_id.fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    assert model.languages == [f"l{k}" for k in range(6)]
