from edgeveil.llm import langid


def test_every_labelled_row_teaches(spark, monkeypatch):
    """Words of three late rows are learned although a language has more than per_lang rows; counts over many small sums are the same."""
    rows = [(i, "the cat sat on the mat " * 3, "en") for i in range(40)] + [(i, "le chien dort bien " * 3, "fr") for i in range(40, 80)]
    rows += [(80 + i, "zyxwvu qponml " * 40, "en") for i in range(3)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = langid.learn(df, per_lang=5)
    assert model.languages(langid.grams("zyxwvu qponml"))[0].all()
    assert model.predict("zyxwvu qponml")[0] == "en" and model.predict("le chien")[0] == "fr"
    monkeypatch.setattr(langid, "MOST_GRAMS", 10)
    import pyarrow as pa

    total: dict = {}
    for b in langid._count(iter([pa.RecordBatch.from_pydict({"lang": ["en"] * 4, "text": ["a bee", "a bee", None, "bees"]})])):
        for g, n in zip(b["gram"].to_pylist(), b["n"].to_pylist()):
            total[g] = total.get(g, 0) + n
    assert sum(total.values()) == 2 * len(langid.grams("a bee")) + len(langid.grams("bees"))
