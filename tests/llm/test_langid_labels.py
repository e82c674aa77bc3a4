from twigstats.llm import langid


def test_every_label_is_learned(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(langid, "train", lambda words: seen.append(words) or langid.start(len(words)))
    rows = [(i, f"text {chr(97 + i % 26)}", f"l{i % 70:02}") for i in range(2000)]
    rows += [(i, "1 " * 15_000 + "wort " * 30_000, "long") for i in range(9)] + [(i, "12 34", "none") for i in range(9)]
    model = langid.fit(spark.createDataFrame(rows, "doc_id bigint, text string, lang string"))
    assert model.langs == [*(f"l{k:02}" for k in range(70)), "long"]
    assert all(w in (b"wort", b"w", b"wo", b"wor") for w in seen[0][-1]) and len(seen[0][-1]) % 4000 == 0
