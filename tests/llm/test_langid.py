import zlib

import numpy as np

from twigstats.llm import langid


def test_gradients_match_differences():
    rng = np.random.default_rng(1)
    p = {k: v.astype(np.float64) for k, v in langid.start(3).items()}
    x, n = langid.padded([b"abc", b"zzyyx", b"q"])
    lang = np.array([0, 2, 1])
    _, g = langid.gradients(p, x, n, lang)
    for k in p:
        for _ in range(4):
            i = tuple(rng.integers(0, s) for s in p[k].shape) if k[0] != "W" else (int(rng.choice(x.ravel()[x.ravel() > 0])), int(rng.integers(0, p[k].shape[1])))
            e, old = 1e-3, p[k][i]
            p[k][i] = old + e
            up = langid.gradients(p, x, n, lang)[0]
            p[k][i] = old - e
            down = langid.gradients(p, x, n, lang)[0]
            p[k][i] = old
            assert abs((up - down) / (2 * e) - g[k][i]) < 2e-3


def test_held_out_accuracy_and_odd_texts(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = langid.fit(docs)
    got = langid.predict(docs, model).join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in got)
    tests = [r for r in got if r.held_out and r.lang is not None and r.lang_pred != "und"]
    assert sum(r.lang == r.lang_pred for r in tests) / len(tests) > 0.97
    langs, scores = model.predict([None, "", "12 34 !!", "é" * 5000, "the of and with this", "THE OF AND WITH THIS"])
    assert langs[:3] == ["und"] * 3 and not scores[:3].any() and langs[3] != "und"
    assert langs[4] == langs[5] and scores[4] == scores[5]


def test_word_memo_is_the_whole_text(spark):
    model = langid.Model(["a", "b"], langid.start(2))
    text = "some words and some more wordswordswordswordswordswordswords"
    y = np.zeros(2)
    for w in langid.pieces(text.encode()):
        x, n = langid.padded([w])
        y += langid.forward(model.params, x, n)[0].sum(axis=(0, 1))
    assert abs(model.predict([text, text])[1][1] - y.max() / y.sum()) < 1e-5


def test_frames(spark):
    rows = [(1, "abc def", None, 1), (None, None, "en", 2), (1, "abc def", None, 1)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, score int")
    model = langid.fit(d)  # no labelled text
    assert [r.lang_pred for r in langid.predict(d, model).collect()] == ["und"] * 3
    known = langid.Model(["a", "b"], langid.start(2))
    assert langid.keep_known(d, known).collect() == [r for r in d.collect() if r.text]
    assert langid.predict(d.limit(0), known).count() == 0


def test_long_runs_are_cut_between_characters():
    text = "日本語" * 40 + " " + "é" * 100
    got = langid.pieces(text.encode())
    assert b"".join(got) == text.replace(" ", "").encode() and all(p.decode() and len(p) <= langid.WIDTH for p in got)
