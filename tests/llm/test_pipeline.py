import pytest

import corpus_pipeline as cp
from tests.llm.test_simhash import brute_fp, brute_groups
from twigstats.llm import bpe, langid, mixing, quality
from twigstats.llm.common import table

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    docs, out = table(spark, SF, "documents"), []
    for name, f in cp.STAGES:
        made = f(spark, docs, SF)
        out.append((docs, made, name))
        made.write.parquet(p := str(tmp_path_factory.mktemp(name) / "rows"))
        docs = spark.read.parquet(p)
    return out


def test_columns_and_ids(stages):
    for docs, made, _ in stages[:-1]:
        assert made.schema.simpleString() == docs.schema.simpleString()
        assert {r.doc_id for r in made.select("doc_id").collect()} <= {r.doc_id for r in docs.select("doc_id").collect()}
    assert [n for _, _, n in stages] == ["language_id", "quality_rules", "simhash_dedup", "source_mix", "bpe_tokens"]


def test_each_stage_against_its_operator(stages):
    ids = lambda d: sorted(r.doc_id for r in d.select("doc_id").collect())
    docs, made, _ = stages[0]
    model = langid.fit(docs)
    want = [r.doc_id for r in docs.collect() if (p := model.predict([r.text])) and p[0][0] != "und" and p[1][0] >= cp.LEAST_SCORE]
    assert ids(made) == sorted(want)
    docs, made, _ = stages[1]
    assert ids(made) == ids(quality.judge(quality.ledger(docs)).where("kept"))
    docs, made, _ = stages[2]
    rows = docs.collect()
    assert ids(made) == sorted(set(brute_groups({r.doc_id: brute_fp(r.text) for r in rows}).values()))
    docs, made, _ = stages[3]
    want = [r.doc_id for r in mixing.mix_sources(docs).collect() for _ in range(r.repeats)]
    assert ids(made) == sorted(want)
    docs, made, _ = stages[4]
    texts = {r.doc_id: r.text for r in docs.collect()}
    own = bpe.Bpe(*bpe.default_tokenizer())
    assert ids(made) == ids(docs)
    for r in made.limit(30).collect():
        assert own.decode([b"".join(i.to_bytes(4, "little") for i in r.ids)]) == [texts[r.doc_id].encode()]


def test_odd_rows_pass(spark):
    rows = [(None, None, None, None, None), (1, "", "en", "a", 0), (2, "x" * 100_000, "en", None, 1), (2, "x" * 100_000, "en", None, 1)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    for _, f in cp.STAGES:
        f(spark, docs, SF).collect()
        assert f(spark, docs.limit(0), SF).count() == 0


def test_run(spark, stages):
    got = cp.run(spark, SF)
    assert got.columns == stages[-1][1].columns and got.count() == stages[-1][1].count()
