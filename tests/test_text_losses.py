import pytest

from twigstats import catalog
from twigstats.functions import textual
from twigstats.operators.graph import SynopsisGraph, value_digests
from twigstats.operators.loss import merge_loss, text_losses

ROWS = [("a", "one two three"), ("a", "two two four"), ("b", "two five"), ("b", None), ("b", "one six"), ("c", "seven"), ("d", "..."), ("e", "-")]


def test_text_losses_are_merge_losses(spark):
    d = spark.createDataFrame(ROWS, "cid string, value string").where("value IS NOT NULL")
    sizes = {"a": 2, "b": 2, "c": 1}
    got = text_losses(sizes, {(r.a, r.b): r.s for r in textual.pair_products(d, "cid", "value").collect()})
    g = SynopsisGraph()
    for c, x in value_digests(d.where("cid < 'd'"), "TXT", head=None).items():
        g.add(c, "leaf", "TXT", sizes[c], x)
    assert [x[:2] for x in got] == [("a", "b"), ("a", "c"), ("b", "c")]
    assert [x[2] for x in got] == pytest.approx([merge_loss(g, a, b) for a, b, _ in got])


def test_terms_stay_off_the_driver(spark, tmp_path, monkeypatch):
    """As the SQL, texts that are null count for their language; pairs without a term are no rows; no digest of all terms is made."""
    spark.createDataFrame(ROWS, "lang string, text string").write.parquet(f"{tmp_path}/documents.parquet")
    monkeypatch.setattr(catalog, "value_digests", None)
    rows = {(r.a, r.b): r.loss for r in catalog.QUERIES["merge_loss_text"](spark, str(tmp_path)).collect()}
    assert len(rows) == 9 and ("d", "e") not in rows
    # a: one 1/2, two 1, three 1/2, four 1/2; b, of three: one, two, five, six 1/3
    assert rows["a", "b"] == pytest.approx(6 / 5 * ((1 / 6) ** 2 + (2 / 3) ** 2 + 2 / 4 + 2 / 9), abs=1e-4)
