import pickle

import pytest

from twigstats.functions.vocabulary import Vocabulary
from twigstats.operators.graph import SynopsisGraph, value_digests
from twigstats.operators.workload import negative, positive
from twigstats.plans.estimate import estimate, pickled


def synopsis(spark, words=None):
    """A root over one text leaf whose head holds two of 42 terms."""
    v = spark.createDataFrame([("c", f"aa bb t{i:02}") for i in range(40)], "cid string, value string")
    d = value_digests(v, "TXT", head=2)["c"]
    g = SynopsisGraph()
    g.add("db", "db", "NIL", 1)
    g.add("c", "text", "TXT", 40, type(d)(d.head, d.runs, d.average, words or d.words))
    g.link("db", "c", 40)
    g.depth = 1
    return g


def frame(spark):
    return spark.createDataFrame([("aa", 1), ("bb", 2), *[(f"t{i:02}", 3 + i) for i in range(40)]], "term string, tid bigint")


def test_twigs_do_not_depend_on_what_the_driver_holds(spark):
    """Terms outside the heads are drawn and answered alike, whether they are held or looked up."""
    rows = {r.term: r.tid for r in frame(spark).collect()}
    held, found = synopsis(spark, Vocabulary(rows)), synopsis(spark, Vocabulary({"aa": 1, "bb": 2}, frame(spark)))
    for draw in (positive, negative):
        a, b = draw(held, 60), draw(found, 60)
        assert [(c, str(t)) for c, t in a] == [(c, str(t)) for c, t in b]
        assert [estimate(held, t) for _, t in a] == [estimate(found, t) for _, t in b]
    terms = {p.args[0] for c, t in positive(found, 60) if c == "Text" for p in t.preds}
    assert len(terms) > 5 and all(isinstance(t, str) for t in terms)


def test_a_synopsis_that_travels_knows_all_its_terms(spark):
    g = synopsis(spark)
    assert set(g.digest["c"].words.ids) == {"aa", "bb"}  # by no size is a vocabulary held
    h = pickle.loads(pickled(g))
    assert estimate(h, "//text[has_terms(t07)]") == estimate(g, "//text[has_terms(t07)]") > 0
    with pytest.raises(LookupError):
        pickle.loads(pickle.dumps(Vocabulary({"aa": 1}, frame(spark)))).id("t07")
