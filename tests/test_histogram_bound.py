import pytest
from pyspark.sql import functions as F

from twigstats.functions import histograms as H
from twigstats.functions.digests import Haar, Histogram
from twigstats.operators.graph import value_digests
from twigstats.plans.twig import Pred


def test_wide_domains(spark):
    """Only the whole curve is made on the driver, which refuses wide domains; the rest has no bound."""
    d = spark.range(H.MOST_VALUES + 1).select(F.col("id").alias("v"), F.col("id").alias("eid"))
    with pytest.raises(ValueError, match="distinct values"):
        H.curve(d, "v")
    assert H.best_pair(d, "v").first().b == 0
    assert H.haar(d, "v", 4).count() == 4
    assert [r.n for r in H.equi_depth(d, "v", 7).orderBy("b").collect()] == pytest.approx([(H.MOST_VALUES + 1) / 7] * 7, abs=1)


def test_against_the_driver(spark):
    values = [1, 1, 1, 2, 5, 5, 9, 9, 9, 9, 14, 30]
    d = spark.createDataFrame([(v,) for v in values], "v bigint")
    freq = {v: float(values.count(v)) for v in values}
    got = {(r.level, r.idx): r.coefficient for r in H.haar(d, "v", 6).collect()}
    assert got == pytest.approx(Haar.of(freq, 6).coef)
    h = Histogram(tuple((v, v, freq[v]) for v in sorted(freq)))
    want = min((round(h.join_loss(i), 9), i) for i in range(len(h.buckets) - 1))
    r = H.best_pair(d, "v").first()
    assert (r.loss, r.b) == pytest.approx(want)
    before = {r.v: r.before for r in H.running(H.exact(d, "v"))[0].collect()}
    assert before == {v: sum(n for u, n in freq.items() if u < v) for v in freq}
    near = {r.v: r.last_v for r in H.neighbours(H.exact(d, "v")).collect()}
    assert near == {1: None, 2: 1, 5: 2, 9: 5, 14: 9, 30: 14}


def test_wavelets_of_different_domains_fuse_exactly(spark):
    values = {"a": [3, 3, 5], "b": [0, 1, 6, 6, 7], "c": [1000, 1001, 1001, 1900], "d": [64], "e": [-3, 4, 4], "f": [-9, -8, -8]}
    d = spark.createDataFrame([(c, v) for c, vs in values.items() for v in vs], "cid string, value bigint")
    made = value_digests(d, "NUM", numbers="wavelet", keep=1000)
    for a in made:
        line = made[a]._line
        assert list(line[1]) == pytest.approx([made[a]._prefix(int(x) - 1) for x in line[0]])
        for b in made:
            both, f = values[a] + values[b], made[a].fuse(1, made[b], 1)
            assert f.total == len(both)
            if min(both) < 0 <= max(both):  # no block of the grid holds both signs
                continue
            for low, high in ((None, 4), (-8, 6), (5, 1001), (1001, None)):
                want = sum((low is None or v >= low) and (high is None or v <= high) for v in both) / len(both)
                assert f.selectivity(Pred("in", [low, high])) == pytest.approx(want), (a, b, low, high)
