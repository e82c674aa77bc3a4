import pytest

from tests.test_core import SPEC, TWIGS, toy
from twigstats import catalog
from twigstats.operators import workload
from twigstats.operators.graph import reference_graph
from twigstats.plans import exact
from twigstats.sources.forest import Forest

SF = "/root/testdata/sf0.001"
MORE = ["/a$p{/b$q{/c, /x}, /d}", "/a[b/c]/d", "//b{//c, /x}", "/a{//c, //d}", "/a/b/x", "//*", "/a/*$m{/x, /x}"]


def odd(spark):
    """Orphans, null keys and a parent that occurs twice."""
    frame = lambda rows, schema: spark.createDataFrame(rows, schema)
    return Forest(SPEC, spark, tables={"a": frame([(1, 5, "ab"), (1, 6, None), (2, 1, "s"), (None, 2, "ab")], "id bigint, x bigint, s string"), "b": frame([(1, 1, 1), (2, 7, 2), (3, 2, None), (4, None, 2), (5, 1, 2)], "id bigint, up bigint, x bigint"), "c": frame([(1, 2, "two one"), (2, 9, "two"), (3, 2, None), (4, None, "one"), (5, 5, "two")], "id bigint, up bigint, t string"), "d": frame([(1, 5), (1, None), (8, 1), (None, 1)], "up bigint, x bigint")})


@pytest.mark.parametrize("seed", [1, 0])
def test_many_counts_are_those_of_each(spark, seed):
    f = toy(spark, seed) if seed else odd(spark)
    twigs = TWIGS + MORE
    assert exact.exact_counts(f, twigs) == [exact.exact_count(f, t).first()[0] for t in twigs]
    assert exact.exact_counts(f, []) == []


def test_counts_of_given_tables(spark):
    f = Forest("trade", spark, SF)
    twigs = ["/region$r/nation/customer{/order{/line, /total}, /segment}", "//order[priority contains 'URG']/line[qty in 10..20]", "/region/nation{/supplier, /customer}", "//nation//qty", "//balance[in 0..200000]"]
    assert exact.exact_counts(f, twigs) == [exact.exact_count(f, t).first()[0] for t in twigs]


def test_an_experiment_counts_its_twigs_together(spark, monkeypatch):
    """200 twigs take a few scans, not one each."""
    f = Forest("clicks", spark, SF)
    twigs = workload.positive(reference_graph(f, **catalog._PATHS["clicks"]), 40)
    alone = [exact.exact_count(f, t).first()[0] for _, t in twigs[:10]]
    calls = []
    monkeypatch.setattr(exact, "exact_count", lambda *x: calls.append(x))
    assert exact.exact_counts(f, [t for _, t in twigs])[:10] == alone and not calls
