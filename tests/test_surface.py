import pytest

from twigstats.operators.graph import reference_graph
from twigstats.plans.estimate import estimate
from twigstats.plans.surface import edge_order, register
from twigstats.sources.forest import Forest


def test_sql_functions(spark):
    g = reference_graph(Forest("catalog", spark, "/root/testdata/sf0.001"), kinds="tag", value_types=("NUM",))
    register(spark, {"cat": g})
    twig = "//part[size in 1..10]/sale"
    want = estimate(g, twig)
    assert spark.sql(f"SELECT * FROM twig_estimate('cat', '{twig}')").first().est == pytest.approx(want)
    assert spark.sql(f"SELECT twig_est('cat', '{twig}') AS e").first().e == pytest.approx(want)
    assert spark.sql("SELECT sum(est) AS e FROM twig_mappings('cat', '//part/sale')").first().e == pytest.approx(estimate(g, "//part/sale"))
    assert [t for t, _ in edge_order(g, "//part{/sale, /size}")] == ["size", "sale"]
