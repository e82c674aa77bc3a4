import pytest

from tests.test_core import toy
from twigstats import catalog
from twigstats.operators import graph
from twigstats.sources.forest import Forest

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("forest", ["clicks", "catalog"])
def test_sizes_are_those_of_the_reference(spark, forest):
    f = Forest(forest, spark, SF)
    assert graph.reference_sizes(f, **catalog._PATHS[forest]) == catalog._sizes(graph.reference_graph(f, **catalog._PATHS[forest]))
    if forest == "catalog":
        assert graph.reference_sizes(toy(spark, 1)) == catalog._sizes(graph.reference_graph(toy(spark, 1)))


def test_a_reference_beyond_the_driver_has_sizes(spark, monkeypatch):
    """A profile holds no clusters, so it is not refused however many there are."""
    monkeypatch.setattr(graph, "reference_graphs", lambda *a, **k: pytest.fail("the driver holds the reference"))
    catalog._profile.cache_clear()
    assert catalog.QUERIES["forest_profile_clicks"](spark, SF).first().clusters > 100
