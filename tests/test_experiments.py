import inspect

import pytest

from twigstats import catalog
from twigstats.operators import build
from twigstats.operators.graph import reference_graph
from twigstats.plans.exact import exact_count
from twigstats.sources.forest import Forest

SF = "/root/testdata/sf0.001"


def test_experiments_are_whole():
    assert (catalog._TWIGS, catalog._NEGATIVE, catalog._STEPS, catalog._VALUES) == (200, 50, 5, 150_000)
    defaults = {k: p.default for k, p in inspect.signature(build.series).parameters.items()}
    assert (defaults["pool_max"], defaults["pool_min"], defaults["step"]) == (10_000, 5_000, 1)
    for options in catalog._PATHS.values():
        assert not {"most_substrings", "head", "buckets"} & set(options)


@pytest.mark.parametrize("loss", ["local", "global"])
def test_series_is_build(spark, loss):
    """One run of merges, stopped at each budget, makes what a build for each budget makes."""
    ref = reference_graph(Forest("catalog", spark, SF), **catalog._PATHS["catalog"])
    top, values = ref.structure_bytes(), ref.value_bytes() // 2
    budgets = [(top * i // 3, values) for i in range(4)]
    for b_struct, b_value, g, report in build.series(ref, budgets, loss=loss):
        h, other = build.build(ref, b_struct, b_value, loss=loss)
        assert report == other and g.label == h.label and g.out == h.out
        assert report["phase_b"]["budget_unmet"] or g.value_bytes() <= b_value
    assert len(g.label) == len({(g.label[c], g.vtype[c]) for c in g.label})


def test_phase_b_without_a_heap(spark):
    ref = reference_graph(Forest("catalog", spark, SF), **catalog._PATHS["catalog"])
    a, b = ref.copy(), ref.copy()
    budget = ref.value_bytes() // 3
    build.digest_phase(a, budget)
    build.parallel_digest_phase(spark, b, budget)
    assert {c: d.nbytes() for c, d in a.digest.items()} == {c: d.nbytes() for c, d in b.digest.items()}


def test_truths_are_those_of_every_twig(spark):
    f = Forest("corpus", spark, SF)
    twigs = catalog.workloads.positive(reference_graph(f), 12)
    assert catalog._truths(twigs, lambda t: exact_count(f, t)) == [exact_count(f, t).first()[0] for _, t in twigs]
