from tests.test_core import toy
from twigstats.functions.digests import SubstringTree
from twigstats.operators import build, graph, reference


def test_trees_of_a_task_travel_together(spark, monkeypatch):
    """A pickled tree carries its class, so many small trees go in one blob a task."""
    trees = [SubstringTree({"": 3.0, "a": 2.0, "b": float(i + 1), "ab": 1.0, "ba": 1.0}, 3.0) for i in range(300)]
    same = [SubstringTree(t.counts, 3.0) for t in trees]
    blobs, dumps = [], build.cloudpickle.dumps

    class Pickle:
        @staticmethod
        def dumps(x):
            blobs.append(x)
            return dumps(x)

    monkeypatch.setattr(build, "cloudpickle", Pickle)
    monkeypatch.setattr(build, "FEW", 1)
    build.find_curves(spark, trees)
    assert len(blobs) <= 8 * spark.sparkContext.defaultParallelism
    for t, u in zip(trees, same, strict=True):
        assert t.has_curve() and all((a == b).all() for a, b in zip(t.curve, u.curve, strict=True))


def test_equal_strings_count_as_often_as_they_occur(spark):
    v = spark.createDataFrame([("c", "abab")] * 3 + [("c", "ab"), ("c", ""), ("c", None), ("d", "b")], "cid string, value string")
    got = graph.value_digests(v, "STR")
    assert got["c"] == SubstringTree({"a": 4.0, "b": 4.0, "ab": 4.0, "ba": 3.0, "aba": 3.0, "bab": 3.0, "abab": 3.0}, 5.0)
    assert got["d"] == SubstringTree({"b": 1.0}, 1.0)


def test_references_of_one_structure(spark, monkeypatch):
    """Graphs that differ in digests only: the classes are found once, and each is what reference_graph makes."""
    f, options = toy(spark, 1), {"value_paths": ["a/x", "a/s", "b/x"]}
    digests = [{}, {"closure": "prefix"}, {"numbers": "sample"}]
    alone = [graph.reference_graph(f, **options, **x) for x in digests]
    calls, find = [], reference.reference
    monkeypatch.setattr(reference, "reference", lambda *a, **k: calls.append(1) or find(*a, **k))
    got = graph.reference_graphs(f, digests, **options)
    assert len(calls) == 1
    for g, h in zip(got, alone, strict=True):
        assert (g.label, g.vtype, g.cnt, g.depth) == (h.label, h.vtype, h.cnt, h.depth)
        assert {u: x for u, x in g.out.items() if x} == {u: x for u, x in h.out.items() if x}
        assert all(type(d) is type(h.digest[c]) and d.nbytes() == h.digest[c].nbytes() and d.probes() == h.digest[c].probes() for c, d in g.digest.items())
