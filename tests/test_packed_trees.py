import pickle

from pyspark.sql import functions as F

from twigstats.catalog import read
from twigstats.functions import digests
from twigstats.functions.digests import SubstringTree
from twigstats.operators import build
from twigstats.operators.graph import SynopsisGraph, value_digests
from twigstats.operators.tall import count_stable_tall, reference_tall
from twigstats.sources.markup import page_elements

SF = "/root/testdata/sf0.001"


def _tree(words, q=8):
    counts: dict = {}
    for w in words:
        for k in {w[i:j] for i in range(len(w)) for j in range(i + 1, min(len(w), i + q) + 1)}:
            counts[k] = counts.get(k, 0.0) + 1
    return SubstringTree(counts, float(len(words))), counts


def test_few_trees_are_open(monkeypatch):
    """Trees are dictionaries only while they are used: the driver holds so many substrings at a time."""
    trees = [_tree([f"wörd{i}x{k}" for k in range(20)]) for i in range(30)]
    monkeypatch.setattr(digests, "MOST_OPEN", 500)
    for t, counts in trees:
        assert t.counts == counts and t.count("zzz") == 0 and t.nbytes() == 9 * len(counts)
    held = [t for t, _ in trees if t._counts is not None]
    assert len(held) <= 2 or sum(map(len, held)) <= 500
    assert all(t._parts[0][2].dtype.itemsize == 4 for t, _ in trees)
    t, counts = trees[0]
    assert pickle.loads(pickle.dumps(t)) == t and t.fuse(20, trees[1][0], 20).counts["wör"] == counts["wör"] + trees[1][1]["wör"]


def test_trees_of_a_frame(spark):
    """What Spark packs is what single rows give."""
    v = read(spark, SF, "pages").select(F.when(F.col("page_id") % 2 == 0, "a").otherwise("b").alias("cid"), F.col("url").alias("value")).where("value IS NOT NULL")
    got = value_digests(v, "STR")
    for c in "ab":
        urls = [r.value for r in v.where(F.col("cid") == c).collect()]
        assert got[c].counts == _tree(urls)[1] and got[c].total == len(urls)


def test_curves_of_tasks(spark, monkeypatch):
    """Pruning found in Spark's tasks, once a tree, makes what the driver alone makes at every budget."""
    monkeypatch.setattr(build, "FEW", 0)
    g = SynopsisGraph()
    g.add("db", "db", "NIL", 1)
    for i in range(6):
        t, _ = _tree([f"leaf {i * k} of {k}" for k in range(25)])
        g.add(f"x{i}", "x", "STR", t.total, t)
        g.link("db", f"x{i}", t.total)
    there, here = pickle.loads(pickle.dumps((g, g)))
    budgets = [(b, g.value_bytes() // 3) for b in (g.structure_bytes(), g.structure_bytes() // 2, 0)]
    for (*_, a, report), (*_, b, other) in zip(build.series(there, budgets, spark=spark), build.series(pickle.loads(pickle.dumps(here)), budgets), strict=True):
        trees = lambda g: {c: d for c, d in g.digest.items() if isinstance(d, SubstringTree)}
        assert report == other and trees(a) == trees(b)
        assert all(d.nbytes() for d in a.digest.values() if isinstance(d, SubstringTree))
    assert all(d.has_curve() for d in there.digest.values() if isinstance(d, SubstringTree))


def test_classes_leave_values_behind(spark):
    """No saved class holds a copy of the pages' texts; the digests have all of them."""
    e = page_elements(read(spark, SF, "pages")).checkpoint()
    depth = e.agg(F.max("depth")).first()[0]
    assert not {"num", "str"} & set(count_stable_tall(e, depth).columns)
    g = reference_tall(e, depth, value_tags=["title"])
    titles = e.where("label = 'title' AND str IS NOT NULL")
    assert sum(d.total for d in g.digest.values() if isinstance(d, SubstringTree)) == titles.count() > 0
