from tests.test_core import TWIGS, Tree, toy
from twigstats import catalog
from twigstats.llm.common import table
from twigstats.operators import tall, workload
from twigstats.operators.graph import SynopsisGraph
from twigstats.operators.tall import exact_count_tall, exact_counts_tall, reference_tall
from twigstats.plans.exact import _several
from twigstats.plans.twig import parse
from twigstats.sources.markup import page_elements

SF = "/root/testdata/sf0.001"
MORE = ["/a$p{/b$q{/c, /x}, /d}", "/a[b/c]/d", "//b{//c, /x}", "/a{//c, //d}", "//*", "/a/*$m{/x, /x}", "//t[no_terms('two')]", "//*[t any_terms('one')]"]


def test_many_counts_are_those_of_each(spark):
    f = toy(spark, 1)
    e, tree = f.tall().checkpoint(), Tree(f)
    twigs = [t for t in (parse(x) for x in TWIGS + MORE) if not _several(t)]
    assert exact_counts_tall(e, twigs, 5) == [tree.truth(t) for t in twigs]
    assert exact_counts_tall(e, [], 5) == []
    t = parse("//a//*//t")  # unmarked steps that fit in several ways
    assert _several(t) and exact_counts_tall(e, [t], 5) == [tree.truth(t)]


def test_web_truths_take_one_pass(spark, monkeypatch):
    """Random twigs of the pages are counted together, not by a job each."""
    e = page_elements(table(spark, SF, "pages").limit(20), top=True).checkpoint()
    twigs = [t for _, t in workload.positive(reference_tall(e, 8, **catalog._PATHS["web"]), 40)]
    alone = [exact_count_tall(e, t, 8).first()[0] for t in twigs[:3]]
    calls = []
    monkeypatch.setattr(tall, "exact_count_tall", lambda *x: calls.append(x))
    got = exact_counts_tall(e, twigs, 8)
    assert got[:3] == alone and min(got) > 0 and not calls
    assert got == exact_counts_tall(e.drop("top"), twigs, 8)


def test_a_workload_finds_the_root_once(monkeypatch):
    """Not once a child of every step: 400 classes below the root took 400 scans a step."""
    g = SynopsisGraph()
    for i in range(400):
        g.add(f"c{i}", "a", "NIL", 1)
    g.add("db", "db", "NIL", 1)
    for i in range(400):
        g.link("db", f"c{i}", 1 + i)
    scans, root = [], SynopsisGraph.root.fget
    monkeypatch.setattr(SynopsisGraph, "root", property(lambda x: scans.append(1) or root(x)))
    assert len(workload.positive(g, 50)) == 50 and len(scans) == 1
