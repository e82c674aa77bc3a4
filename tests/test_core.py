import math
import random
from collections import Counter

import pytest

from twigstats.functions.digests import Haar, HeadTail, Histogram, Sample, SubstringTree
from twigstats.functions.vocabulary import Runs, Vocabulary
from twigstats.operators import build, measure, reference, synopsis, workload
from twigstats.operators.graph import SynopsisGraph, reference_graph
from twigstats.operators.loss import coarsen_loss, global_loss, merge_loss
from twigstats.plans.estimate import enumerate_mappings, estimate, estimate_many, fragments
from twigstats.plans.exact import exact_count
from twigstats.plans.twig import Node, Pred, parse
from twigstats.sources.forest import Forest, ForestSpec, Leaf, Tag
from twigstats.operators.tall import exact_count_tall, reference_tall, tightness
from twigstats.sources.markup import elements, page_elements

WORDS = Vocabulary({c: i for i, c in enumerate("abcdefghijklmnopqrstuvwxyz")})


def text(head, tail=(), average=0.0):
    head = {WORDS.ids[t]: f for t, f in head.items()}
    return HeadTail(head, Runs.of([*head, *(WORDS.ids[t] for t in tail)]), average, WORDS)


SF = "/root/testdata/sf0.001"
SPEC = ForestSpec("toy", (
    Tag("a", "a", "db", key="id", leaves=(Leaf("x", "x", "NUM"), Leaf("s", "s", "STR"))),
    Tag("b", "b", "a", "up", "id", leaves=(Leaf("x", "x", "NUM"),)),
    Tag("c", "c", "b", "up", "id", leaves=(Leaf("t", "t", "TXT"),)),
    Tag("d", "d", "a", "up", leaves=(Leaf("x", "x", "NUM"),)),
))


def toy(spark, seed):
    rng = random.Random(seed)
    word = lambda: rng.choice(["ab", "abc", "b", "ca", None])
    a = [(i, rng.choice([1, 2, 3, None]), word()) for i in range(8)]
    b = [(i, rng.randrange(8), rng.randrange(4)) for i in range(20)]
    c = [(i, rng.randrange(20), rng.choice(["one two", "two", "", None])) for i in range(30)]
    d = [(rng.randrange(8), rng.randrange(5)) for _ in range(15)]
    frame = lambda rows, schema: spark.createDataFrame(rows, schema)
    return Forest(SPEC, spark, tables={"a": frame(a, "id bigint, x bigint, s string"), "b": frame(b, "id bigint, up bigint, x bigint"), "c": frame(c, "id bigint, up bigint, t string"), "d": frame(d, "up bigint, x bigint")})


class Tree:
    """Brute force over the tall elements."""

    def __init__(self, forest):
        self.rows = {r.eid: r for r in forest.tall().collect()}
        self.kids = {}
        for r in self.rows.values():
            self.kids.setdefault(r.pid, []).append(r.eid)

    def below(self, e, axis):
        for k in self.kids.get(e, []):
            yield k
            if axis == "//":
                yield from self.below(k, axis)

    def fits(self, e, q):
        r = self.rows[e]
        if q.tag not in ("*", r.label) or q.preds and any(p.vtype != r.vtype for p in q.preds):
            return False
        return all(p.holds(r.num if p.op == "in" else r.str) for p in q.preds) and all(self.ends(e, b)[0] for b in q.branches)

    def ends(self, e, q):
        """The elements that the next variable below e can be bound to, and that variable's node."""
        found = {k for k in self.below(e, q.axis) if self.fits(k, q)}
        if q.variable or not q.children:
            return found, q
        return {x for k in found for x in self.ends(k, q.children[0])[0]}, self.ends(e, q.children[0])[1]

    def tuples(self, e, q):
        found, last = self.ends(e, q)
        return sum(math.prod(self.tuples(x, c) for c in last.children) for x in found)

    def truth(self, q):
        return self.tuples("db", q)


TWIGS = ["//b", "/a/b/c", "//c", "/a{/b, /d}", "/a{/b/c, /d, /s}", "//a//c", "/a[b]/d", "/a[//c]/d", "//b[x in 1..2]/c", "/a[s contains 'ab']/b", "//x[in 1..2]", "/a/*", "//c[t has_terms('two')]", "/a[x >= 2][d[x = 1]]/b{/x, /c}", "//t[any_terms('one', 'zzz')]", "/a/x", "//*//c", "//*//t", "//*[x >= 2]//c", "//*[x >= 1]//x", "//a{//*//t, /d}", "//*[c]/*//t", "//*$m//c", "/a//*//t", "//*//*//c", "//d[x = 1]"]


@pytest.mark.parametrize("seed", [1, 2])
def test_exact_and_reference(spark, seed):
    f = toy(spark, seed)
    tree = Tree(f)
    g = reference_graph(f)
    g.check()
    tags = reference_graph(f, kinds="tag")
    for t in TWIGS:
        q = parse(t)
        truth = tree.truth(q)
        assert exact_count(f, q).first()[0] == truth, t
        assert Node.from_json(q.to_json()) == q
        if not any(n.preds for n in q.nodes()) and not any(n.branches and not n.variable for n in q.nodes() if n.tag == "*"):  # structure is exact on the reference
            assert estimate(g, q, "capped") == pytest.approx(truth, abs=1e-6), t
    for t in ("//b", "/a/b", "/a/x", "//c"):
        assert estimate(tags, t) == pytest.approx(tree.truth(parse(t)))
    for t in ("/a/b/c", "/a{/b, /d}", "//c"):
        assert sum(x for _, x in enumerate_mappings(g, t)) == pytest.approx(estimate(g, t))
    counts = Counter((r.label, r.vtype) for r in tree.rows.values())
    for (label, vtype), n in counts.items():
        assert sum(g.cnt[c] for c in g.label if (g.label[c], g.vtype[c]) == (label, vtype)) == n


def test_null_leaves_of_rows_without_key(spark):
    frame = lambda rows, schema: spark.createDataFrame(rows, schema)
    f = Forest(SPEC, spark, tables={"a": frame([(1, 5, "s")], "id bigint, x bigint, s string"), "b": frame([], "id bigint, up bigint, x bigint"), "c": frame([], "id bigint, up bigint, t string"), "d": frame([(1, 5), (1, None)], "up bigint, x bigint")})
    g = reference_graph(f)
    assert exact_count(f, "/a/d/x").first()[0] == 1 == estimate(g, "/a/d/x")
    assert exact_count(f, "/a/d").first()[0] == 2 == estimate(g, "/a/d")


def test_steps_and_variables(spark):
    rows = [("r", None, "db", "NIL", 0)] + [(f"l{i}", f"l{i - 1}" if i else "r", "list", "NIL", i + 1) for i in range(5)]
    e = spark.createDataFrame([(a, b, c, v, None, None, d) for a, b, c, v, d in rows], "eid string, pid string, label string, vtype string, num bigint, str string, depth int").checkpoint()
    g = reference_tall(e, 5)
    for twig, n in (("//list//list", 4), ("//list$a//list", 10), ("//list//list//list", 3), ("//list/list//list", 3), ("//list[list]//list", 4), ("//list$a//list//list", 6), ("/list//list", 4), ("//list", 5)):
        assert exact_count_tall(e, twig, 5).first()[0] == n, twig
        assert estimate(g, twig, "capped") == pytest.approx(n), twig


def test_wide_equals_tall(spark):
    f = toy(spark, 3)
    clusters, edges = synopsis.tag_synopsis(f)
    c2, e2 = synopsis.from_partition(f.tall().selectExpr("eid", "pid", "label", "'NIL' AS vtype", "label AS cid"))
    assert sorted((r.src, r.dst, r.total) for r in edges.collect()) == sorted((r.src, r.dst, r.total) for r in e2.collect())
    with pytest.raises(ValueError, match="mixes"):
        synopsis.from_partition(f.tall(), "depth")


def test_merges_keep_totals(spark):
    g = reference_graph(toy(spark, 4))
    per_tag = lambda h: Counter({k: sum(h.cnt[c] for c in h.label if h.label[c] == k) for k in set(h.label.values())})
    edges = lambda h: Counter({(h.label[u], h.label[v]): 0 for u in h.out for v in h.out[u]}) + sum((Counter({(h.label[u], h.label[v]): t}) for u in h.out for v, t in h.out[u].items()), Counter())
    before, e0, size = per_tag(g), edges(g), g.structure_bytes()
    h, report = build.build(g, 0, 10**9)
    assert per_tag(h) == before and edges(h) == e0 and h.structure_bytes() < size
    assert len(h.label) == len({(g.label[c], g.vtype[c]) for c in g.label})  # all that can merge has merged: the tag synopsis
    h, report = build.build(g, size // 2, g.value_bytes() // 2)
    assert report["structure_bytes"] <= size // 2 and report["value_bytes"] <= g.value_bytes() // 2
    mid, _ = build.build(g, size // 2, 10**9, loss="global")
    assert mid.structure_bytes() <= size // 2 and edges(mid) == e0


def test_merge_loss_by_hand():
    g = SynopsisGraph()
    for c, n in (("db", 1), ("u", 3), ("v", 1), ("k", 12)):
        g.add(c, {"u": "t", "v": "t"}.get(c, c), "NIL", n)
    for u, v, t in (("db", "u", 3), ("db", "v", 1), ("u", "k", 6), ("v", "k", 6)):
        g.link(u, v, t)
    g.trace()
    assert merge_loss(g, "u", "v") == pytest.approx(12) == pytest.approx(global_loss(g, "u", "v"))
    assert g.saved_by_merge("u", "v") == 24
    g.merge("u", "v")
    assert g.avg("u", "k") == 3 and g.avg("db", "u") == 4
    a, b = text({"a": 1.0, "b": 0.5}), text({"b": 1 / 3})
    h = SynopsisGraph()
    h.add("x", "l", "TXT", 2, a)
    h.add("y", "l", "TXT", 6, b)
    assert a.fuse(2, b, 6).head == pytest.approx({0: 0.25, 1: 0.375})
    assert merge_loss(h, "x", "y") == pytest.approx(1.541667, abs=1e-6)


def test_global_loss_sees_parents():
    """One parent cluster of elements with (2, 0) and (0, 2) children: merging the children makes them equal, which the local loss cannot see."""
    g = SynopsisGraph()
    for c, label, n in (("db", "db", 1), ("p1", "p", 1), ("p2", "p", 1), ("x", "c", 2), ("y", "c", 2)):
        g.add(c, label, "NIL", n)
    for u, v, t in (("db", "p1", 1), ("db", "p2", 1), ("p1", "x", 2), ("p2", "y", 2)):
        g.link(u, v, t)
    g.trace()
    assert global_loss(g, "p1", "p2") == merge_loss(g, "p1", "p2") == 4
    g.merge("p1", "p2")
    assert merge_loss(g, "x", "y", "structure") == 0 and global_loss(g, "x", "y") == -4


def squared_distance(g, ref, home):
    """Brute force: all reference classes' child counts against their cluster's averages."""
    total = 0.0
    for r in ref.label:
        mine = Counter()
        for c, t in ref.out[r].items():
            mine[home[c]] += t / ref.cnt[r]
        u = home[r]
        total += ref.cnt[r] * sum((mine[c] - g.out[u].get(c, 0) / g.cnt[u]) ** 2 for c in {*mine, *g.out[u]})
    return total


@pytest.mark.parametrize("seed", range(4))
def test_global_loss_is_growth_of_distance(seed):
    rng, ref = random.Random(seed), SynopsisGraph()
    ref.add("db", "db", "NIL", 1)
    for i in range(14):
        ref.add(i, "a" if i < 5 else "b", "NIL", rng.randrange(1, 5))
    for i in range(14):
        for j in rng.sample(range(14), 3):
            if j != i:
                ref.link(i, j, rng.randrange(1, 4) * ref.cnt[i])
    g = ref.copy()
    g.trace()
    home = {c: c for c in ref.label}
    for _ in range(8):
        u, v = rng.choice([(u, v) for u in g.label for v in g.label if u != v and g.label[u] == g.label[v]])
        before, want = squared_distance(g, ref, home), global_loss(g, u, v)
        g.merge(u, v)
        home = {c: u if h == v else h for c, h in home.items()}
        assert squared_distance(g, ref, home) - before == pytest.approx(want, abs=1e-9)


def test_steps_of_coarsening():
    """Each step's loss is what the probes of the digest before say."""
    rng = random.Random(1)
    strings = ["".join(rng.choice("abc") for _ in range(5)) for _ in range(30)]
    subs = Counter(s for x in strings for s in {x[i:j] for i in range(5) for j in range(i + 1, 6)})
    ds = [
        Histogram(tuple((3 * i, 3 * i + rng.randrange(3), float(rng.randrange(1, 9))) for i in range(12))),
        SubstringTree({k: float(n) for k, n in subs.items()}, 30.0), SubstringTree({k: float(n) for k, n in subs.items()}, 30.0, "prefix"),
        text({c: rng.random() for c in "abcdef"}, "ghijk", 0.05), Haar.of({rng.randrange(40): 2.0 for _ in range(9)}), Sample(tuple((i, rng.randrange(50)) for i in range(8)), 90.0, 8),
    ]
    for d in ds:
        g = SynopsisGraph()
        g.add("u", "l", "NUM", 7, d)
        n = 0
        for n, (loss, saved, after) in enumerate(d.coarsenings(), 1):
            new = after()
            assert 7 * loss == pytest.approx(coarsen_loss(g, "u", new), abs=1e-7)
            assert g.digest["u"].nbytes() - new.nbytes() == saved
            g.digest["u"] = new
        assert n and type(d) is type(d.coarsened(n)) and d.coarsened(n).nbytes() == g.digest["u"].nbytes()
        assert d.next_step(3)[0].nbytes() == d.coarsened(1, 3).nbytes()


def test_wavelets_and_samples_in_a_build(spark):
    f = Forest("catalog", spark, SF)
    for kind in ("wavelet", "sample"):
        g = reference_graph(f, value_paths=["part/size", "sale/qty"], numbers=kind, keep=32)
        h, report = build.build(g, g.structure_bytes() // 2, g.value_bytes() // 3)
        assert report["value_bytes"] <= g.value_bytes() // 3
        assert estimate(h, "//part[size in 1..50]") == pytest.approx(estimate(h, "//part"), rel=0.3)


def test_digests_by_hand():
    x, y = Histogram(((0, 9, 10.0),)), Histogram(((5, 14, 10.0),))
    assert x.fuse(1, y, 1).buckets == ((0, 4, 5.0), (5, 9, 10.0), (10, 14, 5.0))
    assert x.fuse(1, y, 1).selectivity(Pred("in", [0, 4])) == 0.25
    s = lambda d, h: d.selectivity(Pred("in", [None, h]))
    x, y = Histogram(((0, 3, 2.0), (7, 9, 5.0))), Histogram(((2, 8, 4.0),))
    assert x.products(y) == pytest.approx([sum(s(p, h) * s(q, h) for h in range(10)) for p, q in ((x, x), (x, y), (y, y))])
    t = SubstringTree({"a": 2.0, "b": 3.0, "ab": 2.0}, 3.0)
    assert t.prune_error("ab") == 0 and t.next_step()[0].counts == {"a": 2.0, "b": 3.0} and t.count("ac") == 0
    ht = text({"a": 0.5}, "bc", 0.1)
    assert ht.next_step()[0].average == pytest.approx(0.233333, abs=1e-6) and ht.frequency("z") == 0
    d = Haar.of({0: 3.0, 1: 1.0, 5: 4.0})
    assert [d.cell(v) for v in range(8)] == pytest.approx([3, 1, 0, 0, 0, 4, 0, 0]) and d.selectivity(Pred("in", [1, 5])) == pytest.approx(5 / 8)
    assert Sample(((1, 5), (2, 9)), 10, 2).selectivity(Pred("in", [6, None])) == 0.5


def test_heap_equals_parallel_cut(spark):
    rng, rows, curves = random.Random(1), [], {}
    for c in range(12):
        curves[c] = [(rng.random() * 10, 8) for _ in range(rng.randint(1, 9))]
        rows += [(c, i, p, s) for i, (p, s) in enumerate(curves[c])]
    import heapq

    excess, taken, size = 200, Counter(), 0
    heap = [(x[0][0], c) for c, x in curves.items()]
    heapq.heapify(heap)
    while size < excess and heap:
        _, c = heapq.heappop(heap)
        size += curves[c][taken[c]][1]
        taken[c] += 1
        if taken[c] < len(curves[c]):
            heapq.heappush(heap, (curves[c][taken[c]][0], c))
    got = build.parallel_cut(spark.createDataFrame(rows, "cid int, step int, price double, saved bigint"), excess).collect()
    assert {r.cid: r.steps + 1 for r in got} == dict(taken)


def test_workloads_and_measures(spark):
    f = Forest("catalog", spark, SF)
    g = reference_graph(f)
    twigs = workload.positive(g, 8)
    truth = [exact_count(f, t).first()[0] for _, t in twigs]
    assert len(twigs) == 8 and sum(t > 0 for t in truth) >= 7
    assert all(estimate(g, t) == 0 and exact_count(f, t).first()[0] == 0 for _, t in workload.negative(g, 6))
    w = spark.createDataFrame([(i, "Text" if i == 3 else "Struct", i, 4.09 if i == 3 else float(i)) for i in range(1, 11)], "qid int, qclass string, truth bigint, est double")
    assert measure.sanity_bound(w).first()[0] == 1
    assert measure.error_report(w).where("qclass = 'Text'").first()["err"] == pytest.approx(1.09 / 3)
    frame = spark.createDataFrame([(i, t.to_json()) for i, (_, t) in enumerate(twigs)], "qid int, j string")
    strings = spark.createDataFrame([(0, "//part/sale"), (1, "//part[size in 1..10]")], "qid int, twig string")
    got = {r.qid: r.est for r in estimate_many(spark, g, strings).collect()}
    assert got[0] == pytest.approx(estimate(g, "//part/sale")) and frame.count() == 8
    assert len(fragments("/a{/b/c, /d}")) == 6


def test_parser_errors():
    for bad in ("", "a", "/a[", "/a{/b", "/a]", "/a[x in 1]"):
        with pytest.raises(ValueError):
            parse(bad)
    assert parse("//a[b/c contains 'x, y']//d$v[> 3]{/e, //*}").branches[0].children[0].preds[0].args == ["x, y"]


def test_pages(spark):
    rows = elements("<html><p>one<b>two<br></b><p>three<script>if (a</p>) x</script></div>tail")
    assert [(r[1], r[0]) for r in rows] == [("html", -1), ("p", 0), ("b", 1), ("br", 2), ("p", 0), ("script", 4)] and rows[4][2] == ["three", "tail"]
    pages = spark.createDataFrame([(1, "<html><body><p>x</p></body></html>", "u"), (2, None, "u"), (3, "", "u")], "page_id bigint, html string, url string")
    clusters, edges = synopsis.from_partition(page_elements(pages), "lpath")
    assert {r.cid: r.cnt for r in clusters.collect()}["db/page"] == 3 and edges.where("dst = 'db/page/html'").first()["total"] == 1


def test_quantised_and_path_modes(spark):
    f = Forest("clicks", spark, SF)
    n = lambda **o: reference.count_stable(f, **o)["user"].select("cls").distinct().count()
    assert n(depth=0) == 1 <= n(quantise="log2") <= n()
    assert reference.single_path(f, reference.count_stable(f), mode="label")["click"].select("path_cls").distinct().count() == 1


def test_save_load(spark, tmp_path):
    c, e = synopsis.tag_synopsis(Forest("catalog", spark, SF))
    synopsis.save(str(tmp_path / "s"), c, e, {"forest": "catalog"})
    c2, e2, m = synopsis.load(spark, str(tmp_path / "s"))
    assert m == {"forest": "catalog"} and c2.exceptAll(c).count() == 0 and not math.isnan(e2.count())


def test_tall_equals_wide(spark):
    f = toy(spark, 5)
    tree, tall = Tree(f), f.tall().checkpoint()
    g = reference_tall(tall, 4)
    for t in ("//b", "/a{/b/c, /d, /s}", "//a//c", "/a[//c]/d", "/a[b]/d", "//b[x in 1..2]/c", "/a/*", "//c//t"):
        q = parse(t)
        truth = tree.truth(q)
        assert exact_count_tall(tall, q, 4).first()[0] == truth, t
        if not any(n.preds for n in q.nodes()):
            assert estimate(g, q, "capped") == pytest.approx(truth, abs=1e-6), t
    assert sum(g.cnt.values()) == len(tree.rows)
    assert tightness(tall, "eid").where("abs(variance) > 1e-9").count() == 0 < tightness(tall, "label").where("variance > 0").count()


def test_recursive_tags(spark):
    rows = [("db", None, "db", "NIL", None, None, 0)]
    for i in range(3):
        up = "db"
        for k in range(1, 7):
            rows.append((f"{i}.{k}", up, "list" if k % 2 else "entry", "NIL", None, None, k))
            up = f"{i}.{k}"
    e = spark.createDataFrame(rows, "eid string, pid string, label string, vtype string, num bigint, str string, depth int")
    g = reference_tall(e, 6)
    for t in ("//list", "//list//list", "//entry/list", "//list{//entry, //list}"):
        truth = exact_count_tall(e, t, 6).first()[0]
        assert estimate(g, t) == pytest.approx(truth)
    merged, _ = build.build(g, 0, 0)
    assert len(merged.label) == 3 and merged.out["" + next(c for c, x in merged.label.items() if x == "list")]
    assert estimate(merged, "/list") == pytest.approx(3) and estimate(merged, "//list//list") > 0
