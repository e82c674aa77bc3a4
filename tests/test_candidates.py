import random

import pytest

from twigstats.functions.digests import Empty, HeadTail, Histogram, SubstringTree
from twigstats.functions.vocabulary import Runs
from twigstats.operators import build
from twigstats.operators.graph import SynopsisGraph
from twigstats.operators.loss import global_loss, loss_bound, merge_loss


def group(kind: str, n: int) -> SynopsisGraph:
    """n clusters of one tag: leaves with digests, or with children (some in the group itself, digests on request)."""
    rng, g = random.Random(kind), SynopsisGraph()
    for i in range(n):
        near = rng.randrange(n // 3) + rng.random() / 100
        d = {
            "NUM": lambda: Histogram(((int(near * 50), int(near * 50) + 30, 4.0), (int(near * 50) + 40, int(near * 50) + 44, 2.0))),
            "STR": lambda: SubstringTree({**{chr(97 + (int(near) + k) % 26): 1.0 + k for k in range(int(near) % 7 + 1)}, "ab": 1.0}, 9.0 + i % 3),
            "TXT": lambda: HeadTail(h := {(int(near) + k) % 60: 0.1 * (k + 1) for k in range(4)}, Runs.of([*h, 60, 61 + i % 9]), 0.05),
        }.get(kind[:3], Empty)()
        g.add(f"c{rng.randrange(10**9)}-{i}", "l", kind[:3], rng.randrange(1, 9), d)
    cs = list(g.label)
    if kind[3:]:
        for k in range(9):
            g.add(f"k{k}", f"k{k}", "NIL", 50)
        for i, c in enumerate(cs):
            for k in rng.sample(range(9), 3):
                g.link(c, f"k{k}", rng.randrange(1, 30))
            if i % 10 == 0:
                g.link(c, rng.choice(cs), 2)
    return g


@pytest.mark.parametrize(("kind", "n"), [("TXT", 420), ("NIL+", 420), ("NUM", 100), ("STR", 100), ("NUM+", 100), ("STR+", 100), ("TXT+", 100)])
def test_all_pairs_take_part(kind, n):
    g, most = group(kind, n), 60
    cs = sorted((c for c in g.label if g.label[c] == "l"), key=str)
    every = sorted((merge_loss(g, u, v) / g.saved_by_merge(u, v), i, j) for i, u in enumerate(cs) for j, v in enumerate(cs[i + 1 :], i + 1))
    got = build.candidates(g, len(g.label), most, merge_loss)
    assert sorted((p, cs.index(u), cs.index(v)) for p, u, v in got) == every[:most]


@pytest.mark.parametrize("mode", ["sum", "structure", "value"])
@pytest.mark.parametrize("kind", ["NUM", "STR", "TXT", "NIL+", "NUM+", "STR+", "TXT+"])
def test_bounds_hold(kind, mode):
    g = group(kind, 40)
    cs = sorted(c for c in g.label if g.label[c] == "l")
    low = loss_bound(g, cs, mode)(slice(0, len(cs)))
    for i, u in enumerate(cs):
        for j, v in enumerate(cs[:i]):
            assert low[i, j] <= merge_loss(g, u, v, mode) * (1 + 1e-9) + 1e-12


@pytest.mark.parametrize("n", [30, 100])
def test_all_pairs_take_part_in_the_global_pool(n):
    g, most = group("NIL+", n), 60
    g.link("up", "c", 1)
    del g.out["up"]
    for u in [c for c in g.label if g.label[c] == "l"]:  # no edges within the group: prices come from a table
        g.out[u] = {c: t for c, t in g.out[u].items() if g.label[c] != "l"}
    g.into = type(g.into)(set)
    rng = random.Random(n)
    for k in range(6):
        g.add(f"p{k}", "p", "NIL", 3)
    for c in list(g.label):
        if g.label[c] == "l":
            for p in rng.sample(range(6), 2):
                g.out[f"p{p}"][c] = 3 * rng.randrange(1, 5)
    for u, kids in g.out.items():
        for c in kids:
            g.into[c].add(u)
    g.trace()
    for _ in range(4):
        u, v = rng.sample(sorted(c for c in g.label if g.label[c] == "p"), 2)
        if g.label[u] == g.label[v] and sum(g.label[c] == "p" for c in g.label) > 2:
            g.merge(u, v)
    cs = sorted((c for c in g.label if g.label[c] == "l"), key=str)
    every = sorted((global_loss(g, u, v) / g.saved_by_merge(u, v), i, j) for i, u in enumerate(cs) for j, v in enumerate(cs[i + 1 :], i + 1))
    got = [x for x in build.candidates(g, len(g.label), 10**6, global_loss) if g.label[x[1]] == "l"]
    assert len(got) == len(every)
    got = build.candidates(g, len(g.label), most, global_loss)
    floor = got[-1][0]
    assert sorted(p for p, u, v in got if g.label[u] == "l") == pytest.approx([p for p, *_ in every if p <= floor + 1e-9][: sum(g.label[u] == "l" for _, u, v in got)])


def test_merges_of_one_price_are_not_priced_again_and_again(monkeypatch):
    """A pool of equal prices that all share a cluster: each merge prices some pairs anew, not the whole pool."""
    g, calls = SynopsisGraph(), []
    g.add("r", "db", "NIL", 1)
    for i in range(120):
        g.add(f"p{i:03}", f"p{i % 2}", "NIL", 3)
        g.add(f"c{i:03}", "c", "NIL", 3)
        g.link("r", f"p{i:03}", 3)
        g.link(f"p{i:03}", f"c{i:03}", 3)

    def loss(g, u, v):
        calls.append((u, v))
        return merge_loss(g, u, v)

    monkeypatch.setattr(build, "_mode", lambda loss: "sum")
    m = build.Merger(g, pool_max=2000, pool_min=10, loss=loss)
    assert not m.down_to(0)
    assert len(g.label) == 4 and m.steps == 237
    assert len(calls) < 10_000  # 49,651 when the whole pool was priced after each merge


def test_leaves_without_values_come_before_pairs_with_a_loss():
    """Pairs that cost nothing rule out the others, whose prices are then not taken."""
    g = group("NIL+", 100)
    for i in range(80):
        g.add(f"z{i:02}", "z", "NIL", 2)
        g.link("k0", f"z{i:02}", 2)
    calls = []

    def loss(g, u, v):
        calls.append(g.label[u])
        return merge_loss(g, u, v)

    build._mode, mode = (lambda _: "sum"), build._mode
    try:
        got = build.candidates(g, len(g.label), 300, loss)
    finally:
        build._mode = mode
    assert all(p == 0 for p, *_ in got) and len(calls) < 600


def test_a_profile_needs_no_builds(spark, monkeypatch):
    from twigstats import catalog

    monkeypatch.setattr(catalog.building, "series", None)
    monkeypatch.setattr(catalog, "_TWIGS", 4)
    sf = "/root/testdata/sf0.001/"  # a path of its own in the cache
    assert catalog.QUERIES["forest_profile_clicks"](spark, sf).count() == 1
    assert catalog.QUERIES["workload_profile_clicks"](spark, sf).count() == 2


def test_a_profile_draws_no_twigs(spark, monkeypatch):
    from twigstats import catalog

    catalog._profile.cache_clear()
    catalog._reference.cache_clear()
    monkeypatch.setattr(catalog.workloads, "positive", lambda *x: 1 / 0)
    assert catalog.QUERIES["forest_profile_clicks"](spark, "/root/testdata/sf0.001").count() == 1
