import pytest

from twigstats.llm import mixing


def fixpoint(sizes, weights, cap):
    """Deal by weight, cap, and reshare what is left until no source is above."""
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    total, capped = sum(sizes.values()), set()
    while True:
        left = total - sum(cap * sizes[s] for s in capped)
        free = sum(w[s] for s in names if s not in capped)
        t = {s: cap * sizes[s] if s in capped else left * w[s] / free for s in names}
        over = {s for s in names if s not in capped and t[s] > cap * sizes[s]}
        if not over:
            return t
        capped |= over


@pytest.fixture(scope="module")
def docs(spark):
    rows = []
    for s, k, n in (("a", 4, 30), ("b", 400, 25), ("ä", 300, 40), ("Z", 250, 11), (None, 60, 9), ("empty", 20, 0)):
        rows += [(len(rows) + i, " \t".join(["w"] * n), s, i) for i in range(k)]
    rows += [(None, None, "b", 0), (None, "x y", None, 0), (7, "x y", "b", 0), (7, "x y", "b", 0)]
    return spark.createDataFrame(rows, "doc_id bigint, text string, source string, h int")


def test_targets_and_takes(docs):
    got = mixing.mix_sources(docs).collect()
    assert len(got) == docs.count()
    sizes = {}
    for r in got:
        sizes[r.source] = sizes.get(r.source, 0) + r.size
    want = fixpoint(sizes, (5, 2, 1), 3.0)
    assert sum(want.values()) == pytest.approx(sum(sizes.values()))
    taken = {s: sum(r.taken for r in got if r.source == s) for s in sizes}
    for s in sizes:
        mine = [r for r in got if r.source == s]
        assert {round(r.target, 6) for r in mine} == {round(want[s], 6)} and {r.source_size for r in mine} == {sizes[s]}
        assert abs(taken[s] - want[s]) <= max((r.size for r in mine), default=0) + 1e-6
        assert all(r.taken == r.size * r.repeats <= 3 * r.size for r in mine) and (not sizes[s] or len({r.repeats for r in mine if r.size}) <= 2)
    assert sorted(map(tuple, got), key=str) == sorted(map(tuple, mixing.mix_sources(docs.repartition(5)).collect()), key=str)


def test_taken_rows(docs):
    rows = mixing.take_mix(docs)
    assert rows.columns == docs.columns
    assert rows.count() == sum(r.repeats for r in mixing.mix_sources(docs).collect())
    assert mixing.take_mix(docs.limit(0)).count() == 0 == mixing.mix_sources(docs.limit(0)).count()


def test_all_one_source(spark):
    d = spark.createDataFrame([(i, "a b c", "s") for i in range(50)], "doc_id bigint, text string, source string")
    assert {r.repeats for r in mixing.mix_sources(d).collect()} == {1}
    assert mixing.mix_sources(d, share=0.5).groupBy().sum("taken").first()[0] == 75
