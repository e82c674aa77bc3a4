import pytest
import random

import numpy as np

from twigstats.llm import mtree


def brute(base, queries, k):
    out = []
    for i, q in queries:
        c = [(-int(np.dot(q, v)), j) for j, v in base if j != i and len(v) == len(q)]
        out += [(i, r, j, -s) for r, (s, j) in enumerate(sorted(set(c))[:k], 1)]
    return sorted(out)


def test_tree_is_exact_and_prunes():
    rng = np.random.default_rng(2)
    centres = rng.normal(0, 60, (12, 16))
    vecs = np.floor(np.concatenate([c + rng.normal(0, 4, (250, 16)) for c in centres])).astype(np.int64)
    vecs[100:140] = vecs[100]
    ids = np.arange(len(vecs)) * 7
    tree = mtree.Tree(ids, vecs, int((vecs**2).sum(axis=1).max())).freeze()
    for c, kids in enumerate(tree.children):
        for kid in kids if kids is not None else []:
            assert abs(np.linalg.norm(tree.R[kid] - tree.R[c]) - tree.par[kid]) < 1e-9
    for i in range(0, len(vecs), 60):
        got = [(i * 7, r, j, s) for r, (s, j) in enumerate(tree.search(vecs[i], i * 7, 5), 1)]
        assert got == brute(list(zip(ids.tolist(), vecs, strict=True)), [(i * 7, vecs[i])], 5)
    assert tree.computed < 0.6 * len(vecs) * len(range(0, len(vecs), 60))


def test_frames(spark):
    rng = random.Random(1)
    rows = [(i, [rng.uniform(-1, 1) for _ in range(8)], "x") for i in range(130)]
    rows += [(200, None, "x"), (201, [0.1, None] + [0.0] * 6, "x"), (250, [float("nan")] * 8, "x"), (251, [float("inf")] * 8, "x"), (300, rows[3][1], "x"), (301, rows[3][1], "x"), (301, rows[3][1], "x"), (302, [0.5, 0.5], "x"), (350, [0.25, 0.5], "x"), (None, rows[4][1], "x")]
    d = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, score string")
    ok = [(i, np.floor(256 * np.array(v, np.float32).astype(float)).astype(int)) for i, v, _ in rows if i is not None and v and None not in v and np.isfinite(v).all()]
    old, mtree.TREE, mtree.BLOCK = (mtree.TREE, mtree.BLOCK), 40, 2
    try:
        got = mtree.top_k(d, d.where("vec_id % 50 = 0")).collect()
    finally:
        mtree.TREE, mtree.BLOCK = old
    assert sorted(map(tuple, got)) == brute(ok, [x for x in ok if x[0] % 50 == 0], 5)
    assert mtree.top_k(d.limit(0), d).count() == 0


def test_all_equal(spark):
    d = spark.createDataFrame([(i, [0.5, 0.5]) for i in range(300)], "vec_id bigint, embedding array<double>")
    got = sorted(map(tuple, mtree.top_k(d, d.where("vec_id = 2")).collect()))
    assert got == [(2, r, j, 32768) for r, j in enumerate([0, 1, 3, 4, 5], 1)]


def test_scores_beyond_64_bits_are_refused(spark):
    d = spark.createDataFrame([(0, [3e9] * 64), (1, [3e9] * 64)], "vec_id bigint, embedding array<double>")
    with pytest.raises(ValueError, match="64 bits"):
        mtree.top_k(d, d)
