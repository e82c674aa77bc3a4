import random
from itertools import combinations

import numpy as np
import xxhash
from pyspark.sql import functions as F

from twigstats.llm import simhash
from twigstats.llm.components import components


def brute_fp(text):
    ws = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    for c in "\t\n\x0b\f\r":
        ws = ws.replace(c, " ")
    ws = [w for w in ws.split(" ") if w]
    sh = [" ".join(ws[i : i + 3]) for i in range(max(1, len(ws) - 2))] if ws else []
    hs = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs)) if hs else 0


def brute_groups(fps):
    root = {i: i for i in fps}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in combinations(fps, 2):
        if (fps[a] ^ fps[b]).bit_count() <= 3:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    return {i: find(i) for i in fps}


def test_variants_meet_for_every_distance():
    rng = random.Random(1)
    masks = [((1 << 64) - 1) ^ (((1 << hi) - 1) ^ ((1 << lo) - 1)) for lo, hi in simhash.THIRDS]
    ball = lambda x: {(x & m) ^ f for m in masks for f in [0, *(1 << b for b in range(64) if m >> b & 1)]}
    for _ in range(300):
        x, y = rng.getrandbits(64), 0
        y = x
        for b in rng.sample(range(64), rng.randint(0, 3)):
            y ^= 1 << b
        assert ball(x) & ball(y)


def test_against_brute_force(spark):
    rng = random.Random(3)
    vocab = [f"w{i}" for i in range(300)]
    base = [[rng.choice(vocab) for _ in range(rng.randint(1, 120))] for _ in range(60)]
    texts = [" ".join(b) for b in base]
    for b in base[:25]:
        for _ in range(8):
            c = list(b)
            c[rng.randrange(len(c))] = rng.choice(vocab)
            texts.append("\n".join(c).upper() if rng.random() < 0.3 else "  ".join(c))
    texts += [None, "", " \t ", "Ünï Çé word", "one", "one two", "x " * 3000]
    rows = [(i * 3, t, "z") for i, t in enumerate(texts)]
    got = {r.doc_id: r for r in simhash.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string, fp string")).collect()}
    fps = {i: brute_fp(t) for i, t, _ in rows}
    assert {i: r.fingerprint for i, r in got.items()} == {i: f"{f:016x}" for i, f in fps.items()}
    want = brute_groups(fps)
    assert {i: r.component_id for i, r in got.items()} == want
    kept = simhash.one_of_each(spark.createDataFrame(rows, "doc_id bigint, text string, fp string"))
    assert kept.columns == ["doc_id", "text", "fp"]
    assert sorted(r.doc_id for r in kept.collect()) == sorted(set(want.values()))


def test_repeated_rows_and_nulls(spark):
    rows = [(1, "a b c d"), (1, "a b c d"), (None, "a b c d"), (None, None), (None, "q w e r t y")]
    d = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert sorted((str(r.doc_id), str(r.component_id)) for r in simhash.near_duplicates(d).collect()) == [("1", "1"), ("1", "1"), ("None", "1"), ("None", "None"), ("None", "None")]
    assert simhash.near_duplicates(d.limit(0)).count() == 0
    assert sorted(str(r.text) for r in simhash.one_of_each(d).collect()) == ["None", "a b c d", "q w e r t y"]


def test_forest_links_chains():
    x = np.array([0, 7, 0b111111, 0x0F0F0F0F << 20, -1, -2], np.int64)
    assert sorted(simhash.forest(x)) == [(-1, -2), (0, 7), (7, 63)]


def test_components(spark):
    rng = random.Random(2)
    e = [(rng.randrange(400), rng.randrange(400)) for _ in range(260)] + [(i, i + 1) for i in range(1000, 1100)] + [(2000, i) for i in range(2001, 2400)] + [(5, 5)]
    got = {r.node: r.root for r in components(spark.createDataFrame(e, "a bigint, b bigint")).collect()}
    root = {x: x for p in e for x in p if p[0] != p[1]}
    for _ in range(1200):
        for a, b in e:
            if a != b:
                root[a] = root[b] = min(root[a], root[b])
    assert got == root
    assert components(spark.createDataFrame([], "a bigint, b bigint")).where(F.lit(True)).count() == 0


def test_hot_fingerprints(spark, monkeypatch):
    """Documents of a hot fingerprint meet a broadcast copy of its component; the result is the same."""
    texts = ["the same text of some words"] * 60 + [None] * 30 + [f"text number {i} of its own kind {i * i}" for i in range(40)]
    d = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id bigint, text string")
    want = sorted(tuple(r) for r in simhash.near_duplicates(d).collect())
    monkeypatch.setattr(simhash, "HOT_ROWS", 10**9)
    monkeypatch.setattr(simhash, "MOST_HOT", 1)  # none is hot
    assert sorted(tuple(r) for r in simhash.near_duplicates(d).collect()) == want
    assert {c for i, _, c in want if i < 60} == {0} and {c for i, _, c in want if 60 <= i < 90} == {60}
