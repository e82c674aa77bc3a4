import math
import random
from collections import Counter

import numpy as np
import pytest

from twigstats.llm import lm_score as lm


def brute(texts, order):
    docs = ["".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "").replace("\n", " ").split(" ") for t in texts]
    docs = [[w for w in d if w] for d in docs]
    grams = lambda d: Counter(tuple(d[i - n + 1 : i + 1]) for n in range(1, order + 1) for i in range(n - 1, len(d)))
    each = [grams(d) for d in docs]
    everything = sum(each, Counter())
    mass = sum(map(len, docs))
    out = []
    for d, own in zip(docs, each, strict=True):
        c = lambda g: everything[g] - own[g]  # noqa: E731, B023
        total, levels = 0.0, [0] * (order + 1)
        for i in range(len(d)):
            lost = 0
            for n in range(min(order, i + 1), 0, -1):
                g = tuple(d[i - n + 1 : i + 1])
                if n == 1:
                    total += lost * math.log(0.4) + math.log(max(c(g), 1) / (max(mass - len(d), 1) + 1))
                    levels[int(c(g) > 0)] += 1
                elif c(g):
                    total += lost * math.log(0.4) + math.log(c(g) / c(g[:-1]))
                    levels[n] += 1
                    break
                lost += 1
        out.append((len(d), total, *levels))
    return out


@pytest.mark.parametrize("order", [1, 2, 3])
def test_against_brute_force(spark, order, monkeypatch):
    monkeypatch.setattr(lm, "BLOCK_BYTES", 900)
    monkeypatch.setattr(lm, "HASH_BYTES", 7)
    monkeypatch.setattr(lm, "AT_ONCE", 50)
    rng = random.Random(order)
    vocab = [f"w{i}" for i in range(25)] + ["é", "The", "THE"]
    texts = [" ".join(rng.choice(vocab) for _ in range(rng.randint(0, 60))) for _ in range(40)] + [None, "", "  \n ", "one", "a b", "w1 w2 " * 400]
    texts += texts[:3]
    d = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id bigint, text string, n_words int").repartition(3).checkpoint()
    got = {r.doc_id: r for r in lm.score(d, order=order).collect()}
    for i, (n, total, *levels) in enumerate(brute(texts, order)):
        r = got[i]
        assert (r.n_words, [r[f"n_order_{k}"] for k in range(order + 1)]) == (n, levels)
        assert abs(r.log_score - total) < 1e-6
    assert lm.score(d.limit(0)).count() == 0


def test_packing():
    rng = np.random.default_rng(0)
    x = np.sort(rng.integers(0, 1 << 56, 1000, dtype=np.uint64))
    assert (lm.unpack(lm.pack(x)) == x).all() and len(lm.unpack(lm.pack(x[:0]))) == 0
    y = np.array([0, 1, 253, 254, 255, 254 + 65535, 254 + 65536, 1 << 40])
    assert (lm.unpack_small(lm.pack_small(y)) == y).all()


def test_hash_pieces(monkeypatch):
    texts = [b"a bb ccc", b"", b"dddddddddddd e", b" ", b"f"]
    want = lm.word_hashes(texts)
    for n in range(1, 30):
        monkeypatch.setattr(lm, "HASH_BYTES", n)
        assert all((a == b).all() for a, b in zip(lm.word_hashes(texts), want, strict=True))


def test_word_hashes_do_not_collide():
    words = [f"{a}{b}" for a in "abcdefghijklmnop" for b in range(4000)]
    h, doc = lm.word_hashes([" ".join(words).encode(), b"A0 a0"])
    assert len(np.unique(h[:-2])) == len(words) and h[-1] == h[-2] == h[0] and doc[-1] == 1
