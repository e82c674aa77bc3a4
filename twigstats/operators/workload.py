"""Random twigs from a reference synopsis: positive ones biased to large counts, negative ones that nothing matches."""

from __future__ import annotations

import random

import numpy as np

from ..functions.digests import HeadTail, Histogram, SubstringTree, Unread
from ..plans.twig import Node, Pred
from ..sources.forest import ROOT
from .graph import SynopsisGraph

CLASSES = {"NIL": "Struct", "NUM": "Numeric", "STR": "String", "TXT": "Text"}


def _predicate(g: SynopsisGraph, c, rng: random.Random, unnamed: list) -> Pred | None:
    """A term is drawn by its id: unnamed takes its predicate, with the vocabulary that has its name."""
    d = g.digest[c]
    if isinstance(d, Histogram | Unread) and (k := d.k if isinstance(d, Unread) else len(d.buckets)):
        i = rng.randrange(k)
        j = min(k - 1, i + rng.randrange(max(1, k // 3) + 1))
        if isinstance(d, Unread):
            unnamed.append((d, Pred("in", [i, j])))
            return unnamed[-1][1]
        return Pred("in", [d.buckets[i][0], d.buckets[j][1]])
    if isinstance(d, SubstringTree) and d.counts:
        return Pred("contains", [rng.choice(sorted(s for s in d.counts if len(s) <= 5 and "'" not in s) or sorted(d.counts))])
    if isinstance(d, HeadTail) and d.runs.total:
        if d.head and (rng.random() < 0.7 or not d.tail_n):
            tid = rng.choice(sorted(d.head))
        else:
            i = rng.randrange(d.runs.total)  # the i-th of the terms that occur
            at = int(np.searchsorted(d.runs._before, i, side="right")) - 1
            tid = int(d.runs.starts[at]) + i - int(d.runs._before[at])
        if d.words:
            unnamed.append((d.words, Pred("has_terms", [tid])))
            return unnamed[-1][1]
    return None


def _name(unnamed: list) -> None:
    """Puts terms in the place of their ids, and values in that of buckets, by one look-up a vocabulary or stored reference."""
    ranges = [(d, p) for d, p in unnamed if isinstance(d, Unread)]
    for owner in {id(d.owner): d.owner for d, _ in ranges}.values():
        buckets = owner.read({d.cid for d, _ in ranges if d.owner is owner})
        for d, p in ranges:
            if d.owner is owner:
                p.args = [buckets[d.cid][p.args[0]][0], buckets[d.cid][p.args[1]][1]]
    unnamed = [(w, p) for w, p in unnamed if not isinstance(w, Unread)]
    for words in {id(w): w for w, _ in unnamed}.values():
        own = [p for w, p in unnamed if w is words]
        names = words.named(p.args[0] for p in own)
        for p in own:
            p.args[0] = names[p.args[0]]


def _walk(g: SynopsisGraph, rng: random.Random, ends: str | None, root, turns: dict):
    """Clusters of a downward walk from the root, chosen by number of children; ends: value type it must end in. turns keeps the children of
    a cluster in order, with their weights."""
    for _ in range(60):
        path, u = [], root
        while g.out.get(u):
            if u not in turns:
                cs = sorted((c for c in g.out[u] if c != u), key=str)
                turns[u] = cs, [g.out[u][c] ** 0.5 for c in cs]
            cs, weights = turns[u]
            if not cs:
                break
            u = rng.choices(cs, weights)[0]
            path.append(u)
            if rng.random() < 0.25 and ends == "NIL":
                break
        if path and (ends is None or g.vtype[path[-1]] == ends or ends == "NIL"):
            return path
    return None


def positive(g: SynopsisGraph, n: int, seed: int = 42, classes=("NIL", "NUM", "STR", "TXT"), siblings: float = 0.3) -> list[tuple[str, Node]]:
    """n pairs (class, twig), classes in turn as far as the synopsis has values of the type."""
    rng, out, unnamed = random.Random(seed), [], []
    have = [c for c in classes if c == "NIL" or g.has_values(c)]
    tries, root, turns = 0, g.root, {}
    while len(out) < n and tries < 50 * n:
        tries += 1
        kind = have[len(out) % len(have)]
        path = _walk(g, rng, kind, root, turns)
        if not path:
            continue
        skip = rng.randrange(len(path)) if rng.random() < 0.5 else 0
        nodes = [Node("//" if i == 0 and skip else "/", g.label[c]) for i, c in enumerate(path[skip:])]
        if kind != "NIL":
            p = _predicate(g, path[-1], rng, unnamed)
            if p is None:
                continue
            nodes[-1].preds.append(p)
        for a, b in zip(nodes, nodes[1:], strict=False):
            a.children.append(b)
        nodes[-1].variable = True
        if rng.random() < siblings and len(path) - skip > 1:
            owner = path[-2]
            extra = rng.choice(sorted(g.out[owner], key=str))
            nodes[-2].children.append(Node("/", g.label[extra], variable=True))
            nodes[-2].variable = True
        out.append((CLASSES[kind], nodes[0]))
    _name(unnamed)
    return out


def _last(twig: Node) -> Node:
    while twig.children:
        twig = twig.children[0]
    return twig


def negative(g: SynopsisGraph, n: int, seed: int = 43) -> list[tuple[str, Node]]:
    """Twigs without a match: values outside the domain, symbols and terms that never occur, impossible parents."""
    rng, out = random.Random(seed), []
    for cls, twig in positive(g, 4 * n, seed, siblings=0.0):
        if len(out) == n:
            break
        last = _last(twig)
        if cls == "Numeric":
            last.preds = [Pred("in", [10**15, 10**15 + rng.randrange(1000)])]
        elif cls == "String":
            last.preds = [Pred("contains", ["☃" + str(rng.randrange(1000))])]
        elif cls == "Text":
            last.preds = [Pred("has_terms", [f"qzx{rng.randrange(10**6)}"])]
        else:
            last.children = [Node("/", ROOT, variable=True)]
        out.append((cls, twig))
    asked = [p.args[0] for cls, twig in out if cls == "Text" for p in _last(twig).preds]
    for words in {id(d.words): d.words for d in g.digest.values() if isinstance(d, HeadTail) and d.words}.values():
        words.resolve(asked)  # in one job, not one a twig
    return out
