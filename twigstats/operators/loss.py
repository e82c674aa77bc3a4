"""Losses of compression steps: squared change of the answers of local probes cluster[predicate]/child.

The sum over probes and children is regrouped as (sum a^2) S_xx - 2 (sum a b) S_xw + (sum b^2) S_ww, where S sums
products of selectivities over the probes. For numbers the probes are all prefix ranges of the domain, and S is a closed form per
aligned bucket; for strings and texts S sums over stored substrings or terms.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

from ..functions.digests import Digest, Empty, HeadTail, Histogram, SubstringTree

MOST_GRAM = 3000  # histograms whose products are all taken at once; more are compared at FEATURES points first
MOST_KEPT = 12_000_000  # products of histograms that are kept from pool to pool, 8 bytes each; others are taken again
FEATURES = 256  # probes that a lower bound looks at; more make it tighter, any number keeps it a bound


def q(a: dict, b: dict, x: Digest, w: Digest) -> float:
    """Sum over probes and children of (sigma_x a_c - sigma_w b_c)^2."""
    aa, bb = sum(v * v for v in a.values()), sum(v * v for v in b.values())
    ab = sum(v * b.get(c, 0.0) for c, v in a.items())
    xx, xw, ww = x.products(w)
    return max(0.0, aa * xx - 2 * ab * xw + bb * ww)


def child_averages(graph, u, rename: dict | None = None) -> dict:
    """Average child counts of a cluster; a valued leaf has one pseudo-child, so that its values count."""
    out: dict = {}
    for c, total in graph.out[u].items():
        c = (rename or {}).get(c, c)
        out[c] = out.get(c, 0.0) + total / graph.cnt[u]
    return out or {None: 1.0}


def _averaged(graph, u) -> bool:
    """Whether fusing averages the digest's answers by cluster size: a histogram of all elements."""
    d = graph.digest[u]
    return isinstance(d, Histogram) and abs(d.total - graph.cnt[u]) <= 1e-9 * graph.cnt[u]


def _string_loss(x: SubstringTree, y: SubstringTree) -> float:
    """Loss of merging two leaves. A substring that both hold averages; what one lacks it estimated, and the new tree holds the other's count alone."""
    n, m = x.total, y.total
    both = x.counts.keys() & y.counts.keys()
    out = n * m / (n + m) * sum((x.counts[k] / n - y.counts[k] / m) ** 2 for k in both)
    for a, b, p, r in ((x, y, n, m), (y, x, m, n)):
        for k in a.counts.keys() - both:
            c = a.counts[k]
            out += p * (c / p - c / (n + m)) ** 2 + r * ((b.count(k) / r if b.symbols.issuperset(k) else 0.0) - c / (n + m)) ** 2
    return out


def text_losses(sizes: dict, products: dict) -> list[tuple]:
    """(a, b, loss) of merging leaves of texts with exact centroids, as merge_loss has it, from textual.pair_products as {(a, b): s}.

    sizes: texts per cluster. Whole numbers up to the last division, so nothing cancels. Pairs without any term are left out.
    """
    cs, out = sorted(sizes), []
    for i, a in enumerate(cs):
        for b in cs[i + 1 :]:
            n, m, x, y = sizes[a], sizes[b], int(products.get((a, a), 0)), int(products.get((b, b), 0))
            if x or y:
                apart = x * m * m + y * n * n - 2 * n * m * int(products.get((a, b), 0))
                out.append((a, b, apart / (n * m * (n + m))))
    return out


def merge_loss(graph, u, v, mode: str = "sum") -> float:
    """Loss of merging u and v of a SynopsisGraph. mode: sum, mean (over probes), structure or value (one component only)."""
    nu, nv = graph.cnt[u], graph.cnt[v]
    same = {u: "w", v: "w"}
    a, b = child_averages(graph, u, same), child_averages(graph, v, same)
    if (None in a) != (None in b):  # one of the two is a leaf: its pseudo-child counts for its values, on both sides, or not at all
        valued = not isinstance(graph.digest[u if None in a else v], Empty) and mode != "structure"
        a, b = ({c: x for c, x in y.items() if c is not None} | ({None: 1.0} if valued else {}) for y in (a, b))
    w = {c: (nu * a.get(c, 0.0) + nv * b.get(c, 0.0)) / (nu + nv) for c in {*a, *b}}
    du, dv = graph.digest[u], graph.digest[v]
    if mode == "structure" or isinstance(du, Empty) != isinstance(dv, Empty):  # one side without a digest has no probe to answer
        du = dv = Empty()
    if mode in ("sum", "value") and _averaged(graph, u) and _averaged(graph, v) and (mode == "value" or a.keys() == {None} == b.keys()):
        xx, xy, yy = du.products(dv)
        return nu * nv / (nu + nv) * max(0.0, xx - 2 * xy + yy)
    if mode in ("sum", "value") and type(du) is type(dv) is SubstringTree and (du.total, dv.total) == (nu, nv) and (mode == "value" or a.keys() == {None} == b.keys()):
        return _string_loss(du, dv)
    dw = du.fuse(nu, dv, nv)
    if mode == "value":
        a = b = w = {None: 1.0}
    loss = nu * q(a, w, du, dw) + nv * q(b, w, dv, dw)
    return loss / max(1, dw.probes()) if mode == "mean" else loss


def global_loss(graph, u, v, mode: str = "sum") -> float:
    """Growth of the squared distance of all reference classes' child counts to their cluster's averages, if u and v merge; values are ignored.

    Within the new cluster that is n_u n_v / (n_u + n_v) times the squared distance of the averages. The classes above also
    change: their counts of children in u and in v become one, which adds twice the covariance of the two, and that may be negative.
    """
    same = {u: "w", v: "w"}
    a, b = ({} if not graph.out[x] else child_averages(graph, x, same) for x in (u, v))
    apart = graph.cnt[u] * graph.cnt[v] / (graph.cnt[u] + graph.cnt[v]) * sum((a.get(c, 0.0) - b.get(c, 0.0)) ** 2 for c in {*a, *b})
    x, y = graph.above[u], graph.above[v]
    x, y = (x, y) if len(x) <= len(y) else (y, x)
    together = sum(graph.weight[p] * k * y[p] for p, k in x.items() if p in y)
    expected = sum(graph.out[p][u] * graph.out[p][v] / graph.cnt[p] for p in graph.into[u] & graph.into[v])
    return apart + 2 * (together - expected)


def global_losses(graph, cs: list) -> Callable[[slice], np.ndarray]:
    """global_loss of clusters cs[rows] with each of cs, but for edges of the group to itself, which only merging settles."""
    parents = sorted({p for c in cs for p in graph.above[c]}, key=str)
    owners = sorted({p for c in cs for p in graph.into[c]}, key=str)
    children = sorted({x for c in cs for x in graph.out[c]}, key=str)
    n = np.array([graph.cnt[c] for c in cs], float)

    def table(of, keys) -> np.ndarray:
        at = {k: i for i, k in enumerate(keys)}
        out = np.zeros((len(cs), len(keys)))
        for i, c in enumerate(cs):
            for k, x in of(c):
                out[i, at[k]] = x
        return out

    a = table(lambda c: ((x, t / graph.cnt[c]) for x, t in graph.out[c].items()), children)
    k = table(lambda c: ((p, x * graph.weight[p] ** 0.5) for p, x in graph.above[c].items()), parents)
    e = table(lambda c: ((p, graph.out[p][c] / graph.cnt[p] ** 0.5) for p in graph.into[c]), owners)
    sq = (a * a).sum(1)

    def of(rows: slice) -> np.ndarray:
        apart = np.maximum(0.0, sq[rows, None] + sq - 2 * a[rows] @ a.T)
        return n[rows, None] * n / (n[rows, None] + n) * apart + 2 * (k[rows] @ k.T - e[rows] @ e.T)

    return of


def _table(rows: list[dict]) -> np.ndarray:
    """A line per dict over the FEATURES keys that differ most between the dicts."""
    first, second = {}, {}
    for r in rows:
        for k, x in r.items():
            first[k], second[k] = first.get(k, 0.0) + x, second.get(k, 0.0) + x * x
    n = max(1, len(rows))
    keys = sorted(first, key=lambda k: (first[k] ** 2 / n - second[k], str(k)))[:FEATURES]
    return np.array([[r.get(k, 0.0) for k in keys] for r in rows], float).reshape(len(rows), len(keys))


def dots(rows: list[dict]) -> Callable[[slice], np.ndarray]:
    """Inner products of rows[slice] with all rows. Each key knows the rows that hold it, so rows of few common keys cost little."""
    held: dict = {}
    for i, r in enumerate(rows):
        for k, x in r.items():
            at, xs = held.setdefault(k, ([], []))
            at.append(i)
            xs.append(x)
    held = {k: (np.array(at), np.array(xs, float)) for k, (at, xs) in held.items() if len(at) > 1}
    own = np.array([sum(x * x for x in r.values()) for r in rows], float)

    def of(part: slice) -> np.ndarray:
        some = range(*part.indices(len(rows)))
        out = np.zeros((len(some), len(rows)))
        for line, i in zip(out, some, strict=True):
            for k, x in rows[i].items():
                if k in held:
                    at, xs = held[k]
                    line[at] += x * xs
            line[i] = own[i]
        return out

    return of


def _probed(ds: list[Digest], leaves: bool) -> np.ndarray | None:
    """Selectivities, a line per digest, of probes that count in the loss of every pair of the digests, or on which both agree
    without a loss; None if there are no such probes."""
    kinds = {type(d) for d in ds}
    if kinds == {Empty}:
        return np.ones((len(ds), 1))
    if kinds == {Histogram} and all(d.total for d in ds):
        if not leaves:  # the last value of either is a probe that both hold; others may lie outside the hull of a pair
            return np.ones((len(ds), 1))
        ends = sorted({hi for d in ds for _, hi, _ in d.buckets})
        ends = ends[:: -(-len(ends) // FEATURES)]
        return np.array([[d.upto(h) / d.total for h in ends] for d in ds])
    if kinds == {SubstringTree}:
        return _table([{s: n / (d.total or 1.0) for s, n in d.counts.items() if len(s) == 1} for d in ds])
    if kinds == {HeadTail}:
        ids = np.unique(np.concatenate([d._head[0] for d in ds]))  # terms that some head holds
        t = np.array([d._of(ids) for d in ds]).reshape(len(ds), len(ids))
        return t[:, np.argsort(-t.var(axis=0), kind="stable")[:FEATURES]]
    return None


def _gram(ds: list[Histogram], known: tuple | None = None) -> np.ndarray:
    """Products of all pairs over the prefix ranges of the hull of all: each adds the same beyond the hull of a pair, 1 or 0 on either side.

    On a segment between cuts a selectivity is linear; its sum of products is a form in two numbers, split into two features.
    known: (digests, products) of before; pairs among these are not taken again while the hull is the same.
    """
    cuts = np.unique(np.concatenate([d._line[0] for d in ds]))
    out, width, new = np.zeros((len(ds), len(ds))), max(64, 1_000_000 // len(ds)), np.arange(len(ds))
    if known and _hull(known[0]) == _hull(ds):
        at = {id(d): i for i, d in enumerate(known[0])}
        was = np.array([at.get(id(d), -1) for d in ds])
        old, new = np.flatnonzero(was >= 0), np.flatnonzero(was < 0)
        out[np.ix_(old, old)] = known[1][np.ix_(was[old], was[old])]
    if not len(new):
        return out
    rows = np.zeros((len(new), len(ds)))
    for i in range(0, len(cuts) - 1, width):
        c = cuts[i : i + width + 1]
        x = np.array([np.interp(c, *d._line) / d.total for d in ds])
        w = np.diff(c)
        dx, x = np.diff(x) / w, x[:, :-1]
        # sum over j = 1..w of (x + dx j)^2 = w (x + dx m)^2 + dx^2 v, with m the mean of j and v its squared deviations
        for f in ((x + dx * (w + 1) / 2) * np.sqrt(w), dx * np.sqrt(w * (w * w - 1) / 12)):
            rows += f[new] @ f.T if len(new) < len(ds) else f @ f.T
    out[new], out[:, new] = rows, rows.T
    return out


def _hull(ds: list[Histogram]) -> tuple[float, float]:
    return min(d._line[0][0] for d in ds), max(d._line[0][-1] for d in ds)


def loss_bound(graph, cs: list, mode: str = "sum", grams: dict | None = None) -> Callable[[slice], np.ndarray] | None:
    """Lower bounds of merge_loss (of the global structural loss for `structure`) of clusters cs[rows] with each of cs; None: no bound is known.

    Whatever the merged cluster answers, a probe and child on which u and v answer x and y add n_u n_v / (n_u + n_v) (x - y)^2
    at least, and leaving out probes and children only lowers the sum; all children take part. Children among cs are left out, as merging renames them.
    grams: products of histograms, kept from call to call by tag and value type.
    """
    if mode not in ("sum", "structure", "value"):
        return None
    own, ds = set(cs), [Empty() if mode == "structure" else graph.digest[c] for c in cs]
    if mode == "value":
        children, leaves = [{None: 1.0} for _ in cs], True
    else:
        children = [{x: t / graph.cnt[c] for x, t in graph.out.get(c, {}).items() if x not in own} for c in cs]
        leaves = mode == "sum" and not any(graph.out.get(c) for c in cs)
        if leaves:
            children = [{None: 1.0} for _ in cs]
    n = np.array([graph.cnt[c] for c in cs], float)
    if leaves and len(cs) <= MOST_GRAM and all(_averaged(graph, c) for c in cs) and all(d.total for d in ds):
        key = graph.label[cs[0]], graph.vtype[cs[0]]
        products = _gram(ds, grams and grams.pop(key, None))
        if grams is not None and products.size + sum(x.size for _, x in grams.values()) <= MOST_KEPT:
            grams[key] = ds, products
        own = np.diag(products)

        def exactly(rows: slice) -> np.ndarray:
            d = own[rows, None] + own - 2 * products[rows] - 1e-10 * (own[rows, None] + own)
            return n[rows, None] * n / (n[rows, None] + n) * np.maximum(d, 0.0)

        return exactly
    s, shared = _probed(ds, leaves), dots(children)
    if s is None:
        return None
    sizes = (s * s).sum(1) * np.array([sum(x * x for x in c.values()) for c in children])
    full = np.array([d.products(d)[0] for d in ds]) * (1 + np.array([sum(x * x for x in c.values()) for c in children]))  # scale of the rounding

    def of(rows: slice) -> np.ndarray:
        d = sizes[rows, None] + sizes - 2 * (s[rows] @ s.T) * shared(rows) - 1e-10 * (full[rows, None] + full)
        return n[rows, None] * n / (n[rows, None] + n) * np.maximum(d, 0.0)

    return of


def coarsen_loss(graph, u, after: Digest) -> float:
    """Loss of replacing the digest of u."""
    a = child_averages(graph, u)
    return graph.cnt[u] * q(a, a, graph.digest[u], after)
