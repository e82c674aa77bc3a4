"""Twig selectivity from a synopsis, assuming that paths and values are independent within a cluster.

estimate() sums over all mappings of query nodes to clusters, factorised: t(q, u) = sigma * branches * product over children of
sum over v of reach(u, v) * t(q', v). enumerate_mappings() does the same mapping by mapping.
"""

from __future__ import annotations

from functools import cache

from ..operators.graph import SynopsisGraph
from .twig import Node, edge_path, many_ways, parse


def _fits(g: SynopsisGraph, c, node: Node) -> bool:
    return node.tag in ("*", g.label[c]) and all(p.vtype == g.vtype[c] for p in node.preds)


def _sigma(g: SynopsisGraph, c, node: Node) -> float:
    out = 1.0
    for p in node.preds:
        out *= g.digest[c].selectivity(p)
    return out


def reach(g: SynopsisGraph, u, axis: str) -> dict:
    """Average number of descendants (or children) in each cluster per element of u, over walks within the tree's depth."""
    step = {v: t / g.cnt[u] for v, t in g.out.get(u, {}).items()}
    if axis == "/":
        return step
    out, wave = dict(step), step
    for _ in range(g.depth - 1):
        new: dict = {}
        for v, x in wave.items():
            for w, t in g.out.get(v, {}).items():
                new[w] = new.get(w, 0.0) + x * t / g.cnt[v]
        if not new:
            break
        for w, x in new.items():
            out[w] = out.get(w, 0.0) + x
        wave = new
    return out


def estimate(g: SynopsisGraph, twig: Node | str, branch_mode: str = "complement") -> float:
    """branch_mode: how the average number n of matching children becomes a probability: complement (1 - (1 - s)^n, n s below 1) or
    capped (min(1, n s))."""
    node = parse(twig) if isinstance(twig, str) else twig

    @cache
    def reached(u, axis):
        return reach(g, u, axis)

    memo: dict = {}

    def exists(q: Node, u) -> float:
        """Probability that an element of u has a match of branch q."""
        miss, total = 1.0, 0.0
        for v, n in reached(u, q.axis).items():
            if not _fits(g, v, q):
                continue
            s = _sigma(g, v, q)
            for b in [*q.branches, *q.children]:
                s *= exists(b, v)
            if branch_mode == "capped":
                total += n * s
            else:
                miss *= max(0.0, 1 - n * s) if n <= 1 else (1 - min(1.0, s)) ** n
        return min(1.0, total) if branch_mode == "capped" else 1 - miss

    def tuples(q: Node, u) -> float:
        key = (id(q), u)
        if key not in memo:
            s = _sigma(g, u, q)
            for b in q.branches:
                s *= exists(b, u) if s else 0.0
            for c in q.children:
                if not s:
                    break
                s *= bound(c, u)
            memo[key] = s
        return memo[key]

    def bound(step: Node, u) -> float:
        """Average number of tuples of the variable that an edge leads to, and of those below, per element of u."""
        way, last = edge_path(step)
        if many_ways(way, last):
            return sum(n * tuples(last, v) for v, n in threaded(u, way, last).items())
        return sum(n * tuples(step, v) for v, n in reached(u, step.axis).items() if _fits(g, v, step))

    def threaded(u, way: list[Node], last: Node) -> dict:
        """Average number of elements that fit `last` and that the unmarked steps lead to, over walks: each walk counts once, for the
        probability that some choice of steps on it fits."""
        steps, out = [*way, last], {}
        wave = {(u, 0): 1.0}
        for _ in range(g.depth):
            new: dict = {}
            for (x, state), n in wave.items():
                for v, t in g.out.get(x, {}).items():
                    share = n * t / g.cnt[x]
                    if _fits(g, v, last) and _descend(state, steps, len(way)):
                        out[v] = out.get(v, 0.0) + share
                    ends = {0: 1.0}  # which steps fit v, with probabilities
                    for i, w in enumerate(way):
                        p = 1.0 if _fits(g, v, w) and not w.preds else 0.0
                        for b in w.branches if p else []:
                            p *= exists(b, v)
                        ends = {e | hit << i: q * y for e, q in ends.items() for hit, y in ((1, p), (0, 1 - p)) if y}
                    for fits, p in ends.items():
                        after = 0
                        for i in range(len(way)):
                            here, before = state >> 2 * i & 1, state >> 2 * i + 1 & 1
                            after |= (here | before) << 2 * i + 1 | (fits >> i & 1 and _descend(state, steps, i)) << 2 * i
                        new[v, after] = new.get((v, after), 0.0) + share * p
            # the walk's first element is the variable above, behind which every path may begin
            wave = {(v, s | 1 << 62): n for (v, s), n in new.items()}
            if not wave:
                break
        return out

    return bound(node, g.root) * g.cnt[g.root]


def _descend(state: int, steps: list[Node], i: int) -> int:
    """Whether step i of a path may be taken next on a walk down. Bit 62 of the state: the walk has left its start."""
    if i == 0:
        return int(steps[0].axis == "//" or not state >> 62)
    here, before = state >> 2 * (i - 1) & 1, state >> 2 * (i - 1) + 1 & 1
    return here if steps[i].axis == "/" else here | before


def enumerate_mappings(g: SynopsisGraph, twig: Node | str) -> list[tuple[list, float]]:
    """Every mapping of variables and steps to clusters with its share of the estimate (twigs without branches, and without edges whose
    unmarked steps fit in several ways: their mappings do not add up to tuples)."""
    node = parse(twig) if isinstance(twig, str) else twig
    if any(many_ways(*edge_path(x)) for x in [node, *[c for y in node.nodes() if y.variable for c in y.children]]):
        raise ValueError("mark the steps between: they fit in several ways")
    if any(x.branches for x in node.nodes()):
        raise ValueError("mappings are listed for twigs without branches")

    def of(q: Node, u) -> list[tuple[list, float]]:
        out = [([(q.tag, u)], _sigma(g, u, q))]
        for c in q.children:
            below = [(m, n * x) for v, n in reach(g, u, c.axis).items() if _fits(g, v, c) for m, x in of(c, v)]
            out = [(m + k, x * y) for m, x in out for k, y in below]
        return out

    return [(m, n * x) for v, n in reach(g, g.root, node.axis).items() if _fits(g, v, node) for m, x in of(node, v)]


def fragments(twig: Node | str) -> list[Node]:
    """The connected prefixes of a twig that an optimizer asks for: the twig with some of its child subtrees cut away."""
    node = parse(twig) if isinstance(twig, str) else twig
    options: list[list[Node]] = [[]]
    for c in node.children:
        options = [o + x for o in options for x in [[], *[[f] for f in fragments(c)]]]
    return [Node(node.axis, node.tag, node.preds, node.branches, o, node.variable) for o in options]


def estimate_many(spark, g: SynopsisGraph, workload) -> object:
    """(qid, est) for a frame (qid, twig): the synopsis, whose size is budgeted, is broadcast."""
    import pandas as pd

    shared = spark.sparkContext.broadcast(pickled(g))

    def part(frames):
        import pickle

        own = pickle.loads(shared.value)
        for f in frames:
            yield pd.DataFrame({"qid": f["qid"], "est": [estimate(own, t) for t in f["twig"]]})

    return workload.select("qid", "twig").mapInPandas(part, "qid int, est double")


def pickled(g: SynopsisGraph) -> bytes:
    """A synopsis as bytes, with all its terms: where it goes, none can be looked up."""
    from pyspark import cloudpickle

    for d in g.digest.values():
        if words := getattr(d, "words", None):
            words.hold()
    return cloudpickle.dumps(g)
