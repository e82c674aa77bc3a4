"""Budgeted construction: merge clusters until the structure fits its budget, then coarsen digests until the values fit theirs."""

from __future__ import annotations

import heapq
import pickle
import random
from collections import defaultdict
from collections.abc import Callable
from functools import partial
from itertools import islice

import numpy as np
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.digests import Empty, SubstringTree
from .graph import SynopsisGraph
from .loss import child_averages, dots, global_loss, global_losses, loss_bound, merge_loss
from .store import saved
from .synopsis import EDGE, NODE

MOST_SENT = 1_000_000  # substrings whose pruning is found in one job
FEW = 20_000  # fewer substrings are pruned here
ROWS = 64  # clusters whose bounds against the rest of their group are taken at once


def _mode(loss: Callable) -> str | None:
    """The mode whose lower bound holds for a loss; None: no bound is known."""
    if loss is global_loss:
        return "global"
    if isinstance(loss, partial) and loss.func is merge_loss:
        return loss.keywords.get("mode", "sum")
    return "sum" if loss is merge_loss else None


def _least_prices(g: SynopsisGraph, cs: list, mode: str | None, grams: dict | None = None):
    """Blocks (i, least): row k of `least` holds lower bounds of the price of cluster i + k with each cluster of cs, infinite up to itself."""
    inside = set(cs)
    if mode == "global":  # a group with edges to itself has no bound
        bound = None if any(not inside.isdisjoint(g.out[c]) for c in cs) else global_losses(g, cs)
    else:
        bound = loss_bound(g, cs, mode, grams) if mode else None
    if any(not inside.isdisjoint(g.out.get(c, ())) for c in cs):
        out, into = (np.array([len(x.get(c, ())) for c in cs]) for x in (g.out, g.into))
        shared = lambda rows: 1 + np.minimum(out[rows, None], out) + np.minimum(into[rows, None], into)
    else:  # edges to neighbours that both have
        shared = dots([dict.fromkeys((*(("out", x) for x in g.out.get(c, ())), *(("into", x) for x in g.into.get(c, ()))), 1.0) for c in cs])
    for i in range(0, len(cs), ROWS):
        rows = slice(i, i + ROWS)
        saved = NODE + EDGE * shared(rows)  # the most that a merge saves
        if bound:
            loss = bound(rows)
            loss = loss - 1e-9 * np.abs(loss) if mode == "global" else loss
            least = np.where(loss < 0, loss / NODE, loss / saved)
        else:
            least = np.full(saved.shape, -np.inf if mode == "global" else 0.0)
        least[np.arange(len(cs)) <= np.arange(len(cs))[rows, None]] = np.inf
        yield i, least


def _before(first: int, shape: tuple, i: int, j: int) -> np.ndarray:
    """Which places (first + row, column) come before (i, j)."""
    rows, columns = first + np.arange(shape[0])[:, None], np.arange(shape[1])
    return (rows < i) | ((rows == i) & (columns < j))


def candidates(g: SynopsisGraph, level: int, most: int, loss: Callable, order: str = "price", seed: int = 0, grams: dict | None = None) -> list[tuple[float, object, object]]:
    """The `most` cheapest eligible pairs (price, u, v) among clusters up to a level. Price: loss per byte saved.

    All pairs of one tag and value type take part: what is not priced has a lower bound above the dearest pair kept. Of
    equal prices the pairs first in order of group and clusters are kept.
    """
    at = g.levels()
    groups: dict = defaultdict(list)
    for c in g.label:
        if at[c] <= level:
            groups[g.label[c], g.vtype[c]].append(c)
    rng, heap = random.Random(seed), []

    def offer(price: float, *place: int) -> None:
        item = (-price, *(-x for x in place))
        if len(heap) < most:
            heapq.heappush(heap, item)
        elif item > heap[0]:
            heapq.heapreplace(heap, item)

    def bare(cs: list) -> bool:
        return all(not g.out.get(c) and isinstance(g.digest[c], Empty) for c in cs)

    members = {k: sorted(groups[key], key=str) for k, key in enumerate(sorted(groups))}
    turns = list(members) if order == "random" else sorted(members, key=lambda k: not bare(members[k]))  # pairs without a loss first: they rule out most others
    for k in turns:
        cs = members[k]
        if order == "random":
            for i in range(len(cs)):
                for j in range(i + 1, len(cs)):
                    offer(rng.random(), k, i, j)
            continue
        for first, least in _least_prices(g, cs, _mode(loss), grams):
            if len(heap) == most:
                worst, at_k, at_i, at_j = (-x for x in heap[0])
                fits = least < worst
                if k <= at_k:  # of equal prices the first places
                    fits |= (least == worst) & ((k < at_k) | (_before(first, least.shape, at_i, at_j)))
                i, j = np.nonzero(fits)
            else:
                i, j = np.nonzero(least <= np.finfo(float).max)
            low = least[i, j]
            for n in np.lexsort((j, i, low)):
                place = k, first + int(i[n]), int(j[n])
                if len(heap) == most and (-float(low[n]), *(-x for x in place)) <= heap[0]:
                    break
                u, v = cs[place[1]], cs[place[2]]
                offer(loss(g, u, v) / g.saved_by_merge(u, v), *place)
    return sorted(((-p, members[-k][-i], members[-k][-j]) for p, k, i, j in heap), key=lambda x: (x[0], str(x[1]), str(x[2])))


class Merger:
    """Merges in place, cheapest pair first. Levels open bottom-up; a pool is worked off down to pool_min, then refilled.

    A popped pair whose clusters, or whose clusters' children, have changed is priced again; under the global loss also one whose
    clusters' parents have. The next pool admits clusters up to one level above the highest that a merge of the last pool made, and
    one level more than the last if it made none.
    """

    def __init__(self, g: SynopsisGraph, *, pool_max=10_000, pool_min=5_000, loss: Callable = merge_loss, order="price", seed=0):
        self.g, self.loss, self.order, self.seed = g, loss, order, seed
        self.pool_max, self.pool_min = pool_max, pool_min
        self.size, self.steps = g.structure_bytes(), 0
        if loss is global_loss and g.above is None:
            g.trace()
        self._merges = self._run()

    def down_to(self, budget: int) -> bool:
        """Merges until the structure fits; whether it does."""
        while self.size > budget:
            if next(self._merges, None) is None:
                return False
        return True

    def _run(self):
        g, level = self.g, 1
        version: dict = defaultdict(int)
        grams: dict = {}
        while True:
            pool = candidates(g, level, self.pool_max, self.loss, self.order, self.seed + self.steps, grams)
            if not pool:
                if level > max(g.levels().values()):
                    return
                level += 1
                continue
            alias: dict = {}

            def now(c, alias=alias):
                while c in alias:
                    c = alias[c]
                return c

            heap = [(p, i, u, v, version[u], version[v]) for i, (p, u, v) in enumerate(pool)]
            heapq.heapify(heap)
            floor, made = self.pool_min if len(pool) > self.pool_min else 0, None
            priced: dict = {}  # merges make pairs equal: each is priced once a version
            at = g.levels()
            while len(heap) > floor:
                p, i, u, v, su, sv = heap[0]
                u, v = now(u), now(v)
                if u == v:
                    heapq.heappop(heap)
                    continue
                at_u, at_v = version[u], version[v]
                if (su, sv) != (at_u, at_v):
                    if self.order == "random":
                        price = p
                    else:
                        known = priced.get((u, v))
                        if known is None or known[:2] != (at_u, at_v):
                            known = priced[u, v] = at_u, at_v, self.loss(g, u, v) / g.saved_by_merge(u, v)
                        price = known[2]
                    heapq.heapreplace(heap, (price, i, u, v, at_u, at_v))  # of equal prices the first in the pool, as before
                    continue
                heapq.heappop(heap)
                self.size -= g.saved_by_merge(u, v)
                at[u] = min(at[u], at[v])
                made = max(made or 0, at[u])
                touched = {u, *g.into[v]}  # whoever is only above u still has the same child
                if self.loss is global_loss:
                    touched |= {*g.into[u], *g.out[u], *g.out[v]}
                for c in touched:
                    version[c] += 1
                g.merge(u, v)
                alias[v] = u
                self.steps += 1
                yield self.steps
            level = level + 1 if made is None else 1 + made


def merge_phase(g: SynopsisGraph, budget: int, **options) -> dict:
    """Merges in place until structure_bytes() <= budget. Returns steps and whether the budget is unmet. Options: see Merger."""
    m = Merger(g, **options)
    return {"budget_unmet": not m.down_to(budget), "merges": m.steps}


def _weight(g: SynopsisGraph, cid) -> float:
    """What a loss per element and child counts for in a cluster."""
    return g.cnt[cid] * sum(x * x for x in child_averages(g, cid).values())


def digest_curve(g: SynopsisGraph, cid, b: int = 1, most: int | None = None):
    """Steps (price, bytes saved) of one cluster's coarsening, cheapest first within the digest."""
    w = _weight(g, cid)
    for loss, saved, _ in islice(g.digest[cid].coarsenings(b), most):
        yield w * loss / max(1, saved), saved


def find_curves(spark: SparkSession | None, digests) -> None:
    """Finds the curves of the substring trees among digests that have none yet, in Spark's tasks; each tree takes its own."""
    new = {id(d): d for d in digests if isinstance(d, SubstringTree) and not d.has_curve()}
    if spark is None or sum(map(len, new.values())) < FEW:
        return
    some, size = [], 0
    for d in [*sorted(new.values(), key=len, reverse=True), None]:
        if some and (d is None or size + len(d) > MOST_SENT):
            sc = spark.sparkContext
            n = min(len(some), 8 * max(1, sc.defaultParallelism))
            turns = [some[i::n] for i in range(n)]
            blobs = [cloudpickle.dumps(x) for x in turns]  # a task's trees together: each blob carries their class
            found = sc.parallelize(blobs, n).map(lambda blob: [x.curve for x in pickle.loads(blob)]).collect()
            for xs, curves in zip(turns, found, strict=True):
                for x, curve in zip(xs, curves, strict=True):
                    x.set_curve(curve)
            some, size = [], 0
        if d is not None:
            some.append(d)
            size += len(d)


def digest_phase(g: SynopsisGraph, budget: int, *, b: int = 1, order="price", seed=0, spark: SparkSession | None = None) -> dict:
    """Coarsens in place until value_bytes() <= budget: a heap holds the next step of every digest.

    Digests do not affect each other, so a digest is only counted down here and made at the end. With spark, the pruning of substring
    trees, which is most of the work, is found in its tasks.
    """
    size, heap, rng, steps = g.value_bytes(), [], random.Random(seed), 0
    if size > budget and b == 1:
        find_curves(spark, g.digest.values())
    curves = {cid: digest_curve(g, cid, b) for cid in sorted(g.digest, key=str)} if size > budget else {}
    taken: dict = defaultdict(int)

    def offer(cid) -> None:
        if step := next(curves[cid], None):
            heapq.heappush(heap, (rng.random() if order == "random" else step[0], str(cid), cid, step[1]))

    for cid in curves:
        offer(cid)
    while size > budget and heap:
        _, _, cid, saved = heapq.heappop(heap)
        size -= saved
        taken[cid] += 1
        steps += 1
        offer(cid)
    for cid, n in taken.items():
        g.digest[cid] = g.digest[cid].coarsened(n, b)
    return {"steps": steps, "budget_unmet": size > budget}


def parallel_digest_phase(spark: SparkSession, g: SynopsisGraph, budget: int, *, b: int = 1) -> dict:
    """digest_phase without its heap: curves are computed digest by digest in Spark and cut at one price."""
    excess = g.value_bytes() - budget
    if excess <= 0:
        return {"steps": 0, "budget_unmet": False}
    rows = [(str(c), cloudpickle.dumps((_weight(g, c), d.bare()))) for c, d in g.digest.items() if d.nbytes()]
    names = {str(c): c for c in g.digest}

    def part(frames):
        import pandas as pd

        for f in frames:
            out = []
            for cid, blob in zip(f["cid"], f["blob"], strict=True):
                w, d = pickle.loads(blob)
                out += [(cid, i, w * loss / max(1, saved), saved) for i, (loss, saved, _) in enumerate(d.coarsenings(b), 1)]
            yield pd.DataFrame(out, columns=["cid", "step", "price", "saved"])

    d = spark.createDataFrame(rows, "cid string, blob binary").repartition("cid")
    cut = parallel_cut(saved(d.mapInPandas(part, "cid string, step bigint, price double, saved bigint")), excess).collect()
    for r in cut:
        g.digest[names[r.cid]] = g.digest[names[r.cid]].coarsened(r.steps, b)
    return {"steps": sum(r.steps for r in cut), "budget_unmet": g.value_bytes() > budget}


def parallel_cut(curves: DataFrame, excess: int) -> DataFrame:
    """(cid, steps) to take from curves (cid, step, price, saved): what the heap would take, found without it.

    Heads pop in the order of (running maximum of price, cid, step), as digests do not affect each other. Prices are folded
    into ranges first, and only the range where the excess ends is summed row by row.
    """
    c = curves.withColumn("p", F.expr("max(price) OVER (PARTITION BY cid ORDER BY step)"))
    bins = c.groupBy(F.expr("ceil(log2(p + 1e-12) * 64)").alias("bin")).agg(F.sum("saved").alias("saved"))
    bins = bins.withColumn("before", F.expr("sum(saved) OVER (ORDER BY bin) - saved"))
    c = c.withColumn("bin", F.expr("ceil(log2(p + 1e-12) * 64)")).join(bins.where(F.col("before") < excess).select("bin", "before"), "bin")
    c = c.withColumn("upto", F.expr("before + sum(saved) OVER (PARTITION BY bin ORDER BY p, cid, step) - saved"))
    return c.where(F.col("upto") < excess).groupBy("cid").agg(F.max("step").alias("steps"))


def series(reference: SynopsisGraph, budgets: list[tuple[int, int]], *, pool_max=10_000, pool_min=5_000, step=1, loss="local", order="price", seed=0, spark: SparkSession | None = None):
    """Yields (b_struct, b_value, synopsis, report) for pairs of budgets, largest structure first: each is what build() makes of the
    reference, but the merges are done once. spark: see digest_phase.

    loss: local, structure, value, mean, or global: the squared distance to the reference's child counts, values ignored.
    """
    f = global_loss if loss == "global" else merge_loss if loss == "local" else partial(merge_loss, mode=loss)
    m = Merger(reference.copy(), pool_max=pool_max, pool_min=pool_min, loss=f, order=order, seed=seed)
    for b_struct, b_value in sorted(budgets, key=lambda x: -x[0]):
        met = m.down_to(b_struct)
        g = m.g.copy()
        report = {"phase_a": {"merges": m.steps, "budget_unmet": not met}, "phase_b": digest_phase(g, b_value, b=step, order=order, seed=seed, spark=spark)}
        yield b_struct, b_value, g, report | {"structure_bytes": g.structure_bytes(), "value_bytes": g.value_bytes()}


def build(reference: SynopsisGraph, b_struct: int, b_value: int, **options) -> tuple[SynopsisGraph, dict]:
    """A copy of a reference within both budgets. Options: see series()."""
    _, _, g, report = next(series(reference, [(b_struct, b_value)], **options))
    return g, report


def build_auto(reference: SynopsisGraph, budget: int, error: Callable[[SynopsisGraph], float], rounds: int = 5, **options) -> tuple[SynopsisGraph, float]:
    """Splits one budget between structure and values by narrowing the share of structure with the least sample error."""
    low, high = 0.0, 1.0
    tried: dict[float, tuple[float, SynopsisGraph]] = {}

    def of(share: float) -> float:
        if share not in tried:
            g, _ = build(reference, int(budget * share), int(budget * (1 - share)), **options)
            tried[share] = error(g), g
        return tried[share][0]

    for _ in range(rounds):
        mid = (low + high) / 2
        left, right = (low + mid) / 2, (mid + high) / 2
        low, high = (low, mid) if of(left) <= of(right) else (mid, high)
    share = min(tried, key=lambda s: (tried[s][0], s))
    return tried[share][1], share
