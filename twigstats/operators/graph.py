"""A synopsis in driver memory: the object that budgeted construction and estimation work on.

It is bounded by its own size (a reference above `most` clusters is refused; build it with quantised counts instead).
"""

from __future__ import annotations

from array import array
from collections import defaultdict

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.digests import BUCKET, Digest, Empty, Haar, HeadTail, Histogram, Sample, SubstringTree
from ..functions.terms import numbered, terms
from ..functions.textual import id_runs
from ..functions.vocabulary import Runs, Vocabulary
from ..sources.forest import ROOT, Forest, Tag
from .store import saved
from .synopsis import EDGE, NODE

MOST_CLUSTERS = 200_000


class SynopsisGraph:
    def __init__(self) -> None:
        self.label: dict = {}
        self.vtype: dict = {}
        self.cnt: dict = {}
        self.digest: dict = {}
        self.out: dict = defaultdict(dict)  # cluster -> {child: total}
        self.into: dict = defaultdict(set)
        self.depth = 0  # depth of the summarised tree, which bounds descendant walks
        self.above: dict | None = None  # see trace()
        self.weight: dict = {}

    def add(self, cid, label: str, vtype: str, cnt: float, digest: Digest | None = None) -> None:
        self.label[cid], self.vtype[cid], self.cnt[cid], self.digest[cid] = label, vtype, cnt, digest or Empty()

    def link(self, src, dst, total: float) -> None:
        self.out[src][dst] = self.out[src].get(dst, 0) + total
        self.into[dst].add(src)

    @property
    def root(self):
        return next(c for c, x in self.label.items() if x == ROOT)

    def has_values(self, vtype: str) -> bool:
        """Whether some digest of a type tells more than one value."""
        return any(self.vtype[x] == vtype and self.digest[x].probes() > 1 for x in self.label)

    def copy(self) -> SynopsisGraph:
        """Digests do not change, so both graphs share them."""
        g = SynopsisGraph()
        g.label, g.vtype, g.cnt, g.digest, g.weight, g.depth = dict(self.label), dict(self.vtype), dict(self.cnt), dict(self.digest), dict(self.weight), self.depth
        g.out.update((u, dict(x)) for u, x in self.out.items())
        g.into.update((u, set(x)) for u, x in self.into.items())
        g.above = self.above and {u: dict(x) for u, x in self.above.items()}
        return g

    def avg(self, u, v) -> float:
        return self.out[u].get(v, 0) / self.cnt[u]

    def trace(self) -> None:
        """Keeps count of the clusters as they are now, the reference classes: above[u] = {class: children that each of its elements has in u}."""
        self.weight = dict(self.cnt)
        self.above = {u: {p: self.out[p][u] / self.cnt[p] for p in self.into.get(u, ())} for u in self.label}

    def structure_bytes(self) -> int:
        return NODE * len(self.label) + EDGE * sum(len(x) for x in self.out.values())

    def value_bytes(self) -> int:
        return sum(d.nbytes() for d in self.digest.values())

    def lossless_bytes(self) -> int:
        """The part of value_bytes that coarsening cannot save: which terms occur."""
        return sum(d.lossless_bytes() for d in self.digest.values())

    def merge(self, u, v) -> None:
        """v joins u. Totals add up on both sides; edges between the two become self-edges."""
        if (self.label[u], self.vtype[u]) != (self.label[v], self.vtype[v]) or u == v:
            raise ValueError("only different clusters of one tag and value type merge")
        self.digest[u] = self.digest[u].fuse(self.cnt[u], self.digest[v], self.cnt[v])
        if self.above is not None:
            for p, k in self.above.pop(v).items():
                self.above[u][p] = self.above[u].get(p, 0.0) + k
        self.cnt[u] += self.cnt[v]
        for c, t in list(self.out.pop(v, {}).items()):
            self.into[c].discard(v)
            self.link(u, u if c == v else c, t)
        for p in list(self.into.pop(v, ())):
            if p != v:
                t = self.out[p].pop(v)
                self.link(p, u, t)
        for d in (self.label, self.vtype, self.cnt, self.digest):
            del d[v]

    def saved_by_merge(self, u, v) -> int:
        """Bytes of structure that merging saves: a node, and an edge for each shared neighbour or folded self-edge."""
        a, b, x, y = self.out[u], self.out[v], self.into[u], self.into[v]
        x, y = (x, y) if len(x) <= len(y) else (y, x)
        shared = sum(p in y for p in x if p not in (u, v))
        if u in a or v in a or u in b or v in b:
            shared += len(a) + len(b) - len({u if c == v else c for c in (*a, *b)})
        else:
            shared += len(a.keys() & b.keys())
        return NODE + EDGE * shared

    def levels(self) -> dict:
        """Shortest downward path to a childless cluster; clusters without one get the number of clusters."""
        level = {c: 0 for c in self.label if not self.out.get(c)}
        wave, n = list(level), 0
        while wave:
            n += 1
            wave = [p for p in {p for c in wave for p in self.into.get(c, ())} if p not in level]
            level.update(dict.fromkeys(wave, n))
        return {c: level.get(c, len(self.label)) for c in self.label}

    def check(self) -> None:
        assert all(c in self.label for x in self.out.values() for c in x)


def value_digests(values: DataFrame, vtype: str, *, buckets=64, q=8, most_substrings: int | None = None, head: int | None = 200, closure="closed", numbers="histogram", keep=64, seed=7) -> dict[str, Digest]:
    """Digests per cid of a frame (cid, value). Counting is distributed; what reaches the driver is as large as the digests.

    numbers: histogram (at most `buckets`), wavelet (of the exact frequencies, `keep` coefficients) or sample (the `keep` values of
    least hash). Substring trees are whole up to length q unless most_substrings is given; symbols are kept in any case. head: exact terms of a
    text digest (None: all).
    """
    values = values.where("value IS NOT NULL")
    if vtype == "NUM":
        return {"histogram": lambda: _histograms(values, buckets), "wavelet": lambda: _wavelets(values, keep), "sample": lambda: _samples(values, keep, seed)}[numbers]()
    if vtype == "STR":
        subs = F.expr(f"array_distinct(flatten(transform(sequence(1, least({q}, length(value))), n -> transform(sequence(1, length(value) - n + 1), i -> substring(value, i, n)))))")
        each = values.where("value <> ''").groupBy("cid", "value").agg(F.count(F.lit(1)).alias("n"))  # equal values are cut up once
        each = each.select("cid", F.explode(subs).alias("s"), "n").groupBy("cid", "s").agg(F.sum("n").alias("n"))
        if most_substrings is not None:  # every prefix and suffix of a kept substring is at least as frequent and shorter, so it is kept too
            each = each.withColumn("k", F.expr("row_number() OVER (PARTITION BY cid ORDER BY n DESC, length(s), s)")).where((F.col("k") <= most_substrings) | (F.length("s") == 1))
        total = {r.cid: float(r.n) for r in values.groupBy("cid").agg(F.count(F.lit(1)).alias("n")).collect()}
        by = each.groupBy("cid", F.length("s").alias("l")).agg(F.sort_array(F.collect_list(F.struct("s", "n"))).alias("x"))
        parts: dict[str, list] = defaultdict(list)
        for r in by.select("cid", "l", F.array_join("x.s", "").alias("text"), F.col("x.n").alias("n")).toLocalIterator():
            parts[r.cid].append((r.l, r.text, np.array(r.n, np.int64)))
        return {c: SubstringTree.packed(parts.pop(c, []), t, closure) for c, t in total.items()}
    return _texts(values, head)


def _histogram_rows(values: DataFrame, buckets: int) -> DataFrame:
    """(cid, b, lo, hi, n): a row per bucket of each cluster's histogram."""
    n = saved(values.groupBy("cid", "value").agg(F.count(F.lit(1)).alias("n")))
    points = ", ".join(f"{i / buckets}D" for i in range(1, buckets))
    edges = values.groupBy("cid").agg(F.expr(f"percentile_approx(value, array({points}))").alias("cuts"), F.max("value").alias("hi"))
    k = n.groupBy("cid").agg(F.count(F.lit(1)).alias("k"))
    cuts = edges.join(k, "cid").select("cid", F.when(F.col("k") > buckets, F.sort_array(F.array_distinct(F.concat("cuts", F.array("hi"))))).alias("cuts"))
    n = n.join(cuts, "cid")
    # the first cut that is not below the value; a cluster of few values has a bucket for each
    b = F.when(F.col("cuts").isNull(), F.col("value")).otherwise(F.array_min(F.filter("cuts", lambda c: c >= F.col("value"))))
    return n.withColumn("b", b).groupBy("cid", "b").agg(F.min("value").alias("lo"), F.max("value").alias("hi"), F.sum("n").alias("n"))


def _histograms(values: DataFrame, buckets: int) -> dict[str, Digest]:
    out: dict[str, list] = defaultdict(list)
    for r in _histogram_rows(values, buckets).collect():
        out[r.cid].append((r.lo, r.hi, float(r.n)))
    return {c: Histogram(tuple(sorted(x))) for c, x in out.items()}


def _wavelets(values: DataFrame, keep: int) -> dict[str, Digest]:
    from ..functions.histograms import haar_coefficients

    out: dict[str, dict] = defaultdict(dict)
    top = haar_coefficients(values, "value", keep, "cid", grid=True)
    about: dict = {}
    for r in top.collect():
        out[r.cid][r.level, r.idx] = r.coefficient
        about[r.cid] = (r.low, r.levels)
    return {c: Haar(coef, about[c][1], about[c][0], coef[0, 0]) for c, coef in out.items()}


def _samples(values: DataFrame, keep: int, seed: int) -> dict[str, Digest]:
    """Values of one cluster have no key here; equal values are told apart by their number, found after counting them."""
    n = values.groupBy("cid", "value").agg(F.count(F.lit(1)).alias("n"))
    h = n.select("cid", "value", "n", F.explode(F.sequence(F.lit(1), F.least("n", F.lit(keep)))).alias("i")).withColumn("h", F.xxhash64("value", "i", F.lit(seed)))
    top = h.withColumn("k", F.expr("row_number() OVER (PARTITION BY cid ORDER BY h, value)")).where(F.col("k") <= keep)
    total = {r.cid: float(r.n) for r in n.groupBy("cid").agg(F.sum("n").alias("n")).collect()}
    rows: dict[str, list] = defaultdict(list)
    for r in top.collect():
        rows[r.cid].append((r.h, r.value))
    return {c: Sample(tuple(sorted(x)), total[c], keep) for c, x in rows.items()}


def _texts(values: DataFrame, head: int | None) -> dict[str, Digest]:
    """Head terms and runs of the ids of all terms: the vocabulary itself stays distributed, and other terms are looked up when a twig names them."""
    sizes = {r.cid: r.n for r in values.groupBy("cid").agg(F.count(F.lit(1)).alias("n")).collect()}
    n = saved(values.select("cid", F.explode(terms(F.col("value"))).alias("term")).groupBy("cid", "term").agg(F.count(F.lit(1)).alias("n")))
    words = saved(numbered(n.groupBy("term").agg(F.sum("n").alias("df"))).select("term", "tid"))
    ids = saved(n.join(words, "term").select("cid", "term", "tid", "n"))
    ranked = ids if head is None else ids.withColumn("k", F.expr("row_number() OVER (PARTITION BY cid ORDER BY n DESC, tid)")).where(F.col("k") <= head)
    heads: dict[str, dict[int, float]] = defaultdict(dict)
    mass: dict[str, float] = defaultdict(float)
    known: dict[str, int] = {}
    for r in ranked.select("cid", "term", "tid", "n").toLocalIterator():
        heads[r.cid][r.tid] = r.n / sizes[r.cid]
        mass[r.cid] -= r.n
        known[r.term] = r.tid
    for r in ids.groupBy("cid").agg(F.sum("n").alias("n")).collect():
        mass[r.cid] += r.n
    spans: dict[str, array] = defaultdict(lambda: array("q"))  # starts and ends in turn
    for r in id_runs(ids, "cid").toLocalIterator():
        spans[r.cid].extend((r.start, r.start + r.len))
    vocabulary = Vocabulary(known, words)
    out = {}
    for c, size in sizes.items():
        x = np.array(spans.pop(c, ()), np.int64).reshape(-1, 2)
        x = x[np.argsort(x[:, 0])]
        runs = Runs(x[:, 0].copy(), x[:, 1].copy())
        rest = runs.total - len(heads[c])
        out[c] = HeadTail(heads[c], runs, mass[c] / size / rest if rest else 0.0, vocabulary)
    return out


#: Options of value_digests that digests of a type depend on.
_SHAPED_BY = {"NUM": ("buckets", "numbers", "keep", "seed"), "STR": ("q", "most_substrings", "closure"), "TXT": ("head",)}


def reference_graph(forest: Forest, **options) -> SynopsisGraph:
    """Reference synopsis with leaves and digests. Options: see reference_graphs()."""
    names = {k for ks in _SHAPED_BY.values() for k in ks}
    digests = {k: v for k, v in options.items() if k in names}
    return reference_graphs(forest, [digests], **{k: v for k, v in options.items() if k not in names})[0]


def reference_graphs(forest: Forest, digests: list[dict], *, quantise: str | None = None, kinds: str = "class", paths: str = "class", value_paths: list[str] | None = None, value_types=("NUM", "STR", "TXT"), most: int = MOST_CLUSTERS) -> list[SynopsisGraph]:
    """References of one structure, found once, a graph for each entry of digests: options of value_digests. kinds='tag' starts from tags
    only. value_paths ('tag/leaf') limits digests.

    Leaf clusters follow the class of their owner; with kinds='tag' one cluster per leaf tag and type. paths: 'class' gives each
    cluster one incoming path of clusters, 'label' one of labels only.
    """
    from .reference import reference
    from .synopsis import tag_synopsis

    g = SynopsisGraph()
    g.depth = 1 + max(len(forest.spec.path(t.name)) for t in forest.spec.tags)
    types = forest.spec.vtypes()
    members: dict[str, DataFrame] = {}
    if kinds == "tag":
        clusters, edges = (x.collect() for x in tag_synopsis(forest))
        for r in clusters:
            g.add(r.label, r.label, r.vtype, r.cnt)
        for r in edges:
            g.link(r.src, r.dst, r.total)
    else:
        c, e, members = reference(forest, quantise=quantise, mode=paths)
        c = saved(c)
        if c.limit(most + 1).count() > most:
            raise ValueError(f"the reference has over {most} clusters; use quantise='log2'")
        for r in c.collect():
            g.add(r.cid, r.label, r.vtype, r.cnt)
        for r in e.collect():
            g.link(r.src, r.dst, r.total)
    values: dict[str, list[DataFrame]] = defaultdict(list)
    digested = lambda t, x: x.vtype in value_types and (value_paths is None or f"{t.name}/{x.tag}" in value_paths)
    for t in forest.spec.tags:
        if not t.leaves:
            continue
        d = forest.wide(t.name)
        if kinds != "tag":
            d = _classed(forest, t, members, paths)
            for r in d.groupBy("cid").agg(*[F.count(x.tag).alias(f"n_{x.tag}") for x in t.leaves]).collect():
                for x in t.leaves:
                    if n := r[f"n_{x.tag}"]:
                        g.add(f"{r.cid}/{x.tag}", x.tag, x.vtype if digested(t, x) else "NIL", n)  # values not summarised count as none
                        g.link(r.cid, f"{r.cid}/{x.tag}", n)
        for x in t.leaves:
            if digested(t, x):
                cid = F.lit(x.tag) if kinds == "tag" else F.concat("cid", F.lit("/" + x.tag))
                values[x.vtype].append(d.select(cid.alias("cid"), F.col(x.tag).alias("value")).where("value IS NOT NULL"))
    made: dict = {}
    graphs = [g.copy() for _ in digests]
    for vtype, frames in values.items():
        v = frames[0]
        for f in frames[1:]:
            v = v.unionByName(f)
        for x, options in zip(graphs, digests, strict=True):
            key = vtype, tuple(sorted((k, o) for k, o in options.items() if k in _SHAPED_BY[vtype]))
            if key not in made:
                made[key] = value_digests(v, vtype, **options)
            x.digest.update({cid: d for cid, d in made[key].items() if types.get(x.label[cid]) == vtype})
    return graphs


def _classed(forest: Forest, t: Tag, members: dict[str, DataFrame], paths: str) -> DataFrame:
    """Elements of a tag with their leaves and cid."""
    from .reference import childless

    if t.key:
        d, m = forest.wide(t.name), members[t.name].where("cid IS NOT NULL")
        return d.join(m.select(F.col("eid").alias("m_"), "cid"), d["eid"] == F.col("m_"))
    return childless(forest, t, members.get(t.parent), paths)  # the leaves that are present and the parent's class tell the class


def reference_sizes(forest: Forest, *, quantise: str | None = None, paths: str = "class", value_paths: list[str] | None = None, value_types=("NUM", "STR", "TXT"), **digests) -> tuple[int, int, int, int, int]:
    """(clusters, valued, structure bytes, value bytes, elements) of what reference_graph() makes, from the same frames. Clusters, edges and
    histograms are counted where they are, so a reference that the driver could not hold has sizes too."""
    from .reference import reference

    c, e, members = reference(forest, quantise=quantise, mode=paths)
    clusters, elements = saved(c).agg(F.count(F.lit(1)), F.sum("cnt")).first()
    edges, valued, nbytes = e.count(), 0, 0
    types = forest.spec.vtypes()
    values: dict[str, list[DataFrame]] = defaultdict(list)
    for t in forest.spec.tags:
        if not t.leaves:
            continue
        d = _classed(forest, t, members, paths)
        n = d.groupBy("cid").agg(*[F.count(x.tag).alias(f"n_{x.tag}") for x in t.leaves])
        sums = n.agg(*[f(f"n_{x.tag}").alias(f"{k}_{x.tag}") for x in t.leaves for k, f in (("k", lambda c: F.count_if(F.col(c) > 0)), ("n", lambda c: F.coalesce(F.sum(c), F.lit(0))))]).first()
        for x in t.leaves:
            k = sums[f"k_{x.tag}"]
            clusters, edges, elements = clusters + k, edges + k, elements + sums[f"n_{x.tag}"]  # a leaf cluster has one edge from its owner
            if x.vtype in value_types and (value_paths is None or f"{t.name}/{x.tag}" in value_paths):
                valued += k
                if types[x.tag] == x.vtype:
                    values[x.vtype].append(d.select(F.concat("cid", F.lit("/" + x.tag)).alias("cid"), F.col(x.tag).alias("value")).where("value IS NOT NULL"))
    for vtype, frames in values.items():
        v = frames[0]
        for f in frames[1:]:
            v = v.unionByName(f)
        if vtype == "NUM" and digests.get("numbers", "histogram") == "histogram":
            nbytes += BUCKET * _histogram_rows(v, digests.get("buckets", 64)).count()
        else:
            nbytes += sum(x.nbytes() for x in value_digests(v, vtype, **digests).values())
    return clusters, valued, NODE * clusters + EDGE * edges, nbytes, elements
