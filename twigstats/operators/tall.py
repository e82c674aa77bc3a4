"""Exact counts and references over the tall layout, for trees whose shape is data (web pages, recursive markup).

Elements are rows (eid, pid, label, vtype, num, str, depth). Each round goes one level up, so the rounds are bounded by the depth of the tree.
"""

from __future__ import annotations

from collections import defaultdict
from decimal import Decimal
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.terms import terms
from ..plans.exact import _several
from ..plans.twig import Node, Pred, arrived, climb, edge_path, many_ways, parse
from .graph import SynopsisGraph, value_digests
from .store import saved


def _own(e: DataFrame, node: Node) -> DataFrame:
    """Elements that fit a step's tag and predicates."""
    d = e if node.tag == "*" else e.where(F.col("label") == node.tag)
    for p in node.preds:
        d = d.where((F.col("vtype") == p.vtype) & F.coalesce(p.column(F.col("num" if p.vtype == "NUM" else "str")), F.lit(False)))
    return d


def _threaded(e: DataFrame, way: list[Node], last: Node, depth: int) -> DataFrame:
    """(pid, s): matches of `last` below each element that the unmarked steps between lead to, each counted once."""
    steps = [*way, last]
    up = e.select(F.col("eid").alias("u_"), F.col("pid").alias("up_"))
    for i, w in enumerate(way):  # which elements a step fits
        f = _match(e, Node(w.axis, w.tag, w.preds, w.branches), depth).select(F.col("eid").alias("f_"), F.lit(1).alias(f"fit{i}"))
        up = up.join(f, up["u_"] == f["f_"], "left").drop("f_")
    level = _match(e, last, depth).groupBy("pid").agg(F.sum("t").alias("s")).withColumn("n", F.lit(1 << 2 * len(way)))
    parts = []
    for _ in range(depth):
        parts.append(level.where(arrived(F.col("n"), steps) == 1).select("pid", "s"))
        state = climb(F.col("n"), steps, [F.coalesce(f"fit{i}", F.lit(0)) for i in range(len(way))])
        level = level.join(up, level["pid"] == up["u_"]).groupBy(F.col("up_").alias("pid"), state.alias("n")).agg(F.sum("s").alias("s")).where("pid IS NOT NULL")
    return reduce(DataFrame.unionByName, parts).groupBy("pid").agg(F.sum("s").alias("s"))


def _match(e: DataFrame, node: Node, depth: int) -> DataFrame:
    """(eid, pid, t): tuples of the elements that match a node, t > 0."""
    d = _own(e, node).select("eid", "pid", F.lit(1).cast("bigint").alias("t"))
    up = e.select(F.col("eid").alias("u_"), F.col("pid").alias("up_"))
    for child, filters in [*[(b, True) for b in node.branches], *[(c, False) for c in node.children]]:
        way, last = edge_path(child)
        if many_ways(way, last):
            got = _threaded(e, way, last, depth)
        else:
            got = _match(e, child, depth).groupBy("pid").agg(F.sum("t").alias("s"))
            if child.axis == "//":  # what is below an element also is below its parent
                parts, level = [got], got
                for _ in range(depth):
                    level = level.join(up, level["pid"] == up["u_"]).groupBy(F.col("up_").alias("pid")).agg(F.sum("s").alias("s")).where("pid IS NOT NULL")
                    parts.append(level)
                got = reduce(DataFrame.unionByName, parts).groupBy("pid").agg(F.sum("s").alias("s"))
        got = got.select(F.col("pid").alias("k_"), "s")
        d = d.join(got, d["eid"] == got["k_"], "left_semi") if filters else d.join(got, d["eid"] == got["k_"]).select("eid", "pid", (F.col("t") * F.col("s")).alias("t"))
    return d


def exact_count_tall(elements: DataFrame, twig: Node | str, depth: int) -> DataFrame:
    """One row, tuples. elements holds the root element (pid null); depth bounds the levels below it."""
    node = parse(twig) if isinstance(twig, str) else twig
    top = Node("/", "db", children=[node], variable=True)
    root = elements.where("pid IS NULL").select(F.first("label")).first()[0]
    top.tag = root
    return _match(elements, top, depth).where("pid IS NULL").agg(F.coalesce(F.sum("t"), F.lit(0)).cast("bigint").alias("tuples"))


class _Shared:
    """The different nodes of many twigs, children first. nodes[i]: tag, predicates, and edges (axis, node, whether it only filters)."""

    def __init__(self) -> None:
        self.nodes: list[tuple] = []
        self.preds: list[Pred] = []
        self._ids: dict = {}

    def _id(self, key, items: list, item) -> int:
        if key not in self._ids:
            self._ids[key] = len(items)
            items.append(item)
        return self._ids[key]

    def add(self, node: Node) -> int:
        preds = tuple(sorted(self._id(("pred", p.op, *p.args), self.preds, p) for p in node.preds))
        edges = tuple([(x.axis, self.add(x), True) for x in node.branches] + [(x.axis, self.add(x), False) for x in node.children])
        return self._id((node.tag, preds, edges), self.nodes, (node.tag, preds, edges))

    def fits(self) -> Column:
        """Which predicates hold for an element with a column words: its terms, of those that are asked for."""
        out = []
        for i, p in enumerate(self.preds):
            if p.op in ("has_terms", "any_terms", "no_terms"):
                own = [F.array_contains("words", w) for w in p.args]
                holds = reduce(Column.__and__ if p.op == "has_terms" else Column.__or__, own, F.lit(p.op == "has_terms"))
                holds = ~holds if p.op == "no_terms" else holds
            else:
                holds = p.column(F.col("num" if p.vtype == "NUM" else "str"))
            tags = {tag for tag, preds, _ in self.nodes if i in preds}
            at = F.col("vtype") == p.vtype
            out.append(F.when((at if "*" in tags else at & F.col("label").isin(*sorted(tags))) & holds, F.lit(i)))
        return F.array_compact(F.array(*out)) if out else F.array().cast("array<int>")

    def asked(self) -> list[str]:
        return sorted({w for p in self.preds if p.op in ("has_terms", "any_terms", "no_terms") for w in p.args})


def _tops(elements: DataFrame, depth: int) -> DataFrame:
    """Elements below the root with top, the ancestor right below it, found by a join a level."""
    level = elements.where("depth = 1").withColumn("top", F.col("eid"))
    parts = [level]
    for i in range(2, depth + 1):
        up = level.select(F.col("eid").alias("u_"), "top")
        d = elements.where(F.col("depth") == i)
        level = d.join(up, d["pid"] == up["u_"]).drop("u_")
        parts.append(level)
    return reduce(DataFrame.unionByName, parts)


def exact_counts_tall(elements: DataFrame, twigs: list[Node | str], depth: int) -> list[int]:
    """The tuples of each twig, as exact_count_tall finds them, but of all twigs in one pass: the subtrees right below the root, told
    apart by a column top if there is one, do not share matches, and each is counted from its deepest elements up by one task."""
    nodes = [parse(t) if isinstance(t, str) else t for t in twigs]
    shared = _Shared()
    ids = {i: shared.add(x) for i, x in enumerate(nodes) if not _several(x)}
    found: dict[tuple[str, int], int] = defaultdict(int)
    if ids:
        root = elements.where("pid IS NULL").select(F.first("eid")).first()[0]
        e = elements.where("pid IS NOT NULL")
        e = e if "top" in e.columns else _tops(e, depth)
        wanted = F.array(*map(F.lit, shared.asked())).cast("array<string>")
        e = e.withColumn("words", F.when(F.col("vtype") == "TXT", F.array_intersect(terms(F.col("str")), wanted)))
        e = e.select("top", "depth", "eid", "pid", "label", shared.fits().alias("fits"))
        deep = {c for _, _, edges in shared.nodes for axis, c, _ in edges if axis == "//"} | {q for i, q in ids.items() if nodes[i].axis == "//"}
        sums = e.repartition("top").sortWithinPartitions("top", F.desc("depth")).mapInArrow(_counter(shared.nodes, deep, root), "axis string, node int, n decimal(38,0)")
        for r in sums.groupBy("axis", "node").agg(F.sum("n").alias("n")).collect():
            found[r.axis, r.node] = int(r.n)
    return [found[x.axis, ids[i]] if i in ids else exact_count_tall(elements, x, depth).first()[0] for i, x in enumerate(nodes)]


def _counter(nodes: list[tuple], deep: set[int], root):
    """A function of batches (top, depth, eid, pid, label, fits), in order of top and from the deepest up, that gives the sums (axis, node, n)
    of matches right below the root and, of the nodes in deep, anywhere below it."""
    tags = {tag for tag, _, _ in nodes}
    steps = {t: [q for q, (tag, _, _) in enumerate(nodes) if tag in (t, "*")] for t in tags}
    other = steps.get("*", [])

    def part(batches):
        all_near, all_below = defaultdict(int), defaultdict(int)
        at, near, below = None, {}, {}  # of the subtree at hand: per element, the matches of its children and of all below it
        for b in batches:
            for top, _, eid, pid, label, fits in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if top != at:
                    at, near, below = top, {}, {}
                s, d = near.pop(eid, {}), below.pop(eid, {})
                up, under = (all_near, all_below) if pid == root else (near.setdefault(pid, defaultdict(int)), below.setdefault(pid, defaultdict(int)))
                for q, n in d.items():
                    under[q] += n
                for q in steps.get(label, other):
                    _, preds, edges = nodes[q]
                    n = all(p in fits for p in preds)
                    for axis, c, filters in edges:
                        k = (s if axis == "/" else d).get(c, 0) if n else 0
                        n = n and k and (n if filters else n * k)
                    if n:
                        up[q] += n
                        if q in deep:
                            under[q] += n
        rows = [(axis, q, Decimal(n)) for axis, x in (("/", all_near), ("//", all_below)) for q, n in x.items()]
        columns = zip(*rows, strict=True) if rows else ([], [], [])
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.int32(), pa.decimal128(38, 0)), strict=True)], names=["axis", "node", "n"])

    return part


def count_stable_tall(elements: DataFrame, depth: int, quantise: str | None = None) -> DataFrame:
    """(eid, pid, label, vtype, depth, cls): classes from the deepest level up, one aggregation and join a level. Values play no part and
    stay behind."""
    elements = elements.select("eid", "pid", "label", "vtype", "depth")
    done, below = [], None
    for level in range(depth, -1, -1):
        d = elements.where(F.col("depth") == level)
        sig = F.lit("")
        if below is not None:
            n = F.floor(F.log2("n")).cast("bigint") if quantise == "log2" else F.col("n")
            k = below.groupBy("pid", "cls").agg(F.count(F.lit(1)).alias("n")).groupBy(F.col("pid").alias("k_")).agg(F.to_json(F.array_sort(F.collect_list(F.struct("cls", n.alias("n"))))).alias("sig"))
            d, sig = d.join(k, d["eid"] == k["k_"], "left").drop("k_"), F.coalesce("sig", F.lit(""))
        below = saved(d.withColumn("cls", F.md5(F.concat_ws("|", "label", "vtype", sig))).select("eid", "pid", "label", "vtype", "depth", "cls"))
        done.append(below)
    return reduce(DataFrame.unionByName, done)


def reference_tall(elements: DataFrame, depth: int, *, single_path: bool = True, quantise: str | None = None, value_tags: list[str] | None = None, **digest_options) -> SynopsisGraph:
    """Count-stable reference of a tall tree, classes split by the class of their parent, with digests of the values of value_tags
    (None: all); other values count as none."""
    if value_tags is not None:
        elements = elements.withColumn("vtype", F.when(F.col("label").isin(*value_tags), F.col("vtype")).otherwise("NIL"))
    c = count_stable_tall(elements, depth, quantise)
    if single_path:
        above = saved(c.where("depth = 0").withColumn("cid", F.col("cls")))
        parts = [above]
        for level in range(1, depth + 1):
            d = c.where(F.col("depth") == level)
            a = above.select(F.col("eid").alias("a_"), F.col("cid").alias("p_"))
            above = saved(d.join(a, d["pid"] == a["a_"]).withColumn("cid", F.md5(F.concat_ws("|", "cls", "p_"))).select(*parts[0].columns))
            parts.append(above)
        c = reduce(DataFrame.unionByName, parts)
    else:
        c = c.withColumn("cid", F.col("cls"))
    g = SynopsisGraph()
    g.depth = depth
    for r in c.groupBy("cid").agg(F.first("label").alias("label"), F.first("vtype").alias("vtype"), F.count(F.lit(1)).alias("n")).collect():
        g.add(r.cid, r.label, r.vtype, r.n)
    up = c.select(F.col("eid").alias("u_"), F.col("cid").alias("src"))
    n = c.where("pid IS NOT NULL").groupBy("pid", F.col("cid").alias("dst")).agg(F.count(F.lit(1)).alias("n"))
    for r in n.join(up, n["pid"] == up["u_"]).groupBy("src", "dst").agg(F.sum("n").alias("total")).collect():
        g.link(r.src, r.dst, r.total)
    for vtype in ("NUM", "STR", "TXT"):
        of = c.where(F.col("vtype") == vtype).select(F.col("eid").alias("of_"), "cid")
        v = elements.where(F.col("vtype") == vtype).select("eid", F.col("num" if vtype == "NUM" else "str").alias("value"))
        v = v.where("value IS NOT NULL").join(of, F.col("eid") == F.col("of_")).select("cid", "value")
        g.digest.update(value_digests(v, vtype, **digest_options))
    return g


def tightness(elements: DataFrame, cid: str = "cid") -> DataFrame:
    """(src, dst, variance): variance of the number of children in dst among the elements of src; 0 where path-value independence is safe.

    elements: eid, pid and a cluster column.
    """
    e = elements.select("eid", "pid", F.col(cid).alias("cid"))
    size = e.groupBy("cid").agg(F.count(F.lit(1)).alias("n_src"))
    up = e.select(F.col("eid").alias("u_"), F.col("cid").alias("src"))
    n = e.groupBy("pid", F.col("cid").alias("dst")).agg(F.count(F.lit(1)).alias("n"))
    x = n.join(up, n["pid"] == up["u_"]).groupBy("src", "dst").agg(F.sum("n").alias("s"), F.sum(F.col("n") * F.col("n")).alias("ss"))
    x = x.join(size.withColumnRenamed("cid", "src"), "src")
    mean = F.col("s") / F.col("n_src")
    return x.select("src", "dst", (F.col("ss") / F.col("n_src") - mean * mean).alias("variance"))


def probe_tightness(df: DataFrame, value: str, n: str) -> DataFrame:
    """(probes, variance): over all prefix probes value <= h, h a value that occurs, the variance among the elements of df of the probe's answer,
    which is n if the probe holds and else 0, summed. 0 where path-value independence is safe for the cluster of these elements."""
    from ..functions.histograms import running

    size = df.count()
    v = saved(df.groupBy(F.col(value).alias("v")).agg(F.sum(n).alias("s"), F.sum(F.col(n) * F.col(n)).alias("ss")))
    first, _ = running(v.select("v", F.col("s").alias("n")))
    second, _ = running(v.select("v", F.col("ss").alias("n")))
    x = first.select("v", (F.col("before") + F.col("n")).alias("s")).join(second.select("v", (F.col("before") + F.col("n")).alias("ss")), "v")
    mean = F.col("s") / F.lit(float(max(1, size)))
    return x.agg(F.count(F.lit(1)).alias("probes"), F.sum(F.col("ss") / F.lit(float(max(1, size))) - mean * mean).alias("variance"))
