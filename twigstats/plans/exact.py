"""Exact selectivity of twigs over a forest's wide frames.

Counting goes bottom-up: tuples(e) = [e fits] * product over child variables of the sum over matched descendants. Each query edge is one
aggregation by parent key and one join, so tuples are never built. Branches are semi-joins. The descendant axis expands to
the finite set of tag paths; where unmarked steps can fit in several ways between two variables, the pair still counts once.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.forest import ROOT, Forest
from .twig import Node, arrived, climb, edge_path, many_ways, parse

TOGETHER = 80  # sums that one aggregation finds


def _check(preds, vtype: str, tag: str) -> None:
    for p in preds:
        if p.vtype != vtype:
            raise ValueError(f"{p.op} does not fit {tag}, which is {vtype}")


def _needed(forest: Forest, tag: str, steps: list[Node]) -> tuple[str, ...]:
    return tuple({x.tag for x in forest.spec.tag(tag).leaves for s in steps if s.tag in ("*", x.tag)})


def _leaf_fits(step: Node, leaf, col: Column) -> Column | None:
    """Condition that a leaf column matches a step, or None if it cannot."""
    if step.tag not in ("*", leaf.tag) or step.children or step.branches:
        return None
    if step.tag == "*" and any(p.vtype != leaf.vtype for p in step.preds):
        return None
    _check(step.preds, leaf.vtype, leaf.tag)
    out = col.isNotNull()
    for p in step.preds:
        out = out & F.coalesce(p.column(col), F.lit(False))
    return out


def _matches(forest: Forest, parent: str, step: Node) -> list[tuple[list[str], str]]:
    """Tags below `parent` that a step can reach: (tags from the reached one up to the child of parent, reached tag)."""
    out = []
    for t in forest.spec.children(parent):
        if step.tag in ("*", t.name) and not step.preds:
            out.append(([t.name], t.name))
        if step.axis == "//":
            out += [([*up, t.name], name) for up, name in _matches(forest, t.name, step)]
    return out


def _leaf_owners(forest: Forest, parent: str, step: Node) -> list[tuple[list[str], str]]:
    """Tags whose leaves a step can reach from `parent`."""
    out = []
    if parent != ROOT and (step.axis == "/" or step.axis == "//"):
        out.append(([], parent))
    if step.axis == "//":
        for t in forest.spec.children(parent):
            out += [([*up, t.name], name) for up, name in _leaf_owners(forest, t.name, step)]
    return out


def _up(forest: Forest, d: DataFrame, path: list[str]) -> DataFrame:
    """(pid, t) summed from elements of path[0] to the parent of path[-1]."""
    d = d.groupBy("pid").agg(F.sum("__t").alias("__t"))
    for tag in path[1:]:
        above = forest.wide(tag, ()).select("eid", "pid")
        d = d.withColumnRenamed("pid", "eid").join(above, "eid").groupBy("pid").agg(F.sum("__t").alias("__t"))
    return d


def _walks(forest: Forest, parent: str) -> list[list[str]]:
    """Tag paths below `parent`, from its child down."""
    return [[t.name, *w] for t in forest.spec.children(parent) for w in ([], *_walks(forest, t.name))]


def _threaded(forest: Forest, parent: str, way: list[Node], last: Node) -> list[DataFrame]:
    """(pid, t) of the elements of `parent`: matches of `last` below them that the unmarked steps lead to, each counted once.

    Sums per state of the path travel up one tag at a time, so the number of ways plays no part.
    """
    steps, m, parts = [*way, last], len(way), []

    def climbed(d: DataFrame, tag: str, state: Column) -> DataFrame:
        """d: elements of a tag with the columns that conditions need; adds the state behind them."""
        fits = []
        for s in way:
            fit = F.lit(int(s.tag in ("*", tag) and not s.preds))
            for b in s.branches if s.tag in ("*", tag) and not s.preds else []:
                d, holds = _flag(forest, tag, d, b)
                fit = fit * holds.cast("int")
            fits.append(fit)
        return d.withColumn("__n", climb(state, steps, fits))

    needed = lambda tag: _needed(forest, tag, [b for s in way if s.tag in ("*", tag) for b in s.branches])
    total = lambda d: d.groupBy("pid", F.col("__n").alias("__s")).agg(F.sum("__t").alias("__t"))
    start = F.lit(1 << 2 * m)
    for walk in _walks(forest, parent):
        tag, begun = walk[-1], []
        if last.tag in ("*", tag) and not last.preds:
            begun.append((_fit(forest, tag, last).withColumn("__n", start), walk[:-1]))
        for leaf in forest.spec.tag(tag).leaves:
            if (fits := _leaf_fits(last, leaf, F.col(leaf.tag))) is not None:
                own = forest.wide(tag, tuple({leaf.tag, *needed(tag)})).where(fits).withColumn("__t", F.lit(1).cast("bigint"))
                begun.append((climbed(own, tag, start), walk[:-1]))
        for d, above in begun:
            for t in reversed(above):
                d = total(d).withColumnRenamed("pid", "__k")
                e = forest.wide(t, needed(t))
                d = total(climbed(e.join(d, e["eid"] == d["__k"]), t, F.col("__s")))
                d = d.withColumnRenamed("__s", "__n")
            parts.append(d.where(arrived(F.col("__n"), steps) == 1).groupBy("pid").agg(F.sum("__t").alias("__t")))
    return parts


def _below(forest: Forest, tag: str, d: DataFrame | None, step: Node) -> tuple[Column, DataFrame | None]:
    """Matches of a step below elements of a tag: a number from the own leaves (columns of d), and a frame (__p, __t2) from other tags."""
    own, parts = F.lit(0).cast("bigint"), []
    way, last = edge_path(step)
    if many_ways(way, last):
        parts = _threaded(forest, tag, way, last)
    else:
        for up, owner in _leaf_owners(forest, tag, step):
            for leaf in forest.spec.tag(owner).leaves:
                if owner == tag and not up:
                    fits = _leaf_fits(step, leaf, F.col(leaf.tag)) if leaf.tag in d.columns else None
                    own = own if fits is None else own + fits.cast("bigint")
                elif (fits := _leaf_fits(step, leaf, F.col(leaf.tag))) is not None:
                    below = forest.wide(owner, (leaf.tag,)).where(fits).select("pid", F.lit(1).cast("bigint").alias("__t"))
                    parts.append(_up(forest, below, up))
        parts += [_up(forest, _fit(forest, name, step), up) for up, name in _matches(forest, tag, step)]
    if not parts:
        return own, None
    got = parts[0]
    for p in parts[1:]:
        got = got.unionByName(p)
    got = got.groupBy("pid").agg(F.sum("__t").alias("__t")) if len(parts) > 1 else got
    return own, got.select(F.col("pid").alias("__p"), F.col("__t").alias("__t2"))


def _flag(forest: Forest, tag: str, d: DataFrame, branch: Node) -> tuple[DataFrame, Column]:
    """d with what a branch needs, and the condition that it holds."""
    own, got = _below(forest, tag, d, branch)
    if got is None:
        return d, own > 0
    name = f"__b{len(d.columns)}"
    got = got.select(F.col("__p").alias(f"{name}p"), F.lit(1).alias(name))
    d = d.join(got, d["eid"] == got[f"{name}p"], "left")
    return d, (own > 0) | F.col(name).isNotNull()


def _fit(forest: Forest, tag: str, node: Node) -> DataFrame:
    """(eid, pid, t) of the elements of a tag that match a node, t > 0."""
    d = forest.wide(tag, _needed(forest, tag, [*node.branches, *node.children])).withColumn("__t", F.lit(1).cast("bigint"))
    for step, filters in [*[(b, True) for b in node.branches], *[(c, False) for c in node.children]]:
        own, got = _below(forest, tag, d, step)
        if got is None:
            d = d.where(own > 0) if filters else d.withColumn("__t", F.col("__t") * own)
            continue
        alone = not any(step.tag in ("*", x.tag) for x in forest.spec.tag(tag).leaves)
        if filters and alone:
            d = d.join(got, d["eid"] == got["__p"], "left_semi")
            continue
        d = d.join(got, d["eid"] == got["__p"], "inner" if alone else "left").withColumn("__s", own + F.coalesce("__t2", F.lit(0)))
        d = d.where("__s > 0") if filters else d.withColumn("__t", F.col("__t") * F.col("__s"))
        d = d.drop("__p", "__t2", "__s")
    return d.where("__t > 0").select("eid", "pid", "__t")


def exact_count(forest: Forest, twig: Node | str) -> DataFrame:
    """One row, tuples: the number of binding tuples of a twig whose first step starts at the document root."""
    node = parse(twig) if isinstance(twig, str) else twig
    way, last = edge_path(node)
    if many_ways(way, last):
        parts = _threaded(forest, ROOT, way, last)
    else:
        parts = [_fit(forest, name, node) for _, name in _matches(forest, ROOT, node)]
        for _, owner in _leaf_owners(forest, ROOT, node):
            for leaf in forest.spec.tag(owner).leaves:
                if (fits := _leaf_fits(node, leaf, F.col(leaf.tag))) is not None:
                    parts.append(forest.wide(owner, (leaf.tag,)).where(fits).select("pid", F.lit(1).cast("bigint").alias("__t")))
    if not parts:
        return forest.spark.createDataFrame([(0,)], "tuples bigint")
    out = parts[0].select("__t")
    for p in parts[1:]:
        out = out.unionByName(p.select("__t"))
    return out.agg(F.coalesce(F.sum("__t"), F.lit(0)).cast("bigint").alias("tuples"))


def _several(node: Node) -> bool:
    """Whether some edge of a twig has unmarked steps that can fit in several ways."""
    return many_ways(*edge_path(node)) or any(map(_several, (*node.branches, *node.children)))


class _Counts:
    """Counts of many twigs that share their scans. No edge of a twig may fit in several ways.

    A twig is a chain of steps down to its first fork or its end. Its tuples are summed at the elements there: each counts its
    chains of ancestors up to the chain's first tag, a number that all twigs share, times what lies below it. Equal parts of different
    twigs are one column.
    """

    def __init__(self, forest: Forest):
        self.forest = forest
        self.totals: dict[str, dict] = {}  # tag -> {(first tag, key): value of an element}
        self.below: dict[str, dict] = {}  # tag -> {key: (column name, value of an element)}, summed by parent
        self.of: list[list[tuple[str, tuple]]] = []  # per twig the totals it adds up

    def add(self, twig: Node) -> None:
        self.of.append(mine := [])
        self._leaves(ROOT, twig, None, mine)
        for _, name in _matches(self.forest, ROOT, twig):
            self._chain(twig, name, name, mine)

    def _total(self, tag: str, first: str, key: str, value: Column, mine: list) -> None:
        self.totals.setdefault(tag, {}).setdefault((first, key), value)
        mine.append((tag, (first, key)))

    def _leaves(self, parent: str, step: Node, first: str | None, mine: list) -> None:
        for _, owner in _leaf_owners(self.forest, parent, step):
            for leaf in self.forest.spec.tag(owner).leaves:
                if (fits := _leaf_fits(step, leaf, F.col(leaf.tag))) is not None:
                    self._total(owner, first or owner, f"{leaf.tag} {step.preds}", fits.cast("bigint"), mine)

    def _chain(self, node: Node, tag: str, first: str, mine: list) -> None:
        """Totals of a step that elements of a tag match."""
        if node.branches or len(node.children) != 1:
            self._total(tag, first, repr(node), self._tuples(node, tag), mine)
            return
        step = node.children[0]
        self._leaves(tag, step, first, mine)
        for _, name in _matches(self.forest, tag, step):
            self._chain(step, name, first, mine)

    def _tuples(self, node: Node, tag: str) -> Column:
        out = F.lit(1).cast("bigint")
        for b in node.branches:
            out = out * (self._under(b, tag) > 0).cast("bigint")
        for c in node.children:
            out = out * self._under(c, tag)
        return out

    def _under(self, step: Node, tag: str) -> Column:
        """Matches of a step below an element of a tag."""
        out = F.lit(0).cast("bigint")
        for leaf in self.forest.spec.tag(tag).leaves:
            if (fits := _leaf_fits(step, leaf, F.col(leaf.tag))) is not None:
                out = out + fits.cast("bigint")
        for t in self.forest.spec.children(tag):
            if (_leaf_owners(self.forest, t.name, step) if step.axis == "//" else []) or (step.tag in ("*", t.name) and not step.preds):
                out = out + F.coalesce(F.col(self._sum(step, t.name)), F.lit(0))
        return out

    def _sum(self, step: Node, tag: str) -> str:
        """Column of a parent: matches of a step at and below its children of a tag."""
        cols, key = self.below.setdefault(tag, {}), repr(step)
        if key not in cols:
            value = F.lit(0).cast("bigint")
            if step.tag in ("*", tag) and not step.preds:
                value = value + self._tuples(step, tag)
            if step.axis == "//":
                value = value + self._under(step, tag)
            cols[key] = f"__{tag}_{len(cols)}", value
        return cols[key][0]

    def _frame(self, tag: str) -> DataFrame:
        """Elements of a tag with what is summed below them."""
        d = self.forest.wide(tag)
        for t in self.forest.spec.children(tag):
            if cols := self.below.get(t.name):
                got = self._frame(t.name).groupBy(F.col("pid").alias("__p")).agg(*[F.sum(v).alias(name) for name, v in cols.values()])
                d = d.join(got, d["eid"] == got["__p"], "left").drop("__p")
        return d

    def _ways(self, tag: str, firsts: set[str]) -> DataFrame:
        """(__e, __w_<first>): per key of a tag its chains of ancestors up to each first tag, which may be the tag itself."""
        d, up = self.forest.wide(tag, ()), firsts - {tag}
        d = self._weighted(d, tag, up).withColumn(f"__w_{tag}", F.lit(1).cast("bigint"))
        return d.groupBy(F.col("eid").alias("__e")).agg(*[F.sum(f"__w_{x}").alias(f"__w_{x}") for x in sorted(firsts)])

    def _weighted(self, d: DataFrame, tag: str, firsts: set[str]) -> DataFrame:
        if not firsts:
            return d
        up = self._ways(self.forest.spec.tag(tag).parent, firsts)
        return d.join(up, d["pid"] == up["__e"], "left").drop("__e")

    def _at(self, tag: str, keys: list) -> list[int]:
        d = self._weighted(self._frame(tag), tag, {first for first, _ in keys} - {tag})
        value = lambda first, key: self.totals[tag][first, key] * (1 if first == tag else F.coalesce(F.col(f"__w_{first}"), F.lit(0)))
        return [n or 0 for n in d.agg(*[F.sum(value(*k)) for k in keys]).first()]

    def run(self) -> list[int]:
        jobs = [(tag, keys[i : i + TOGETHER]) for tag, x in self.totals.items() for keys in [list(x)] for i in range(0, len(keys), TOGETHER)]
        with ThreadPoolExecutor(3) as pool:  # plans and code of all take part of the driver's memory
            found = list(pool.map(lambda job: self._at(*job), jobs))
        n = {(tag, k): x for (tag, keys), row in zip(jobs, found, strict=True) for k, x in zip(keys, row, strict=True)}
        return [sum(n[x] for x in mine) for mine in self.of]


def exact_counts(forest: Forest, twigs: list[Node | str]) -> list[int]:
    """The tuples of each twig, as exact_count finds them, but by a scan a tag and its ancestors rather than a twig."""
    nodes = [parse(t) if isinstance(t, str) else t for t in twigs]
    shared, out = _Counts(forest), {}
    for i, node in enumerate(nodes):
        if _several(node):
            out[i] = exact_count(forest, node).first()[0]
        else:
            shared.add(node)
    rest = iter(shared.run())
    return [out[i] if i in out else next(rest) for i in range(len(nodes))]


def bindings(forest: Forest, twig: Node | str) -> DataFrame:
    """The binding tuples of a twig, by plain joins: a row per tuple.

    Variable i, in order of writing, gives columns v<i>_<leaf> of the bound element's leaves and v<i>_eid, or v<i> if a leaf is bound.
    Each variable must have one tag; an edge whose unmarked steps fit in several ways is refused.
    """
    node = parse(twig) if isinstance(twig, str) else twig
    order = {id(x): i for i, x in enumerate(x for x in node.nodes() if x.variable)}

    def below(owner: str, step: Node) -> DataFrame:
        """Tuples of the variables at and below a step, with the key __p of the element of `owner` above."""
        way, last = edge_path(step)
        if many_ways(way, last):
            raise ValueError("mark the steps between: they fit in several ways")
        found = [_bound(owner, step, up, name) for up, name in _matches(forest, owner, step)]
        for up, name in _leaf_owners(forest, owner, step):
            for leaf in forest.spec.tag(name).leaves:
                if (fits := _leaf_fits(step, leaf, F.col(leaf.tag))) is not None:
                    d = forest.wide(name, (leaf.tag,)).where(fits).select(F.col("eid" if name == owner and not up else "pid").alias("__p"), F.col(leaf.tag).alias(f"v{order[id(step)]}"))
                    found.append(_lifted(d, up))
        if len(found) != 1:
            raise ValueError(f"{step.tag} is no single tag here")
        return found[0]

    def _lifted(d: DataFrame, path: list[str]) -> DataFrame:
        for tag in path[1:]:
            above = forest.wide(tag, ()).select(F.col("eid").alias("__e"), F.col("pid").alias("__q"))
            d = d.join(above, d["__p"] == above["__e"]).drop("__p", "__e").withColumnRenamed("__q", "__p")
        return d

    def _bound(owner: str, step: Node, up: list[str], tag: str) -> DataFrame:
        d = forest.wide(tag)
        for b in step.branches:
            d, holds = _flag(forest, tag, d, b)
            d = d.where(holds)
        keep = [F.col(x.tag) for x in forest.spec.tag(tag).leaves]
        d = d.select("eid", F.col("pid").alias("__p"), *keep)
        if step.variable:
            i = order[id(step)]
            d = d.withColumnsRenamed({x.tag: f"v{i}_{x.tag}" for x in forest.spec.tag(tag).leaves}).withColumn(f"v{i}_eid", F.col("eid"))
        else:
            d = d.select("eid", "__p")
        for c in step.children:
            got = below(tag, c).withColumnRenamed("__p", "__c")
            d = d.join(got, d["eid"] == got["__c"]).drop("__c")
        return _lifted(d.drop("eid"), up)

    return below(ROOT, node).drop("__p")
