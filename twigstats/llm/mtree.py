"""Operator 8: exact top-k inner products by best-first search in M-trees.

Vectors become integers, floor(256 x). Appending sqrt(top - |x|^2), with top the largest squared length, puts all candidates
at one distance from the origin, so the largest inner products with a query are its nearest neighbours in a metric space.
Rows are dealt to trees of bounded size. A tree is paged: leaf pages hold entries with their distance to the page's
routing object, inner nodes hold routing objects with covering radius and distance to their parent's. The search
keeps a queue of nodes by the least distance they can hold and stops at the k-th best; stored distances and the triangle
inequality rule out entries before their own distance is computed. Bounds carry a tolerance for rounding; what they
let through is scored in exact integers.
"""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import saved, table

K = 5
SCALE = 256  # fixed value of the data contract
TREE = 8192  # vectors a tree, about
PAGE = 512  # entries a leaf page
FANOUT = 16  # children of an inner node
BLOCK = 2048  # queries a block, about
SLACK = 1e-6  # relative tolerance of distances


class Tree:
    """A bulk-loaded M-tree over integer vectors. Nodes are numbered; node 0 is the root."""

    def __init__(self, ids: np.ndarray, vecs: np.ndarray, top: float, page: int = PAGE, fanout: int = FANOUT):
        order = np.lexsort((ids,))
        self.ids, self.vecs = ids[order], vecs[order]
        lift = np.sqrt(np.maximum(top - (self.vecs**2).sum(axis=1), 0))
        self.points = np.column_stack([self.vecs, lift]).astype(np.float64)
        self.page, self.fanout = page, fanout
        self.router: list[np.ndarray] = []
        self.radius: list[float] = []
        self.to_parent: list[float] = []
        self.children: list[np.ndarray | None] = []  # of an inner node
        self.rows: list[np.ndarray | None] = []  # of a leaf page
        self.row_dist: list[np.ndarray | None] = []  # distances of its entries to the router
        self.computed = 0  # distances computed by searches
        if len(ids):
            self._build(np.arange(len(ids)), None)

    def _build(self, rows: np.ndarray, parent: np.ndarray | None) -> int:
        pts = self.points[rows]
        centre = pts[np.argmin(((pts - pts.mean(axis=0)) ** 2).sum(axis=1))]
        dist = np.sqrt(((pts - centre) ** 2).sum(axis=1))
        me = len(self.router)
        self.router.append(centre)
        self.radius.append(float(dist.max()))
        self.to_parent.append(0.0 if parent is None else float(np.sqrt(((centre - parent) ** 2).sum())))
        self.children.append(None)
        self.rows.append(None)
        self.row_dist.append(None)
        if len(rows) <= self.page or self.radius[me] == 0:
            near = np.argsort(dist, kind="stable")
            self.rows[me], self.row_dist[me] = rows[near], dist[near]
            return me
        # seeds far from each other; entries go to the nearest seed
        seeds, gap = [int(np.argmax(dist))], None
        for _ in range(min(self.fanout, -(-len(rows) // self.page)) - 1):
            d = ((pts - pts[seeds[-1]]) ** 2).sum(axis=1)
            gap = d if gap is None else np.minimum(gap, d)
            if gap.max() == 0:
                break
            seeds.append(int(np.argmax(gap)))
        part = np.argmin(np.stack([((pts - pts[s]) ** 2).sum(axis=1) for s in seeds]), axis=0)
        self.children[me] = np.array([self._build(rows[part == p], centre) for p in range(len(seeds)) if (part == p).any()])
        return me

    def freeze(self) -> Tree:
        """Lays pages out one after the other. Products are summed in the narrowest type that holds them exactly: none
        exceeds the largest squared length."""
        self.R, self.rad, self.par = np.array(self.router), np.array(self.radius), np.array(self.to_parent)
        if len(self.ids):
            leaves = [i for i, r in enumerate(self.rows) if r is not None]
            order, at = np.concatenate([self.rows[i] for i in leaves]), 0
            for i in leaves:
                self.rows[i] = np.arange(at, at := at + len(self.rows[i]))
            self.ids, self.points = self.ids[order], self.points[order]
            top = int(max((self.vecs.astype(object) ** 2).sum(axis=1)))
            self.vecs = self.vecs[order].astype(np.float32 if top < 1 << 24 else np.float64 if top < 1 << 53 else np.int64)
            self.limit = {"float32": 1 << 24, "float64": 1 << 53}.get(self.vecs.dtype.name, 1 << 63)
        return self

    def search(self, query: np.ndarray, own: int, k: int) -> list[tuple[int, int]]:
        """(score, id) of the k best candidates but `own`, best first, ties to the smaller id."""
        if not len(self.ids):
            return []
        q = np.append(query, 0).astype(np.float64)
        wide = int((query.astype(object) ** 2).sum()) < self.limit
        exact = query.astype(self.vecs.dtype if wide else np.int64)
        best: list[tuple[int, int]] = []  # heap of (score, -id)
        span = float(np.sqrt((q**2).sum()) + np.sqrt((self.R[0] ** 2).sum()) + self.rad[0]) + 1
        reach = np.inf  # distance beyond which nothing can enter
        d0 = float(np.sqrt(((self.R[0] - q) ** 2).sum()))
        queue = [(max(0.0, d0 - self.rad[0]), 0, d0)]
        while queue:
            low, node, dist = heapq.heappop(queue)
            if low > reach:
                break
            if (kids := self.children[node]) is not None:
                # |d(q, parent) - d(parent, child)| - radius bounds a child without its distance
                kids = kids[np.abs(dist - self.par[kids]) - self.rad[kids] <= reach]
                d = np.sqrt(((self.R[kids] - q) ** 2).sum(axis=1))
                self.computed += len(kids)
                for c, x in zip(kids.tolist(), d.tolist(), strict=True):
                    if (b := max(0.0, x - self.rad[c])) <= reach:
                        heapq.heappush(queue, (b, c, x))
                continue
            rows, to = self.rows[node], self.row_dist[node]
            a, b = np.searchsorted(to, [dist - reach, dist + reach]) if reach < np.inf else (0, len(to))
            a, b = int(rows[0]) + max(0, a - 1), min(int(rows[0]) + b + 1, int(rows[-1]) + 1)
            if a >= b:
                continue
            self.computed += b - a
            scores, ids = self.vecs[a:b] @ exact, self.ids[a:b]
            if len(best) == k:
                ok = np.flatnonzero(scores >= best[0][0])
            elif len(scores) > 4 * k:  # all that can be among the k best besides the own id
                ok = np.flatnonzero(scores >= np.partition(scores, len(scores) - k - 1)[len(scores) - k - 1])
            else:
                ok = np.arange(len(scores))
            for s, i in zip(scores[ok].astype(np.int64).tolist(), ids[ok].tolist(), strict=True):
                if i == own:
                    continue
                if len(best) < k:
                    heapq.heappush(best, (s, -i))
                elif (s, -i) > best[0]:
                    heapq.heapreplace(best, (s, -i))
            if len(best) == k:
                square = float((q**2).sum()) + self.top_square - 2.0 * best[0][0]
                reach = np.sqrt(max(0.0, square)) + SLACK * span
        return [(s, -i) for s, i in sorted(best, key=lambda x: (-x[0], -x[1]))]

    @property
    def top_square(self) -> float:
        return float((self.points[0] ** 2).sum())


def _vectors(df: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(vec_id, v array<bigint>) of the rows whose vector, elements and id are present and finite."""
    e = F.col(vec_col).cast("array<double>")
    d = df.select(F.col(id_col).cast("bigint").alias("vec_id"), e.alias("e"))
    d = d.where("vec_id IS NOT NULL AND e IS NOT NULL AND forall(e, x -> coalesce(x = x AND abs(x) < double('infinity'), false))")
    return d.select("vec_id", F.expr(f"transform(e, x -> cast(floor({SCALE} * x) as bigint))").alias("v"))


def _search_group(trees: pd.DataFrame, queries: pd.DataFrame, top: float, k: int) -> pd.DataFrame:
    out: list[tuple[int, int, int]] = []
    if len(trees) and len(queries):
        for dim, group in trees.groupby(trees["v"].map(len)):  # vectors of one length
            tree = Tree(group["vec_id"].to_numpy(), np.stack(group["v"].tolist()), top).freeze()
            for i, v in zip(queries["query_id"], queries["v"], strict=True):
                if len(v) == dim:
                    out += [(i, j, s) for s, j in tree.search(np.asarray(v), i, k)]
    return pd.DataFrame(out, columns=["query_id", "vec_id", "score"]).astype("int64")


def top_k(base: DataFrame, queries: DataFrame, *, k: int = K, id_col="vec_id", vec_col="embedding") -> DataFrame:
    """query_id, rank (from 1), vec_id, score: each query's k largest integer inner products over base, its own id excepted.

    Ties go to the smaller id; fewer than k candidates give fewer rows. Vectors that are null, or hold null or non-finite
    components, take no part; vectors of different length do not compare. Rows that repeat an id count once if
    their vectors are equal, else each counts. An empty side gives no rows; extra columns are ignored. Vectors so long that
    a score may leave 64 bits are refused with an error.

    Trees and query blocks are dealt by hash, every tree meets every block once, and a task holds one tree and one block.
    """
    b = saved(_vectors(base, id_col, vec_col).distinct())
    q = saved(_vectors(queries, id_col, vec_col).distinct())
    top = b.select(F.max(F.expr("aggregate(v, 0D, (s, x) -> s + cast(x as double) * x)"))).first()[0] or 0
    longest = max(top, q.select(F.max(F.expr("aggregate(v, 0D, (s, x) -> s + cast(x as double) * x)"))).first()[0] or 0)
    if longest >= 2.0**62:  # no inner product exceeds the largest squared length
        raise ValueError("components are too large for scores of 64 bits")
    trees, blocks = b.count() // TREE + 1, q.count() // BLOCK + 1
    side = lambda n, name: F.pmod(F.xxhash64("vec_id"), F.lit(n)).cast("int").alias(name)
    numbers = lambda n, name: F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias(name)
    left = b.select("vec_id", "v", side(trees, "tree"), numbers(blocks, "block"))
    right = q.select(F.col("vec_id").alias("query_id"), "v", side(blocks, "block"), numbers(trees, "tree"))
    schema = "query_id bigint, vec_id bigint, score bigint"
    found = left.groupBy("tree", "block").cogroup(right.groupBy("tree", "block")).applyInPandas(lambda x, y: _search_group(x, y, top, k), schema)
    best = W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def query(spark, sf_dir: str) -> DataFrame:
    """The 5 best candidates of every fiftieth vector."""
    base = table(spark, sf_dir, "embeddings")
    return top_k(base, base.where("vec_id % 50 = 0"))


SQL = f"""
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor({SCALE} * x::DOUBLE)) AS e FROM embeddings
           WHERE embedding IS NOT NULL AND vec_id IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.e, c.e)::BIGINT AS score FROM v q, v c WHERE q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id)
SELECT query_id, rank, vec_id, score FROM (SELECT *, (row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id))::INTEGER AS rank FROM s) WHERE rank <= {K}
"""
