"""Connected components of a distributed graph, without collecting any of it.

Every node keeps the least label seen among its neighbours (map-side minima), then jumps to its label's label, so chains
shrink geometrically. Each round's labels are written to the shared checkpoint folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import saved


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of edges (a bigint, b bigint): root is the least node reachable.

    Star contraction: in each round every node hangs below the least neighbour of itself, edges are redirected to these
    parents and duplicates vanish. Nulls, loops and repeated edges are ignored; no edges give no rows. Degrees may
    be unbounded: minima and distinct edges are aggregated before the shuffle.
    """
    e = edges.where("a IS NOT NULL AND b IS NOT NULL AND a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    e = saved(e)
    nodes = e.select(F.explode(F.array("u", "v")).alias("node")).distinct()
    while True:
        # large star: neighbours above a node are hung below its least neighbour (or itself)
        both = e.select(F.col("u").alias("x"), F.col("v").alias("y")).unionAll(e.select(F.col("v").alias("x"), F.col("u").alias("y")))
        low = both.groupBy("x").agg(F.least(F.min("y"), F.col("x")).alias("m"))
        large = both.where("y > x").join(low, "x").select(F.col("y").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        # small star: the neighbours below a node, and the node, are hung below the least of them
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u")
        small = small.select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").unionAll(low.select("u", F.col("m").alias("v"))).distinct()
        new = saved(small)
        changed = new.exceptAll(e).limit(1).count() + e.exceptAll(new).limit(1).count()
        e = new
        if not changed:
            break
    return nodes.join(e.select(F.col("u").alias("node"), F.col("v").alias("root")), "node", "left").select("node", F.coalesce("root", "node").alias("root"))
