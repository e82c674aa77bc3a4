"""The reference synopsis: count-stable classes, each with one incoming path.

Classes are found from the leaves up: an element's signature is the sorted list of its children's classes with their counts, hashed to
128 bits. Going down again, a class is split by the class of its parent, which keeps it count-stable. Only
(parent, class) pairs are shuffled, first with counts per pair, so a giant parent costs one row per distinct child class. The classes
of each tag are saved once: what is above or below a tag reads them and does not find them again.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.forest import ROOT, Forest, Tag
from .store import saved


def shape(t: Tag) -> Column:
    """Which leaves of an element are present."""
    return F.concat_ws("", F.lit(t.name + "|"), *[F.when(F.col(x.tag).isNotNull(), "1").otherwise("0") for x in t.leaves])


def _bin(c, quantise: str | None):
    return F.floor(F.log2(c)).cast("bigint") if quantise == "log2" else c


def count_stable(forest: Forest, *, quantise: str | None = None, depth: int | None = None) -> dict[str, DataFrame]:
    """Per tag: (eid, pid, cls). quantise='log2' bins child counts; depth limits how many levels below count (k-level signatures)."""
    memo: dict[tuple[str, int | None], DataFrame] = {}

    def of(tag: str, k: int | None) -> DataFrame:
        if (tag, k) in memo:
            return memo[tag, k]
        t = forest.spec.tag(tag)
        d = forest.wide(tag).select("eid", "pid", shape(t).alias("shape"))
        kids = [] if k == 0 else forest.spec.children(tag)
        parts = [of(c.name, None if k is None else k - 1).select("pid", "cls") for c in kids]
        if parts:
            below = parts[0]
            for p in parts[1:]:
                below = below.unionByName(p)
            counts = below.groupBy("pid", "cls").agg(F.count(F.lit(1)).alias("n"))
            signature = F.to_json(F.array_sort(F.collect_list(F.struct("cls", _bin(F.col("n"), quantise).alias("n")))))
            counts = counts.groupBy(F.col("pid").alias("p_")).agg(signature.alias("sig"))
            d = d.join(counts, d["eid"] == counts["p_"], "left")
            cls = F.md5(F.concat_ws("|", "shape", F.coalesce("sig", F.lit("[]"))))
        else:
            cls = F.md5(F.col("shape"))
        d = d.select("eid", "pid", cls.alias("cls"))
        memo[tag, k] = saved(d) if parts else d  # without children it is a projection of the table
        return memo[tag, k]

    return {t.name: of(t.name, depth) for t in forest.spec.tags}


def single_path(forest: Forest, classes: dict[str, DataFrame], *, mode: str = "class") -> dict[str, DataFrame]:
    """Per tag: (eid, pid, cls, path_cls), path_cls telling elements apart by their parent's path_cls too. mode='label' tells classes
    apart by their label path only; a tag of a spec has one."""
    out: dict[str, DataFrame] = {}
    for t in forest.spec.tags:
        d = classes[t.name]
        if mode == "label":
            out[t.name] = d.withColumn("path_cls", F.md5(F.concat_ws("|", "cls", F.lit("/".join(forest.spec.path(t.name))))))
        elif t.parent == ROOT:
            out[t.name] = d.withColumn("path_cls", F.col("cls"))
        else:
            above = out[t.parent].select(F.col("eid").alias("p_"), F.col("path_cls").alias("up"))
            d = d.join(above, d["pid"] == above["p_"]).select("eid", "pid", "cls", F.md5(F.concat_ws("|", "cls", "up")).alias("path_cls"))
            out[t.name] = saved(d) if forest.spec.children(t.name) else d
    return out


def childless(forest: Forest, t: Tag, above: DataFrame | None, mode: str = "class") -> DataFrame:
    """Elements of a tag without children, with leaves and cid, as reference() names it. above: the parents' membership; None below the root."""
    d = forest.wide(t.name)
    cls = F.md5(shape(t))
    if mode == "label":
        path = F.md5(F.concat_ws("|", cls, F.lit("/".join(forest.spec.path(t.name)))))
    elif t.parent == ROOT:
        path = cls
    else:
        up = above.select(F.col("eid").alias("p_"), F.substring_index("cid", "|", -1).alias("up"))
        d = d.join(up, d["pid"] == up["p_"])
        path = F.md5(F.concat_ws("|", cls, "up"))
    return d.withColumn("cid", F.concat(F.lit(t.name + "|"), path)).drop("p_", "up")


def reference(forest: Forest, *, quantise: str | None = None, mode: str = "class") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(clusters, edges, membership) with leaves: cid 'tag|hash' or 'tag|hash/leaf'. membership: eid, pid, cls, cid of inner elements per tag."""
    paths = single_path(forest, count_stable(forest, quantise=quantise), mode=mode)
    spark = forest.spark
    clusters = spark.createDataFrame([(ROOT, ROOT, "NIL", 1)], "cid string, label string, vtype string, cnt bigint")
    edges = spark.createDataFrame([], "src string, dst string, total bigint")
    members: dict[str, DataFrame] = {}
    for t in forest.spec.tags:
        cid = F.concat(F.lit(t.name + "|"), F.col("path_cls"))
        m = members[t.name] = paths[t.name].select("eid", "pid", "cls", cid.alias("cid"))
        clusters = clusters.unionByName(m.groupBy("cid").agg(F.count(F.lit(1)).alias("cnt")).select("cid", F.lit(t.name).alias("label"), F.lit("NIL").alias("vtype"), "cnt"))
        if t.parent == ROOT:
            edges = edges.unionByName(m.groupBy("cid").agg(F.count(F.lit(1)).alias("total")).select(F.lit(ROOT).alias("src"), F.col("cid").alias("dst"), "total"))
        else:
            n = m.groupBy("pid", F.col("cid").alias("dst")).agg(F.count(F.lit(1)).alias("n"))
            up = members[t.parent].select(F.col("eid").alias("p_"), F.col("cid").alias("src"))
            edges = edges.unionByName(n.join(up, n["pid"] == up["p_"]).groupBy("src", "dst").agg(F.sum("n").alias("total")))
    return clusters, edges, members
