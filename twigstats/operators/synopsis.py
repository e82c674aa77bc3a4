"""Synopses from any type-respecting partition of elements, and their cheapest instances."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources.forest import ROOT, Forest
from .store import saved

#: Bytes charged for parts of a synopsis.
NODE, EDGE, BUCKET, SUBSTRING, HEAD, RUN, TAIL = 8, 8, 8, 9, 8, 8, 8


def from_partition(elements: DataFrame, cid: str = "cid") -> tuple[DataFrame, DataFrame]:
    """(clusters, edges) of tall elements (eid, pid, label, vtype) with a cluster id column.

    clusters: cid, label, vtype, cnt. edges: src, dst, total, avg (total children per element of src). Raises if a
    cluster mixes labels or value types.
    """
    e = elements.withColumnRenamed(cid, "cid") if cid != "cid" else elements
    c = e.groupBy("cid").agg(F.min("label").alias("label"), F.max("label").alias("l2"), F.min("vtype").alias("vtype"), F.max("vtype").alias("v2"), F.count(F.lit(1)).alias("cnt"))
    if c.where("label <> l2 OR vtype <> v2").limit(1).count():
        raise ValueError("a cluster mixes tags or value types")
    clusters = c.select("cid", "label", "vtype", "cnt")
    up = e.select(F.col("eid").alias("p_"), F.col("cid").alias("src"))
    pairs = e.where("pid IS NOT NULL").select("pid", F.col("cid").alias("dst")).groupBy("pid", "dst").agg(F.count(F.lit(1)).alias("n"))
    edges = pairs.join(up, pairs["pid"] == up["p_"]).groupBy("src", "dst").agg(F.sum("n").alias("total"))
    edges = edges.join(clusters.select(F.col("cid").alias("src"), "cnt"), "src").select("src", "dst", "total", (F.col("total") / F.col("cnt")).alias("avg"))
    return clusters, edges


def tag_counts(forest: Forest) -> DataFrame:
    """(src, lpath, dst, vtype, n, leaf): elements below each tag, one aggregation of each table."""
    out = forest.spark.createDataFrame([("", ROOT, ROOT, "NIL", 1, False)], "src string, lpath string, dst string, vtype string, n bigint, leaf boolean")
    for t in forest.spec.tags:
        path = "/".join([ROOT, *forest.spec.path(t.name)])
        d = forest.wide(t.name)
        if t.parent != ROOT:  # elements without a parent are not in the tree
            above = forest.wide(t.parent, ()).select(F.col("eid").alias("p_"))
            d = d.join(above, d["pid"] == above["p_"], "left_semi")
        one = d.agg(F.count(F.lit(1)).alias("n"), *[F.count(x.tag).alias(f"leaf_{x.tag}") for x in t.leaves])
        row = lambda src, p, dst, v, n, leaf: F.struct(F.lit(src).alias("src"), F.lit(p).alias("lpath"), F.lit(dst).alias("dst"), F.lit(v).alias("vtype"), n.alias("n"), F.lit(leaf).alias("leaf"))
        rows = [row(t.parent, path, t.name, "NIL", F.col("n"), False)]
        rows += [row(t.name, f"{path}/{x.tag}", x.tag, x.vtype, F.col(f"leaf_{x.tag}"), True) for x in t.leaves]
        out = out.unionByName(one.select(F.explode(F.array(*rows)).alias("r")).select("r.*"))
    return out.where("n > 0")


def tag_synopsis(forest: Forest) -> tuple[DataFrame, DataFrame]:
    """The smallest synopsis: clusters (label, vtype, cnt) per tag and type, edges (src, dst, total, avg)."""
    counts = tag_counts(forest)
    clusters = counts.groupBy(F.col("dst").alias("label"), "vtype").agg(F.sum("n").alias("cnt"))
    edges = counts.where("src <> ''").groupBy("src", "dst").agg(F.sum("n").alias("total"))
    own = clusters.where("vtype = 'NIL'").select(F.col("label").alias("src"), "cnt")
    return clusters, edges.join(F.broadcast(own), "src").select("src", "dst", "total", (F.col("total") / F.col("cnt")).alias("avg"))  # one row a tag of the spec


def path_synopsis(forest: Forest) -> DataFrame:
    """(lpath, cnt): clusters by label path."""
    return tag_counts(forest).select("lpath", F.col("n").alias("cnt"))


def levels(edges: DataFrame, leaves_of: DataFrame, rounds: int = 64) -> DataFrame:
    """(cid, level): shortest downward path to a childless cluster. leaves_of: cid of all clusters. Cycles that reach no leaf get null."""
    done = leaves_of.join(edges.select(F.col("src").alias("cid")).distinct(), "cid", "left_anti").withColumn("level", F.lit(0))
    everything = done
    for n in range(1, rounds + 1):
        up = edges.join(done.select(F.col("cid").alias("dst")), "dst").select(F.col("src").alias("cid")).distinct()
        new = saved(up.join(everything, "cid", "left_anti").withColumn("level", F.lit(n)))
        if not new.limit(1).count():
            break
        everything, done = everything.unionByName(new), new
    return leaves_of.join(everything, "cid", "left")


def merge(clusters: DataFrame, edges: DataFrame, u, v) -> tuple[DataFrame, DataFrame]:
    """Clusters u and v as one, named u: sizes and totals add up, which makes averages weighted by size."""
    name = lambda c: F.when(F.col(c) == v, F.lit(u)).otherwise(F.col(c)).alias(c)
    if clusters.where(F.col("cid").isin(u, v)).select("label", "vtype").distinct().count() != 1:
        raise ValueError("clusters of different tag or value type cannot merge")
    c = clusters.select(name("cid"), "label", "vtype", "cnt").groupBy("cid", "label", "vtype").agg(F.sum("cnt").alias("cnt"))
    e = edges.select(name("src"), name("dst"), "total").groupBy("src", "dst").agg(F.sum("total").alias("total"))
    return c, e.join(c.select(F.col("cid").alias("src"), "cnt"), "src").select("src", "dst", "total", (F.col("total") / F.col("cnt")).alias("avg"))


def structure_bytes(clusters: DataFrame, edges: DataFrame) -> DataFrame:
    """(part, bytes) of nodes and edges."""
    n = clusters.agg((F.count(F.lit(1)) * NODE).alias("bytes")).withColumn("part", F.lit("nodes"))
    return n.unionByName(edges.agg((F.count(F.lit(1)) * EDGE).alias("bytes")).withColumn("part", F.lit("edges"))).select("part", "bytes")


def densify(clusters: DataFrame, edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The same with consecutive ids from 1, in order of label, type and old id: numbers within a label and type follow the sizes of those before."""
    kinds = clusters.groupBy("label", "vtype").agg(F.count(F.lit(1)).alias("k"))
    base = F.coalesce(F.sum("k").over(W.orderBy("label", "vtype").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    kinds = kinds.select(F.col("label").alias("l_"), F.col("vtype").alias("t_"), base.alias("base"))  # a row per tag and type
    own = clusters.withColumn("i", F.row_number().over(W.partitionBy("label", "vtype").orderBy("cid")))
    ids = own.join(F.broadcast(kinds), (own["label"] == kinds["l_"]) & (own["vtype"] == kinds["t_"])).select("cid", (F.col("base") + F.col("i")).cast("bigint").alias("new"))
    pick = lambda d, c: d.join(ids.withColumnsRenamed({"cid": "o_", "new": "n_"}), F.col(c) == F.col("o_")).drop(c, "o_").withColumnRenamed("n_", c)
    return pick(clusters, "cid"), pick(pick(edges, "src"), "dst")


def save(path: str, clusters: DataFrame, edges: DataFrame, manifest: dict) -> None:
    spark = clusters.sparkSession
    clusters.write.mode("overwrite").parquet(f"{path}/clusters")
    edges.write.mode("overwrite").parquet(f"{path}/edges")
    spark.createDataFrame([(k, str(v)) for k, v in manifest.items()], "key string, value string").coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest")


def load(spark, path: str) -> tuple[DataFrame, DataFrame, dict]:
    manifest = {r.key: r.value for r in spark.read.parquet(f"{path}/manifest").collect()}
    return spark.read.parquet(f"{path}/clusters"), spark.read.parquet(f"{path}/edges"), manifest
