"""Term centroids, head/tail digests and substring counts as frames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .terms import postings, terms

__all__ = ["bitmaps", "centroid", "contains_exact", "demotion_loss", "fuse_head_tail", "fused", "head", "id_runs", "lookup", "pair_products", "runs", "tail", "terms"]


def centroid(df: DataFrame, cid: str, text: str) -> DataFrame:
    """(cid, term, n, k, f): texts of a cluster that hold a term, its size and the fraction."""
    sizes = df.groupBy(cid).agg(F.count(F.lit(1)).alias("k"))
    n = postings(df, [cid], text).groupBy(cid, "term").agg(F.count(F.lit(1)).alias("n"))
    return n.join(sizes, cid).withColumn("f", F.col("n") / F.col("k"))


def head(cen: DataFrame, cid: str, m: int) -> DataFrame:
    """The m commonest terms of each cluster with their rank r; only these are ranked."""
    return cen.withColumn("r", F.row_number().over(W.partitionBy(cid).orderBy(F.desc("n"), "term"))).where(F.col("r") <= m)


def _rest(cen: DataFrame, cid: str, top: DataFrame) -> DataFrame:
    """(cid, tail_n, tail_mass, k): terms outside the head and the sum of their n, from totals."""
    all_ = cen.groupBy(cid).agg(F.count(F.lit(1)).alias("t"), F.sum("n").alias("s"), F.first("k").alias("k"))
    own = top.groupBy(F.col(cid).alias("c_")).agg(F.count(F.lit(1)).alias("th"), F.sum("n").alias("sh"))
    x = all_.join(own, all_[cid] == own["c_"])
    return x.select(cid, (F.col("t") - F.col("th")).alias("tail_n"), (F.col("s") - F.col("sh")).alias("tail_mass"), "k").where("tail_n > 0")


def tail(cen: DataFrame, cid: str, m: int) -> DataFrame:
    """(cid, tail_n, tail_avg) of the terms behind the first m."""
    x = _rest(cen, cid, head(cen, cid, m))
    return x.select(cid, "tail_n", F.round(F.col("tail_mass") / F.col("k") / F.col("tail_n"), 9).alias("tail_avg"))


def runs(cen: DataFrame, dic: DataFrame, cid: str) -> DataFrame:
    """(cid, start, len): runs of consecutive ids of the terms that occur, which encode the 0/1 vector without loss."""
    return id_runs(cen.select(cid, "term").join(dic.select("term", "tid"), "term"), cid)


def pair_products(values: DataFrame, cid: str, text: str) -> DataFrame:
    """(a, b, s), a <= b: sums over the terms that clusters a and b share of how many texts of a, times how many of b, hold it. Exact, a
    row per pair of clusters; terms stay distributed."""
    n = postings(values, [cid], text).groupBy(F.col(cid).alias("c"), "term").agg(F.count(F.lit(1)).cast("decimal(19,0)").alias("n"))
    x = n.groupBy("term").agg(F.collect_list(F.struct("c", "n")).alias("held"))
    x = x.select(F.explode("held").alias("u"), "held").select("u", F.explode(F.filter("held", lambda v: v["c"] >= F.col("u")["c"])).alias("v"))
    return x.groupBy(F.col("u.c").alias("a"), F.col("v.c").alias("b")).agg(F.sum(F.col("u.n") * F.col("v.n")).alias("s"))


PAGE = 1 << 16  # ids whose runs are found in one window


def id_runs(ids: DataFrame, cid: str) -> DataFrame:
    """(cid, start, len) of distinct ids (cid, tid). Runs are found page by page; only those that touch the edge of a page are then
    joined, so no window holds a cluster's vocabulary."""
    page = F.expr(f"tid div {PAGE}")
    x = ids.select(cid, "tid", page.alias("page"))
    x = x.withColumn("g", F.col("tid") - F.row_number().over(W.partitionBy(cid, "page").orderBy("tid")))
    x = x.groupBy(cid, "page", "g").agg(F.min("tid").alias("start"), F.max("tid").alias("last"))
    edge = (F.col("start") % PAGE == 0) | ((F.col("last") + 1) % PAGE == 0)
    x = x.withColumn("edge", edge)
    inner = x.where("NOT edge").select(cid, "start", (F.col("last") - F.col("start") + 1).alias("len"))
    w = W.partitionBy(cid).orderBy("start")
    e = x.where("edge").withColumn("new", (F.coalesce(F.lag("last").over(w), F.lit(-2)) + 1 < F.col("start")).cast("int"))
    e = e.withColumn("k", F.sum("new").over(w.rowsBetween(W.unboundedPreceding, 0)))
    e = e.groupBy(cid, "k").agg(F.min("start").alias("start"), (F.max("last") - F.min("start") + 1).alias("len")).select(cid, "start", "len")
    return inner.unionByName(e)


def bitmaps(cen: DataFrame, dic: DataFrame, cid: str) -> DataFrame:
    """(cid, bucket, bits, n): the 0/1 vector as pages of bits, and how many are set. Pages of a cluster unite by bitmap_or_agg."""
    x = cen.select(cid, "term").join(dic.select("term", "tid"), "term")
    b = x.groupBy(cid, F.expr("bitmap_bucket_number(tid)").alias("bucket")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(tid))").alias("bits"))
    return b.withColumn("n", F.expr("bitmap_count(bits)"))


def fuse_head_tail(cen: DataFrame, cid: str, m: int, a: str, b: str) -> DataFrame:
    """(term, f): the head of two clusters' head/tail digests (m exact terms each) fused: the union of their heads, each term with the
    size-weighted mean of what both digests answer for it."""
    x = cen.where(F.col(cid).isin(a, b))
    top = head(x, cid, m)
    rest = _rest(x, cid, top).select(F.col(cid).alias("c_"), (F.col("tail_mass") / F.col("k") / F.col("tail_n")).alias("average"))
    total = x.groupBy(cid).agg(F.first("k").alias("k")).agg(F.sum("k").alias("total"))
    y = x.join(top.select("term").distinct(), "term", "left_semi")
    y = y.join(top.select(F.col(cid).alias("h_"), F.col("term").alias("t_"), F.lit(True).alias("own")), (F.col(cid) == F.col("h_")) & (F.col("term") == F.col("t_")), "left")
    y = y.join(F.broadcast(rest), F.col(cid) == F.col("c_"), "left")  # one row a cluster
    y = y.groupBy("term").agg(F.sum(F.col("k") * F.when(F.col("own"), F.col("f")).otherwise(F.col("average"))).alias("mass"))
    return y.join(F.broadcast(total)).select("term", F.round(F.col("mass") / F.col("total"), 6).alias("f"))  # one row


def lookup(cen: DataFrame, cid: str, m: int, words: list[str]) -> DataFrame:
    """(term, place, est) of words in one cluster: exact in the head, the average in the tail, else 0."""
    top = head(cen, cid, m)
    avg = _rest(cen, cid, top).select(F.col("tail_mass") / F.col("k") / F.col("tail_n")).first()
    w = cen.sparkSession.createDataFrame([(x,) for x in words], "term string")
    own = cen.where(F.col("term").isin(words)).select("term", "f")
    x = w.join(own, "term", "left").join(top.where(F.col("term").isin(words)).select("term", "r"), "term", "left")
    place = F.when(F.col("f").isNull(), "none").when(F.col("r").isNotNull(), "head").otherwise("tail")
    return x.select("term", place.alias("place"), F.round(F.when(F.col("f").isNull(), 0.0).when(F.col("r").isNotNull(), F.col("f")).otherwise(avg[0] if avg else 0.0), 9).alias("est"))


def fused(cen: DataFrame, cid: str, a: str, b: str) -> DataFrame:
    """(term, f) of two clusters together: fractions weighted by size, which is counts over the sum of sizes."""
    x = cen.where(F.col(cid).isin(a, b))
    k = x.groupBy(cid).agg(F.first("k").alias("k")).agg(F.sum("k")).first()[0] or 1
    return x.groupBy("term").agg(F.round(F.sum("n") / F.lit(k), 6).alias("f"))


def demotion_loss(cen: DataFrame, cid: str, m: int) -> DataFrame:
    """(cid, mu_new, loss) of moving the last of m head terms into the tail, for a cluster of values only."""
    top = head(cen, cid, m)
    t = _rest(cen, cid, top).select(cid, F.col("tail_n").alias("t"), (F.col("tail_mass") / F.col("k")).alias("mass"))
    x = t.join(top.where(F.col("r") == m).select(cid, "f", "k"), cid)
    mu, new = F.col("mass") / F.col("t"), (F.col("mass") + F.col("f")) / (F.col("t") + 1)
    return x.select(cid, F.round(new, 9).alias("mu_new"), F.round(F.col("k") * (F.col("t") * (mu - new) * (mu - new) + (F.col("f") - new) * (F.col("f") - new)), 6).alias("loss"))


def contains_exact(values: DataFrame, patterns: list[str]) -> DataFrame:
    """(qs, est, truth) from substring counts that hold all patterns."""
    from ..operators.baselines import substrings

    n = values.count()
    w = values.sparkSession.createDataFrame([(p,) for p in patterns], "qs string")
    s = substrings(values, max(map(len, patterns))).where(F.col("s").isin(patterns))
    return w.join(s, w["qs"] == s["s"], "left").select("qs", F.round(F.coalesce("n", F.lit(0)) / F.lit(float(n)), 9).alias("est"), F.coalesce("n", F.lit(0)).cast("bigint").alias("truth"))
