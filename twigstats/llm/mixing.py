"""Operator 10: mix sources to target weights by hash-threshold histograms.

Every document gets a fixed 60-bit hash. Per source, token sums by hash bucket locate the bucket in which the budget
ends; only that bucket is split again by the next bits, twice. What falls below the resulting threshold is taken; no
document is ever sorted.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import hash60, n_words, saved, sized_join, table

BITS = 10
LEVELS = 3


def source_targets(sizes: DataFrame, weights=(5, 2, 1), cap: float = 3.0, share: float = 1.0) -> DataFrame:
    """Targets of a frame (source, source_size): weights are dealt in code-point order of the source, null last.

    A source's target stops at cap times its size and the excess is reshared by weight. That fixed point is a common
    water level: in order of size per weight, the capped sources are a prefix. One row a source is sorted here.
    """
    order = W.orderBy(F.col("source").isNull(), "source")
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int"))
    t = sizes.withColumn("w", w).withColumn("limit", F.lit(float(cap)) * F.col("source_size"))
    t = t.withColumn("budget", F.lit(float(share)) * F.sum("source_size").over(W.partitionBy()))
    fill = W.orderBy(F.col("limit") / F.col("w"), F.col("source").isNull(), "source")
    before = fill.rowsBetween(W.unboundedPreceding, -1)
    spent, used = F.coalesce(F.sum("limit").over(before), F.lit(0.0)), F.coalesce(F.sum("w").over(before), F.lit(0.0))
    t = t.withColumn("level", (F.col("budget") - spent) / (F.sum("w").over(W.partitionBy()) - used))
    t = t.withColumn("free", F.col("level") * F.col("w") <= F.col("limit"))
    # The first source that is not capped sets the level of all that follow.
    t = t.withColumn("level", F.first(F.when(F.col("free"), F.col("level")), ignorenulls=True).over(fill.rowsBetween(W.unboundedPreceding, 0)))
    return t.select("source", "source_size", F.when(F.col("level").isNull(), F.col("limit")).otherwise(F.least(F.col("limit"), F.col("level") * F.col("w"))).alias("target"))


def _sized(docs: DataFrame, id_col: str, text_col: str, source_col: str, seed: int, rest=()) -> DataFrame:
    size = n_words(F.col(text_col))
    return docs.select(*rest, F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), size.alias("size"), hash60(seed, F.col(id_col), size).alias("h"))


def _same(a: DataFrame, b: DataFrame):
    return a["source"].eqNullSafe(b["s_"])


def _cell(level: int):
    return F.shiftright("h", 60 - BITS * level)


def thresholds(d: DataFrame, weights, cap: float, share: float) -> DataFrame:
    """From (source, size, h), saved: s_, source_size, target, whole (repeats of all) and end (cells below it once more)."""
    first = saved(d.groupBy("source", _cell(1).alias("cell")).agg(F.sum("size").alias("n")))
    targets = source_targets(first.groupBy("source").agg(F.sum("n").alias("source_size")), weights, cap, share)
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    targets = targets.withColumn("whole", F.floor(ratio).cast("bigint"))
    targets = saved(targets.withColumn("need", F.col("target") - F.col("whole") * F.col("source_size")).withColumnRenamed("source", "s_"))

    def boundary(hist: DataFrame, bound: DataFrame) -> DataFrame:
        """bound: (s_, need, before); the cell of hist in which the need is met. It is the first to reach it, so it is one."""
        h = sized_join(hist, bound, _same(hist, bound), "inner")
        h = h.withColumn("upto", F.col("before") + F.sum("n").over(W.partitionBy("s_").orderBy("cell")))
        h = h.where((F.col("upto") - F.col("n") < F.col("need")) & (F.col("upto") >= F.col("need")))
        return h.select("s_", "need", "cell", (F.col("upto") - F.col("n")).alias("before"), "n")

    bound = saved(boundary(first, targets.select("s_", "need", F.lit(0).cast("bigint").alias("before"))))
    for level in range(2, LEVELS + 1):
        b = bound.select("s_", F.col("cell").alias("up"))
        inside = sized_join(d, b, _same(d, b) & (_cell(level - 1) == b["up"]), "inner")
        hist = inside.groupBy("source", _cell(level).alias("cell")).agg(F.sum("size").alias("n"))
        bound = saved(boundary(hist, bound.select("s_", "need", "before")))
    ends = bound.select(F.col("s_").alias("e_"), (F.col("cell") + (F.col("need") - F.col("before") > F.col("n") / 2).cast("bigint")).alias("end"))
    return saved(targets.join(ends, targets["s_"].eqNullSafe(ends["e_"]), "left").select("s_", "source_size", "target", "whole", F.coalesce("end", F.lit(0)).alias("end")))


def _repeats(cap: float):
    n = F.least(F.col("whole") + (_cell(LEVELS) < F.col("end")).cast("bigint"), F.lit(int(cap)).cast("bigint"))
    return F.when(F.col("size") == 0, 0).otherwise(n)


def mix_sources(docs: DataFrame, *, id_col="doc_id", text_col="text", source_col="source", weights=(5, 2, 1), cap=3.0, share=1.0, seed=17) -> DataFrame:
    """One row per row of docs: doc_id, source, size, source_size, target, repeats, taken.

    size is the number of words (null text: 0). A source whose target is r times its size takes every document
    floor(r) times and those below its hash threshold once more, so never more than `cap` times. The last histogram
    cell is taken if that brings the source nearer to its target. Null sources form one source; documents with equal id and
    size share a hash and are taken together; an empty table gives no rows; extra columns of docs are ignored.
    """
    d = saved(_sized(docs, id_col, text_col, source_col, seed))
    limits = thresholds(d, weights, cap, share)
    out = sized_join(d, limits, _same(d, limits)).withColumn("repeats", _repeats(cap))
    return out.select("doc_id", "source", "size", "source_size", "target", "repeats", (F.col("repeats") * F.col("size")).alias("taken"))


def take_mix(docs: DataFrame, *, id_col="doc_id", text_col="text", source_col="source", weights=(5, 2, 1), cap=3.0, share=1.0, seed=17) -> DataFrame:
    """The rows of docs, all their columns, each as often as the mix takes it. Documents without words are left out."""
    limits = thresholds(saved(_sized(docs, id_col, text_col, source_col, seed)), weights, cap, share)
    d = _sized(docs, id_col, text_col, source_col, seed, [F.struct(*[F.col(c) for c in docs.columns]).alias("_row")])
    out = sized_join(d, limits, _same(d, limits)).withColumn("_n", _repeats(cap)).where("_n > 0")
    return out.select("_row", F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("_n")))).select("_row.*")


def query(spark, sf_dir: str) -> DataFrame:
    """How often the mixture takes each document."""
    return mix_sources(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", F.round("target", 6).alias("target"), "taken")


SQL = """
WITH d AS (SELECT doc_id, source, len(list_filter(regexp_split_to_array(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda x: x <> ''))::BIGINT AS size FROM documents),
h AS (SELECT *, (('0x' || substring(md5('17|' || coalesce(doc_id::VARCHAR, '~') || '|' || size), 1, 15))::BIGINT) >> 30 AS cell FROM d),
z AS (SELECT source, sum(size)::BIGINT AS source_size, [5.0, 2.0, 1.0][((row_number() OVER (ORDER BY source IS NULL, encode(source)) - 1) % 3 + 1)::INT] AS w FROM d GROUP BY source),
f AS (SELECT *, 3.0 * source_size AS cap, sum(source_size) OVER () AS total, sum(w) OVER () AS all_w,
        coalesce(sum(3.0 * source_size) OVER o, 0) AS spent, coalesce(sum(w) OVER o, 0) AS used FROM z
      WINDOW o AS (ORDER BY 3.0 * source_size / w, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
l AS (SELECT arg_min((total - spent) / (all_w - used), cap / w) AS level FROM f WHERE (total - spent) / (all_w - used) * w <= cap),
t AS (SELECT source, source_size, least(cap, level * w) AS target FROM f, l),
k AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END AS whole FROM t),
c AS (SELECT source, cell, sum(size) AS n, sum(sum(size)) OVER (PARTITION BY source ORDER BY cell) AS upto FROM h GROUP BY 1, 2),
e AS (SELECT k.source, c.cell + CASE WHEN (target - whole * source_size) - (upto - n) > n / 2 THEN 1 ELSE 0 END AS bound
      FROM k JOIN c ON c.source IS NOT DISTINCT FROM k.source WHERE upto - n < target - whole * source_size AND upto >= target - whole * source_size)
SELECT doc_id, size, source_size, round(target, 6)::DOUBLE AS target,
  (size * least(3, whole + CASE WHEN cell < coalesce(bound, 0) THEN 1 ELSE 0 END))::BIGINT AS taken
FROM h JOIN k ON h.source IS NOT DISTINCT FROM k.source LEFT JOIN e ON e.source IS NOT DISTINCT FROM k.source
"""
