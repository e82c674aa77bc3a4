"""Operator 9: shards by proportional stratified interleaving.

Rows are shuffled by a seeded hash and ranked within their source; row r of n gets the fraction (2r + 1) / 2n. Sorted by
that fraction all sources advance in step, so any cut into equal runs has the mixture of the whole. Ranks are
found from counts of small hash ranges, never by sorting a source in one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import hash60, saved, table

FEW_RANGES, ROWS_A_RANGE, ROWS_A_TASK = 4096, 200, 2_000_000


def shard_rows(docs: DataFrame, *, shards: int = 40, id_col="doc_id", text_col="text", source_col="source", seed=29) -> DataFrame:
    """One row per row of docs: doc_id, source, size, text_crc32, law ('rows'), shard, slot, grown_shard (null).

    size is the bytes of the text plus 16 (null text: none, crc32 of no bytes). Shards differ by one row at most, and a
    source's rows in a shard differ from its share by about one. Slots count from 0 within a shard. Null sources form one
    source; ties of the hash are ordered by all columns, so repeated rows are interchangeable; an empty table gives no
    rows; extra columns of docs are ignored.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    d = docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), (F.octet_length(text) + 16).cast("bigint").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    d = saved(d.withColumn("h", hash60(seed, F.col("doc_id"), F.col("text_crc32"))))
    total = d.count()
    # ranges of ROWS_A_RANGE rows up to FEW_RANGES of them, then as many as keep a range below ROWS_A_TASK rows
    n = max(1, min(FEW_RANGES, total // ROWS_A_RANGE + 1), total // ROWS_A_TASK + 1)

    # rank within the source: rows in lower hash ranges, plus the rank within the own range
    d = d.withColumn("range", F.floor(F.col("h") / (2.0**60 / n)).cast("int"))
    ranges = d.groupBy("source", "range").agg(F.count(F.lit(1)).alias("c"))
    before = W.partitionBy("source").orderBy("range").rowsBetween(W.unboundedPreceding, -1)
    ranges = ranges.select(F.col("source").alias("s_"), F.col("range").alias("r_"), F.coalesce(F.sum("c").over(before), F.lit(0)).alias("base"), F.sum("c").over(W.partitionBy("source")).alias("rows"))
    d = d.withColumn("i", F.row_number().over(W.partitionBy("source", "range").orderBy("h", "doc_id", "size", "text_crc32")))
    d = d.join(ranges, d["source"].eqNullSafe(ranges["s_"]) & (d["range"] == ranges["r_"]))
    odd = 2 * (F.col("base") + F.col("i")) - 1  # fraction = odd / (2 * rows)
    d = d.select("doc_id", "source", "size", "text_crc32", (odd / (2 * F.col("rows"))).alias("fraction"))
    d = saved(d.withColumn("step", F.least(F.floor(F.col("fraction") * n), F.lit(n - 1)).cast("int")))

    # place in the order of fractions, the same way
    steps = d.groupBy("step").agg(F.count(F.lit(1)).alias("c"))
    steps = steps.select(F.col("step").alias("p_"), F.coalesce(F.sum("c").over(W.orderBy("step").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    d = d.withColumn("i", F.row_number().over(W.partitionBy("step").orderBy("fraction", "source", "doc_id", "size", "text_crc32")))
    d = d.join(steps, d["step"] == steps["p_"]).withColumn("place", F.col("base") + F.col("i") - 1)
    d = d.withColumn("shard", F.expr(f"cast(place * {shards} div {max(total, 1)} as int)"))
    slot = F.expr(f"place - (cast(shard as bigint) * {total} + {shards - 1}) div {shards}")
    return d.select("doc_id", "source", "size", "text_crc32", F.lit("rows").alias("law"), "shard", slot.alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def query(spark, sf_dir: str) -> DataFrame:
    """All documents in 40 shards."""
    return shard_rows(table(spark, sf_dir, "documents")).drop("source")
