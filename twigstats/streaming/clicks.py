"""Streaming synopses of event trees: windowed digests, sessions as closed subtrees, and additive upkeep of a stored synopsis.

Totals add up, so a batch's delta merges into what is stored. A session's class depends on all its children, so it is emitted
when the watermark has passed its gap.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

GAP = "30 minutes"
BUCKET = 50.0


def events(df: DataFrame, late: str | None = None) -> DataFrame:
    """(event_id, ts, user_id, event_type, value) with ts as a timestamp, and a watermark if `late` is given."""
    d = df.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")
    return d.withWatermark("ts", late) if late else d


def windowed_digest(d: DataFrame, width: str, slide: str | None = None) -> DataFrame:
    """(window_start, event_type, bucket, n): additive fixed-width histogram of value per window and tag."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    n = d.groupBy(w.alias("w"), "event_type", F.floor(F.col("value") / BUCKET).alias("bucket")).agg(F.count(F.lit(1)).alias("n"))
    return n.select(F.unix_seconds("w.start").alias("window_start"), "event_type", "bucket", "n")


def sessions(d: DataFrame, gap: str = GAP) -> DataFrame:
    """(user_id, session_start, n, signature): closed subtrees of a user's events; the signature lists tags with counts."""
    g = d.groupBy("user_id", F.session_window("ts", gap).alias("s"))
    tags = [F.count(F.when(F.col("event_type") == t, 1)).alias(t) for t in ("click", "error", "purchase", "signup", "view")]
    x = g.agg(F.count(F.lit(1)).alias("n"), *tags)
    return x.select("user_id", F.unix_seconds("s.start").alias("session_start"), "n", F.to_json(F.struct("click", "error", "purchase", "signup", "view")).alias("signature"))


def stream(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


class StoredSynopsis:
    """Session classes with totals in a folder, one sub-folder per batch, so a replayed batch overwrites itself."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def merge(self, batch: DataFrame, batch_id: int) -> None:
        delta = batch.groupBy("signature").agg(F.count(F.lit(1)).alias("cnt"), F.sum("n").alias("total"))
        delta.write.mode("overwrite").parquet(f"{self.path}/batch_id={batch_id}")

    def read(self) -> DataFrame:
        """(signature, cnt, total, avg)."""
        d = self.spark.read.parquet(self.path).groupBy("signature").agg(F.sum("cnt").alias("cnt"), F.sum("total").alias("total"))
        return d.withColumn("avg", F.col("total") / F.col("cnt"))

    def run(self, sessions_stream: DataFrame, checkpoint: str):
        return sessions_stream.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(self.merge).trigger(availableNow=True).start()
