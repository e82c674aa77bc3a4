"""Helpers shared by the operators of this subpackage."""

from __future__ import annotations

import ctypes
import gc
import sys
import tempfile
from collections.abc import Callable, Hashable
from typing import Any

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The six separators of words: space and code points 9 to 13 (fixed values of the data contract).
SPACES = " \t\n\x0b\f\r"
SPACE_CLASS = "[\\x20\\x09-\\x0D]"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """The shared folder that the cluster names in spark.checkpoint.dir. Only a local session without one, as in tests, gets a temporary folder."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is not None:
        return
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder is None and not sc.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="twigstats-ckpt-"))


def saved(df: DataFrame) -> DataFrame:
    """df, computed once into the shared folder, so that a lost executor costs no recomputation."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def sized_join(big: DataFrame, small: DataFrame, on: Column, how: str = "left", most: int = 20_000) -> DataFrame:
    """Join that broadcasts `small` only after counting that it has at most `most` rows; else Spark's shuffled join.

    `small` must be cheap to count (saved, or an aggregate of a saved frame).
    """
    return big.join(F.broadcast(small) if small.limit(most + 1).count() <= most else small, on, how)


def pinned(n: Column) -> Column:
    """The number n, computed where it stands: a later filter is not pushed below it, which would evaluate nested
    definitions again for each place that names them."""
    return n + F.lit(0) * F.spark_partition_id()


def hash60(seed: int, *cols: Column) -> Column:
    """60 bits of md5 over seed and the values (null as '~'), the same in any engine; BIGINT >= 0."""
    parts = [F.lit(str(seed)), *[F.coalesce(c.cast("string"), F.lit("~")) for c in cols]]
    return F.conv(F.substring(F.md5(F.concat_ws("|", *parts)), 1, 15), 16, 10).cast("bigint")


def words(text: Column) -> Column:
    """Array of the maximal runs of non-space characters; empty for null."""
    trimmed = F.expr("btrim(`{}`, ' \\t\\n\\u000b\\f\\r')".format(text)) if isinstance(text, str) else F.btrim(text, F.lit(SPACES))
    return F.when(F.coalesce(F.length(trimmed), F.lit(0)) == 0, F.array().cast("array<string>")).otherwise(F.split(trimmed, SPACE_CLASS + "+"))


def n_words(text: Column) -> Column:
    """Number of words as BIGINT; null has none."""
    trimmed = F.btrim(text, F.lit(SPACES))
    return F.when(F.coalesce(F.length(trimmed), F.lit(0)) == 0, 0).otherwise(F.size(F.split(trimmed, SPACE_CLASS + "+"))).cast("bigint")


def worker_state(key: Hashable, make: Callable[[], Any]) -> Any:
    """A value that a Python worker keeps across its tasks, as long as they ask for the same key; one at a time."""
    kept = sys.__dict__.setdefault("_twigstats_state", {})
    if key not in kept:
        kept.clear()
        _give_back()
        kept[key] = make()
    return kept[key]


def _give_back() -> None:
    """Returns freed memory to the system, which counts what a worker holds."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of glibc
    if trim:
        trim(0)
