"""Baselines and controls that synopses are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.forest import ROOT, Forest
from .build import build
from .graph import SynopsisGraph, reference_graph


def tag_only(forest: Forest, b_value: int, **options) -> SynopsisGraph:
    """One cluster per tag, with digests within the value budget."""
    return build(reference_graph(forest, kinds="tag", **options), 0, b_value)[0]


def global_metric(reference: SynopsisGraph, b_struct: int, b_value: int) -> SynopsisGraph:
    """Structure compressed by the growth of squared distances against the count-stable reference."""
    return build(reference, b_struct, b_value, loss="global")[0]


def random_order(reference: SynopsisGraph, b_struct: int, b_value: int, seed: int = 0) -> SynopsisGraph:
    return build(reference, b_struct, b_value, order="random", seed=seed)[0]


def structure_only(forest: Forest, **options) -> SynopsisGraph:
    return reference_graph(forest, value_types=(), **options)


def structure_and_numbers(forest: Forest, **options) -> SynopsisGraph:
    return reference_graph(forest, value_types=("NUM",), **options)


def substrings(values: DataFrame, q: int = 8, min_count: int = 1) -> DataFrame:
    """(cid, s, n): strings of each cluster that hold a substring of at most q characters; min_count above 1 gives the thresholded tree."""
    each = F.expr(f"array_distinct(flatten(transform(sequence(1, least({q}, length(value))), n -> transform(sequence(1, length(value) - n + 1), i -> substring(value, i, n)))))")
    out = values.where("value <> ''").select("cid", F.explode(each).alias("s")).groupBy("cid", "s").agg(F.count(F.lit(1)).alias("n"))
    return out.where(F.col("n") >= min_count) if min_count > 1 else out


def string_as_structure(forest: Forest, tag: str, leaf: str, q: int = 4) -> DataFrame:
    """(lpath, s, n): substrings as further nodes below the label path of their element."""
    path = "/".join([ROOT, *forest.spec.path(tag), leaf])
    v = forest.wide(tag, (leaf,)).select(F.lit(path).alias("cid"), F.col(leaf).alias("value"))
    return substrings(v, q).withColumnRenamed("cid", "lpath")


def linear_path_substring(forest: Forest, tag: str, leaf: str, pattern: str) -> DataFrame:
    """(lpath, est): a fully specified path with a substring predicate, from its own exact substring counts."""
    table = string_as_structure(forest, tag, leaf, q=max(1, len(pattern)))
    return table.where(F.col("s") == pattern).select("lpath", F.col("n").alias("est"))


def term_histogram(centroid: DataFrame, buckets: int) -> DataFrame:
    """(b, lo, hi, avg) of a centroid (tid, f): ranges of term ids with average frequency; ids that do not occur count as 0."""
    top = centroid.agg(F.max("tid")).first()[0] or 0
    width = -(-top // buckets) or 1
    b = F.floor((F.col("tid") - 1) / width)
    out = centroid.groupBy(b.cast("bigint").alias("b")).agg(F.sum("f").alias("f"))
    hi = F.least((F.col("b") + 1) * width, F.lit(top))
    lo = F.col("b") * width + 1
    return out.select("b", lo.alias("lo"), hi.alias("hi"), (F.col("f") / (hi - lo + 1)).alias("avg"))
