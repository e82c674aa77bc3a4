"""Accuracy of estimates over a workload frame (qid, qclass, truth, est)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def sanity_bound(w: DataFrame, share: float = 0.1) -> DataFrame:
    """(s): the smallest true count of nearest rank ceil(share * n). Workloads are small: a row per query."""
    n = F.count(F.lit(1)).over(W.partitionBy())
    r = w.select("truth", F.row_number().over(W.orderBy("truth")).alias("r"), n.alias("n"))
    return r.where(F.col("r") >= F.ceil(F.lit(share) * F.col("n"))).agg(F.min("truth").alias("s"))


def abs_rel_errors(w: DataFrame) -> DataFrame:
    """Adds s and err = |truth - est| / max(truth, s)."""
    bound = sanity_bound(w).first()[0] or 0
    return w.withColumn("s", F.lit(bound).cast("bigint")).withColumn("err", F.abs(F.col("truth") - F.col("est")) / F.greatest("truth", F.col("s"), F.lit(1)))


def error_report(w: DataFrame) -> DataFrame:
    """(qclass, n, err): mean error per class and overall."""
    return abs_rel_errors(w).rollup("qclass").agg(F.count(F.lit(1)).alias("n"), F.avg("err").alias("err")).select(F.coalesce("qclass", F.lit("Overall")).alias("qclass"), "n", "err")


def low_count_error(w: DataFrame) -> DataFrame:
    """(qclass, n, err): mean absolute error of queries whose truth is below the sanity bound."""
    x = abs_rel_errors(w).where(F.col("truth") < F.col("s"))
    return x.groupBy("qclass").agg(F.count(F.lit(1)).alias("n"), F.avg(F.abs(F.col("truth") - F.col("est"))).alias("err"))


def workload_profile(w: DataFrame) -> DataFrame:
    """(kind, n, mean_truth) of structural queries and of those with predicates."""
    kind = F.when(F.col("qclass") == "Struct", "structural").otherwise("predicates")
    return w.groupBy(kind.alias("kind")).agg(F.count(F.lit(1)).alias("n"), F.avg("truth").alias("mean_truth"))


def negative_report(w: DataFrame) -> DataFrame:
    """(qclass, n, mean_est) of a negative workload."""
    return w.groupBy("qclass").agg(F.count(F.lit(1)).alias("n"), F.avg("est").alias("mean_est"))
