"""Histograms of integer values as frames: exact, equi-width, equi-depth, maximum difference; range selectivity, fusion, samples."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators.store import saved
from .digests import Histogram


def exact(df: DataFrame, c: str) -> DataFrame:
    """(v, n): one bucket per distinct value."""
    return df.where(F.col(c).isNotNull()).groupBy(F.col(c).alias("v")).agg(F.count(F.lit(1)).alias("n"))


def equi_width(df: DataFrame, c: str, buckets: int) -> DataFrame:
    """(b, lo, hi, n): buckets of one width over the range of the values. One row of minimum and maximum is joined to all."""
    m = df.agg(F.min(c).alias("low"), F.expr(f"(max(`{c}`) - min(`{c}`)) div {buckets} + 1").alias("w")).first()
    low, w = (m["low"] or 0, m["w"] or 1)
    b = F.expr(f"(`{c}` - {low}) div {w}")
    n = df.where(F.col(c).isNotNull()).groupBy(b.alias("b")).agg(F.count(F.lit(1)).alias("n"))
    return n.select("b", (F.lit(low) + F.col("b") * w).alias("lo"), (F.lit(low) + (F.col("b") + 1) * w - 1).alias("hi"), "n")


RANGES = 256


def ranged(v: DataFrame, ranges: int = RANGES) -> DataFrame:
    """Adds `range`, 0 up: ranges of about as many distinct values v each, in order, so that windows over all values need no single task."""
    points = ", ".join(f"{i / ranges}D" for i in range(1, ranges))
    cuts = v.agg(F.expr(f"percentile_approx(v, array({points}))")).first()[0] or []
    return v.withColumn("range", F.size(F.filter(F.array(*[F.lit(x) for x in sorted(set(cuts))]), lambda c: c < F.col("v"))) if cuts else F.lit(0))


def running(v: DataFrame) -> tuple[DataFrame, int]:
    """(v, n, before) and the sum of n: before sums n of all smaller v. Sums of ranges are added up first, then each range's own."""
    r = ranged(v)
    sums = r.groupBy("range").agg(F.sum("n").alias("c"))
    total = sums.agg(F.sum("c")).first()[0] or 0
    base = F.coalesce(F.sum("c").over(W.orderBy("range").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    sums = sums.select(F.col("range").alias("r_"), base.alias("base"))
    own = F.sum("n").over(W.partitionBy("range").orderBy("v")) - F.col("n")
    x = r.withColumn("own", own).join(F.broadcast(sums), F.col("range") == F.col("r_"))  # at most RANGES rows
    return x.select("v", "n", (F.col("base") + F.col("own")).alias("before")), total


def neighbours(v: DataFrame) -> DataFrame:
    """(v, n, last_v, last_n): each distinct value with the one before it (null for the first)."""
    r = ranged(v)
    ends = r.groupBy("range").agg(F.max_by(F.struct("v", "n"), "v").alias("end"))
    ends = ends.select(F.col("range").alias("r_"), F.lag("end").over(W.orderBy("range")).alias("end"))
    w = W.partitionBy("range").orderBy("v")
    x = r.withColumn("own", F.lag(F.struct("v", "n")).over(w)).join(F.broadcast(ends), F.col("range") == F.col("r_"))  # at most RANGES rows
    last = F.coalesce("own", "end")
    return x.select("v", "n", last["v"].alias("last_v"), last["n"].alias("last_n"))


def equi_depth(df: DataFrame, c: str, buckets: int) -> DataFrame:
    """(b, lo, hi, n): a value belongs to bucket floor(values before it * buckets / all); counts per distinct value are summed first."""
    v, total = running(saved(exact(df, c)))
    return v.groupBy(F.expr(f"before * {buckets} div {max(total, 1)}").alias("b")).agg(F.min("v").alias("lo"), F.max("v").alias("hi"), F.sum("n").alias("n"))


def rebuilt(df: DataFrame, c: str, buckets: int, b: int) -> DataFrame:
    """(b, lo, hi, n): an equi-depth histogram of `buckets` with b fewer, made anew from the values."""
    return equi_depth(df, c, max(1, buckets - b))


def max_difference(df: DataFrame, c: str, buckets: int) -> DataFrame:
    """(b, lo, hi, n): bucket edges where the frequencies of adjacent values differ most."""
    v = saved(exact(df, c))
    gaps = neighbours(v).where("last_n IS NOT NULL").select("v", F.abs(F.col("n") - F.col("last_n")).alias("gap"))
    cuts = [r.v for r in gaps.orderBy(F.desc("gap"), "v").limit(buckets - 1).collect()]
    b = F.size(F.filter(F.array(*map(F.lit, cuts)), lambda x: x <= F.col("v"))).cast("bigint") if cuts else F.lit(0).cast("bigint")
    return v.withColumn("b", b).groupBy("b").agg(F.min("v").alias("lo"), F.max("v").alias("hi"), F.sum("n").alias("n"))


def range_selectivity(df: DataFrame, c: str, buckets: int, ranges: list[tuple[int, int]]) -> DataFrame:
    """(l, h, est, truth): share of the values in a range from an equi-width histogram, and the true count."""
    h = equi_width(df, c, buckets)
    est = [F.round(F.sum(F.greatest(F.lit(0), F.least("hi", F.lit(b)) - F.greatest("lo", F.lit(a)) + 1) * F.col("n") / (F.col("hi") - F.col("lo") + 1)) / F.sum("n"), 6) for a, b in ranges]
    e = h.agg(*[x.alias(f"e{i}") for i, x in enumerate(est)]).first()
    t = df.agg(*[F.count(F.when(F.col(c).between(a, b), 1)).alias(f"t{i}") for i, (a, b) in enumerate(ranges)]).first()
    return df.sparkSession.createDataFrame([(a, b, e[f"e{i}"], t[f"t{i}"]) for i, (a, b) in enumerate(ranges)], "l bigint, h bigint, est double, truth bigint")


def fuse(a: DataFrame, b: DataFrame) -> DataFrame:
    """(lo, hi, mass): both histograms (lo, hi, n) cut at the edges of either and added, uniform inside a bucket."""
    h = a.select("lo", "hi", "n").unionByName(b.select("lo", "hi", "n")).withColumnsRenamed({"lo": "a", "hi": "z"})
    cuts = h.select(F.explode(F.array("a", F.col("z") + 1)).alias("lo")).distinct()
    s = cuts.select("lo", (F.lead("lo").over(W.orderBy("lo")) - 1).alias("hi"))
    x = s.join(h, (h["a"] <= s["lo"]) & (s["hi"] <= h["z"]))
    return x.groupBy("lo", "hi").agg(F.round(F.sum(F.col("n") * (F.col("hi") - F.col("lo") + 1) / (F.col("z") - F.col("a") + 1)), 6).alias("mass"))


def sample(df: DataFrame, c: str, n: int, seed: int) -> DataFrame:
    """(value, hash): the n values of least md5 over the element's key and a seed."""
    h = F.md5(F.concat_ws("|", F.col("eid").cast("string"), F.lit(str(seed))))
    return df.where(F.col(c).isNotNull()).select(F.col(c).alias("value"), h.alias("hash")).orderBy("hash").limit(n)


def range_join(df: DataFrame, c: str, width: float, buckets: int) -> DataFrame:
    """(b, n) of values in [b * width, (b + 1) * width): the range condition as an equality of bucket numbers."""
    return df.withColumn("b", F.floor(F.col(c) / width).cast("bigint")).where(F.col("b").between(0, buckets - 1)).groupBy("b").agg(F.count(F.lit(1)).alias("n"))


MOST_VALUES = 100_000


def _small(df: DataFrame, c: str) -> dict[int, float]:
    rows = exact(df, c).limit(MOST_VALUES + 1).collect()
    if len(rows) > MOST_VALUES:
        raise ValueError(f"column {c} has over {MOST_VALUES} distinct values; coarsen it first")
    return {r.v: float(r.n) for r in sorted(rows, key=lambda r: r.v)}


def best_pair(df: DataFrame, c: str) -> DataFrame:
    """(b, loss): the number and loss of the adjacent buckets of the exact histogram whose union changes prefix ranges least.

    With w = distance of the values, p and m the mass of the first and of both: w p^2 - p m w + m^2 w (2 w + 1) / (6 (w + 1)), over all mass squared.
    """
    v = saved(exact(df, c))
    total = float(v.agg(F.sum("n")).first()[0] or 1)
    w, p, m = F.col("v") - F.col("last_v"), F.col("last_n") / F.lit(total), (F.col("last_n") + F.col("n")) / F.lit(total)
    x = neighbours(v).where("last_v IS NOT NULL").select("last_v", (w * p * p - p * m * w + m * m * w * (2 * w + 1) / (6 * (w + 1))).alias("loss"))
    best = x.orderBy(F.round("loss", 12), "last_v").limit(1)
    number = v.select(F.col("v").alias("u")).join(F.broadcast(best), F.col("u") < F.col("last_v"), "right")  # one row
    return number.groupBy("last_v", "loss").agg(F.count("u").alias("b")).select("b", F.round("loss", 9).alias("loss"))


def curve(df: DataFrame, c: str) -> DataFrame:
    """(step, price, runmax) of coarsening the exact histogram to one bucket."""
    h, rows, top = Histogram(tuple((v, v, n) for v, n in sorted(_small(df, c).items()))), [], 0.0
    while step := h.next_step():
        xx, xy, yy = h.products(step[0])
        price = h.total * (xx - 2 * xy + yy) / step[1]
        top = max(top, price)
        h = step[0]
        rows.append((len(rows), float(price), float(top)))
    return df.sparkSession.createDataFrame(rows, "step int, price double, runmax double")


def haar_coefficients(df: DataFrame, c: str, keep: int, cid: str, grid: bool = False) -> DataFrame:
    """(cid, level, idx, coefficient, low, levels): per cluster the sum of all (level 0) and the keep - 1 largest wavelet coefficients.

    Each distinct value adds its count, with a sign, to one coefficient of every level. grid: domains are blocks of one dyadic grid, so
    that digests of different domains fuse exactly (but for domains with values on both sides of 0, which start at their least value).
    """
    n = df.where(F.col(c).isNotNull()).groupBy(F.col(cid).alias("cid"), F.col(c).alias("v")).agg(F.count(F.lit(1)).alias("n"))
    span = n.groupBy(F.col("cid").alias("c_")).agg(F.min("v").alias("low"), F.max("v").alias("high"))
    on_grid = F.lit(grid) & (F.expr("low ^ high") >= 0)
    width = F.when(on_grid, F.expr("low ^ high")).otherwise(F.col("high") - F.col("low"))
    span = span.withColumn("levels", F.when(width > 0, F.length(F.bin(width))).otherwise(1))
    span = span.withColumn("low", F.when(on_grid, F.expr("shiftleft(shiftright(low, levels), levels)")).otherwise(F.col("low")))
    x = n.join(span, F.col("cid") == F.col("c_")).select("cid", "n", "low", "levels", (F.col("v") - F.col("low")).alias("i"), F.explode(F.sequence(F.lit(0), F.col("levels"))).alias("level"))
    half = F.expr("shiftright(i, levels - level)")
    idx = F.when(F.col("level") == 0, F.lit(0).cast("bigint")).otherwise(F.expr("shiftright(i, levels - level + 1)"))
    sign = F.when((F.col("level") > 0) & (half % 2 == 1), -1).otherwise(1)
    x = x.groupBy("cid", "low", "levels", "level", idx.alias("idx")).agg(F.sum(sign * F.col("n")).cast("double").alias("coefficient")).where("coefficient <> 0 OR level = 0")
    size = F.abs("coefficient") / F.pow(F.lit(2.0), (F.col("levels") - F.col("level")) / 2)
    w = W.partitionBy("cid").orderBy((F.col("level") > 0).cast("int"), F.desc(F.round(size, 9)), "level", "idx")
    return x.withColumn("r", F.row_number().over(w)).where(F.col("r") <= keep).select("cid", "level", "idx", "coefficient", "low", "levels")


def haar(df: DataFrame, c: str, keep: int) -> DataFrame:
    """(level, idx, coefficient) of the kept wavelet coefficients."""
    one = df.select(F.lit(0).alias("cid"), F.col(c))
    return haar_coefficients(one, c, keep, "cid").select("level", "idx", "coefficient")
