"""Operator 5: URL filter by host/path rules and a logistic regression on hashed character n-grams.

The classifier is fitted from a small labelled URL table (at most MOST_LABELLED rows) by gradient descent in its dual
form: a weight per labelled row and the matrix of their inner products, both arrays of one row, folded by SQL functions. The
table is generic: it knows no host of the judged pages. The
resulting weight per hash bucket (DIM of them) becomes a constant array of the scoring expression, so judging a
table of URLs is one projection without a shuffle.
"""

from __future__ import annotations

import random
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import table

DIM = 8192
MOST_LABELLED = 512
ROUNDS, RATE, DECAY = 200, 12.0, 0.0001

#: (action, rule); fixed values of the data contract.
RULES: list[tuple[str, str]] = [("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/")]

# The labelled table is put together from these lists. Words of either class; shapes of hosts and of paths as they occur on the web, with
# places for words. Both classes use all neutral words, top-level names and shapes, so that only the class words tell them apart.
_BAD = (
    "casino poker slots jackpot roulette betting free-bets porn xxx adult adult-video sex-cam escort hookup nude viagra cialis cheap-pills pharma-pills steroids "
    "payday-loan fast-cash free-money crypto-giveaway bitcoin-doubler replica-watches fake-rolex warez torrent cracked keygen spam spam-farm seo-links "
    "buy-followers click-bait prize-winner lottery-win hot-singles"
).split()
_GOOD = (
    "news wiki encyclopedia library museum university school science physics biology history geography recipes cooking garden weather travel guide health hospital "
    "parliament government city council tax-office court research journal article docs manual tutorial developer github python linux database forum questions answers "
    "music festival orchestra theatre football cycling railway bus timetable maps books poetry dictionary translation photo gallery astronomy climate energy market bakery"
).split()
_NEUTRAL = "home main about contact page index item view list archive blog post story update daily world best top new online site web net info center service shop store blue green north river stone apple".split()
_SYLLABLES = "ba ber bo ca cor da den di el en er fa fin go gra ha hel in ing ka kin la les ling lo ly ma mer mo nal nd nel ner no on or pa per ra ren ri sa sel sh st sto ta ter th ti ton tra va ven vi wa win".split()  # of made-up names
_TOPS = "com org net de fr es co.uk io info edu eu".split()
_HOSTS = ("www.{c}.{t}", "{c}.{t}", "{n}.{c}.{t}", "www.{c}{n}.{t}", "{c}-{n}.{t}", "{n}{c}.example.{t}", "m.{c}.{t}", "blog.{n}-{c}.{t}", "{c}.{n}.{t}", "www.{n}.{t}")
_PATHS = ("/", "/{n}/{d}", "/{c}/{n}.html", "/{n}/{c}-{n2}", "/en/{d}", "/de/{d}.html", "/es/{d}", "/fr/{c}/", "/{n}/20{y}/{m}/{c}-{n2}-{d}", "/wiki/{c}_{n2}", "/questions/{d}/{n}-{c}-{n2}", "/{c}/{n}/{n2}/index.php", "/{n}.aspx", "/{n}/{c}/page/{y}", "")


def labelled_urls(spark: SparkSession, n: int = MOST_LABELLED) -> DataFrame:
    """The built-in labelled table (url, label; 1 = block): n URLs, put together from word lists and shapes by a fixed random number generator.

    A class word stands in the host, the path or both. Half of the good ones have made-up names and neutral words instead, as most pages do.
    """
    rng, rows = random.Random(5), []
    while len(rows) < n:
        bad = len(rows) % 5 < 2
        plain = not bad and rng.random() < 0.5
        name = "".join(rng.choices(_SYLLABLES, k=rng.randrange(2, 4)))
        pick = lambda: rng.choice(_BAD if bad else [name, name, *_NEUTRAL[:3]] if plain else _GOOD)  # noqa: E731, B023
        host, path = rng.choice(_HOSTS), rng.choice(_PATHS)
        if "{c}" not in host + path:
            host = "www.{c}.{t}"
        words = {"t": rng.choice(_TOPS), "n": rng.choice(_NEUTRAL), "n2": rng.choice(_NEUTRAL + _GOOD), "d": rng.randrange(1, 99_999), "y": rng.randrange(10, 26), "m": rng.randrange(1, 13)}
        rows.append((f"http{'s' * (rng.random() < 0.7)}://" + host.format(c=pick(), **words) + path.format(c=pick(), **words), int(bad)))
    return spark.createDataFrame(rows, "url string, label int")


def host(url: Column) -> Column:
    """After the first '://' up to '/', '?', '#' or the end, A-Z lower-cased; '' for null or without '://'."""
    raw = F.regexp_extract(F.coalesce(url, F.lit("")), "^(?s:.*?)://([^/?#]*)", 1)
    return F.translate(raw, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path(url: Column) -> Column:
    """What follows the host up to '?', '#' or the end."""
    return F.regexp_extract(F.coalesce(url, F.lit("")), "^(?s:.*?)://[^/?#]*([^?#]*)", 1)


def match_rules(h: Column, p: Column, rules: Sequence[tuple[str, str]]) -> Column:
    """struct(rule, action) of the longest rule that fits (host itself or any subdomain, path by prefix); else null."""
    out = F.lit(None).cast("struct<rule: string, action: string>")
    for action, rule in sorted(set(rules), key=lambda r: (len(r[1]), r[1], r[0])):
        rh, slash, rp = rule.partition("/")
        fits = ((h == rh) | h.endswith("." + rh)) & p.startswith(slash + rp)
        out = F.when(fits, F.struct(F.lit(rule).alias("rule"), F.lit(action).alias("action"))).otherwise(out)
    return out


def grams(h: Column, p: Column) -> tuple[Column, Column]:
    """The characters of ^host|path$, to be named _c; over _c, the hash buckets (0 to DIM - 1) of its 3-, 4- and 5-grams."""
    chars = F.split(F.concat(F.lit("^"), h, F.lit("|"), p, F.lit("$")), "")
    window = lambda n: F.transform(
        F.sequence(F.lit(0), F.greatest(F.size("_c") - n, F.lit(0))), lambda i: F.pmod(F.xxhash64(*[F.get(F.col("_c"), i + k) for k in range(n)]), F.lit(DIM)).cast("int")
    )
    return chars, F.concat(window(3), window(4), window(5))


def _with_grams(df: DataFrame, url: Column) -> DataFrame:
    df = df.withColumn("_h", host(url)).withColumn("_p", path(url))
    chars, g = grams(F.col("_h"), F.col("_p"))
    return df.withColumn("_c", chars).withColumn("_g", g).drop("_c")


def fit(labelled: DataFrame) -> tuple[float, list[float]]:
    """Bias and DIM weights of an L2-regularised logistic regression over unit-length gram counts.

    labelled: url, label (0 or 1). Rows with a null in either are left out; at most MOST_LABELLED rows, those with the least
    hash, are used. Without rows all weights are 0.
    """
    x = labelled.select("url", F.col("label").cast("double").alias("y")).where("url IS NOT NULL AND y IS NOT NULL")
    order = W.orderBy(F.xxhash64("url"), "url", "y")
    x = x.orderBy(F.xxhash64("url"), "url", "y").limit(MOST_LABELLED).withColumn("id", F.row_number().over(order) - 1)
    x = _with_grams(x, F.col("url")).select("id", "y", "_g")
    f = x.select("id", F.explode("_g").alias("f")).groupBy("id", "f").agg(F.count(F.lit(1)).cast("double").alias("v"))
    f = f.withColumn("v", F.col("v") / F.sqrt(F.sum(F.col("v") * F.col("v")).over(W.partitionBy("id"))))
    a, b = f.alias("a"), f.alias("b")
    dots = a.join(b, F.col("a.f") == F.col("b.f")).groupBy(F.col("a.id").alias("i"), F.col("b.id").alias("j")).agg(F.sum(F.col("a.v") * F.col("b.v")).alias("k"))
    rows = dots.groupBy("i").agg(F.map_from_entries(F.collect_list(F.struct("j", "k"))).alias("m")).join(x.select(F.col("id").alias("i"), "y"), "i")
    one = rows.agg(F.map_from_entries(F.collect_list(F.struct("i", F.struct("y", "m")))).alias("e"), F.count(F.lit(1)).cast("int").alias("n"))
    one = one.where("n > 0").withColumn("e", F.expr("transform(sequence(0, n - 1), i -> e[i])"))
    one = one.withColumn("y", F.expr("transform(e, r -> r.y)"))
    one = one.withColumn("k", F.expr("transform(e, r -> transform(sequence(0, n - 1), j -> coalesce(r.m[j], 0D) + 1D))"))  # + 1: the bias
    # the state carries k and y, so that the optimizer does not rebuild them in every round
    margin = "aggregate(zip_with(row, st.s, (p, q) -> p * q), 0D, (u, v) -> u + v)"
    step = f"transform(st.k, (row, i) -> st.s[i] * (1 - {RATE * DECAY}D) + {RATE}D / size(st.y) * st.c[i] * (st.y[i] - 1D / (1D + exp(-{margin}))))"
    # the rarer class weighs more, by the root of the ratio
    ones = "greatest(aggregate(y, 0D, (u, v) -> u + v), 1D)"
    share = f"transform(y, v -> sqrt(IF(v = 1, n / (2 * {ones}), n / (2 * greatest(n - {ones}, 1D)))))"
    start = f"named_struct('k', k, 'y', y, 'c', {share}, 's', transform(y, v -> 0D))"
    one = one.withColumn("alpha", F.expr(f"aggregate(sequence(1, {ROUNDS}), {start}, (st, t) -> named_struct('k', st.k, 'y', st.y, 'c', st.c, 's', {step}), st -> st.s)"))
    alpha = one.select(F.posexplode("alpha").alias("id", "a"), F.expr("aggregate(alpha, 0D, (u, v) -> u + v)").alias("bias"))
    w = f.join(alpha, "id").groupBy("f").agg(F.round(F.sum(F.col("a") * F.col("v")), 6).alias("w"), F.round(F.first("bias"), 6).alias("bias"))
    got = w.agg(F.collect_list(F.struct("f", "w")).alias("w"), F.first("bias").alias("bias")).first()  # at most DIM pairs
    weights = [0.0] * DIM
    for r in got["w"]:
        weights[r["f"]] = r["w"]
    return got["bias"] or 0.0, weights


def judge(pages: DataFrame, model: tuple[float, list[float]], rules: Sequence[tuple[str, str]] = RULES, *, id_col="page_id", url_col="url", threshold=0.5) -> DataFrame:
    """One row per row of pages: page_id, host, path, rule, verdict, score (the method's probability of block).

    A null URL, or one without '://', has empty host and path and is judged by the method like any other. Extra columns
    are ignored, repeated rows stay repeated.
    """
    bias, weights = model
    d = _with_grams(pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("_u")), F.col("_u"))
    vector = F.from_json(F.lit("[" + ",".join(map(repr, weights)) + "]"), "array<double>")
    d = d.withColumn("_v", vector)
    # length of the count vector, from the sorted buckets
    dot = F.expr("aggregate(_g, 0D, (s, g) -> s + _v[g])")
    norm = F.expr("sqrt(aggregate(array_sort(_g), named_struct('g', -1, 'c', 0D, 'q', 0D), (s, g) -> IF(s.g = g, named_struct('g', g, 'c', s.c + 1, 'q', s.q + 2 * s.c + 1), named_struct('g', g, 'c', 1D, 'q', s.q + 1)), s -> s.q))")
    d = d.withColumn("score", F.round(1 / (1 + F.exp(-(F.lit(bias) + dot / norm))), 6))
    d = d.withColumn("_r", match_rules(F.col("_h"), F.col("_p"), rules))
    verdict = F.coalesce(F.col("_r.action"), F.when(F.col("score") >= threshold, "block").otherwise("allow"))
    return d.select("page_id", F.col("_h").alias("host"), F.col("_p").alias("path"), F.col("_r.rule").alias("rule"), verdict.alias("verdict"), "score")


def query(spark, sf_dir: str) -> DataFrame:
    """Rules, then the classifier fitted from the built-in labelled table, on all pages."""
    return judge(table(spark, sf_dir, "pages"), fit(labelled_urls(spark)))
