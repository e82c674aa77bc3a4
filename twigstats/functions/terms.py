"""Terms of texts: lower-case runs of letters and digits, distinct per text."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def terms(text: Column) -> Column:
    """Distinct terms of a text as an array; null stays null."""
    return F.array_distinct(F.filter(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), lambda x: x != ""))


def postings(df: DataFrame, key: list[str], text: str) -> DataFrame:
    """(key, term) once per text and term."""
    return df.select(*key, F.explode(terms(F.col(text))).alias("term"))


def dictionary(df: DataFrame, text: str, most: int | None = None) -> DataFrame:
    """(term, df, tid): ids by falling document frequency, then term. `most` keeps the first ids only.

    Ids are dealt without a global window over the vocabulary: terms are ranked within classes of equal frequency, and
    classes get their offsets from counts per class.
    """
    freq = postings(df, [], text).groupBy("term").agg(F.count(F.lit(1)).alias("df"))
    if most is not None:
        top = freq.orderBy(F.desc("df"), "term").limit(most)
        return top.withColumn("tid", F.row_number().over(W.orderBy(F.desc("df"), "term")).cast("bigint"))
    return numbered(freq)


def numbered(freq: DataFrame) -> DataFrame:
    """(term, df, tid) of a frame (term, df): ids from 1 by falling df, then term."""
    sizes = freq.groupBy("df").agg(F.count(F.lit(1)).alias("c"))
    before = F.coalesce(F.sum("c").over(W.orderBy(F.desc("df")).rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    sizes = sizes.select(F.col("df").alias("df_"), before.alias("base"))
    ranked = freq.withColumn("i", F.row_number().over(W.partitionBy("df").orderBy("term")))
    return ranked.join(sizes, ranked["df"] == sizes["df_"]).select("term", "df", (F.col("base") + F.col("i")).alias("tid"))


def boolean_vectors(df: DataFrame, key: str, text: str, dic: DataFrame) -> DataFrame:
    """(key, terms array<bigint>): sorted ids of a text's terms."""
    return postings(df, [key], text).join(dic.select("term", "tid"), "term").groupBy(key).agg(F.sort_array(F.collect_list("tid")).alias("terms"))
