"""Operator 4: quality rules as a bitmask ledger.

Each rule is evaluated once per document; the ledger keeps the measurements and one bit per failed rule. A policy is a
named, versioned mask over those bits, so changing a policy, or asking what each rule costs, reads the ledger only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACES, pinned, table, words

SYMBOLS = "#*$%&|<>"  # fixed value of the data contract
POSITION_BITS = 24

#: Rule name -> condition of failure over the measurements. The place in this list is the bit. The first two are the base rules.
RULES: list[tuple[str, str]] = [
    ("few_words", "n_words < 50"),
    ("repeated_words", "100 * n_repeat_words > 50 * n_words"),
    ("short_words", "word_chars < 2 * n_words"),
    ("long_words", "word_chars > 20 * n_words"),
    ("symbols", "10 * n_symbols > n_words"),
    ("duplicate_lines", "2 * n_dup_lines > n_lines"),
    ("few_letters", "2 * n_letters < word_chars"),
]
BASE = ("few_words", "repeated_words")

#: (policy, version) -> rules that reject. Later versions add to earlier ones.
POLICIES: dict[tuple[str, int], tuple[str, ...]] = {
    ("base", 1): BASE,
    ("standard", 1): (*BASE, "short_words", "long_words"),
    ("standard", 2): (*BASE, "short_words", "long_words", "symbols", "duplicate_lines", "few_letters"),
}


def mask(rules) -> int:
    names = [r for r, _ in RULES]
    return sum(1 << names.index(r) for r in rules)


def _repeat_words(d: DataFrame) -> DataFrame:
    """Adds n_repeat_words: words that lie in a 3-word window occurring twice or more in the text.

    Windows are sorted as (40 hash bits, 24 position bits) in one array of longs; equal neighbours are then compared word by
    word. Any mismatch, or a text too long for the position bits, takes the exact route: windows sorted by their words.
    """
    low = (1 << POSITION_BITS) - 1
    d = d.withColumn(
        "_keys",
        F.expr(
            f"""CASE WHEN size(_w) BETWEEN 3 AND {low} THEN
                transform(sequence(0, size(_w) - 3), i -> (xxhash64(_w[i], _w[i + 1], _w[i + 2]) & ~{low}L) | i)
            END"""
        ),
    )
    d = d.withColumn("_keys", F.expr("sort_array(_keys)"))
    twins = f"filter(sequence(1, size(_keys) - 1), j -> (_keys[j] ^ _keys[j - 1]) BETWEEN 0 AND {low})"
    d = d.withColumn("_twins", F.expr(f"CASE WHEN size(_keys) > 1 THEN {twins} ELSE cast(array() as array<int>) END"))
    at = lambda j: f"cast(_keys[{j}] & {low} as int)"
    same = " AND ".join(f"_w[{at('j')} + {k}] = _w[{at('j - 1')} + {k}]" for k in range(3))
    exact = f"size(_w) > {low} OR (size(_w) >= 3 AND NOT forall(_twins, j -> {same}))"
    # a text's windows in the order of their words: equal ones are neighbours
    d = d.withColumn("_sorted", F.expr(f"CASE WHEN {exact} THEN array_sort(transform(sequence(0, size(_w) - 3), i -> struct(_w[i] as a, _w[i + 1] as b, _w[i + 2] as c, i as i))) END"))
    d = d.withColumn(
        "_starts",
        F.expr(
            f"""CASE
            WHEN size(_w) < 3 THEN cast(array() as array<int>)
            WHEN _sorted IS NULL THEN
                array_sort(array_distinct(flatten(transform(_twins, j -> array({at('j - 1')}, {at('j')})))))
            ELSE array_sort(transform(filter(_sorted, (x, j) ->
                    (j > 0 AND _sorted[j - 1].a = x.a AND _sorted[j - 1].b = x.b AND _sorted[j - 1].c = x.c)
                    OR (j < size(_sorted) - 1 AND _sorted[j + 1].a = x.a AND _sorted[j + 1].b = x.b AND _sorted[j + 1].c = x.c)), x -> x.i))
            END"""
        ),
    )
    cover = F.expr(
        """aggregate(_starts, named_struct('last', -3, 'n', 0L),
            (s, p) -> named_struct('last', p, 'n', s.n + least(3, p - s.last)), s -> s.n)"""
    )
    return d.withColumn("n_repeat_words", cover).drop("_keys", "_twins", "_sorted", "_starts")


def measure(docs: DataFrame, text: Column) -> DataFrame:
    """Adds to docs a struct column `_m` of measurements of the whole text; null text measures as empty."""
    t = docs.select(F.struct("*").alias("_row"), F.coalesce(text, F.lit("")).alias("_t"))
    t = t.withColumn("_w", words(F.col("_t")))
    t = t.withColumn("_lines", F.filter(F.split("_t", "\n"), lambda x: F.btrim(x, F.lit(SPACES)) != ""))
    t = t.withColumn("_joined", F.array_join("_w", ""))
    t = _repeat_words(t)
    m = F.struct(
        pinned(F.size("_w")).cast("bigint").alias("n_words"),
        F.length("_joined").cast("bigint").alias("word_chars"),
        (F.length("_joined") - F.length(F.regexp_replace("_joined", "[#*$%&|<>]", ""))).cast("bigint").alias("n_symbols"),
        F.size("_lines").cast("bigint").alias("n_lines"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("bigint").alias("n_dup_lines"),
        F.col("n_repeat_words"),
        F.length(F.regexp_replace("_joined", "[^\\p{L}]", "")).cast("bigint").alias("n_letters"),
    )
    return t.select("_row", m.alias("_m"))


def _bits() -> Column:
    return sum((F.when(F.expr(cond), 1 << i).otherwise(0) for i, (_, cond) in enumerate(RULES)), F.lit(0)).cast("bigint")


def ledger(docs: DataFrame, *, id_col="doc_id", text_col="text") -> DataFrame:
    """One row per row of docs: doc_id, the measurements, failures (bit i set: rule i of RULES failed).

    Null and empty texts have no words and fail few_words. Extra columns are ignored; repeated rows stay repeated.
    """
    d = measure(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("_text")), F.col("_text"))
    return d.select("_row.doc_id", "_m.*").withColumn("failures", _bits())


def judge(led: DataFrame, policy: str = "standard", version: int = 2) -> DataFrame:
    """The ledger with base_failed and kept under one policy; base failures never pass."""
    m = mask(POLICIES[policy, version]) | mask(BASE)
    bad = lambda x: F.col("failures").bitwiseAND(F.lit(x)) != 0
    return led.withColumn("base_failed", bad(mask(BASE))).withColumn("kept", ~bad(m))


def ablations(led: DataFrame) -> DataFrame:
    """For each policy and each of its rules: documents kept with the policy, and kept if that rule were left out.

    The ledger is first folded to a count per distinct failure mask (at most 2 to the number of rules).
    """
    by_mask = led.groupBy("failures").agg(F.count(F.lit(1)).alias("n"), F.sum("n_words").alias("words"))
    rows = [(p, v, r, mask(rs), mask(rs) & ~mask([r])) for (p, v), rs in POLICIES.items() for r in rs]
    cases = ", ".join(f"named_struct('policy', '{p}', 'version', {v}, 'rule', '{r}', 'all', {a}L, 'without', {w}L)" for p, v, r, a, w in rows)
    x = by_mask.select("failures", "n", "words", F.explode(F.expr(f"array({cases})")).alias("c"))
    kept = lambda m, n: F.sum(F.when(F.col("failures").bitwiseAND(F.col(m)) == 0, F.col(n)).otherwise(0))
    return x.groupBy("c.policy", "c.version", "c.rule").agg(
        kept("c.all", "n").alias("kept"), kept("c.without", "n").alias("kept_without"), (kept("c.without", "words") - kept("c.all", "words")).alias("words_lost_to_rule"),
        F.sum(F.when(F.col("failures").bitwiseAND(F.col("c.all").bitwiseXOR(F.col("c.without"))) != 0, F.col("n")).otherwise(0)).alias("failed"),
    )


def keep_good(docs: DataFrame, *, text_col="text", policy="standard", version=2) -> DataFrame:
    """The rows of docs, all their columns, that a policy keeps."""
    d = measure(docs, F.col(text_col)).select("_row", "_m.*").withColumn("failures", _bits())
    return judge(d, policy, version).where("kept").select("_row.*")


def ablation_query(spark, sf_dir: str) -> DataFrame:
    """What each rule of each policy costs, over all documents."""
    return ablations(ledger(table(spark, sf_dir, "documents")))


def query(spark, sf_dir: str) -> DataFrame:
    """Measurements and verdicts of all documents under the current policy."""
    cols = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "failures"]
    return judge(ledger(table(spark, sf_dir, "documents"))).select(*cols)


SQL = """
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT doc_id, t, list_filter(regexp_split_to_array(t, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS ws,
        list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS ls FROM d),
win AS (SELECT doc_id, i, ws[i] AS a, ws[i + 1] AS b, ws[i + 2] AS c FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS i FROM w)),
twice AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, a, b, c) AS n FROM win) WHERE n > 1),
cov AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM twice, (SELECT unnest([0, 1, 2]) AS k) GROUP BY doc_id),
m AS (SELECT w.doc_id, len(ws)::BIGINT AS n_words, length(array_to_string(ws, ''))::BIGINT AS word_chars,
        (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
        len(ls)::BIGINT AS n_lines, (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines,
        coalesce(cov.n, 0)::BIGINT AS n_repeat_words,
        length(regexp_replace(array_to_string(ws, ''), '[^\\p{L}]', '', 'g'))::BIGINT AS n_letters
      FROM w LEFT JOIN cov USING (doc_id)),
f AS (SELECT *, (CASE WHEN n_words < 50 THEN 1 ELSE 0 END + CASE WHEN 100 * n_repeat_words > 50 * n_words THEN 2 ELSE 0 END
        + CASE WHEN word_chars < 2 * n_words THEN 4 ELSE 0 END + CASE WHEN word_chars > 20 * n_words THEN 8 ELSE 0 END
        + CASE WHEN 10 * n_symbols > n_words THEN 16 ELSE 0 END + CASE WHEN 2 * n_dup_lines > n_lines THEN 32 ELSE 0 END
        + CASE WHEN 2 * n_letters < word_chars THEN 64 ELSE 0 END)::BIGINT AS failures FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (failures & 3) <> 0 AS base_failed, failures = 0 AS kept, failures FROM f
"""

ABLATION_SQL = SQL.rsplit("SELECT", 1)[0] + ", p(policy, version, rule, every, bit) AS (VALUES " + ", ".join(f"('{p}', {v}, '{r}', {mask(rs)}, {mask([r])})" for (p, v), rs in POLICIES.items() for r in rs) + """)
SELECT policy, version, rule, count(*) FILTER (failures & every = 0)::BIGINT AS kept, count(*) FILTER (failures & (every - bit) = 0)::BIGINT AS kept_without,
  coalesce(sum(n_words) FILTER (failures & every = bit), 0)::BIGINT AS words_lost_to_rule, count(*) FILTER (failures & bit <> 0)::BIGINT AS failed
FROM f, p GROUP BY 1, 2, 3
"""
