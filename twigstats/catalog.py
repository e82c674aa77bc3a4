"""All queries of the engine's own methods, with equivalent DuckDB SQL."""

from __future__ import annotations

import pickle
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import lru_cache, reduce

from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .functions import histograms as H
from .functions import textual as X
from .functions.digests import Histogram, SubstringTree
from .functions.terms import boolean_vectors, dictionary, postings
from .operators import baselines, measure, reference, synopsis
from .operators import build as building
from .operators import workload as workloads
from .operators.graph import SynopsisGraph, reference_graph, reference_graphs, reference_sizes, value_digests
from .operators.loss import merge_loss, text_losses
from .operators.store import ensure_folder, saved
from .plans.estimate import estimate, fragments
from .plans.exact import bindings, exact_count, exact_counts
from .plans.surface import register
from .plans.twig import Pred, parse
from .sources.forest import FORESTS, Forest, ForestSpec, Leaf, Tag, infer_vtypes
from .operators.stored import StoredReference
from .operators.tall import exact_count_tall, exact_counts_tall, probe_tightness, reference_tall, tightness
from .sources.markup import page_elements, parse_pages
from .streaming import clicks as streaming

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

TERMS = r"list_filter(regexp_split_to_array(lower({}), '[^\p{{L}}\p{{N}}]+'), lambda x: x <> '')"


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def read(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


# ---------------------------------------------------------------- forests and tag synopses

def _count_sql(forest: str) -> str:
    """(src, lpath, dst, vtype, n) of a forest in DuckDB."""
    spec, out = FORESTS[forest], ["SELECT '' AS src, 'db' AS lpath, 'db' AS dst, 'NIL' AS vtype, 1::BIGINT AS n"]
    raw = {"date": "o_orderdate", "ship": "l_shipdate", "when": "ts", "k": "json_extract(props, '$.k')"}
    for t in spec.tags:
        path = "/".join(["db", *spec.path(t.name)])
        source = f"(SELECT DISTINCT {t.key} FROM {t.table})" if t.distinct else t.table
        where = f" WHERE {t.where}" if t.where else ""
        out.append(f"SELECT '{t.parent}', '{path}', '{t.name}', 'NIL', count(*) FROM {source}{where}")
        out += [f"SELECT '{t.name}', '{path}/{x.tag}', '{x.tag}', '{x.vtype}', count({raw.get(x.tag, x.expr)}) FROM {t.table}{where}" for x in t.leaves]
    return "SELECT * FROM (" + " UNION ALL ".join(out) + ") WHERE n > 0"


for _f in ("trade", "catalog", "corpus", "chat", "clicks", "quiz"):
    query(f"tag_synopsis_clusters_{_f}", f"SELECT dst AS label, vtype, sum(n)::BIGINT AS cnt FROM ({_count_sql(_f)}) GROUP BY 1, 2")(lambda s, d, f=_f: synopsis.tag_synopsis(Forest(f, s, d))[0])
    query(
        f"tag_synopsis_edges_{_f}",
        f"WITH c AS ({_count_sql(_f)}), k AS (SELECT dst, sum(n) AS cnt FROM c WHERE vtype = 'NIL' GROUP BY 1) SELECT src, c.dst, sum(n)::BIGINT AS total, round(sum(n) / any_value(cnt), 6)::DOUBLE AS avg FROM c JOIN k ON c.src = k.dst GROUP BY 1, 2",
    )(lambda s, d, f=_f: synopsis.tag_synopsis(Forest(f, s, d))[1].withColumn("avg", F.round("avg", 6)))

query("path_synopsis_clusters", f"SELECT lpath, n AS cnt FROM ({_count_sql('trade')})")(lambda s, d: synopsis.path_synopsis(Forest("trade", s, d)))
query("elements_by_tag_type", f"SELECT dst AS label, vtype, sum(n)::BIGINT AS n FROM ({_count_sql('trade')}) GROUP BY 1, 2")(lambda s, d: Forest("trade", s, d).tall().groupBy("label", "vtype").agg(F.count(F.lit(1)).alias("n")))


@query("synopsis_from_partition_catalog", f"SELECT lpath AS cid, dst AS label, vtype, n AS cnt FROM ({_count_sql('catalog')})")
def _(s, d):
    return synopsis.from_partition(Forest("catalog", s, d).tall(), "lpath")[0]


@query("element_fanout", "SELECT fanout, count(*)::BIGINT AS n FROM (SELECT o_orderkey, count(l_orderkey)::BIGINT AS fanout FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1) GROUP BY 1")
def _(s, d):
    f = Forest("trade", s, d)
    n = f.wide("line", ()).groupBy("pid").agg(F.count(F.lit(1)).alias("k"))
    o = f.wide("order", ()).select("eid")
    return o.join(n, o["eid"] == n["pid"], "left").groupBy(F.coalesce("k", F.lit(0)).alias("fanout")).agg(F.count(F.lit(1)).alias("n"))


_NUMS = [("order/total", "orders", "o_totalprice * 100"), ("customer/balance", "customer", "c_acctbal * 100 + 100000"), ("line/qty", "lineitem", "l_quantity"), ("line/price", "lineitem", "l_extendedprice * 100")]


@query("numeric_domain_stats", " UNION ALL ".join(f"SELECT '{p}' AS path, min(x)::BIGINT AS lo, max(x)::BIGINT AS hi, count(DISTINCT x)::BIGINT AS m FROM (SELECT round({e})::BIGINT AS x FROM {t})" for p, t, e in _NUMS))
def _(s, d):
    f, out = Forest("trade", s, d), None
    for p, *_ in _NUMS:
        tag, leaf = p.split("/")
        one = f.wide(tag, (leaf,)).agg(F.lit(p).alias("path"), F.min(leaf).alias("lo"), F.max(leaf).alias("hi"), F.count_distinct(leaf).alias("m"))
        out = one if out is None else out.unionByName(one)
    return out


_TYPED = {"documents": ["doc_id", "text", "lang", "source", "n_chars"], "part": ["p_name", "p_size", "p_retailprice"]}


def _typed_sql() -> str:
    one = r"SELECT '{c}' AS path, CASE WHEN count({c}) = 0 THEN 'NIL' WHEN count({c}) = count(TRY_CAST({c}::VARCHAR AS DOUBLE)) THEN 'NUM' WHEN avg(len(regexp_split_to_array({c}::VARCHAR, '[^\p{{L}}\p{{N}}]+'))) > 8 THEN 'TXT' ELSE 'STR' END AS vtype FROM {t}"
    return " UNION ALL ".join(one.format(c=c, t=t) for t, cs in _TYPED.items() for c in cs)


@query("infer_value_types", _typed_sql())
def _(s, d):
    a, b = (infer_vtypes(read(s, d, t), cs) for t, cs in _TYPED.items())
    return a.unionByName(b)


query("json_leaf_types", "SELECT k, count(*)::BIGINT AS n FROM (SELECT json_extract(props, '$.k')::BIGINT AS k FROM events) GROUP BY 1")(lambda s, d: Forest("clicks", s, d).table("events").select(F.get_json_object("props", "$.k").cast("bigint").alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n")))
query("web_elements")(lambda s, d: parse_pages(read(s, d, "pages")).groupBy("lpath", "vtype").agg(F.count(F.lit(1)).alias("n")))

# ---------------------------------------------------------------- twigs

_URG = "contains(o_orderpriority, 'URG')"
TWIGS: dict[str, tuple[str, str, str]] = {
    "T1": ("trade", "//order[priority contains 'URG']/line[qty in 10..20]", f"SELECT count(*) FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE {_URG} AND l_quantity BETWEEN 10 AND 20"),
    "T2": ("trade", "//order{/line, /line}", "SELECT sum(k * k) FROM (SELECT count(*) AS k FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderkey)"),
    "T3": ("trade", "//region[name contains 'ASIA']//line", "SELECT count(*) FROM region JOIN nation ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey WHERE contains(r_name, 'ASIA')"),
    "T4": ("trade", "//order[line[discount >= 9]]", "SELECT count(*) FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND round(l_discount * 100) >= 9)"),
    "T5": ("trade", "//nation{/customer[balance > 600000], /supplier}", "SELECT count(*) FROM nation JOIN customer ON c_nationkey = n_nationkey JOIN supplier ON s_nationkey = n_nationkey WHERE round(c_acctbal * 100 + 100000) > 600000"),
    "T6": ("corpus", "//doc[mark[quality in 1..1]]/body[has_terms('the')]", f"SELECT count(*) FROM documents WHERE EXISTS (SELECT 1 FROM labels WHERE labels.doc_id = documents.doc_id AND quality = 1) AND list_contains({TERMS.format('text')}, 'the')"),
    "T7": ("chat", "//conv{/user, /assistant}", "SELECT sum(u * a) FROM (SELECT count(*) FILTER (role = 'user') AS u, count(*) FILTER (role = 'assistant') AS a FROM conversations GROUP BY conv_id)"),
    "T8": ("clicks", "//user/purchase[value > 10000]", "SELECT count(*) FROM events WHERE event_type = 'purchase' AND round(value * 100) > 10000"),
    "T9": ("catalog", "//part[name contains 'ring'][size in 1..10]/sale", "SELECT count(*) FROM part JOIN lineitem ON l_partkey = p_partkey WHERE contains(p_name, 'ring') AND p_size BETWEEN 1 AND 10"),
    "T10": ("trade", "//order[priority contains '~']", "SELECT count(*) FROM orders WHERE contains(o_orderpriority, '~')"),
    "T11": ("trade", "//region/*/customer", "SELECT count(*) FROM customer JOIN nation ON c_nationkey = n_nationkey"),
    "T12": ("trade", "//order[total > 25000000][priority contains 'URG']/line[qty in 10..20]", f"SELECT count(*) FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE {_URG} AND round(o_totalprice * 100) > 25000000 AND l_quantity BETWEEN 10 AND 20"),
    "T13": ("corpus", "//doc[chars > 2000][body has_terms('the', 'of')]/source[contains 'src1']", f"SELECT count(*) FROM documents WHERE n_chars > 2000 AND list_has_all({TERMS.format('text')}, ['the', 'of']) AND contains(source, 'src1')"),
    "wild_chain": ("trade", "//*//line", "SELECT count(*) FROM lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "wild_variable": ("trade", "//*$m//line", "SELECT 4 * count(*) FROM lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "wild_condition": ("catalog", "//*[size in 1..10]//qty", "SELECT count(*) FROM lineitem JOIN part ON p_partkey = l_partkey WHERE p_size BETWEEN 1 AND 10"),
}
for _k, (_f, _t, _sql) in TWIGS.items():
    query(f"twig_{_k}", f"SELECT coalesce(({_sql}), 0)::BIGINT AS tuples")(lambda s, d, f=_f, t=_t: exact_count(Forest(f, s, d), t))


_TURNS = "SELECT row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS n FROM conversations WHERE conv_id IS NOT NULL"


@query("twig_nested_lists", f"SELECT '//list//list' AS twig, count(*)::BIGINT AS tuples, count(*)::DOUBLE AS est FROM ({_TURNS}) WHERE n > 1 UNION ALL SELECT '//list$a//list', sum(n - 1)::BIGINT, sum(n - 1)::DOUBLE FROM ({_TURNS})")
def _(s, d):
    """Every turn a list inside the list of the turn before: a middle step that is no variable does not multiply."""
    n = F.row_number().over(W.partitionBy("conv_id").orderBy("turn"))
    turns = read(s, d, "conversations").where("conv_id IS NOT NULL").select("conv_id", n.alias("n"))
    name = lambda n: F.concat_ws(":", "conv_id", n)
    none = lambda kind: F.lit(None).cast(kind)
    e = turns.select(name(F.col("n")).alias("eid"), F.when(F.col("n") == 1, "r").otherwise(name(F.col("n") - 1)).alias("pid"), F.lit("list").alias("label"), F.lit("NIL").alias("vtype"), none("bigint").alias("num"), none("string").alias("str"), F.col("n").alias("depth"))
    root = s.createDataFrame([("r", None, "db", "NIL", None, None, 0)], "eid string, pid string, label string, vtype string, num bigint, str string, depth int")
    e = saved(root.unionByName(e))
    depth = e.agg(F.max("depth")).first()[0]
    g = reference_tall(e, depth)
    return s.createDataFrame([(t, exact_count_tall(e, t, depth).first()[0], round(estimate(g, t), 6)) for t in ("//list//list", "//list$a//list")], "twig string, tuples bigint, est double")


@query("reference_null_leaves", "SELECT count(*) FILTER (value >= 100)::BIGINT AS tuples, count(*) FILTER (value >= 100)::DOUBLE AS est FROM events WHERE user_id IS NOT NULL")
def _(s, d):
    """Events without a key, some of whose leaves are null: the reference counts the leaves that are there."""
    large = Leaf("x", "CASE WHEN value >= 100 THEN cast(round(value) AS bigint) END", "NUM")
    f = Forest(ForestSpec("nulls", (Tag("a", "events", "db", key="user_id", where="user_id IS NOT NULL", distinct=True), Tag("d", "events", "a", "user_id", where="user_id IS NOT NULL", leaves=(large,)))), s, d)
    return s.createDataFrame([(exact_count(f, "/a/d/x").first()[0], round(estimate(reference_graph(f), "/a/d/x"), 6))], "tuples bigint, est double")


_T1B = "//order$o[priority contains 'URG']/line[qty in 10..20]"


@query("twig_bindings_T1", f"SELECT o_orderkey, round(o_totalprice * 100)::BIGINT AS total, round(l_quantity)::BIGINT AS qty, round(l_extendedprice * 100)::BIGINT AS price FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE {_URG} AND l_quantity BETWEEN 10 AND 20")
def _(s, d):
    return bindings(Forest("trade", s, d), _T1B).select(F.col("v0_eid").alias("o_orderkey"), F.col("v0_total").alias("total"), F.col("v1_qty").alias("qty"), F.col("v1_price").alias("price"))


@query("twig_bindings_count_T1", f"SELECT count(*)::BIGINT AS n FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE {_URG} AND l_quantity BETWEEN 10 AND 20")
def _(s, d):
    return bindings(Forest("trade", s, d), _T1B).agg(F.count(F.lit(1)).alias("n"))


@query("twig_bindings_T5", "SELECT c_custkey, round(s_acctbal * 100 + 100000)::BIGINT AS supplier_balance FROM nation JOIN customer ON c_nationkey = n_nationkey JOIN supplier ON s_nationkey = n_nationkey WHERE round(c_acctbal * 100 + 100000) > 600000")
def _(s, d):
    return bindings(Forest("trade", s, d), TWIGS["T5"][1]).select(F.col("v1_eid").alias("c_custkey"), F.col("v2_balance").alias("supplier_balance"))


for _name, _how, _not in (("twig_semi_branch", "left_semi", ""), ("twig_anti_branch", "left_anti", "NOT ")):

    @query(_name, f"SELECT o_orderpriority, count(*)::BIGINT AS n FROM orders WHERE {_not}EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_discount >= 0.09) GROUP BY 1")
    def _(s, d, how=_how):
        x = read(s, d, "lineitem").where("l_discount >= 0.09")
        o = read(s, d, "orders")
        return o.join(x, o["o_orderkey"] == x["l_orderkey"], how).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@query("text_any_terms", f"SELECT lang, count(*)::BIGINT AS n FROM documents WHERE list_has_any({TERMS.format('text')}, ['the', 'und']) GROUP BY 1")
def _(s, d):
    return read(s, d, "documents").where(Pred("any_terms", ["the", "und"]).column(F.col("text"))).groupBy("lang").agg(F.count(F.lit(1)).alias("n"))


query("text_no_terms", f"SELECT lang, count(*)::BIGINT AS n FROM documents WHERE NOT list_has_any({TERMS.format('text')}, ['the', 'und']) GROUP BY 1")(lambda s, d: read(s, d, "documents").where(Pred("no_terms", ["the", "und"]).column(F.col("text"))).groupBy("lang").agg(F.count(F.lit(1)).alias("n")))


@query("text_jaccard", f"WITH t AS (SELECT item_id, list_distinct({TERMS.format('text')}) AS ts FROM benchmark) SELECT a.item_id AS a, b.item_id AS b, len(list_intersect(a.ts, b.ts))::BIGINT AS both, len(list_distinct(list_concat(a.ts, b.ts)))::BIGINT AS either FROM t a JOIN t b ON a.item_id < b.item_id WHERE len(list_intersect(a.ts, b.ts)) > 0 AND len(list_intersect(a.ts, b.ts)) >= 0.05 * len(list_distinct(list_concat(a.ts, b.ts)))")
def _(s, d):
    """Every item as query text against all others: pairs meet in their terms, so texts without a common term never do."""
    p = saved(postings(read(s, d, "benchmark"), ["item_id"], "text"))
    size = p.groupBy("item_id").agg(F.count(F.lit(1)).alias("k"))
    a, b = p.select(F.col("item_id").alias("a"), "term"), p.select(F.col("item_id").alias("b"), "term")
    both = a.join(b, "term").where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("both"))
    x = both.join(size.withColumnsRenamed({"item_id": "a", "k": "ka"}), "a").join(size.withColumnsRenamed({"item_id": "b", "k": "kb"}), "b")
    either = F.col("ka") + F.col("kb") - F.col("both")
    return x.where(F.col("both") >= 0.05 * either).select("a", "b", "both", either.alias("either"))


# ---------------------------------------------------------------- texts

_POST = f"SELECT DISTINCT doc_id, lang, term FROM (SELECT doc_id, lang, unnest({TERMS.format('text')}) AS term FROM documents)"
_DIC = f"WITH p AS ({_POST}), dic AS (SELECT term, count(*)::BIGINT AS df, row_number() OVER (ORDER BY count(*) DESC, term) AS tid FROM p GROUP BY term), sz AS (SELECT lang, count(*) AS k FROM documents GROUP BY 1), cen AS (SELECT lang, term, tid, count(*) AS n, count(*) / any_value(k) AS f, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, term) AS r FROM p JOIN dic USING (term) JOIN sz USING (lang) GROUP BY 1, 2, 3)"

query("term_dictionary_top", f"{_DIC} SELECT term, df, tid FROM dic WHERE tid <= 100")(lambda s, d: dictionary(read(s, d, "documents"), "text", 100))
query("term_dictionary", f"{_DIC} SELECT term, df, tid FROM dic")(lambda s, d: dictionary(read(s, d, "documents"), "text"))


@query("boolean_vector_sizes", f"SELECT item_id, len(list_distinct({TERMS.format('text')}))::BIGINT AS n FROM benchmark")
def _(s, d):
    b = read(s, d, "benchmark")
    return boolean_vectors(b, "item_id", "text", dictionary(b, "text")).select("item_id", F.size("terms").cast("bigint").alias("n"))


def _cen(s, d) -> DataFrame:
    return X.centroid(read(s, d, "documents"), "lang", "text")


query("term_centroid_lang", f"{_DIC} SELECT lang, term, round(f, 6) AS f FROM cen WHERE n >= 5")(lambda s, d: _cen(s, d).where("n >= 5").select("lang", "term", F.round("f", 6).alias("f")))
query("head_tail_head", f"{_DIC} SELECT lang, term, round(f, 6) AS f FROM cen WHERE r <= 50")(lambda s, d: X.head(_cen(s, d), "lang", 50).select("lang", "term", F.round("f", 6).alias("f")))
query("head_tail_tail_avg", f"{_DIC} SELECT lang, count(*)::BIGINT AS tail_n, round(sum(n) / any_value(k) / count(*), 9) AS tail_avg FROM cen JOIN sz USING (lang) WHERE r > 50 GROUP BY 1")(lambda s, d: X.tail(_cen(s, d), "lang", 50))
query("head_tail_runs", f"{_DIC} SELECT lang, min(tid)::BIGINT AS start, count(*)::BIGINT AS len FROM (SELECT lang, tid, tid - row_number() OVER (PARTITION BY lang ORDER BY tid) AS g FROM cen) GROUP BY lang, g")(lambda s, d: X.runs(_cen(s, d), dictionary(read(s, d, "documents"), "text"), "lang"))
query(
    "term_lookup_three_cases",
    f"{_DIC}, w AS (SELECT unnest(['the', 'of', 'benchmark', 'zzzz']) AS term), t AS (SELECT sum(n) / any_value(k) / count(*) AS a FROM cen JOIN sz USING (lang) WHERE lang = 'en' AND r > 50) SELECT w.term, CASE WHEN c.term IS NULL THEN 'none' WHEN c.r <= 50 THEN 'head' ELSE 'tail' END AS place, round(CASE WHEN c.term IS NULL THEN 0 WHEN c.r <= 50 THEN c.f ELSE a END, 9)::DOUBLE AS est FROM w LEFT JOIN (SELECT * FROM cen WHERE lang = 'en') c ON c.term = w.term, t",
)(lambda s, d: X.lookup(_cen(s, d).where("lang = 'en'"), "lang", 50, ["the", "of", "benchmark", "zzzz"]))


@query("keyword_conjunction_estimate", f"WITH t AS (SELECT {TERMS.format('text')} AS ts FROM documents), n AS (SELECT count(*) AS k, count(*) FILTER (list_contains(ts, 'the')) AS a, count(*) FILTER (list_contains(ts, 'of')) AS b, count(*) FILTER (list_contains(ts, 'the') AND list_contains(ts, 'of')) AS ab FROM t) SELECT 'the' AS t1, 'of' AS t2, round(a * b / k, 6)::DOUBLE AS est, ab::BIGINT AS truth FROM n")
def _(s, d):
    has = lambda *ts: F.count(F.when(Pred("has_terms", list(ts)).column(F.col("text")), 1))
    n = read(s, d, "documents").agg(F.count(F.lit(1)).alias("k"), has("the").alias("a"), has("of").alias("b"), has("the", "of").alias("truth"))
    return n.select(F.lit("the").alias("t1"), F.lit("of").alias("t2"), F.round(F.col("a") * F.col("b") / F.col("k"), 6).alias("est"), "truth")


query("term_range_histogram", f"{_DIC}, c AS (SELECT tid, f FROM cen WHERE lang = 'en'), m AS (SELECT max(tid) AS top, (max(tid) + 15) // 16 AS w FROM c) SELECT ((tid - 1) // w)::BIGINT AS b, (((tid - 1) // w) * w + 1)::BIGINT AS lo, least((((tid - 1) // w) + 1) * w, any_value(top))::BIGINT AS hi, round(sum(f) / (least((((tid - 1) // w) + 1) * w, any_value(top)) - ((tid - 1) // w) * w), 6) AS avg FROM c, m GROUP BY (tid - 1) // w, w")(
    lambda s, d: baselines.term_histogram(_cen(s, d).where("lang = 'en'").join(dictionary(read(s, d, "documents"), "text").select("term", "tid"), "term"), 16).withColumn("avg", F.round("avg", 6))
)
query("fuse_centroids_langs", f"{_DIC}, t AS (SELECT sum(k) AS k FROM sz WHERE lang IN ('en', 'fr')) SELECT term, round(sum(n) / any_value(t.k), 6) AS f FROM cen, t WHERE lang IN ('en', 'fr') GROUP BY term")(lambda s, d: X.fused(_cen(s, d), "lang", "en", "fr"))
query("demote_terms_loss", f"{_DIC}, t AS (SELECT lang, count(*) AS k, sum(f) AS mass FROM cen WHERE r > 50 GROUP BY 1), dm AS (SELECT lang, f FROM cen WHERE r = 50), m AS (SELECT t.lang, k, mass / k AS mu, dm.f, (mass + dm.f) / (k + 1) AS mu2 FROM t JOIN dm USING (lang)) SELECT m.lang, round(mu2, 9) AS mu_new, round(sz.k * (m.k * (mu - mu2) * (mu - mu2) + (f - mu2) * (f - mu2)), 6) AS loss FROM m JOIN sz USING (lang)")(lambda s, d: X.demotion_loss(_cen(s, d), "lang", 50))
query("fuse_head_tail_langs", f"{_DIC}, t AS (SELECT lang, sum(n) / any_value(k) / count(*) AS a FROM cen JOIN sz USING (lang) WHERE r > 50 GROUP BY 1), h AS (SELECT DISTINCT term FROM cen WHERE r <= 50 AND lang IN ('en', 'fr')) SELECT h.term, round(sum(sz.k * CASE WHEN c.term IS NULL THEN 0 WHEN c.r <= 50 THEN c.f ELSE t.a END) / sum(sz.k), 6)::DOUBLE AS f FROM h CROSS JOIN sz JOIN t ON t.lang = sz.lang LEFT JOIN cen c ON c.term = h.term AND c.lang = sz.lang WHERE sz.lang IN ('en', 'fr') GROUP BY h.term")(lambda s, d: X.fuse_head_tail(_cen(s, d), "lang", 50, "en", "fr"))
query("term_bitmap_pages", f"{_DIC} SELECT lang, ((tid - 1) // 32768 + 1)::BIGINT AS bucket, count(*)::BIGINT AS n FROM cen GROUP BY 1, 2")(lambda s, d: X.bitmaps(_cen(s, d), dictionary(read(s, d, "documents"), "text"), "lang").select("lang", "bucket", "n"))
_TEXT_BYTES = f"{_DIC}, runs AS (SELECT lang, count(*) AS runs FROM (SELECT DISTINCT lang, tid - row_number() OVER (PARTITION BY lang ORDER BY tid) AS g FROM cen) GROUP BY 1) SELECT lang, terms::BIGINT AS terms, (8 * 50 + 8 + 8 * runs)::BIGINT AS bytes FROM runs JOIN (SELECT lang, count(*) AS terms FROM cen GROUP BY 1) USING (lang)"


@query("head_tail_bytes", _TEXT_BYTES)
def _(s, d):
    """Bytes of the head/tail digest of each language: 50 head terms, the average, and the true runs."""
    v = read(s, d, "documents").select(F.col("lang").alias("cid"), F.col("text").alias("value"))
    return s.createDataFrame([(c, x.runs.total, x.nbytes()) for c, x in value_digests(v, "TXT", head=50).items()], "lang string, terms bigint, bytes bigint")


query("top_terms_per_source", f"WITH p AS (SELECT DISTINCT doc_id, source, term FROM (SELECT doc_id, source, unnest({TERMS.format('text')}) AS term FROM documents)) SELECT source, term, df FROM (SELECT source, term, count(*)::BIGINT AS df, row_number() OVER (PARTITION BY source ORDER BY count(*) DESC, term) AS r FROM p GROUP BY 1, 2) WHERE r <= 3")(
    lambda s, d: postings(read(s, d, "documents"), ["source"], "text").groupBy("source", "term").agg(F.count(F.lit(1)).alias("df")).withColumn("r", F.row_number().over(W.partitionBy("source").orderBy(F.desc("df"), "term"))).where("r <= 3").drop("r")
)

# ---------------------------------------------------------------- strings

_SUB = "SELECT s, count(*)::BIGINT AS n FROM (SELECT DISTINCT p_partkey, substring(p_name, i, l) AS s FROM part, range(1, 9) AS x(l), range(1, 200) AS y(i) WHERE i + l - 1 <= length(p_name){}) GROUP BY s"


def _part_names(s, d, where="true") -> DataFrame:
    return read(s, d, "part").where(where).select(F.lit("part/name").alias("cid"), F.col("p_name").alias("value"))


query("substrings_part_name", _SUB.format(""))(lambda s, d: baselines.substrings(_part_names(s, d)).select("s", "n"))
query("substrings_threshold_part_name", f"SELECT * FROM ({_SUB.format('')}) WHERE n >= 50")(lambda s, d: baselines.substrings(_part_names(s, d), min_count=50).select("s", "n"))
query("substring_symbols", f"SELECT * FROM ({_SUB.format('')}) WHERE length(s) = 1")(lambda s, d: baselines.substrings(_part_names(s, d), 1).select("s", "n"))
query("string_as_structure", f"SELECT 'db/part/name' AS lpath, s, n FROM ({_SUB.format('')}) WHERE length(s) <= 4")(lambda s, d: baselines.string_as_structure(Forest("catalog", s, d), "part", "name"))
query("linear_path_substring", "SELECT 'db/part/name' AS lpath, count(*)::BIGINT AS est FROM part WHERE contains(p_name, 'ring')")(lambda s, d: baselines.linear_path_substring(Forest("catalog", s, d), "part", "name", "ring"))
query("contains_selectivity_exact", "SELECT q AS qs, round(count(*) FILTER (contains(p_name, q)) / count(*), 9)::DOUBLE AS est, (count(*) FILTER (contains(p_name, q)))::BIGINT AS truth FROM part, (SELECT unnest(['ring', 'a', 'o', 'ee']) AS q) GROUP BY q")(
    lambda s, d: X.contains_exact(_part_names(s, d), ["ring", "a", "o", "ee"])
)
query(
    "markov_substring_estimate",
    f"WITH t AS ({_SUB.format('')}), c AS (SELECT * FROM t WHERE length(s) <= 2), q AS (SELECT unnest(['rin', 'ing']) AS qs) SELECT qs, round(coalesce(a.n * b.n / m.n, 0), 6)::DOUBLE AS est FROM q LEFT JOIN c a ON a.s = substring(qs, 1, 2) LEFT JOIN c b ON b.s = substring(qs, 2, 2) LEFT JOIN c m ON m.s = substring(qs, 2, 1)",
)(lambda s, d: s.createDataFrame([(q, round(SubstringTree({r.s: float(r.n) for r in baselines.substrings(_part_names(s, d), 2).collect()}, float(read(s, d, "part").count())).count(q), 6)) for q in ("rin", "ing")], "qs string, est double"))


def _kind_trees(s, d, **options):
    v = read(s, d, "part").select(F.col("p_type").alias("cid"), F.col("p_name").alias("value"))
    return value_digests(v, "STR", **options)


@query("fuse_substrings_kinds", _SUB.format(" AND p_type IS NOT NULL"))
def _(s, d):
    """The substring trees of all part kinds, fused one after the other."""
    trees = _kind_trees(s, d)
    one = reduce(lambda a, b: a.fuse(0, b, 0), (trees[k] for k in sorted(trees)))
    return s.createDataFrame([(k, int(n)) for k, n in one.counts.items()], "s string, n bigint")


_AB = "WITH b AS (SELECT DISTINCT 1 AS r, substring(r_name, i, l) AS s FROM region, range(1, 9) AS x(l), range(1, 200) AS y(i) WHERE i + l - 1 <= length(r_name) UNION SELECT DISTINCT 2, substring(n_name, i, l) FROM nation, range(1, 9) AS x(l), range(1, 200) AS y(i) WHERE i + l - 1 <= length(n_name))"


def _name_substrings(s, d, tag: str) -> DataFrame:
    f = Forest("trade", s, d)
    return baselines.substrings(f.wide(tag, ("name",)).select(F.lit(tag).alias("cid"), F.col("name").alias("value"))).select("s")


query("synopsis_diff_except", f"{_AB} SELECT s FROM b WHERE r = 1 EXCEPT SELECT s FROM b WHERE r = 2")(lambda s, d: _name_substrings(s, d, "region").exceptAll(_name_substrings(s, d, "nation")))
query("synopsis_common_intersect", f"{_AB} SELECT s FROM b WHERE r = 1 INTERSECT SELECT s FROM b WHERE r = 2")(lambda s, d: _name_substrings(s, d, "region").intersect(_name_substrings(s, d, "nation")))
_PRUNE = f"WITH t AS ({_SUB.format('')}), k AS (SELECT count(p_name) AS k FROM part), p AS (SELECT t.s, t.n FROM t WHERE length(t.s) > 1 AND NOT EXISTS (SELECT 1 FROM t x WHERE length(x.s) = length(t.s) + 1 AND (x.s[:-2] = t.s OR x.s[2:] = t.s))) SELECT p.s, round(abs(p.n - a.n * b.n / coalesce(m.n, k.k)), 6)::DOUBLE AS err FROM p CROSS JOIN k JOIN t a ON a.s = p.s[:-2] JOIN t b ON b.s = p.s[2:] LEFT JOIN t m ON m.s = p.s[2:-2]"


@query("prune_error_ranking", _PRUNE)
def _(s, d):
    """Pruning errors of all substrings that may go first."""
    t = value_digests(_part_names(s, d), "STR")["part/name"]
    return s.createDataFrame([(k, round(t.prune_error(k), 6)) for k in t.prunable()], "s string, err double")


# ---------------------------------------------------------------- numbers

query("hist_exact_size", "SELECT p_size::BIGINT AS v, count(*)::BIGINT AS n FROM part GROUP BY 1")(lambda s, d: H.exact(Forest("catalog", s, d).wide("part", ("size",)), "size"))
query("hist_equiwidth_total", "WITH v AS (SELECT round(o_totalprice * 100)::BIGINT AS x FROM orders), m AS (SELECT min(x) AS lo, (max(x) - min(x)) // 32 + 1 AS w FROM v) SELECT ((x - lo) // w)::BIGINT AS b, (lo + ((x - lo) // w) * w)::BIGINT AS lo, (lo + ((x - lo) // w + 1) * w - 1)::BIGINT AS hi, count(*)::BIGINT AS n FROM v, m GROUP BY m.lo, w, (x - lo) // w")(lambda s, d: H.equi_width(Forest("trade", s, d).wide("order", ("total",)), "total", 32))
query("hist_equidepth_qty", "WITH v AS (SELECT round(l_quantity)::BIGINT AS x, count(*) AS n FROM lineitem GROUP BY 1), c AS (SELECT x, n, sum(n) OVER (ORDER BY x) - n AS before, sum(n) OVER () AS t FROM v) SELECT (before * 10 // t)::BIGINT AS b, min(x) AS lo, max(x) AS hi, sum(n)::BIGINT AS n FROM c GROUP BY before * 10 // t")(lambda s, d: H.equi_depth(Forest("trade", s, d).wide("line", ("qty",)), "qty", 10))
query("hist_maxdiff_price", "WITH v AS (SELECT round(p_retailprice * 100)::BIGINT AS x, count(*) AS n FROM part GROUP BY 1), g AS (SELECT x, n, abs(n - lag(n) OVER (ORDER BY x)) AS gap FROM v), c AS (SELECT x FROM g WHERE gap IS NOT NULL ORDER BY gap DESC, x LIMIT 15), k AS (SELECT g.x, g.n, count(c.x) OVER (ORDER BY g.x) AS b FROM g LEFT JOIN c ON c.x = g.x) SELECT b::BIGINT AS b, min(x) AS lo, max(x) AS hi, sum(n)::BIGINT AS n FROM k GROUP BY b")(lambda s, d: H.max_difference(Forest("catalog", s, d).wide("part", ("price",)), "price", 16))
query("hist_range_selectivity", "WITH v AS (SELECT round(o_totalprice * 100)::BIGINT AS x FROM orders), m AS (SELECT min(x) AS lo, (max(x) - min(x)) // 32 + 1 AS w FROM v), h AS (SELECT (m.lo + ((x - m.lo) // w) * w) AS a, (m.lo + ((x - m.lo) // w + 1) * w - 1) AS z, count(*) AS n FROM v, m GROUP BY 1, 2), q AS (SELECT unnest([1000000, 5000000, 20000000]) AS l, unnest([2000000, 30000000, 25000000]) AS u) SELECT l::BIGINT AS l, u::BIGINT AS h, round(sum(greatest(0, least(z, u) - greatest(a, l) + 1) * n / (z - a + 1)) / sum(n), 6)::DOUBLE AS est, any_value((SELECT count(*) FROM v WHERE x BETWEEN l AND u))::BIGINT AS truth FROM h, q GROUP BY l, u")(
    lambda s, d: H.range_selectivity(Forest("trade", s, d).wide("order", ("total",)), "total", 32, [(1000000, 2000000), (5000000, 30000000), (20000000, 25000000)])
)
query("sample_digest_balance", "SELECT x AS value, h AS hash FROM (SELECT round(c_acctbal * 100 + 100000)::BIGINT AS x, md5(c_custkey::VARCHAR || '|7') AS h FROM customer) ORDER BY h LIMIT 64")(lambda s, d: H.sample(Forest("trade", s, d).wide("customer", ("balance",)), "balance", 64, 7))
query("haar_digest_size", "WITH v AS (SELECT p_size::BIGINT - (SELECT min(p_size) FROM part) AS i, count(*) AS n FROM part GROUP BY 1), m AS (SELECT greatest(1, length(bin(max(i)))) AS ls FROM v), c AS (SELECT l AS level, CASE WHEN l = 0 THEN 0 ELSE i >> (ls - l + 1) END AS idx, any_value(ls) AS ls, sum(CASE WHEN l > 0 AND (i >> (ls - l)) % 2 = 1 THEN -n ELSE n END) AS x FROM v, m, range(0, ls + 1) AS r(l) GROUP BY 1, 2), t AS (SELECT *, row_number() OVER (ORDER BY level > 0, round(abs(x) / pow(2, (ls - level) / 2), 9) DESC, level, idx) AS k FROM c WHERE x <> 0 OR level = 0) SELECT level::INTEGER AS level, idx::BIGINT AS idx, x::DOUBLE AS coefficient FROM t WHERE k <= 16")(lambda s, d: H.haar(Forest("catalog", s, d).wide("part", ("size",)), "size", 16))
query(
    "fuse_hist_flags",
    "WITH v AS (SELECT l_returnflag AS f, round(l_extendedprice * 100)::BIGINT AS x FROM lineitem WHERE l_returnflag IN ('A', 'N')), m AS (SELECT f, min(x) AS lo, (max(x) - min(x)) // 8 + 1 AS w FROM v GROUP BY 1), h AS (SELECT f, m.lo + ((x - m.lo) // w) * w AS a, m.lo + ((x - m.lo) // w + 1) * w - 1 AS z, count(*) AS n FROM v JOIN m USING (f) GROUP BY 1, 2, 3), c AS (SELECT a AS x FROM h UNION SELECT z + 1 FROM h), s AS (SELECT x AS lo, lead(x) OVER (ORDER BY x) - 1 AS hi FROM c) SELECT s.lo::BIGINT AS lo, s.hi::BIGINT AS hi, round(sum(n * (s.hi - s.lo + 1) / (z - a + 1)), 6)::DOUBLE AS mass FROM s JOIN h ON a <= s.lo AND s.hi <= z GROUP BY 1, 2",
)(lambda s, d: H.fuse(*[H.equi_width(Forest("trade", s, d).wide("line", ("price", "flag")).where(F.col("flag") == f), "price", 8) for f in ("A", "N")]))
query("range_join_buckets", "SELECT b::BIGINT AS b, count(*)::BIGINT AS n FROM (SELECT unnest(range(0, 10)) AS b) JOIN orders ON o_totalprice >= b * 50000 AND o_totalprice < (b + 1) * 50000 GROUP BY 1")(lambda s, d: H.range_join(read(s, d, "orders"), "o_totalprice", 50000, 10))
_EXACT = "WITH v AS (SELECT p_size::BIGINT AS v, count(*) AS n FROM part GROUP BY 1), a AS (SELECT v, lag(v) OVER (ORDER BY v) AS u, n / (SELECT sum(n) FROM v) AS q, lag(n) OVER (ORDER BY v) / (SELECT sum(n) FROM v) AS p FROM v), l AS (SELECT u, (SELECT count(*) FROM v x WHERE x.v < a.u) AS b, (v - u) * p * p - p * (p + q) * (v - u) + (p + q) * (p + q) * (v - u) * (2 * (v - u) + 1) / (6 * (v - u + 1)) AS loss FROM a WHERE u IS NOT NULL)"
query("coarsen_hist_best_pair", f"{_EXACT} SELECT b::BIGINT AS b, round(loss, 9)::DOUBLE AS loss FROM l ORDER BY round(loss, 12), u LIMIT 1")(lambda s, d: H.best_pair(Forest("catalog", s, d).wide("part", ("size",)), "size"))
query("rebuilt_hist_qty", "WITH v AS (SELECT round(l_quantity)::BIGINT AS x, count(*) AS n FROM lineitem GROUP BY 1), c AS (SELECT x, n, sum(n) OVER (ORDER BY x) - n AS before, sum(n) OVER () AS t FROM v) SELECT (before * 7 // t)::BIGINT AS b, min(x) AS lo, max(x) AS hi, sum(n)::BIGINT AS n FROM c GROUP BY before * 7 // t")(lambda s, d: H.rebuilt(Forest("trade", s, d).wide("line", ("qty",)), "qty", 10, 3))
query("digest_curve_hist")(lambda s, d: H.curve(Forest("catalog", s, d).wide("part", ("size",)), "size"))

# ---------------------------------------------------------------- reference, merges, losses

_ORD = "WITH o AS (SELECT o_orderkey, any_value(o_custkey) AS o_custkey, count(l_orderkey)::BIGINT AS n_lines FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1), c AS (SELECT n_lines, count(*)::BIGINT AS cnt FROM o GROUP BY 1)"


def _order_classes(s, d) -> DataFrame:
    """(o_custkey, n_lines) of orders, found through their count-stable class."""
    f = Forest("trade", s, d)
    lines = f.wide("line", ()).groupBy("pid").agg(F.count(F.lit(1)).alias("k"))
    o = reference.count_stable(f)["order"]
    return o.join(lines, o["eid"] == lines["pid"], "left").select(o["eid"], o["pid"].alias("o_custkey"), "cls", F.coalesce("k", F.lit(0)).alias("n_lines"))


query("count_stable_orders", f"{_ORD} SELECT n_lines, cnt FROM c")(lambda s, d: _order_classes(s, d).groupBy("cls").agg(F.min("n_lines").alias("n_lines"), F.count(F.lit(1)).alias("cnt")).select("n_lines", "cnt"))
query("count_stable_customers", f"{_ORD}, g AS (SELECT o_custkey, string_agg(n_lines || ':' || k, ',' ORDER BY n_lines) AS sig FROM (SELECT o_custkey, n_lines, count(*) AS k FROM o GROUP BY 1, 2) GROUP BY 1) SELECT cnt, count(*)::BIGINT AS classes FROM (SELECT coalesce(sig, '') AS sig, count(*)::BIGINT AS cnt FROM customer LEFT JOIN g ON o_custkey = c_custkey GROUP BY 1) GROUP BY 1")(
    lambda s, d: reference.count_stable(Forest("trade", s, d))["customer"].groupBy("cls").agg(F.count(F.lit(1)).alias("cnt")).groupBy("cnt").agg(F.count(F.lit(1)).alias("classes"))
)
for _n, _forest, _tag, _sql in (
    ("count_stable_parts", "catalog", "part", "SELECT count(l_partkey) AS sig FROM part LEFT JOIN lineitem ON l_partkey = p_partkey GROUP BY p_partkey"),
    ("count_stable_convs", "chat", "conv", "SELECT concat_ws(',', count(*) FILTER (role = 'system'), count(*) FILTER (role = 'user'), count(*) FILTER (role = 'assistant')) AS sig FROM conversations GROUP BY conv_id"),
):
    query(_n, f"SELECT count(*)::BIGINT AS cnt FROM ({_sql}) GROUP BY sig")(lambda s, d, f=_forest, t=_tag: reference.count_stable(Forest(f, s, d))[t].groupBy("cls").agg(F.count(F.lit(1)).alias("cnt")).select("cnt"))
query("count_stable_users_quantised", "SELECT count(*)::BIGINT AS cnt FROM (SELECT string_agg(event_type || floor(log2(k)), ',' ORDER BY event_type) AS sig FROM (SELECT user_id, event_type, count(*) AS k FROM events GROUP BY 1, 2) GROUP BY user_id) GROUP BY sig")(
    lambda s, d: reference.count_stable(Forest("clicks", s, d), quantise="log2")["user"].groupBy("cls").agg(F.count(F.lit(1)).alias("cnt")).select("cnt")
)
query("single_path_orders", f"{_ORD}, g AS (SELECT o_custkey, string_agg(n_lines || ':' || k, ',' ORDER BY n_lines) AS sig FROM (SELECT o_custkey, n_lines, count(*) AS k FROM o GROUP BY 1, 2) GROUP BY 1), nat AS (SELECT c_nationkey, string_agg(coalesce(sig, '') || '#' || k, ';' ORDER BY sig) AS ns, any_value(r_regionkey) AS r FROM (SELECT c_nationkey, sig, count(*) AS k FROM customer LEFT JOIN g ON o_custkey = c_custkey GROUP BY 1, 2) JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY 1) SELECT count(*)::BIGINT AS clusters FROM (SELECT DISTINCT sig, n_lines, c_nationkey FROM o JOIN customer ON c_custkey = o.o_custkey JOIN g ON g.o_custkey = o.o_custkey)")(
    lambda s, d: reference.single_path(Forest("trade", s, d), reference.count_stable(Forest("trade", s, d)))["order"].agg(F.count_distinct("path_cls").alias("clusters"))
)


@query("reference_profile", "WITH k AS (SELECT p_partkey, count(l_partkey) AS n FROM part LEFT JOIN lineitem ON l_partkey = p_partkey GROUP BY 1) SELECT (1 + count(DISTINCT n) * 6 + count(DISTINCT n) FILTER (n > 0) * 4)::BIGINT AS clusters, (count(DISTINCT n) * 5 + count(DISTINCT n) FILTER (n > 0) * 3)::BIGINT AS valued, (1 + count(*) * 6 + sum(n) * 4)::BIGINT AS elements FROM k")
def _(s, d):
    f = Forest("catalog", s, d)
    c, _, m = reference.reference(f)
    inner = c.groupBy("label").agg(F.count(F.lit(1)).alias("k"), F.sum("cnt").alias("n"))
    leaves = s.createDataFrame([(t.name, len(t.leaves)) for t in f.spec.tags] + [("db", 0)], "label string, leaves int")
    x = inner.join(F.broadcast(leaves), "label")  # a row per tag of the spec
    return x.agg(F.sum(F.col("k") * (1 + F.col("leaves"))).alias("clusters"), F.sum(F.col("k") * F.col("leaves")).alias("valued"), F.sum(F.col("n") * (1 + F.col("leaves"))).alias("elements"))


@query("synopsis_levels", f"WITH RECURSIVE e AS (SELECT DISTINCT src, dst FROM ({_count_sql('trade')}) WHERE src <> ''), n AS (SELECT DISTINCT dst AS label FROM ({_count_sql('trade')})), l AS (SELECT label, 0 AS level FROM n WHERE label NOT IN (SELECT src FROM e) UNION SELECT e.src, l.level + 1 FROM e JOIN l ON e.dst = l.label) SELECT label, min(level)::INTEGER AS level FROM l GROUP BY 1")
def _(s, d):
    ensure_folder(s)
    c, e = synopsis.tag_synopsis(Forest("trade", s, d))
    return synopsis.levels(e.select("src", "dst"), c.select(F.col("label").alias("cid")).distinct()).select(F.col("cid").alias("label"), "level")


query("synopsis_size_bytes", f"WITH c AS ({_count_sql('trade')}) SELECT 'nodes' AS part, (8 * count(DISTINCT dst || vtype))::BIGINT AS bytes FROM c UNION ALL SELECT 'edges', (8 * count(DISTINCT src || '>' || dst))::BIGINT FROM c WHERE src <> ''")(lambda s, d: synopsis.structure_bytes(*synopsis.tag_synopsis(Forest("trade", s, d))))


def _segments(s, d) -> tuple[DataFrame, DataFrame]:
    """Synopsis of customers by segment and orders by priority."""
    c = read(s, d, "customer").select(F.concat(F.lit("c:"), F.col("c_custkey")).alias("eid"), F.lit("db").alias("pid"), F.lit("customer").alias("label"), F.col("c_mktsegment").alias("cid"))
    o = read(s, d, "orders").select(F.concat(F.lit("o:"), F.col("o_orderkey")).alias("eid"), F.concat(F.lit("c:"), F.col("o_custkey")).alias("pid"), F.lit("order").alias("label"), F.col("o_orderpriority").alias("cid"))
    root = s.createDataFrame([("db", None, "db", "db")], "eid string, pid string, label string, cid string")
    return synopsis.from_partition(root.unionByName(c).unionByName(o).withColumn("vtype", F.lit("NIL")))


_M = "WITH m AS (SELECT CASE WHEN c_mktsegment = 'BUILDING' THEN 'AUTOMOBILE' ELSE c_mktsegment END AS seg, c_custkey FROM customer)"
query("merge_counts", f"{_M} SELECT seg AS cid, count(*)::BIGINT AS cnt FROM m GROUP BY 1")(lambda s, d: synopsis.merge(*_segments(s, d), "AUTOMOBILE", "BUILDING")[0].where("label = 'customer'").select("cid", "cnt"))
query("merge_out_edges", f"{_M}, k AS (SELECT seg, count(*) AS c FROM m GROUP BY 1) SELECT seg AS src, o_orderpriority AS dst, count(*)::BIGINT AS total, round(count(*) / any_value(c), 6)::DOUBLE AS avg FROM m JOIN orders ON o_custkey = c_custkey JOIN k USING (seg) GROUP BY 1, 2")(lambda s, d: synopsis.merge(*_segments(s, d), "AUTOMOBILE", "BUILDING")[1].where("src <> 'db'").withColumn("avg", F.round("avg", 6)))
query("merge_in_edges", f"{_M} SELECT 'db' AS src, seg AS dst, count(*)::BIGINT AS total, count(*)::DOUBLE AS avg FROM m GROUP BY 2")(lambda s, d: synopsis.merge(*_segments(s, d), "AUTOMOBILE", "BUILDING")[1].where("src = 'db'"))

_PAIRS = f"{_ORD}, p AS (SELECT a.n_lines AS a, b.n_lines AS b, a.cnt * b.cnt / (a.cnt + b.cnt)::DOUBLE * (a.n_lines - b.n_lines) * (a.n_lines - b.n_lines) AS loss FROM c a JOIN c b ON a.n_lines < b.n_lines)"


def _order_graph(s, d) -> SynopsisGraph:
    """Orders by number of lines over one cluster of lines without values."""
    g = SynopsisGraph()
    rows = _order_classes(s, d).groupBy("n_lines").agg(F.count(F.lit(1)).alias("cnt")).collect()  # one row per number of lines
    g.add("db", "db", "NIL", 1)
    g.add("line", "line", "NIL", sum(r.n_lines * r.cnt for r in rows))
    for r in rows:
        g.add(r.n_lines, "order", "NIL", r.cnt)
        g.link("db", r.n_lines, r.cnt)
        if r.n_lines:
            g.link(r.n_lines, "line", r.n_lines * r.cnt)
    g.depth = 2
    return g


query("merge_loss_structural", f"{_PAIRS} SELECT a, b, round(loss, 4) AS loss FROM p")(lambda s, d: _pairs(s, _order_graph(s, d), lambda g, u, v: round(merge_loss(g, u, v), 4)))


def _pairs(s, g: SynopsisGraph, value: Callable) -> DataFrame:
    cs = sorted(c for c in g.label if g.label[c] == "order")
    return s.createDataFrame([(a, b, value(g, a, b)) for i, a in enumerate(cs) for b in cs[i + 1 :]], "a bigint, b bigint, loss double")


@query("candidate_pool_top", f"{_PAIRS} SELECT a, b, round(loss / CASE WHEN a = 0 THEN 16 ELSE 24 END, 6)::DOUBLE AS price FROM p ORDER BY loss / CASE WHEN a = 0 THEN 16 ELSE 24 END, a, b LIMIT 5")
def _(s, d):
    """A merge saves a node and the edges that become one: from the root, and to the lines if both classes have lines."""
    pool = building.candidates(_order_graph(s, d), 1, 5, merge_loss)
    return s.createDataFrame([(*sorted((u, v)), round(p, 6)) for p, u, v in pool], "a bigint, b bigint, price double")


_LANGS = f"{_DIC}, x AS (SELECT a.lang AS a, b.lang AS b, any_value(a.k) AS na, any_value(b.k) AS nb FROM sz a JOIN sz b ON a.lang < b.lang GROUP BY 1, 2), y AS (SELECT x.*, t.term FROM x JOIN (SELECT DISTINCT lang, term FROM cen) t ON t.lang = x.a OR t.lang = x.b GROUP BY ALL) SELECT y.a, y.b, round(any_value(na) * any_value(nb) / (any_value(na) + any_value(nb)) * sum(pow(coalesce(p.f, 0) - coalesce(q.f, 0), 2)), 4)::DOUBLE AS loss FROM y LEFT JOIN cen p ON p.lang = y.a AND p.term = y.term LEFT JOIN cen q ON q.lang = y.b AND q.term = y.term GROUP BY 1, 2"


def _leaf_losses(s, digests: dict, sizes: dict, vtype: str) -> DataFrame:
    g = SynopsisGraph()
    for c, x in digests.items():
        g.add(c, "leaf", vtype, sizes[c], x)
    cs = sorted(digests)
    return s.createDataFrame([(a, b, round(merge_loss(g, a, b), 4)) for i, a in enumerate(cs) for b in cs[i + 1 :]], "a string, b string, loss double")


@query("merge_loss_text", _LANGS)
def _(s, d):
    """Merging the texts of two languages, with exact centroids."""
    docs = read(s, d, "documents").where("lang IS NOT NULL")
    sizes = {r.lang: r.n for r in docs.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    products = {(r.a, r.b): r.s for r in X.pair_products(docs, "lang", "text").collect()}  # a row per pair of languages
    return s.createDataFrame([(a, b, round(x, 4)) for a, b, x in text_losses(sizes, products)], "a string, b string, loss double")


_KINDS = "WITH t AS (SELECT p_type AS c, substring(p_name, i, l) AS s, count(DISTINCT p_partkey) AS n FROM part, range(1, 3) AS x(l), range(1, 200) AS y(i) WHERE i + l - 1 <= length(p_name) GROUP BY 1, 2), k AS (SELECT p_type AS c, count(p_name) AS k FROM part GROUP BY 1), pr AS (SELECT a.c AS a, b.c AS b, a.k AS ka, b.k AS kb FROM k a JOIN k b ON a.c < b.c), u AS (SELECT DISTINCT pr.*, t.s FROM pr JOIN t ON t.c = pr.a OR t.c = pr.b), e AS (SELECT u.*, coalesce(x.n, CASE WHEN length(u.s) = 2 THEN x1.n * x2.n / u.ka END, 0) / u.ka AS sa, coalesce(y.n, CASE WHEN length(u.s) = 2 THEN y1.n * y2.n / u.kb END, 0) / u.kb AS sb, (coalesce(x.n, 0) + coalesce(y.n, 0)) / (u.ka + u.kb) AS sw FROM u LEFT JOIN t x ON x.c = u.a AND x.s = u.s LEFT JOIN t y ON y.c = u.b AND y.s = u.s LEFT JOIN t x1 ON x1.c = u.a AND x1.s = u.s[1:1] LEFT JOIN t x2 ON x2.c = u.a AND x2.s = u.s[2:2] LEFT JOIN t y1 ON y1.c = u.b AND y1.s = u.s[1:1] LEFT JOIN t y2 ON y2.c = u.b AND y2.s = u.s[2:2]) SELECT a, b, round(sum(ka * pow(sa - sw, 2) + kb * pow(sb - sw, 2)), 4)::DOUBLE AS loss FROM e GROUP BY 1, 2"


@query("merge_loss_string", _KINDS)
def _(s, d):
    """Merging the names of two part kinds, with substrings of two characters; what one side lacks it estimates from its symbols."""
    sizes = {r.p_type: r.n for r in read(s, d, "part").where("p_name IS NOT NULL").groupBy("p_type").agg(F.count(F.lit(1)).alias("n")).collect()}
    return _leaf_losses(s, _kind_trees(s, d, q=2), sizes, "STR")


@query("first_merge", f"{_PAIRS} SELECT a, b FROM p WHERE a > 0 ORDER BY loss, a, b LIMIT 1")
def _(s, d):
    g = _order_graph(s, d)
    pairs = [(u, v) for u in g.label for v in g.label if g.label[u] == g.label[v] == "order" and 0 < u < v]
    return s.createDataFrame([min(pairs, key=lambda p: (merge_loss(g, *p), p))], "a bigint, b bigint")


_QTY = "WITH k AS (SELECT l_returnflag AS f, round(l_quantity)::BIGINT AS x FROM lineitem), n AS (SELECT f, count(*) AS n FROM k GROUP BY 1), h AS (SELECT unnest(range(1, 51)) AS h), s AS (SELECT f, h, count(*) FILTER (x <= h) / any_value(n.n) AS s FROM k JOIN n USING (f), h GROUP BY 1, 2)"


@query("merge_loss_numeric", f"{_QTY}, w AS (SELECT a.f AS a, b.f AS b, a.h, a.s AS sa, b.s AS sb, na.n AS na, nb.n AS nb, (na.n * a.s + nb.n * b.s) / (na.n + nb.n) AS sw FROM s a JOIN s b ON a.h = b.h AND a.f < b.f JOIN n na ON na.f = a.f JOIN n nb ON nb.f = b.f) SELECT a, b, round(sum(na * (sa - sw) * (sa - sw) + nb * (sb - sw) * (sb - sw)), 6) AS loss FROM w GROUP BY 1, 2")
def _(s, d):
    rows = Forest("trade", s, d).wide("line", ("qty", "flag")).groupBy("flag", "qty").agg(F.count(F.lit(1)).alias("n")).collect()  # small domain
    g = SynopsisGraph()
    for flag in {r.flag for r in rows}:
        own = sorted((r.qty, r.n) for r in rows if r.flag == flag)
        g.add(flag, "qty", "NUM", sum(n for _, n in own), Histogram(tuple((v, v, float(n)) for v, n in own)))
    fs = sorted(g.label)
    return s.createDataFrame([(a, b, round(merge_loss(g, a, b), 6)) for i, a in enumerate(fs) for b in fs[i + 1 :]], "a string, b string, loss double")


# ---------------------------------------------------------------- estimates, errors

def _tag_graph(s, d, forest: str, **options) -> SynopsisGraph:
    return reference_graph(Forest(forest, s, d), kinds="tag", **options)


_QTY = "(SELECT count(*) FILTER (l_quantity BETWEEN 10 AND 20) / count(*) FROM lineitem)"
query("estimate_tag_T1", f"SELECT round((SELECT count(*) FROM lineitem) * (SELECT count(*) FILTER ({_URG}) / count(*) FROM orders) * {_QTY}, 4)::DOUBLE AS est")(lambda s, d: s.createDataFrame([(round(estimate(_tag_graph(s, d, "trade", value_paths=["order/priority", "line/qty"]), TWIGS["T1"][1]), 4),)], "est double"))
_NAMES = "SELECT r_name AS x FROM region UNION ALL SELECT n_name FROM nation UNION ALL SELECT c_name FROM customer UNION ALL SELECT s_name FROM supplier"
query("estimate_tag_T3", f"SELECT round((SELECT count(*) FROM lineitem) * (SELECT count(*) FILTER (contains(x, 'ASIA')) / count(x) FROM ({_NAMES})), 4)::DOUBLE AS est")(lambda s, d: s.createDataFrame([(round(estimate(_tag_graph(s, d, "trade", value_types=("STR",), value_paths=["region/name", "nation/name", "customer/name", "supplier/name"], q=4), TWIGS["T3"][1]), 4),)], "est double"))


@query("udtf_estimate", f"SELECT round((SELECT count(*) FROM lineitem) * (SELECT count(*) FILTER (p_size BETWEEN 1 AND 10) / count(*) FROM part), 4)::DOUBLE AS est, round((SELECT count(*) FILTER (l_quantity BETWEEN 10 AND 20) / count(*) FROM lineitem), 6)::DOUBLE AS sel")
def _(s, d):
    """The table function and the scalar function of the SQL surface."""
    register(s, {"cat": _tag_graph(s, d, "catalog", value_types=("NUM",))})
    return s.sql("SELECT round(est, 4) AS est, round(value_sel('cat', 'qty', 'in 10..20'), 6) AS sel FROM twig_estimate('cat', '//part[size in 1..10]/sale')")


query("estimate_tag_T2", "WITH a AS (SELECT (SELECT count(*) FROM lineitem) / (SELECT count(*) FROM orders) AS x) SELECT round((SELECT count(*) FROM orders) * x * x, 6)::DOUBLE AS est FROM a")(lambda s, d: s.createDataFrame([(round(estimate(_tag_graph(s, d, "trade", value_types=()), TWIGS["T2"][1]), 6),)], "est double"))
query("estimate_tag_T7", "SELECT round(sum(u) * sum(a) / count(*), 6)::DOUBLE AS est FROM (SELECT count(*) FILTER (role = 'user') AS u, count(*) FILTER (role = 'assistant') AS a FROM conversations GROUP BY conv_id)")(lambda s, d: s.createDataFrame([(round(estimate(_tag_graph(s, d, "chat", value_types=()), TWIGS["T7"][1]), 6),)], "est double"))
query("estimate_tag_T9", "SELECT round((SELECT count(*) FROM lineitem) * (SELECT count(*) FILTER (contains(p_name, 'ring')) / count(*) FROM part) * (SELECT count(*) FILTER (p_size BETWEEN 1 AND 10) / count(*) FROM part), 4)::DOUBLE AS est")(lambda s, d: s.createDataFrame([(round(estimate(_tag_graph(s, d, "catalog", value_paths=["part/name", "part/size"], q=4), "//part[name contains 'ring'][size in 1..10]/sale"), 4),)], "est double"))
query("estimate_reference_struct", "SELECT sum(k * k)::DOUBLE AS est FROM (SELECT count(*) AS k FROM lineitem GROUP BY l_partkey)")(lambda s, d: s.createDataFrame([(round(estimate(reference_graph(Forest("catalog", s, d), value_types=()), "//part{/sale, /sale}"), 3),)], "est double"))


@query("independence_worked_example", "SELECT round((SELECT count(*) FILTER (round(l_quantity) BETWEEN 1 AND 10) FROM lineitem) * (SELECT count(s_name) FROM supplier) / (SELECT count(*) FROM nation), 4)::DOUBLE AS est")
def _(s, d):
    """Two branches below a nation, one with a predicate: averages and selectivity multiply."""
    g = _tag_graph(s, d, "trade", value_types=("NUM",), value_paths=["line/qty"])
    return s.createDataFrame([(round(estimate(g, "//nation{/customer/order/line/qty[in 1..10], /supplier/name}"), 4),)], "est double")


_LINES = "WITH o AS (SELECT count(*) AS o FROM orders), l AS (SELECT count(*) AS l, count(*) FILTER (round(l_discount * 100) >= 9) / count(*) AS s FROM lineitem), t AS (SELECT count(DISTINCT l_orderkey) AS truth FROM lineitem WHERE round(l_discount * 100) >= 9)"


@query("branch_probability_modes", f"{_LINES} SELECT 'complement' AS mode, round(o * CASE WHEN l / o <= 1 THEN l / o * s ELSE 1 - pow(1 - s, l / o) END, 4)::DOUBLE AS est, truth::BIGINT AS truth FROM o, l, t UNION ALL SELECT 'capped', round(o * least(1, l / o * s), 4), truth FROM o, l, t")
def _(s, d):
    f = Forest("trade", s, d)
    g, truth = _tag_graph(s, d, "trade", value_paths=["line/discount"]), exact_count(f, TWIGS["T4"][1]).first()[0]
    return s.createDataFrame([(m, round(float(estimate(g, TWIGS["T4"][1], m)), 4), truth) for m in ("complement", "capped")], "mode string, est double, truth bigint")


_FRAGMENTED = "//order{/line[qty in 10..20], /line}"


@query("optimizer_fragments", f"WITH o AS (SELECT count(*) AS o FROM orders), l AS (SELECT count(*) AS l, {_QTY} AS s FROM lineitem), k AS (SELECT count(l_orderkey) AS n, count(*) FILTER (l_quantity BETWEEN 10 AND 20) AS q FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey) SELECT '' AS fragment, o::DOUBLE AS est, o::BIGINT AS truth FROM o UNION ALL SELECT 'line?', round(l * s, 4), (SELECT sum(q) FROM k)::BIGINT FROM l UNION ALL SELECT 'line', l, (SELECT sum(n) FROM k)::BIGINT FROM l UNION ALL SELECT 'line? line', round(l * l / o * s, 4), (SELECT sum(n * q) FROM k)::BIGINT FROM o, l")
def _(s, d):
    """Every connected part of a twig that an optimizer may ask for; `?` marks a child with a condition."""
    f = Forest("trade", s, d)
    g = _tag_graph(s, d, "trade", value_paths=["line/qty"])
    name = lambda x: " ".join(c.tag + "?" * bool(c.branches) for c in x.children)
    return s.createDataFrame([(name(x), round(float(estimate(g, x)), 4), exact_count(f, x).first()[0]) for x in fragments(parse(_FRAGMENTED))], "fragment string, est double, truth bigint")


#: A fixed workload of structural twigs with tag-synopsis estimates, whose errors SQL can follow.
_W = ("WITH w1 AS (SELECT 1 AS qid, 'Struct' AS qclass, (SELECT count(*) FROM lineitem)::BIGINT AS truth, (SELECT count(*) FROM lineitem)::DOUBLE AS est "
      "UNION ALL SELECT 2, 'Struct', (SELECT sum(k * k) FROM (SELECT count(*) AS k FROM lineitem GROUP BY l_partkey))::BIGINT, ((SELECT count(*) FROM lineitem)::DOUBLE * (SELECT count(*) FROM lineitem) / (SELECT count(*) FROM part)) "
      "UNION ALL SELECT 3, 'Numeric', (SELECT count(*) FROM part WHERE p_size BETWEEN 1 AND 10)::BIGINT, (SELECT count(*) FROM part WHERE p_size BETWEEN 1 AND 10)::DOUBLE "
      "UNION ALL SELECT 4, 'Numeric', (SELECT count(*) FROM part JOIN lineitem ON l_partkey = p_partkey WHERE p_size BETWEEN 3 AND 4)::BIGINT, (SELECT count(*) FROM lineitem) * (SELECT count(*) FILTER (p_size BETWEEN 3 AND 4) / count(*) FROM part)), "
      "w2 AS (SELECT 4 + k AS qid, 'Numeric' AS qclass, (SELECT count(*) FROM part JOIN lineitem ON l_partkey = p_partkey WHERE p_size = k AND round(l_quantity) = 1)::BIGINT AS truth, (SELECT count(*) FROM lineitem) * (SELECT count(*) FILTER (p_size = k) / count(*) FROM part) * (SELECT count(*) FILTER (round(l_quantity) = 1) / count(*) FROM lineitem) AS est FROM range(1, 21) AS r(k)), "
      "w AS (SELECT * FROM w1 UNION ALL SELECT * FROM w2), "
      "sb AS (SELECT min(truth) AS s FROM (SELECT truth, row_number() OVER (ORDER BY truth) AS r, count(*) OVER () AS n FROM w) WHERE r >= ceil(0.1 * n)), e AS (SELECT *, abs(truth - est) / greatest(truth, s, 1) AS err FROM w, sb)")  # fmt: skip


def _workload(s, d) -> DataFrame:
    f, g = Forest("catalog", s, d), _tag_graph(s, d, "catalog", value_types=("NUM",))
    twigs = [("Struct", "//part/sale"), ("Struct", "//part{/sale, /sale}"), ("Numeric", "//part[size in 1..10]"), ("Numeric", "//part[size in 3..4]/sale")]
    twigs += [("Numeric", f"//part[size = {k}]/sale[qty = 1]") for k in range(1, 21)]  # small counts
    rows = [(i, c, n, float(estimate(g, t))) for i, ((c, t), n) in enumerate(zip(twigs, _truths(twigs, lambda t: exact_count(f, t)), strict=True), 1)]
    return s.createDataFrame(rows, "qid int, qclass string, truth bigint, est double")


query("sanity_bound", f"{_W} SELECT s FROM sb")(lambda s, d: measure.sanity_bound(_workload(s, d)))
query("relative_error_by_class", f"{_W} SELECT coalesce(qclass, 'Overall') AS qclass, count(*)::BIGINT AS n, round(avg(err), 6) AS err FROM e GROUP BY ROLLUP (qclass)")(lambda s, d: measure.error_report(_workload(s, d)).withColumn("err", F.round("err", 6)))
query("workload_profile", f"{_W} SELECT CASE WHEN qclass = 'Struct' THEN 'structural' ELSE 'predicates' END AS kind, count(*)::BIGINT AS n, round(avg(truth), 6)::DOUBLE AS mean_truth FROM w GROUP BY 1")(lambda s, d: measure.workload_profile(_workload(s, d)).withColumn("mean_truth", F.round("mean_truth", 6)))
query("low_count_error", f"{_W} SELECT qclass, count(*)::BIGINT AS n, round(avg(abs(truth - est)), 6) AS err FROM e WHERE truth < s GROUP BY 1")(lambda s, d: measure.low_count_error(_workload(s, d)).withColumn("err", F.round("err", 6)))


#: Twigs of an accuracy experiment, and the steps in which the structural budget falls to the tag synopsis.
_TWIGS, _NEGATIVE, _STEPS = 200, 50, 5
_STRUCTURE, _VALUES = 50_000, 150_000  # bytes of the largest budgets

#: Digests of an experiment: paths with at least one of each type, and how detailed the reference is.
_PATHS: dict[str, dict] = {
    "trade": {"quantise": "log2", "paths": "label", "value_paths": ["nation/name", "customer/segment", "supplier/balance", "order/total", "order/date", "order/priority", "line/qty", "line/price", "line/flag"]},
    "catalog": {"value_paths": ["part/name", "part/kind", "part/size", "part/price", "sale/qty", "sale/price", "sale/ship"]},
    "corpus": {"value_paths": ["doc/body", "doc/source", "doc/lang", "doc/chars", "mark/quality"]},
    "chat": {"value_paths": ["user/text", "assistant/text", "user/seq", "assistant/seq"]},
    "web": {"value_tags": ["title", "h1", "a", "p", "footer"]},
    "clicks": {"value_paths": ["purchase/value", "click/k", "view/when", "click/value"]},
}

#: Forests of whose values only numbers are summarised.
_NUMBERS = ("clicks",)


def _truths(twigs, count: Callable) -> list[int]:
    """The exact counts, a few jobs at a time."""
    with ThreadPoolExecutor(8) as pool:
        return list(pool.map(lambda x: count(x[1]).first()[0], twigs))


def _subject(s, d, forest: str):
    """The reference of an experiment, and a function for the exact counts of its twigs."""
    if forest != "web":
        f = Forest(forest, s, d)
        return reference_graph(f, **_PATHS[forest]), lambda twigs: exact_counts(f, [t for _, t in twigs])
    ensure_folder(s)
    e, depth = _web(s, d)
    return reference_tall(e, depth, **_PATHS[forest]), lambda twigs: exact_counts_tall(e, [t for _, t in twigs], depth)


def _budgets(ref: SynopsisGraph) -> list[tuple[int, int]]:
    """Structure from 50 KB, or the whole reference if that is less, down to 0. Values: 150 KB, or half of what can be saved if that is less, beside the
    0/1 vectors of text digests, which no step makes smaller."""
    top, fixed = min(_STRUCTURE, ref.structure_bytes()), ref.lossless_bytes()
    return [(top * i // _STEPS, fixed + min(_VALUES, (ref.value_bytes() - fixed) // 2)) for i in range(_STEPS + 1)]


@lru_cache(maxsize=1)
def _reference(forest: str, d: str, app: str) -> tuple[SynopsisGraph, Callable]:
    """Reference and function for exact counts of an experiment; only the last one's are held."""
    return _subject(SparkSession.getActiveSession(), d, forest)


def _referenced(forest: str, d: str) -> tuple[SynopsisGraph, Callable]:
    return _reference(forest, d, SparkSession.getActiveSession().sparkContext.applicationId)


@lru_cache(maxsize=1)
def _positive(forest: str, d: str, app: str) -> list:
    if forest in _NUMBERS:  # the same twigs as from the reference, which then need not fit the driver
        return workloads.positive(StoredReference(Forest(forest, SparkSession.getActiveSession(), d), **_PATHS[forest]), _TWIGS)
    return workloads.positive(_reference(forest, d, app)[0], _TWIGS)


def _drawn(forest: str, d: str) -> list:
    """Positive twigs of an experiment."""
    return _positive(forest, d, SparkSession.getActiveSession().sparkContext.applicationId)


@lru_cache(maxsize=32)
def _profile(forest: str, d: str) -> tuple:
    """(clusters, valued, structure bytes, value bytes, elements) of a reference; twigs, builds and truths play no part."""
    if forest != "web":
        return reference_sizes(Forest(forest, SparkSession.getActiveSession(), d), **_PATHS[forest])
    return _sizes(_referenced(forest, d)[0])


def _sizes(ref: SynopsisGraph) -> tuple:
    return len(ref.label), sum(v != "NIL" for v in ref.vtype.values()), ref.structure_bytes(), ref.value_bytes(), sum(ref.cnt.values())


@lru_cache(maxsize=32)
def _counted(forest: str, d: str) -> list[tuple[int, str, int]]:
    """(qid, class, true count) of an experiment's twigs; builds play no part."""
    twigs = _drawn(forest, d)
    if forest == "web":
        count = _referenced(forest, d)[1]
    else:
        count = lambda twigs: exact_counts(Forest(forest, SparkSession.getActiveSession(), d), [t for _, t in twigs])
    return [(i, c, n) for i, ((c, _), n) in enumerate(zip(twigs, count(twigs), strict=True))]


class _Builds:
    """The builds of one experiment, largest structure first, each made when it is asked for and kept: budgets, report, sizes and estimates."""

    def __init__(self, forest: str, d: str, loss: str):
        ref, twigs = _referenced(forest, d)[0], _drawn(forest, d)
        self.made: list[tuple] = []
        self._rest = self._run(ref, twigs, workloads.negative(ref, _NEGATIVE), loss)

    @staticmethod
    def _run(ref, twigs, negative, loss):
        for b_struct, b_value, g, report in building.series(ref, _budgets(ref), loss=loss, spark=SparkSession.getActiveSession()):
            buckets = sum(len(x.buckets) for x in g.digest.values() if isinstance(x, Histogram))
            yield b_struct, b_value, report, len(g.label), buckets, [float(estimate(g, t)) for _, t in twigs], [(c, float(estimate(g, t))) for c, t in negative]

    def first(self) -> tuple:
        if not self.made:
            self.made.append(next(self._rest))
        return self.made[0]

    def all(self) -> list[tuple]:
        self.made += self._rest
        return self.made


@lru_cache(maxsize=1)
def _builds(forest: str, d: str, loss: str = "local") -> _Builds:
    return _Builds(forest, d, loss)


@lru_cache(maxsize=32)
def _measured(forest: str, d: str, loss: str = "local") -> dict:
    """One whole experiment, kept for the queries that report on it: its twigs with true counts, and per budget sizes and estimates."""
    builds = _builds(forest, d, loss).all()
    return {"twigs": _counted(forest, d), "reference": _sizes(_referenced(forest, d)[0]), "builds": builds}


def _estimates(s, twigs: list, build: tuple) -> DataFrame:
    return s.createDataFrame([(*row, e) for row, e in zip(twigs, build[5], strict=True)], "qid int, qclass string, truth bigint, est double")


def _curve(s, d, forest: str, loss="local") -> DataFrame:
    """(b_struct, structure_bytes, value_bytes, clusters, buckets, qclass, n, err): mean relative errors per class at falling structural budgets."""
    m, out = _measured(forest, d, loss), None
    for b in m["builds"]:
        lits = {"b_struct": b[0], "structure_bytes": b[2]["structure_bytes"], "value_bytes": b[2]["value_bytes"], "clusters": b[3], "buckets": b[4]}
        one = measure.error_report(_estimates(s, m["twigs"], b)).select(*[F.lit(v).cast("bigint").alias(k) for k, v in lits.items()], "qclass", "n", F.round("err", 6).alias("err"))
        out = one if out is None else out.unionByName(one)
    return out


for _f in _PATHS:
    query(f"error_curve_{_f}")(lambda s, d, f=_f: _curve(s, d, f))
    query(f"low_count_error_{_f}")(lambda s, d, f=_f: measure.low_count_error(_estimates(s, _counted(f, d), _builds(f, d).first())))
    query(f"workload_profile_{_f}")(lambda s, d, f=_f: measure.workload_profile(s.createDataFrame(_counted(f, d), "qid int, qclass string, truth bigint")))
    query(f"forest_profile_{_f}")(lambda s, d, f=_f: s.createDataFrame([_profile(f, d)], "clusters bigint, valued bigint, structure_bytes bigint, value_bytes bigint, elements bigint"))
    query(f"negative_estimates_{_f}")(lambda s, d, f=_f: measure.negative_report(s.createDataFrame([(b[0], i, c, e) for b in _builds(f, d).all() for i, (c, e) in enumerate(b[6])], "b_struct bigint, qid int, qclass string, est double")))
    query(f"build_{_f}")(lambda s, d, f=_f: s.createDataFrame([(b[0], b[1], b[2]["phase_a"]["merges"], b[2]["phase_b"]["steps"], b[2]["structure_bytes"], b[2]["value_bytes"], b[3]) for b in _builds(f, d).all()], "b_struct bigint, b_value bigint, merges bigint, steps bigint, structure_bytes bigint, value_bytes bigint, clusters bigint"))
for _f in ("catalog", "web", "trade"):
    query(f"error_curve_{_f}_global")(lambda s, d, f=_f: _curve(s, d, f, "global"))


@query("budget_interaction_catalog")
def _(s, d):
    """(b_struct, buckets, err): fewer clusters leave more buckets to each histogram, so the numeric error may fall with the structure."""
    return _curve(s, d, "catalog").where("qclass = 'Numeric'").select("b_struct", "clusters", "buckets", "err")


@query("rare_term_errors", f"{_DIC}, n AS (SELECT count(text) AS k FROM documents), r AS (SELECT term, df, row_number() OVER (ORDER BY df DESC, term) AS r FROM dic), a AS (SELECT avg(df) FILTER (r > 200) AS a FROM r), w AS (SELECT df, a FROM r, a WHERE df <= 3 AND r > 200) SELECT count(*)::BIGINT AS terms, round(avg(abs(df - a) / df), 6)::DOUBLE AS relative, round(avg(abs(df - a)), 6)::DOUBLE AS absolute FROM w")
def _(s, d):
    """Keyword twigs //body[has_terms(t)] of all terms in at most 3 texts: a large relative error of a small absolute one."""
    docs = read(s, d, "documents")
    v = docs.select(F.lit("body").alias("cid"), F.col("text").alias("value"))
    digest = value_digests(v, "TXT")["body"]
    est = digest.average * docs.where("text IS NOT NULL").count()  # what the digest answers for any term outside its head
    w = dictionary(docs, "text").where((F.col("df") <= 3) & (F.col("tid") > len(digest.head)))
    off = F.abs(F.col("df") - F.lit(est))
    return w.agg(F.count(F.lit(1)).alias("terms"), F.round(F.avg(off / F.col("df")), 6).alias("relative"), F.round(F.avg(off), 6).alias("absolute"))


#: Options of the builds of the ablations, and of the digests that some start from.
_ABLATIONS: dict[str, dict] = {"local": {}, "global": {"loss": "global"}, "structure": {"loss": "structure"}, "value": {"loss": "value"}, "mean": {"loss": "mean"}, "random": {"order": "random"}, "pool 200 / 100": {"pool_max": 200, "pool_min": 100}, "b = 8": {"step": 8}}
_DIGESTS: dict[str, dict] = {"closure prefix": {"closure": "prefix"}, "wavelets": {"numbers": "wavelet"}, "samples": {"numbers": "sample"}}


@query("ablations_catalog")
def _(s, d):
    """(variant, err): overall error at half of the structure and of the values under each loss, order, closure, branch rule, pool size and value digest."""
    f = Forest("catalog", s, d)
    plain, *others = reference_graphs(f, [{}, *_DIGESTS.values()], **_PATHS["catalog"])
    twigs = workloads.positive(plain, 100)
    truth = exact_counts(f, [t for _, t in twigs])
    bound = sorted(truth)[max(0, -(-len(truth) // 10) - 1)]
    error = lambda g, mode="complement": sum(abs(n - estimate(g, t, mode)) / max(n, bound, 1) for (_, t), n in zip(twigs, truth, strict=True)) / len(twigs)
    b_struct, b_value = plain.structure_bytes() // 2, plain.value_bytes() // 2
    jobs = [(0, name, options) for name, options in _ABLATIONS.items()] + [(i, name, {}) for i, name in enumerate(_DIGESTS, 1)]

    def run(job: tuple) -> list[tuple]:
        i, name, options = job
        g, _ = make(pickle.loads(refs.value)[i], b_struct, b_value, **options)
        return [(name, round(error(g), 6))] + ([("branches capped", round(error(g, "capped"), 6))] if name == "local" else [])

    make = building.build
    refs = s.sparkContext.broadcast(cloudpickle.dumps([plain, *others]))
    rows = s.sparkContext.parallelize(jobs, len(jobs)).flatMap(run).collect()  # the builds do not depend on each other
    refs.unpersist()
    rows.append(("tags only", round(error(baselines.tag_only(f, b_value, value_paths=_PATHS["catalog"]["value_paths"])), 6)))
    rows.append(("reference", round(error(plain), 6)))
    return s.createDataFrame(rows, "variant string, err double")


@query("build_auto_catalog")
def _(s, d):
    f = Forest("catalog", s, d)
    ref = reference_graph(f, **_PATHS["catalog"])
    twigs = workloads.positive(ref, _TWIGS)
    twigs = list(zip((t for _, t in twigs), exact_counts(f, [t for _, t in twigs]), strict=True))
    error = lambda g: sum(abs(estimate(g, t) - n) / max(n, 1) for t, n in twigs) / len(twigs)
    g, share = building.build_auto(ref, (ref.structure_bytes() + ref.value_bytes()) // 2, error)
    return s.createDataFrame([(share, g.structure_bytes(), g.value_bytes(), float(error(g)))], "share double, structure_bytes bigint, value_bytes bigint, err double")


_ALL = ("trade", "catalog", "corpus", "chat", "clicks", "quiz")


@query("forest_elements", " UNION ALL ".join(f"SELECT '{f}' AS forest, sum(n)::BIGINT AS elements, (sum(n) FILTER (vtype <> 'NIL'))::BIGINT AS valued, count(DISTINCT lpath)::BIGINT AS paths FROM ({_count_sql(f)})" for f in _ALL))
def _(s, d):
    """Elements, valued elements and label paths of every forest."""
    one = lambda f: synopsis.tag_counts(Forest(f, s, d)).agg(F.lit(f).alias("forest"), F.sum("n").alias("elements"), F.sum(F.when(F.col("vtype") != "NIL", F.col("n"))).alias("valued"), F.count_distinct("lpath").alias("paths"))
    return reduce(DataFrame.unionByName, map(one, _ALL))


# ---------------------------------------------------------------- aggregates, as-of, streams

for _name, _spark, _clause in (("cube_elements", "cube", "CUBE"), ("rollup_elements", "rollup", "ROLLUP")):

    @query(_name, f"SELECT o_orderstatus AS status, o_orderpriority AS priority, count(*)::BIGINT AS n, grouping_id(o_orderstatus, o_orderpriority)::BIGINT AS gid FROM orders GROUP BY {_clause} (o_orderstatus, o_orderpriority)")
    def _(s, d, how=_spark):
        o = Forest("trade", s, d).wide("order", ("status", "priority"))
        return getattr(o, how)("status", "priority").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("bigint").alias("gid"))


query("session_tree_clicks", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), k AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, floor(epoch(min(ts)))::BIGINT AS session_start, count(*)::BIGINT AS n FROM k GROUP BY user_id, k")(lambda s, d: streaming.sessions(streaming.events(read(s, d, "events"))).select("user_id", "session_start", "n"))
query("tumbling_digest_clicks", "SELECT epoch(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT AS window_start, event_type, floor(value / 50)::BIGINT AS bucket, count(*)::BIGINT AS n FROM events GROUP BY 1, 2, 3")(lambda s, d: streaming.windowed_digest(streaming.events(read(s, d, "events")), "1 hour"))
query("sliding_digest_clicks", "SELECT epoch(time_bucket(INTERVAL 30 MINUTE, ts))::BIGINT - k * 1800 AS window_start, event_type, floor(value / 50)::BIGINT AS bucket, count(*)::BIGINT AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1, 2, 3")(lambda s, d: streaming.windowed_digest(streaming.events(read(s, d, "events")), "1 hour", "30 minutes"))
query("asof_previous_event", "SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev_id FROM events")(lambda s, d: read(s, d, "events").select("event_id", F.lag("event_id").over(W.partitionBy("user_id").orderBy("ts", "event_id")).alias("prev_id")))


@query("grouping_sets_elements", "SELECT o_orderstatus AS status, o_orderpriority AS priority, count(*)::BIGINT AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def _(s, d):
    o = Forest("trade", s, d).wide("order", ("status", "priority"))
    status, priority = F.col("status"), F.col("priority")
    return o.groupingSets([[status], [priority], []], status, priority).agg(F.count(F.lit(1)).alias("n"))


@query("late_events_kept", "SELECT count(*) FILTER (ts >= top - INTERVAL 10 MINUTE)::BIGINT AS kept, count(*) FILTER (ts < top - INTERVAL 10 MINUTE)::BIGINT AS dropped FROM (SELECT ts, max(ts) OVER (ORDER BY hour, (event_id * 7919) % 10007, event_id ROWS UNBOUNDED PRECEDING) AS top FROM (SELECT *, date_trunc('hour', ts) AS hour FROM events))")
def _(s, d):
    # events arrive shuffled within the hour; the running maximum is taken per hour and carried over hours
    e = streaming.events(read(s, d, "events")).select("event_id", "ts", F.date_trunc("hour", "ts").alias("hour"), ((F.col("event_id") * 7919) % 10007).alias("o"))
    hours = e.groupBy("hour").agg(F.max("ts").alias("m"))
    hours = hours.select(F.col("hour").alias("h"), F.max("m").over(W.orderBy("hour").rowsBetween(W.unboundedPreceding, -1)).alias("before"))
    own = F.max("ts").over(W.partitionBy("hour").orderBy("o", "event_id").rowsBetween(W.unboundedPreceding, 0))
    x = e.withColumn("own", own).join(hours, F.col("hour") == F.col("h")).withColumn("top", F.greatest("own", "before"))
    late = F.col("ts") < F.col("top") - F.expr("INTERVAL 10 MINUTES")
    return x.agg(F.count(F.when(~late, 1)).alias("kept"), F.count(F.when(late, 1)).alias("dropped"))


_FAN = "WITH k AS (SELECT p_partkey, count(l_partkey) AS n FROM part LEFT JOIN lineitem ON l_partkey = p_partkey GROUP BY 1)"


@query("tightness_parts", f"{_FAN} SELECT 'part' AS src, 'sale' AS dst, round(sum(n * n) / count(*) - (sum(n) / count(*)) * (sum(n) / count(*)), 6)::DOUBLE AS variance FROM k")
def _(s, d):
    f = Forest("catalog", s, d)
    part = f.wide("part", ()).select(F.concat(F.lit("p"), F.col("eid")).alias("eid"), F.lit("db").alias("pid"), F.lit("part").alias("cid"))
    sale = f.wide("sale", ()).select(F.lit(None).cast("string").alias("eid"), F.concat(F.lit("p"), F.col("pid")).alias("pid"), F.lit("sale").alias("cid"))
    return tightness(part.unionByName(sale)).withColumn("variance", F.round("variance", 6))


def _web(s, d):
    e = page_elements(read(s, d, "pages"), top=True).checkpoint()
    return e, e.agg(F.max("depth")).first()[0]


@query("tightness_probes", "WITH k AS (SELECT p_size AS v, (SELECT count(*) FROM lineitem WHERE l_partkey = p_partkey) AS n FROM part), a AS (SELECT count(*) AS m FROM k), h AS (SELECT DISTINCT v AS h FROM k), x AS (SELECT h, sum(CASE WHEN v <= h THEN n ELSE 0 END) AS s, sum(CASE WHEN v <= h THEN n * n ELSE 0 END) AS ss FROM k, h GROUP BY 1) SELECT count(*)::BIGINT AS probes, round(sum(ss / m - (s / m) * (s / m)), 3)::DOUBLE AS variance FROM x, a")
def _(s, d):
    """How far the answers of part[size <= h]/sale differ among parts, over all h."""
    f = Forest("catalog", s, d)
    n = f.wide("sale", ()).groupBy("pid").agg(F.count(F.lit(1)).alias("k"))
    p = f.wide("part", ("size",))
    x = p.join(n, p["eid"] == n["pid"], "left").select("size", F.coalesce("k", F.lit(0)).alias("n"))
    return probe_tightness(x, "size", "n").withColumn("variance", F.round("variance", 3))


@query("lateral_top_sales", "SELECT p_partkey, rank, price FROM (SELECT p_partkey, row_number() OVER (PARTITION BY p_partkey ORDER BY l_extendedprice DESC)::INTEGER AS rank, round(l_extendedprice * 100)::BIGINT AS price FROM part JOIN lineitem ON l_partkey = p_partkey) WHERE rank <= 3")
def _(s, d):
    f = Forest("catalog", s, d)
    x = f.wide("sale", ("price",)).withColumn("rank", F.row_number().over(W.partitionBy("pid").orderBy(F.desc("price")))).where("rank <= 3")
    p = f.wide("part", ())
    return p.join(x, p["eid"] == x["pid"]).select(p["eid"].alias("p_partkey"), "rank", "price")


@query("sketch_bounds", "SELECT unnest(['distinct terms', 'median price']) AS sketch, true AS within")
def _(s, d):
    """Sketches against exact answers: HyperLogLog within 5 %, a quantile sketch within 2 % of rank."""
    terms_ = postings(read(s, d, "documents"), [], "text")
    a = terms_.agg(F.approx_count_distinct("term", 0.02).alias("e"), F.count_distinct("term").alias("t")).select(F.lit("distinct terms").alias("sketch"), (F.abs(F.col("e") - F.col("t")) <= 0.05 * F.col("t")).alias("within"))
    line = Forest("trade", s, d).wide("line", ("price", "qty"))
    m = line.agg(F.expr("kll_sketch_get_quantile_bigint(kll_sketch_agg_bigint(price), 0.5D)")).first()[0]
    b = line.agg(F.avg((F.col("price") <= m).cast("double")).alias("r")).select(F.lit("median price").alias("sketch"), (F.abs(F.col("r") - 0.5) <= 0.02).alias("within"))
    return a.unionByName(b)


@query("fused_digest_udaf", "SELECT CASE WHEN p_size <= 25 THEN 'small' ELSE 'large' END AS grp, count(*)::BIGINT AS n, round(count(*) FILTER (p_retailprice < 950) / count(*), 6)::DOUBLE AS sel FROM part GROUP BY 1")
def _(s, d):
    """Digests of part sizes, one a size, fused within groups by an aggregate over Arrow batches: mass and a selectivity of the fused histograms."""
    import pandas as pd

    f = Forest("catalog", s, d)
    v = f.wide("part", ("size", "price")).groupBy("size", "price").agg(F.count(F.lit(1)).alias("n"))
    v = v.withColumn("grp", F.when(F.col("size") <= 25, "small").otherwise("large"))

    def fuse(part: pd.DataFrame) -> pd.DataFrame:
        trees = [Histogram(tuple((int(p), int(p), float(n)) for p, n in sorted(zip(x["price"], x["n"], strict=True)))) for _, x in part.groupby("size")]
        one = reduce(lambda a, b: a.fuse(a.total, b, b.total), trees)
        return pd.DataFrame({"grp": [part["grp"].iloc[0]], "n": [int(one.total)], "sel": [round(one.selectivity(Pred("in", [None, 94_999])), 6)]})

    return v.groupBy("grp").applyInPandas(fuse, "grp string, n bigint, sel double")
