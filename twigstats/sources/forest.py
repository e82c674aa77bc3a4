"""Relational tables seen as forests of typed elements.

A forest is a tree of tags below the root `db`. Every row of a tag's table is an element; its leaf columns are value elements with the
row as parent (a null leaf is an absent element). The wide layout keeps leaves inline, so the scan prunes and pushes
down; the tall layout has a row per element.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

ROOT = "db"


@dataclass(frozen=True)
class NumericDomain:
    """Integer domain of a numeric leaf: round((value - low) * scale)."""

    low: float = 0.0
    scale: float = 1.0

    def encode(self, column: Column) -> Column:
        return F.round((column.cast("double") - F.lit(self.low)) * F.lit(self.scale)).cast("bigint")

    def decode(self, column: Column) -> Column:
        return column.cast("double") / F.lit(self.scale) + F.lit(self.low)


@dataclass(frozen=True)
class Leaf:
    tag: str
    expr: str  # SQL over the table; integer for NUM
    vtype: str  # NUM, STR or TXT


@dataclass(frozen=True)
class Tag:
    name: str
    table: str
    parent: str
    pkey: str | None = None  # SQL of the parent's key; None below the root
    key: str | None = None  # SQL of the own key; None if no other tag refers to it
    where: str | None = None
    leaves: tuple[Leaf, ...] = ()
    distinct: bool = False  # one element per distinct key


@dataclass(frozen=True)
class ForestSpec:
    name: str
    tags: tuple[Tag, ...] = field(default=())

    def tag(self, name: str) -> Tag | None:
        return next((t for t in self.tags if t.name == name), None)

    def children(self, name: str) -> list[Tag]:
        return [t for t in self.tags if t.parent == name]

    def path(self, name: str) -> list[str]:
        return [] if name == ROOT else [*self.path(self.tag(name).parent), name]

    def vtypes(self) -> dict[str, str]:
        return {t.name: "NIL" for t in self.tags} | {x.tag: x.vtype for t in self.tags for x in t.leaves} | {ROOT: "NIL"}


def _n(tag: str, expr: str) -> Leaf:
    return Leaf(tag, f"cast(round({expr}) as bigint)", "NUM")


def _s(tag: str, column: str) -> Leaf:
    return Leaf(tag, column, "STR")


def _days(tag: str, column: str) -> Leaf:
    return Leaf(tag, f"cast(datediff({column}, date'1995-01-01') as bigint)", "NUM")


_EVENTS = ("click", "view", "purchase", "signup", "error")
_ROLES = ("system", "user", "assistant")

FORESTS: dict[str, ForestSpec] = {
    f.name: f
    for f in [
        ForestSpec("trade", (
            Tag("region", "region", ROOT, key="r_regionkey", leaves=(_s("name", "r_name"),)),
            Tag("nation", "nation", "region", "n_regionkey", "n_nationkey", leaves=(_s("name", "n_name"),)),
            Tag("customer", "customer", "nation", "c_nationkey", "c_custkey", leaves=(_s("name", "c_name"), _s("segment", "c_mktsegment"), _n("balance", "c_acctbal * 100 + 100000"))),
            Tag("supplier", "supplier", "nation", "s_nationkey", leaves=(_s("name", "s_name"), _n("balance", "s_acctbal * 100 + 100000"))),
            Tag("order", "orders", "customer", "o_custkey", "o_orderkey", leaves=(_s("status", "o_orderstatus"), _s("priority", "o_orderpriority"), _n("total", "o_totalprice * 100"), _days("date", "o_orderdate"))),
            Tag("line", "lineitem", "order", "l_orderkey", leaves=(_n("qty", "l_quantity"), _n("price", "l_extendedprice * 100"), _n("discount", "l_discount * 100"), _n("tax", "l_tax * 100"), _s("flag", "l_returnflag"), _s("lstatus", "l_linestatus"), _days("ship", "l_shipdate"))),
        )),
        ForestSpec("catalog", (
            Tag("part", "part", ROOT, key="p_partkey", leaves=(_s("name", "p_name"), _s("brand", "p_brand"), _s("kind", "p_type"), _n("size", "p_size"), _n("price", "p_retailprice * 100"))),
            Tag("sale", "lineitem", "part", "l_partkey", leaves=(_n("qty", "l_quantity"), _n("price", "l_extendedprice * 100"), _days("ship", "l_shipdate"))),
        )),
        ForestSpec("corpus", (
            Tag("doc", "documents", ROOT, key="doc_id", leaves=(_s("lang", "lang"), _s("source", "source"), _n("chars", "n_chars"), Leaf("body", "text", "TXT"))),
            Tag("mark", "labels", "doc", "doc_id", leaves=(_n("quality", "quality"), _n("toxic", "toxic"))),
        )),
        ForestSpec("chat", (
            Tag("conv", "conversations", ROOT, key="conv_id", distinct=True),
            *[Tag(r, "conversations", "conv", "conv_id", where=f"role = '{r}'", leaves=(_n("seq", "turn"), Leaf("text", "text", "TXT"))) for r in _ROLES],
        )),
        ForestSpec("clicks", (
            Tag("user", "events", ROOT, key="user_id", distinct=True),
            *[Tag(e, "events", "user", "user_id", where=f"event_type = '{e}'", leaves=(_n("value", "value * 100"), Leaf("when", "cast(unix_seconds(cast(ts as timestamp)) - 1704067200 as bigint)", "NUM"), Leaf("k", "cast(get_json_object(props, '$.k') as bigint)", "NUM"))) for e in _EVENTS],
        )),
        ForestSpec("quiz", (Tag("item", "benchmark", ROOT, key="item_id", leaves=(Leaf("text", "text", "TXT"),)),)),
        ForestSpec("vectors", (Tag("vec", "embeddings", ROOT, key="vec_id", leaves=(_n("class", "label"),)),)),
    ]
}


class Forest:
    """A spec over the tables of one directory (or given frames)."""

    def __init__(self, spec: ForestSpec | str, spark: SparkSession, sf_dir: str = "", tables: dict[str, DataFrame] | None = None):
        self.spec = FORESTS[spec] if isinstance(spec, str) else spec
        self.spark, self.sf_dir, self.tables = spark, sf_dir, dict(tables or {})

    def table(self, name: str) -> DataFrame:
        if name not in self.tables:  # finding a file's schema is a job
            self.tables[name] = self.spark.read.parquet(f"{self.sf_dir}/{name}.parquet")
        return self.tables[name]

    def wide(self, name: str, leaves: tuple[str, ...] | None = None) -> DataFrame:
        """Elements of a tag: eid (null without key), pid (null below the root) and the leaf columns asked for (default all)."""
        t = self.spec.tag(name)
        d = self.table(t.table)
        if t.where:
            d = d.where(t.where)
        lit_null = F.lit(None).cast("bigint")
        cols = [F.expr(t.key).alias("eid") if t.key else lit_null.alias("eid"), F.expr(t.pkey).alias("pid") if t.pkey else lit_null.alias("pid")]
        d = d.select(*cols, *[F.expr(x.expr).alias(x.tag) for x in t.leaves if leaves is None or x.tag in leaves])
        return d.distinct() if t.distinct else d

    def tall(self) -> DataFrame:
        """One row per element: eid, pid, label, vtype, num, str, depth, lpath. Text leaves keep their text in str."""
        out = self.spark.createDataFrame([(ROOT, None, ROOT, "NIL", None, None, 0, ROOT)], "eid string, pid string, label string, vtype string, num bigint, str string, depth int, lpath string")
        for t in self.spec.tags:
            d = self.wide(t.name)
            if not t.key:  # rows may repeat, so they are numbered within their parent
                d = d.withColumn("eid", F.concat_ws(":", "pid", F.row_number().over(W.partitionBy("pid").orderBy(*[x.tag for x in t.leaves]))))
            path = self.spec.path(t.name)
            lpath = "/".join([ROOT, *path])
            eid = F.concat(F.lit(t.name + ":"), F.col("eid").cast("string"))
            pid = F.lit(ROOT) if t.parent == ROOT else F.concat(F.lit(t.parent + ":"), F.col("pid").cast("string"))
            null = F.lit(None)
            rows = [F.struct(eid.alias("eid"), pid.alias("pid"), F.lit(t.name).alias("label"), F.lit("NIL").alias("vtype"), null.cast("bigint").alias("num"), null.cast("string").alias("str"), F.lit(len(path)).alias("depth"), F.lit(lpath).alias("lpath"))]
            for x in t.leaves:
                num, text = (F.col(x.tag), null) if x.vtype == "NUM" else (null, F.col(x.tag))
                leaf = F.struct(F.concat(eid, F.lit("/" + x.tag)).alias("eid"), eid.alias("pid"), F.lit(x.tag).alias("label"), F.lit(x.vtype).alias("vtype"), num.cast("bigint").alias("num"), text.cast("string").alias("str"), F.lit(len(path) + 1).alias("depth"), F.lit(f"{lpath}/{x.tag}").alias("lpath"))
                rows.append(F.when(F.col(x.tag).isNotNull(), leaf))
            d = d.select(F.explode(F.filter(F.array(*rows), lambda r: r.isNotNull())).alias("r")).select("r.*")
            out = out.unionByName(d)
        return out


def infer_vtypes(df: DataFrame, columns: list[str], tau: float = 8) -> DataFrame:
    """(path, vtype) per column: NUM if every value casts to a number, TXT if the mean number of tokens exceeds tau, else STR; NIL
    for a column of nulls."""
    stats = df.select(*[F.struct(F.count(c).alias("n"), F.count(F.expr(f"try_cast(`{c}` as double)")).alias("k"), F.avg(F.size(F.split(F.col(c).cast("string"), r"[^\p{L}\p{N}]+"))).alias("t")).alias(c) for c in columns])
    one = lambda c: F.struct(F.lit(c).alias("path"), F.when(F.col(f"{c}.n") == 0, "NIL").when(F.col(f"{c}.n") == F.col(f"{c}.k"), "NUM").when(F.col(f"{c}.t") > tau, "TXT").otherwise("STR").alias("vtype"))
    return stats.select(F.explode(F.array(*[one(c) for c in columns])).alias("r")).select("r.*")
