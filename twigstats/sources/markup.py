"""Web pages as trees: a tolerant HTML reader inside Arrow batches."""

from __future__ import annotations

from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

VOID = {"br", "meta", "img", "hr", "input", "link"}
TYPES = {"title": "STR", "h1": "STR", "a": "STR", "p": "TXT", "footer": "TXT", "div": "TXT"}
SCHEMA = "page_id bigint, eid int, pid int, label string, vtype string, str string, depth int, lpath string"


class _Reader(HTMLParser):
    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.rows: list[list] = []
        self.open: list[int] = []

    def handle_starttag(self, tag, attrs) -> None:
        if tag == "p":
            at = [i for i, e in enumerate(self.open) if self.rows[e][1] == "p"]
            if at:
                del self.open[at[-1] :]
        up = self.open[-1] if self.open else -1
        path = (self.rows[up][3] if up >= 0 else "db/page") + "/" + tag
        self.rows.append([up, tag, [], path, path.count("/")])
        if tag not in VOID:
            self.open.append(len(self.rows) - 1)

    handle_startendtag = handle_starttag

    def handle_endtag(self, tag) -> None:
        at = [i for i, e in enumerate(self.open) if self.rows[e][1] == tag]
        if at:
            del self.open[at[-1] :]

    def handle_data(self, data) -> None:
        if self.open and self.rows[self.open[-1]][1] not in ("script", "style") and data.strip():
            self.rows[self.open[-1]][2].append(data.strip())


def elements(html: str | None) -> list[list]:
    """[parent, tag, texts, path, depth] in document order; null and broken pages give what can be read."""
    r = _Reader()
    r.feed(html or "")
    r.close()
    return r.rows


def parse_pages(pages: DataFrame) -> DataFrame:
    """One row per element of each page (page_id, html): eid and pid are numbers within the page, pid null below it."""

    def part(batches):
        for b in batches:
            out: list[list] = [[] for _ in range(8)]
            for page, html in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                for i, (up, tag, texts, path, depth) in enumerate(elements(html)):
                    vtype = TYPES.get(tag, "NIL")
                    for c, v in zip(out, (page, i, up if up >= 0 else None, tag, vtype, " ".join(texts) if vtype != "NIL" else None, depth, path), strict=True):
                        c.append(v)
            types = (pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.string(), pa.string(), pa.int32(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, types, strict=True)], names=["page_id", "eid", "pid", "label", "vtype", "str", "depth", "lpath"])

    return pages.select("page_id", "html").mapInArrow(part, SCHEMA)


def page_elements(pages: DataFrame, top: bool = False) -> DataFrame:
    """Tall elements of all pages below one root: eid, pid, label, vtype, num, str, depth, lpath. Includes each page and its url. top: also
    the page's eid, null for the root."""
    name = lambda c: F.concat_ws(":", "page_id", c)
    own = F.concat(F.lit("page:"), F.col("page_id").cast("string"))
    none = F.lit(None).cast("bigint").alias("num")
    e = parse_pages(pages)
    inner = e.select(own.alias("page"), name("eid").alias("eid"), F.when(F.col("pid").isNull(), own).otherwise(name("pid")).alias("pid"), "label", "vtype", none, "str", F.col("depth"), "lpath")
    page = pages.select(own.alias("eid"), F.lit("db").alias("pid"), F.lit("page").alias("label"), F.lit("NIL").alias("vtype"), none, F.lit(None).cast("string").alias("str"), F.lit(1).alias("depth"), F.lit("db/page").alias("lpath"))
    url = pages.where("url IS NOT NULL").select(F.concat(own, F.lit("/url")).alias("eid"), own.alias("pid"), F.lit("url").alias("label"), F.lit("STR").alias("vtype"), none, F.col("url").alias("str"), F.lit(2).alias("depth"), F.lit("db/page/url").alias("lpath"))
    root = pages.sparkSession.createDataFrame([("db", None, "db", "NIL", None, None, 0, "db")], "eid string, pid string, label string, vtype string, num bigint, str string, depth int, lpath string")
    if top:
        root, page, url, inner = root.withColumn("top", F.lit(None).cast("string")), page.withColumn("top", F.col("eid")), url.withColumn("top", F.col("pid")), inner.withColumn("top", F.col("page"))
    return root.unionByName(page).unionByName(url).unionByName(inner.select(root.columns))
