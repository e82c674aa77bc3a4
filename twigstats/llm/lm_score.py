"""Operator 2: stupid-backoff language-model scores, computed relationally.

A document's words are scored by the n-gram counts of all other documents: log of count(n-gram) / count(its context) at
the longest n-gram that another document holds, times BACKOFF for each word of context given up.

Blocks of documents explode into hashed n-grams. The count tables are partitioned by hash: a bucket holds a range of hashes, sums the
counts of its n-grams over all blocks and joins the totals back to the n-grams that each block asked for. A block then joins
its exploded n-grams, one row a position and order, with these totals, and sums log scores per document. Both joins and both
aggregations are SQL over relations, run by DuckDB inside the task that holds the bucket or the block. Between tasks, a block's distinct n-grams of
one bucket travel as one row of sorted differences, so a frequent n-gram costs a bucket one entry a block, and there
are never more rows than n-grams.
"""

from __future__ import annotations

import math
import tempfile

import duckdb
import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table, worker_state

ORDER = 3
BACKOFF = 0.4
AT_ONCE = 800_000  # words joined with the totals at once, in whole documents
HASH_BYTES = 1_000_000  # text hashed at once, if it has a space
BLOCK_BYTES = 12_000_000  # text of a block; a longer document is a block of its own
SHIFT = np.uint64(8)  # n-gram keys have 56 bits
MEMORY = "300MB"  # of DuckDB in a task; beyond it, DuckDB spills
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_BASE = 0x9E3779B97F4A7C15 | 1
_SCHEMA = "slot bigint, block bigint, kind int, bucket int, payload binary"


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(base: int, n: int) -> np.ndarray:
    x = np.full(n, base, np.uint64)
    x[:1] = 1
    return np.cumprod(x)


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hash of every word (A-Z lower-cased) and the number of its text. Works through HASH_BYTES at a time."""
    data = np.frombuffer(b"\n".join(texts) + b"\n", np.uint8)
    hashes, places, at = [], [], 0
    while at < len(data):
        end = at + HASH_BYTES
        while end < len(data):  # back to a space, or on to one
            spaces = np.flatnonzero(_SPACE[data[end - HASH_BYTES : end]])
            if len(spaces):
                end = end - HASH_BYTES + int(spaces[-1]) + 1
                break
            end += HASH_BYTES
        h, starts = _hash_piece(_LOWER[data[at:end]])
        hashes.append(h)
        places.append(starts + at)
        at = end
    doc_ends = np.cumsum([len(t) + 1 for t in texts])
    return np.concatenate(hashes), np.searchsorted(doc_ends, np.concatenate(places), side="right")


def _hash_piece(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    edge = np.flatnonzero(np.diff(np.concatenate([[True], _SPACE[data], [True]]).astype(np.int8)))
    starts, ends = edge[::2], edge[1::2]
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((data.astype(np.uint64) + np.uint64(1)) * _powers(_BASE, len(data)))])
    h = (sums[ends] - sums[starts]) * _powers(pow(_BASE, -1, 1 << 64), len(data))[starts]  # shifted back to power 0
    return mix(h ^ ((ends - starts).astype(np.uint64) << np.uint64(56))), starts


def ngram_keys(h: np.ndarray, doc: np.ndarray, order: int):
    """For n = 1 to order: positions of the last words of n-grams, and the 56-bit keys of these."""
    at, x = np.arange(len(h), dtype=np.int32), h
    yield at, x >> SHIFT
    for n in range(2, order + 1):
        prev = np.zeros(len(h), np.uint64)
        prev[at] = x
        at = at[at >= n - 1]
        at = at[doc[at - n + 1] == doc[at]]
        x = mix(prev[at - 1] * np.uint64(0xD6E8FEB86659FD93) + h[at] + np.uint64(n))
        del prev
        yield at, x >> SHIFT


def distinct(keys: np.ndarray) -> np.ndarray:
    s = np.sort(keys)
    return s[np.concatenate([[True], s[1:] != s[:-1]])] if len(s) else s


def pack(sorted_keys: np.ndarray) -> bytes:
    """The first key, and differences in as few bytes each as the widest needs."""
    d = np.diff(sorted_keys)
    width = max(1, -(-int(d.max()).bit_length() // 8)) if len(d) else 1
    return bytes([width]) + sorted_keys[:1].astype("<u8").tobytes() + np.ascontiguousarray(d.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]).tobytes()


def unpack(b: bytes) -> np.ndarray:
    if len(b) == 1:
        return np.zeros(0, np.uint64)
    raw = np.frombuffer(b, np.uint8, offset=9).reshape(-1, b[0])
    full = np.zeros((len(raw), 8), np.uint8)
    full[:, : b[0]] = raw
    return np.cumsum(np.concatenate([np.frombuffer(b, "<u8", 1, 1), full.reshape(-1).view("<u8")]), dtype=np.uint64)


def pack_small(x: np.ndarray) -> bytes:
    """Non-negative numbers, mostly small: a byte each, with longer ones behind."""
    x = x.astype(np.int64)
    head = np.where(x < 254, x, np.where(x < 254 + 65536, 254, 255)).astype(np.uint8)
    return len(x).to_bytes(8, "little") + head.tobytes() + (x[head == 254] - 254).astype("<u2").tobytes() + x[head == 255].astype("<i8").tobytes()


def unpack_small(b: bytes) -> np.ndarray:
    n = int.from_bytes(b[:8], "little")
    head = np.frombuffer(b, np.uint8, n, 8)
    x, two, eight = head.astype(np.int64), head == 254, head == 255
    at = 8 + n
    x[two] = np.frombuffer(b, "<u2", int(two.sum()), at).astype(np.int64) + 254
    x[eight] = np.frombuffer(b, "<i8", int(eight.sum()), at + 2 * int(two.sum()))
    return x


def join_parts(parts: list[bytes]) -> bytes:
    return b"".join(len(p).to_bytes(8, "little") + p for p in parts)


def split_parts(b: bytes) -> list[bytes]:
    out, at = [], 0
    while at < len(b):
        n = int.from_bytes(b[at : at + 8], "little")
        out.append(b[at + 8 : at + 8 + n])
        at += 8 + n
    return out


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    types = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(types)], names=["slot", "block", "kind", "bucket", "payload"])


def _sequence(ids: pa.Array, texts: list[bytes]) -> pa.RecordBatch:
    """A block's documents as sequences of word numbers (kind 0)."""
    h, doc = word_hashes(texts)
    words, at, counts = np.unique(h, return_inverse=True, return_counts=True)
    rank = np.empty(len(words), np.int64)
    by_count = np.argsort(-counts, kind="stable")
    rank[by_count] = np.arange(len(words))
    sink = pa.BufferOutputStream()
    batch = pa.RecordBatch.from_arrays([ids, pa.array(np.bincount(doc, minlength=len(texts)), pa.int64())], names=["doc_id", "n"])
    with pa.ipc.new_stream(sink, batch.schema) as w:
        w.write_batch(batch)
    parts = [sink.getvalue().to_pybytes(), words[by_count].tobytes(), pa.compress(pack_small(rank[at]), codec="zstd", asbytes=True)]
    block = _number(ids, texts)
    return _rows([(block, block, 0, 0, join_parts(parts))])


def _number(ids: pa.Array, texts: list[bytes]) -> int:
    """Names a block by its content, so that both readings of the documents agree."""
    x = xxhash.xxh3_64(repr(ids.to_pylist()))
    for t in texts:
        x.update(len(t).to_bytes(8, "little") + t)
    return x.intdigest() - (1 << 63)


def _requests(ids: pa.Array, texts: list[bytes], order: int, bits: int):
    """Per order and bucket, a block's distinct n-grams with their counts."""
    h, doc = word_hashes(texts)
    block = _number(ids, texts)
    for n, (_, keys) in enumerate(ngram_keys(h, doc, order), 1):
        keys, counts = np.unique(keys, return_counts=True)
        cuts = np.searchsorted(keys, np.arange(1, 1 << bits, dtype=np.uint64) << np.uint64(56 - bits))
        parts = enumerate(zip(np.split(keys, cuts), np.split(counts, cuts), strict=True))
        yield _rows([(b, block, n, b, join_parts([pack(k), pack_small(c)])) for b, (k, c) in parts if len(k)])


def _blocks(batches):
    """(ids, texts) of consecutive documents of a partition, the same at every reading of the same partition."""
    ids, texts, size = [], [], 0
    for batch in batches:
        for i, t in enumerate(batch.column(1).to_pylist()):
            b = (t or "").encode()
            if texts and size + len(b) > BLOCK_BYTES:
                yield pa.concat_arrays(ids), texts
                ids, texts, size = [], [], 0
            ids.append(batch.column(0).slice(i, 1))
            texts.append(b)
            size += len(b)
    if texts:
        yield pa.concat_arrays(ids), texts


class Tables:
    """Relations of one task in DuckDB, which spills into a folder of its own beyond MEMORY; the folder goes with it."""

    def __init__(self) -> None:
        self.spill = tempfile.TemporaryDirectory(prefix="twigstats-spill-")
        self.con = duckdb.connect(config={"threads": 1, "memory_limit": MEMORY, "temp_directory": self.spill.name})

    def ask(self, sql: str, **relations) -> dict[str, np.ndarray]:
        for name, columns in relations.items():
            self.con.register(name, columns if isinstance(columns, pa.Table) else pa.table(columns))
        try:
            return {k: v for k, v in self.con.execute(sql).fetchnumpy().items()}
        finally:
            for name in relations:
                self.con.unregister(name)


def _tables() -> Tables:
    return worker_state(("lm_score",), Tables)


# The count table of a bucket, joined to the n-grams that blocks ask for, by their place in what was asked.
_TOTALS = """
WITH counts AS (SELECT key, sum(n)::BIGINT AS total FROM asked GROUP BY key)
SELECT pos, total FROM asked JOIN counts USING (key)
"""


def _count_words(batches):
    for b in batches:
        n = 0
        for t in b.column(0).to_pylist():
            space = _SPACE[np.frombuffer((t or "").encode() + b" ", np.uint8)]
            n += int((space[1:] & ~space[:-1]).sum())
        yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64())], names=["n"])


def _answer(rows: pa.Table) -> pa.Table:
    """One bucket: totals of its n-grams, to each block in the order it asked."""
    out, tables = [], _tables()
    blocks, kinds, payloads = rows["block"].to_pylist(), rows["kind"].to_numpy(), rows["payload"].to_pylist()
    bucket = rows["bucket"][0].as_py()
    for n in np.unique(kinds):
        mine = np.flatnonzero(kinds == n)
        parts = [split_parts(payloads[i]) for i in mine]
        keys = [unpack(k) for k, _ in parts]
        asked = {"key": np.concatenate(keys), "n": np.concatenate([unpack_small(c) for _, c in parts])}
        asked["pos"] = np.arange(len(asked["key"]), dtype=np.int32 if len(asked["key"]) < 1 << 31 else np.int64)
        got = tables.ask(_TOTALS, asked=asked)
        total = np.empty(len(asked["key"]), np.int64)
        total[got["pos"]] = got["total"]
        ends = np.cumsum([len(k) for k in keys])
        for i, part in zip(mine, np.split(total, ends[:-1]), strict=True):
            out.append((blocks[i], blocks[i], int(n), bucket, join_parts([pack_small(part)])))
    return pa.Table.from_batches([_rows(out)])


def _score_sql(order: int) -> str:
    """Per document: log score and words by the order of the longest n-gram known elsewhere.

    words(doc, k1 .., p1 ..): the n-grams that end at a word and at the word before it; t1(key, total) and on: corpus counts of each order. A
    word's score uses the longest n-gram with a count outside the document; its context is the next shorter n-gram that ends one word before.
    """
    backoff, ns = math.log(BACKOFF), range(1, order + 1)
    context = lambda n: f", any_value(p{n - 1}) AS before" if n > 1 else ""
    steps = []
    for n in ns:
        own = f"(SELECT doc, k{n} AS key, count(*) AS own{context(n)} FROM words WHERE k{n} IS NOT NULL GROUP BY doc, k{n})"
        kept = " WHERE total > own" if n > 1 else ""  # the order 1 keeps words that no other document has
        steps.append(f"r{n} AS MATERIALIZED (SELECT doc, key, total - own AS o{', before' if n > 1 else ''} FROM {own} JOIN t{n} USING (key){kept})")
        log = f"ln(r.o::DOUBLE / b.o) AS log FROM r{n} AS r JOIN r{n - 1} AS b ON b.doc = r.doc AND b.key = r.before" if n > 1 else "ln(greatest(o, 1)::DOUBLE / (greatest($mass - length, 1) + 1)) AS log FROM r1 AS r JOIN lengths ON lengths.doc = r.doc"
        steps.append(f"s{n} AS (SELECT r.doc, r.key, r.o > 0 AS known, {log})")
    joins = " ".join(f"LEFT JOIN s{n} ON s{n}.doc = words.doc AND s{n}.key = k{n}" for n in ns)
    lost = lambda n: "+".join(["0"] + [f"(k{k} IS NOT NULL)::INT" for k in range(n + 1, order + 1)])
    level = " ".join(f"WHEN s{n}.known THEN {n}" for n in ns[::-1])
    log = " ".join(f"WHEN s{n}.known THEN s{n}.log + ({lost(n)}) * {backoff}" for n in ns[:0:-1])
    return f"""
WITH {", ".join(steps)},
     scored AS (SELECT words.doc, CASE {level} ELSE 0 END AS level, CASE WHEN k1 IS NULL THEN 0 {log} ELSE s1.log + ({lost(1)}) * {backoff} END AS log FROM words {joins})
SELECT doc, sum(log) AS log_score, {', '.join(f'count(*) FILTER (level = {n}) AS n_order_{n}' for n in range(order + 1))} FROM scored GROUP BY doc
"""


def score_block(h: np.ndarray, lengths: np.ndarray, totals: list[np.ndarray], mass: int, order: int) -> dict[str, np.ndarray]:
    """Sums per document. totals: corpus counts of the block's distinct n-grams, by ascending key, for each order."""
    doc = np.repeat(np.arange(len(lengths), dtype=np.int32), lengths)
    names = ["log_score", *[f"n_order_{n}" for n in range(order + 1)]]
    out = {k: np.zeros(len(lengths), np.float64 if k == "log_score" else np.int64) for k in names}
    if not len(h):
        return out
    words, known = {"doc": pa.array(doc)}, {}
    first = np.concatenate([[True], doc[1:] != doc[:-1]])
    for n, (at, keys) in enumerate(ngram_keys(h, doc, order), 1):
        full, none = np.zeros(len(h), np.uint64), np.ones(len(h), bool)
        full[at], none[at] = keys, False
        words[f"k{n}"] = pa.array(full, mask=none)
        if n < order:
            words[f"p{n}"] = pa.array(np.concatenate([full[:1], full[:-1]]), mask=first | np.concatenate([[True], none[:-1]]))
        known[f"t{n}"] = pa.table({"key": distinct(keys), "total": totals[n - 1]})
    words, sql = pa.table(words), _score_sql(order).replace("$mass", str(mass))
    cuts, start = np.cumsum(lengths), 0
    while start < len(lengths):  # whole documents, about AT_ONCE words
        before = int(cuts[start - 1]) if start else 0
        stop = max(start + 1, int(np.searchsorted(cuts, before + AT_ONCE, side="right")))
        sizes = pa.table({"doc": np.arange(start, stop, dtype=np.int32), "length": lengths[start:stop].astype(np.int64)})
        got = _tables().ask(sql, words=words.slice(before, int(cuts[stop - 1]) - before), lengths=sizes, **known)
        for k in names:
            out[k][got["doc"]] = got[k]
        start = stop
    return out


def _score(rows: pa.Table, order: int, mass: int) -> pa.Table:
    """A block's sequences meet its answers. Blocks of equal content share a name, and their answers are equal."""
    kinds, buckets, payloads = rows["kind"].to_numpy(), rows["bucket"].to_numpy(), rows["payload"].to_pylist()
    blocks = [split_parts(payloads[i]) for i in np.flatnonzero(kinds == 0)]
    if not blocks:
        raise RuntimeError("the documents' partitions changed between two readings; score a stored table")
    totals = []
    for n in range(1, order + 1):
        mine = np.flatnonzero(kinds == n)
        got = [split_parts(payloads[mine[i]]) for i in np.unique(buckets[mine], return_index=True)[1]]
        totals.append(np.concatenate([unpack_small(t) for (t,) in got]) if got else np.zeros(0, np.int64))
    out = []
    for ids, words, seq in blocks:
        docs = pa.ipc.open_stream(ids).read_all()
        h = np.frombuffer(words, np.uint64)[unpack_small(pa.CompressedInputStream(pa.BufferReader(seq), "zstd").read())]
        lengths = docs["n"].to_numpy()
        out.append(pa.table({"doc_id": docs["doc_id"], "n_words": lengths} | score_block(h, lengths, totals, mass, order)))
    return pa.concat_tables(out)


def score(docs: DataFrame, *, order: int = ORDER, id_col="doc_id", text_col="text") -> DataFrame:
    """One row per row of docs: doc_id, n_words, log_score, n_order_0 .. n_order_<order>.

    log_score is the sum over words of the natural log of the stupid-backoff score under the counts of all other rows;
    n_order_n counts the words whose longest n-gram known elsewhere has n words (0: the word itself is unknown; it scores as if seen
    once). Null and empty texts have no words and score 0. Repeated rows count as other documents. An empty table
    gives no rows; extra columns are ignored. Counts are exact up to collisions of 56-bit hashes. docs is read twice, and once more for the
    number of words, and must be a stored table or a saved frame, whose partitions stay the same; if they do not, an error is raised.
    """
    bits = max(3, (4 * docs.rdd.getNumPartitions() - 1).bit_length())
    key = docs.schema[id_col].dataType.simpleString()
    d = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    mass = d.select("text").mapInArrow(_count_words, "n bigint").agg(F.sum("n")).first()[0] or 0
    asked = d.mapInArrow(lambda bs: (r for ids, texts in _blocks(bs) for r in _requests(ids, texts, order, bits)), _SCHEMA)
    words = d.mapInArrow(lambda bs: (_sequence(*b) for b in _blocks(bs)), _SCHEMA)
    answered = asked.groupBy("slot").applyInArrow(_answer, _SCHEMA).unionAll(words)
    orders = ", ".join(f"n_order_{n} bigint" for n in range(order + 1))
    return answered.groupBy("slot").applyInArrow(lambda t: _score(t, order, mass), f"doc_id {key}, n_words bigint, log_score double, {orders}")


def query(spark, sf_dir: str) -> DataFrame:
    """Scores of all documents by the trigram counts of all others; log_score is rounded to 4 digits."""
    return score(table(spark, sf_dir, "documents")).withColumn("log_score", F.round("log_score", 4))


SQL = r"""
WITH d AS (SELECT row_number() OVER () AS doc, doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[ 	-
]+'), lambda x: x <> '') AS ws FROM documents),
p AS (SELECT doc, unnest(ws) AS w, generate_subscripts(ws, 1) AS i FROM d),
g AS (SELECT doc, i, w AS w1, lag(w) OVER o AS w2, lag(w, 2) OVER o AS w3 FROM p WINDOW o AS (PARTITION BY doc ORDER BY i)),
a1 AS (SELECT doc, w1, count(*) AS own, sum(count(*)) OVER (PARTITION BY w1) AS total FROM g GROUP BY 1, 2),
a2 AS (SELECT doc, w1, w2, count(*) AS own, sum(count(*)) OVER (PARTITION BY w1, w2) AS total FROM g WHERE w2 IS NOT NULL GROUP BY 1, 2, 3),
a3 AS (SELECT doc, w1, w2, w3, count(*) AS own, sum(count(*)) OVER (PARTITION BY w1, w2, w3) AS total FROM g WHERE w3 IS NOT NULL GROUP BY 1, 2, 3, 4),
o AS (SELECT g.doc, i, (a1.total - a1.own)::BIGINT AS o1, (a2.total - a2.own)::BIGINT AS o2, (a3.total - a3.own)::BIGINT AS o3
      FROM g JOIN a1 USING (doc, w1) LEFT JOIN a2 USING (doc, w1, w2) LEFT JOIN a3 USING (doc, w1, w2, w3)),
c AS (SELECT *, lag(o1) OVER w AS c1, lag(o2) OVER w AS c2 FROM o WINDOW w AS (PARTITION BY doc ORDER BY i)),
m AS (SELECT sum(len(ws)) AS mass FROM d),
s AS (SELECT c.doc, CASE WHEN o3 > 0 THEN 3 WHEN o2 > 0 THEN 2 WHEN o1 > 0 THEN 1 ELSE 0 END AS level,
        CASE WHEN o3 > 0 THEN ln(o3::DOUBLE / c2) WHEN o2 > 0 THEN ln(o2::DOUBLE / c1) + (o3 IS NOT NULL)::INT * ln(0.4)
        ELSE ln(greatest(o1, 1)::DOUBLE / (greatest(mass - len(ws), 1) + 1)) + ((o2 IS NOT NULL)::INT + (o3 IS NOT NULL)::INT) * ln(0.4) END AS log
      FROM c JOIN d ON d.doc = c.doc CROSS JOIN m)
SELECT doc_id, len(ws)::BIGINT AS n_words, round(coalesce(sum(log), 0), 4)::DOUBLE AS log_score, count(*) FILTER (level = 0)::BIGINT AS n_order_0, count(*) FILTER (level = 1)::BIGINT AS n_order_1,
  count(*) FILTER (level = 2)::BIGINT AS n_order_2, count(*) FILTER (level = 3)::BIGINT AS n_order_3
FROM d LEFT JOIN s ON s.doc = d.doc GROUP BY d.doc, doc_id, ws
"""
