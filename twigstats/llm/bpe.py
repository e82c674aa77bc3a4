"""Operator 1: byte-level BPE encoding and decoding by recursive DuckDB queries inside each partition.

A text is cut by the tokenizer's pattern; every distinct piece is encoded once per Python worker. Pieces that are no single
token start as one row per byte; a recursive query joins neighbouring rows to the merge table and contracts the leftmost pair of
least rank of every piece per step, until no pair merges. Decoding joins ids to the vocabulary and aggregates the
bytes in order of position.

A long piece is first cut wherever no token of the vocabulary reaches across: no contraction can join what lies on both sides, so
the parts encode alone. What stays long, such as a run of one character, contracts all equal pairs of a step. DuckDB spills
beyond its memory into a folder that goes with it.
"""

from __future__ import annotations

import base64
import hashlib
import tempfile
from collections.abc import Iterator

import ahocorasick
import duckdb
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table, worker_state

CHUNK_CHARS = 2_000_000  # texts handled at once
PIECES = 40_000  # distinct pieces in one recursive query
LONG = 200  # bytes above which a piece takes the query that contracts all equal pairs of a step
ROWS = 3_000_000  # rows that one recursive query may build, unless two steps of one piece build more
WINDOW = 1 << 18  # bytes searched for tokens at once
CACHE = 400_000  # pieces remembered by a Python worker
CACHE_BYTES = 40_000_000  # of pieces and their ids

# One contraction a piece and step. Rows are (key, key of the next token, id); a key is the piece's number and the position in it.
_SHORT = """
WITH RECURSIVE s(step, k, n, id) AS (
    SELECT 0, k, k + 1, id FROM toks
    UNION ALL
    (WITH best AS (
        SELECT a.k >> 16 AS w, min(m.id * 65536::BIGINT + (a.k & 65535)) AS place, arg_min(a.n, m.id * 65536::BIGINT + (a.k & 65535)) AS gone, arg_min(b.n, m.id * 65536::BIGINT + (a.k & 65535)) AS n
        FROM s a JOIN s b ON a.n = b.k JOIN merges m ON m.pair = a.id * 65536::BIGINT + b.id GROUP BY a.k >> 16)
     SELECT s.step + 1, s.k, CASE WHEN s.k & 65535 = place & 65535 THEN best.n ELSE s.n END, CASE WHEN s.k & 65535 = place & 65535 THEN (place >> 16)::INT ELSE s.id END
     FROM s JOIN best ON s.k >> 16 = best.w WHERE s.k <> best.gone)
)
SELECT k >> 16 AS w, id FROM (SELECT s.* FROM s JOIN (SELECT k >> 16 AS w, max(step) AS step FROM s GROUP BY 1) l ON s.k >> 16 = l.w AND s.step = l.step) ORDER BY k
"""

# For long pieces: the leftmost pair of least rank and the equal pairs to its right, as far as one contraction after the
# other would take them too (up to the first that makes room for a lower rank). At most {steps} steps in one query.
_LONG = """
WITH RECURSIVE s(step, w, pos, id) AS (
    SELECT 0, w, pos, id FROM toks
    UNION ALL
    (WITH n AS (SELECT *, lead(id) OVER p AS b, lead(id, 2) OVER p AS c, lag(id) OVER p AS a, row_number() OVER p AS o FROM s WHERE step < {steps} WINDOW p AS (PARTITION BY w ORDER BY pos)),
     r AS (SELECT n.*, m.id AS t, min(m.id) OVER (PARTITION BY w) AS least FROM n LEFT JOIN merges m ON m.pair = n.id * 65536::BIGINT + n.b),
     hit AS (SELECT *, o - row_number() OVER (PARTITION BY w ORDER BY o) AS island FROM r WHERE t = least),
     odd AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY w, island ORDER BY o) AS k FROM hit) WHERE k % 2 = 1),
     near AS (SELECT odd.*, CASE WHEN lag(o) OVER (PARTITION BY w ORDER BY o) = o - 2 THEN t ELSE a END AS left_id FROM odd),
     stop AS (SELECT near.w, min(near.o) AS o FROM near LEFT JOIN merges x ON x.pair = near.left_id * 65536::BIGINT + near.t LEFT JOIN merges y ON y.pair = near.t * 65536::BIGINT + near.c
              WHERE x.id < near.t OR y.id < near.t GROUP BY near.w),
     take AS (SELECT odd.w, odd.o, odd.t FROM odd LEFT JOIN stop ON odd.w = stop.w WHERE stop.o IS NULL OR odd.o <= stop.o)
     SELECT r.step + 1, r.w, r.pos, coalesce(own.t, r.id)
     FROM r LEFT JOIN take own ON own.w = r.w AND own.o = r.o LEFT JOIN take prev ON prev.w = r.w AND prev.o = r.o - 1
     WHERE r.least IS NOT NULL AND prev.o IS NULL)
)
SELECT w, pos, id, step FROM (SELECT s.* FROM s JOIN (SELECT w, max(step) AS step FROM s GROUP BY w) USING (w, step)) ORDER BY w, pos
"""

# A token's bytes are held as the text of the code points 0 to 255.
_DECODE = "SELECT doc, string_agg(bytes, '' ORDER BY pos) AS bytes FROM ids JOIN vocab USING (id) GROUP BY doc"


class Bpe:
    """Encoder and decoder over the lines of a rank file (base64 token, rank)."""

    def __init__(self, rank_file: bytes, pattern: str):
        self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, rank_file.splitlines()) if a}
        self.split = regex.compile(pattern).findall
        self.known: dict[str, bytes] = {}
        self.longest = max(map(len, self.ranks))
        self.byte_id = np.array([self.ranks[bytes([i])] for i in range(256)], dtype=np.int32)
        self.spill = tempfile.TemporaryDirectory(prefix="twigstats-spill-")
        self.con = duckdb.connect(config={"threads": 1, "memory_limit": "400MB", "temp_directory": self.spill.name, "preserve_insertion_order": False})
        self.known_bytes = 0
        self._finder: ahocorasick.Automaton | None = None
        pairs = [(l * 65536 + r, q) for w, q in self.ranks.items() for i in range(1, len(w)) if (l := self.ranks.get(w[:i])) is not None and (r := self.ranks.get(w[i:])) is not None]
        self._put("merges", pa.table({"pair": pa.array([p for p, _ in pairs], pa.int64()), "id": pa.array([q for _, q in pairs], pa.int32())}))
        self._put("vocab", pa.table({"id": pa.array(list(self.ranks.values()), pa.int32()), "bytes": [w.decode("latin-1") for w in self.ranks]}))

    def _put(self, name: str, rows: pa.Table) -> None:
        self.con.register("incoming", rows)
        self.con.execute(f"CREATE OR REPLACE TABLE {name} AS SELECT * FROM incoming")
        self.con.unregister("incoming")

    def _byte_rows(self, pieces: list[bytes]) -> pa.Table:
        lens = np.array([len(p) for p in pieces])
        flat = np.frombuffer(b"".join(pieces), np.uint8)
        pos = np.arange(len(flat)) - np.repeat(np.cumsum(lens) - lens, lens)
        w = np.repeat(np.arange(len(pieces)), lens)
        return pa.table(({"k": w << 16 | pos} if lens.max() <= LONG else {"w": w, "pos": pos}) | {"id": self.byte_id[flat]})

    def _merge(self, pieces: list[bytes]) -> list[bytes]:
        """Ids of each piece as little-endian 32-bit integers."""
        self._put("toks", self._byte_rows(pieces))
        steps = None if max(map(len, pieces)) <= LONG else 1
        while steps:
            steps = max(1, ROWS // self.con.sql("SELECT count(*) FROM toks").fetchall()[0][0])
            got = self.con.sql(_LONG.format(steps=steps)).to_arrow_table()
            if int(np.max(got["step"].to_numpy())) < steps:
                break
            self._put("toks", got.select(["w", "pos", "id"]))
        if steps is None:
            got = self.con.sql(_SHORT).to_arrow_table()
        w, ids = got["w"].to_numpy(), got["id"].to_numpy().astype("<u4")
        ends = np.searchsorted(w, np.arange(len(pieces) + 1))
        return [ids[ends[i] : ends[i + 1]].tobytes() for i in range(len(pieces))]

    def _parts(self, piece: bytes) -> list[bytes]:
        """A piece cut between neighbouring bytes that no token covers both of."""
        if self._finder is None:
            self._finder = ahocorasick.Automaton()
            for w in self.ranks:
                if len(w) > 1:
                    self._finder.add_word(w.decode("latin-1"), len(w))
            self._finder.make_automaton()
        # a token over bytes a to b covers the gaps before a + 1 to b
        cover = np.zeros(len(piece) + 1, np.int32)
        for i in range(0, len(piece), WINDOW):  # windows overlap by more than a token
            text = piece[max(0, i - self.longest) : i + WINDOW].decode("latin-1")
            found = np.array([(end, n) for end, n in self._finder.iter(text)], np.int64).reshape(-1, 2) + [max(0, i - self.longest), 0]
            np.add.at(cover, found[:, 0] - found[:, 1] + 2, 1)
            np.add.at(cover, found[:, 0] + 1, -1)
        cuts = [0, *(np.flatnonzero(np.cumsum(cover)[1 : len(piece)] == 0) + 1).tolist(), len(piece)]
        return [piece[a:b] for a, b in zip(cuts, cuts[1:], strict=False)]

    def _learn(self, pieces: set[str]) -> None:
        whole: dict[str, list[bytes]] = {}
        found: dict[bytes, bytes] = {}
        for p in pieces:
            b = p.encode()
            whole[p] = [b] if len(b) <= LONG or b in self.ranks else self._parts(b)
        for b in {b for parts in whole.values() for b in parts}:
            q = self.ranks.get(b)
            if q is not None:
                found[b] = q.to_bytes(4, "little")
        rest = sorted({b for parts in whole.values() for b in parts}.difference(found), key=len)
        self._contract(rest, found)
        for p, parts in whole.items():
            self.known[p] = ids = b"".join(map(found.__getitem__, parts))
            self.known_bytes += len(p) + len(ids)

    def _contract(self, rest: list[bytes], found: dict[bytes, bytes]) -> None:
        """Adds the ids of parts that are no single token, shortest first."""
        while rest:
            n = int(np.searchsorted(np.cumsum([len(b) for b in rest[:PIECES]]), PIECES * 12)) or 1
            if len(rest[0]) <= LONG < len(rest[min(n, len(rest)) - 1]):
                n = sum(len(b) <= LONG for b in rest[:n])
            batch, rest = rest[:n], rest[n:]
            found.update(zip(batch, self._merge(batch), strict=True))

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text, little-endian unsigned 32-bit."""
        cut = [self.split(t) for t in texts]
        if len(self.known) > CACHE or self.known_bytes > CACHE_BYTES:
            self.known.clear()
            self.known_bytes = 0
        self._learn(set().union(*cut).difference(self.known))
        get = self.known.__getitem__
        return [b"".join(map(get, c)) for c in cut]

    def decode(self, ids: list[bytes]) -> list[bytes]:
        """Bytes of each id sequence."""
        lens = np.array([len(x) // 4 for x in ids], dtype=np.int64)
        flat = np.frombuffer(b"".join(ids), "<u4").astype(np.int32)
        out = [b""] * len(ids)
        if len(flat):
            self.con.register("ids", pa.table({"doc": np.repeat(np.arange(len(ids), dtype=np.int32), lens), "pos": np.arange(len(flat), dtype=np.int64), "id": flat}))
            got = self.con.sql(_DECODE).to_arrow_table()
            self.con.unregister("ids")
            for d, b in zip(got["doc"].to_pylist(), got["bytes"].to_pylist(), strict=True):
                out[d] = b.encode("latin-1")
        return out


def chunks(sizes: list[int], most: int) -> Iterator[tuple[int, int]]:
    """Ranges of consecutive items of at most `most` in sum, or of one item."""
    start = total = 0
    for i, n in enumerate(sizes):
        if i > start and total + n > most:
            yield start, i
            start, total = i, 0
        total += n
    if start < len(sizes):
        yield start, len(sizes)


def _run(docs: DataFrame, schema: str, rank_file: bytes, pattern: str, work) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast((rank_file, pattern))  # one tokenizer's rank file
    names = [f.split()[0] for f in schema.split(", ")]

    def part(batches):
        for batch in batches:
            bpe = worker_state(("bpe", *shared.value), lambda: Bpe(*shared.value))
            keys, values = batch.column(0), batch.column(1).to_pylist()
            for a, b in chunks([len(v or "") for v in values], CHUNK_CHARS):
                cols = work(bpe, values[a:b])
                yield pa.RecordBatch.from_arrays([keys.slice(a, b - a), *cols], names=names)

    return docs.mapInArrow(part, schema)


def read_ranks(path: str) -> bytes:
    with open(path, "rb") as f:
        return f.read()


def _key(docs: DataFrame, id_col: str) -> str:
    return f"doc_id {docs.schema[id_col].dataType.simpleString()}"


def _lists(ids: list[bytes]) -> pa.Array:
    offs = np.cumsum([0, *[len(x) // 4 for x in ids]]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offs), pa.array(np.frombuffer(b"".join(ids), "<u4").astype(np.int32)))


def encode(docs: DataFrame, rank_file: bytes, pattern: str, *, id_col="doc_id", text_col="text") -> DataFrame:
    """One row per row of docs: doc_id, n_tokens, ids (array of int). Null and empty texts have no ids; others columns are left out."""

    def work(bpe, texts):
        ids = bpe.encode([t or "" for t in texts])
        return [pa.array([len(x) // 4 for x in ids], pa.int64()), _lists(ids)]

    d = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return _run(d, f"{_key(docs, id_col)}, n_tokens bigint, ids array<int>", rank_file, pattern, work)


def decode(encoded: DataFrame, rank_file: bytes, pattern: str = "", *, id_col="doc_id", ids_col="ids") -> DataFrame:
    """One row per row: doc_id, bytes (binary), text (null if the bytes are not UTF-8). Null ids decode as none; null or unknown elements are skipped."""

    def work(bpe, seqs):
        got = bpe.decode([np.array([i for i in s or [] if i is not None], "<u4").tobytes() for s in seqs])
        return [pa.array(got, pa.binary())]

    d = encoded.select(F.col(id_col).alias("doc_id"), F.col(ids_col).alias("ids"))
    out = _run(d, f"{_key(encoded, id_col)}, bytes binary", rank_file, pattern, work)
    return out.withColumn("text", F.expr("try_validate_utf8(cast(bytes as string))"))


def round_trip(docs: DataFrame, rank_file: bytes, pattern: str, *, id_col="doc_id", text_col="text", with_ids=False) -> DataFrame:
    """One row per row of docs: doc_id, n_tokens, ids_sha256, decoded_sha256 (digests of the ids and of what they decode to), and ids if asked for."""

    def work(bpe, texts):
        ids = bpe.encode([t or "" for t in texts])
        sha = lambda xs: pa.array([hashlib.sha256(x).hexdigest() for x in xs])
        cols = [pa.array([len(x) // 4 for x in ids], pa.int64()), sha(ids), sha(bpe.decode(ids))]
        return [*cols, _lists(ids)] if with_ids else cols

    d = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return _run(d, f"{_key(docs, id_col)}, n_tokens bigint, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids, rank_file, pattern, work)


def default_tokenizer() -> tuple[bytes, str]:
    from twigstats import _tokenizer_assets

    return read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken")), _tokenizer_assets.PATTERN


def query(spark, sf_dir: str) -> DataFrame:
    """Token counts and digests of all documents and of what their ids decode to."""
    return round_trip(table(spark, sf_dir, "documents"), *default_tokenizer())
