"""Operator 7: near-duplicates by SimHash and meet-in-the-middle ball hashing.

Fingerprints within 3 bits of 64 must be found without comparing all pairs. The 64 bits fall into three thirds; whatever
the 3 differing bits are, some third holds at least one of them, so the other two thirds differ in 2 bits at most. Leaving
out each third in turn, a radius of 2 remains, and its half is 1: every distinct fingerprint emits its masked value and all
values one bit away (131 variants in all). Two fingerprints that link meet in a variant; meetings are verified on all bits.

Documents with equal fingerprints are folded first. Variants are sorted within partitions and read as a stream;
a meeting group yields a spanning forest of its links, not its pairs.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .common import saved, table

RADIUS = 3
SEED = 42  # fixed value of the data contract
SHINGLE = 3
THIRDS = [(0, 22), (22, 43), (43, 64)]
_SPACE = bytes(range(9, 14)) + b" "
_FOLD = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ" + _SPACE, b"abcdefghijklmnopqrstuvwxyz" + b" " * len(_SPACE))
_BITS = 1 << 16  # hashes unpacked at once


def fingerprint(text: bytes, k: int = SHINGLE) -> int:
    """Bit b is set if over half the hashes of the k-word shingles have it; no words: 0."""
    ws = text.translate(_FOLD).split()
    if not ws:
        return 0
    h = xxhash.xxh64_intdigest
    if len(ws) <= k:
        return h(b" ".join(ws), SEED)
    joined = b" ".join(ws)
    ends = np.cumsum(np.fromiter(map(len, ws), np.int64, len(ws)) + 1)
    starts = [0, *ends[: len(ws) - k].tolist()]
    hs = np.array([h(joined[a:b], SEED) for a, b in zip(starts, (ends[k - 1 :] - 1).tolist(), strict=True)], dtype="<u8")
    ones = np.zeros(64, np.int64)
    for i in range(0, len(hs), _BITS):
        ones += np.unpackbits(hs[i : i + _BITS].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return sum(1 << i for i in np.nonzero(2 * ones > len(hs))[0].tolist())


def fingerprints(docs: DataFrame, *, id_col="doc_id", text_col="text") -> DataFrame:
    """One row per row of docs: doc_id, fp (the 64 bits as a signed bigint). Null text counts as empty: fingerprint 0."""

    def part(batches):
        for b in batches:
            fps = [fingerprint((t or "").encode()) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.array(fps, np.uint64).view(np.int64))], names=["doc_id", "fp"])

    d = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return d.mapInArrow(part, f"doc_id {docs.schema[id_col].dataType.simpleString()}, fp bigint")


def variants(fp) -> F.Column:
    """Array of the masked values of fp and their one-bit neighbours, for each third left out."""
    out = []
    for lo, hi in THIRDS:
        keep = ((1 << 64) - 1) ^ (((1 << hi) - 1) ^ ((1 << lo) - 1))
        signed = lambda x: x - (1 << 64) if x >> 63 else x
        masked = fp.bitwiseAND(F.lit(signed(keep)))
        out += [masked, *[masked.bitwiseXOR(F.lit(signed(1 << b))) for b in range(64) if keep >> b & 1]]
    return F.array(*out)


def distance(x: np.ndarray, y) -> np.ndarray:
    return np.bitwise_count((x ^ y).view(np.uint64))  # of signed values it would count the bits of the absolute value


def forest(members: np.ndarray, radius: int = RADIUS) -> list[tuple[int, int]]:
    """Spanning forest of the links among distinct fingerprints that met in a variant.

    Breadth first over the members not yet reached, one vectorised comparison a member: memory stays linear in the group.
    """
    out, left = [], members.copy()
    while len(left):
        queue, left = [left[0]], left[1:]
        while queue and len(left):
            x = queue.pop()
            near = distance(left, x) <= radius
            if near.any():
                got = left[near]
                left = left[~near]
                out += [(int(x), int(y)) for y in got]
                queue += list(got)
    return out


def _edges(batches):
    """From rows sorted by variant: links within each run of equal variants."""
    carry_v, carry_f = np.array([], np.int64), np.array([], np.int64)

    def links(v, f):
        out = []
        if len(v) > 1:
            cuts = np.flatnonzero(np.diff(v)) + 1
            starts, ends = np.concatenate([[0], cuts]), np.concatenate([cuts, [len(v)]])
            size = ends - starts
            two = starts[size == 2]
            if len(two):
                x, y = f[two], f[two + 1]
                ok = (x != y) & (distance(x, y) <= RADIUS)
                out.append(np.stack([x[ok], y[ok]], axis=1))
            for i in np.flatnonzero(size > 2):
                got = forest(np.unique(f[starts[i] : ends[i]]))
                if got:
                    out.append(np.array(got, np.int64).reshape(-1, 2))
        e = np.concatenate(out) if out else np.zeros((0, 2), np.int64)
        e = np.unique(np.stack([e.min(axis=1), e.max(axis=1)], axis=1), axis=0) if len(e) else e
        return pa.RecordBatch.from_arrays([pa.array(e[:, 0]), pa.array(e[:, 1])], names=["a", "b"])

    for batch in batches:
        v = np.concatenate([carry_v, batch.column(0).to_numpy()])
        f = np.concatenate([carry_f, batch.column(1).to_numpy()])
        if not len(v):
            continue
        cut = int(np.searchsorted(v, v[-1]))  # the last run may go on
        carry_v, carry_f = v[cut:], f[cut:]
        if cut:
            yield links(v[:cut], f[:cut])
    yield links(carry_v, carry_f)


def near_duplicates(docs: DataFrame, *, id_col="doc_id", text_col="text") -> DataFrame:
    """One row per row of docs: doc_id, fingerprint (16 hex digits), component_id (least doc_id reachable).

    Documents link if their fingerprints differ in at most 3 bits; empty and null texts have fingerprint 0 and link like
    others. Repeated rows stay repeated. Null ids take part in links but are never a component's id unless it has no
    other. Extra columns are ignored; an empty table gives no rows.
    """
    fps = saved(fingerprints(docs, id_col=id_col, text_col=text_col))
    distinct = saved(fps.groupBy("fp").agg(F.min("doc_id").alias("first_id")))
    met = distinct.select(F.explode(variants(F.col("fp"))).alias("v"), "fp")
    edges = met.repartition("v").sortWithinPartitions("v").mapInArrow(_edges, "a bigint, b bigint")
    roots = components(edges)
    d = distinct.join(roots, distinct["fp"] == roots["node"], "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root"))
    d = saved(d)
    # folded before the shuffle; then one row per distinct fingerprint goes back to its documents
    least = d.groupBy(F.col("root").alias("r_")).agg(F.min("first_id").alias("component_id"))
    d = saved(_spread_join(d, "root", least, "r_").select(F.col("fp").alias("f_"), "component_id"))
    out = _spread_join(fps, "fp", d, "f_")
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


HOT_ROWS = 100_000  # rows of one key that one task may read
MOST_HOT = 20_000


def _spread_join(big: DataFrame, key: str, small: DataFrame, small_key: str) -> DataFrame:
    """big joined with small, which has one row a key. Rows of a hot key, of which there are at most MOST_HOT, meet a broadcast copy; all others are
    joined by key."""
    total = big.count()
    least = max(1, min(HOT_ROWS, total // 100), total // MOST_HOT + 1)
    hot = saved(big.groupBy(key).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least).select(F.col(key).alias("h_")))
    few = F.broadcast(hot)  # at most MOST_HOT rows, as each stands for `least` rows
    hot_small = F.broadcast(small.join(few, small[small_key] == hot["h_"], "left_semi"))
    rest = big.join(few, big[key] == hot["h_"], "left_anti")
    return big.join(hot_small, big[key] == hot_small[small_key]).unionByName(rest.join(small, rest[key] == small[small_key]))


def one_of_each(docs: DataFrame, *, id_col="doc_id", text_col="text") -> DataFrame:
    """The rows of docs, all their columns, without near-duplicates: of each component the row with its least id stays.

    Of rows that share that id one stays. Rows with a null id stay only if their whole component has none.
    """
    groups = near_duplicates(docs, id_col=id_col, text_col=text_col)
    keep = groups.where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("_keep"), "fingerprint").distinct()
    # a component without ids keeps one row of each fingerprint
    ids = keep.where("_keep IS NOT NULL").select("_keep")
    with_id = docs.join(ids, docs[id_col] == ids["_keep"], "left_semi").dropDuplicates([id_col])
    none = docs.where(F.col(id_col).isNull()).dropDuplicates([text_col])
    lone = fingerprints(none, id_col=text_col, text_col=text_col).select(F.col("doc_id").alias("_t"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"))
    lone = lone.join(keep.where("_keep IS NULL").select("fingerprint"), "fingerprint").select("_t")
    return with_id.unionByName(none.join(lone, none[text_col].eqNullSafe(lone["_t"]), "left_semi"))


def query(spark, sf_dir: str) -> DataFrame:
    """Fingerprints and components of all documents."""
    return near_duplicates(table(spark, sf_dir, "documents"))
