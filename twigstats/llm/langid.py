"""Operator 6: language identification by a bidirectional gated recurrent network over bytes.

The network reads a word's bytes in both directions and labels every position with a probability per language; a document's
probabilities are the mean over all positions of its text. It is trained in numpy by backpropagation through
time on a bounded sample of labelled documents. Words are read from a fresh state, so each partition evaluates a distinct word
once; long words are read in pieces of WIDTH bytes.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import chunks
from .common import hash60, table, worker_state

UND = "und"
WIDTH = 24  # bytes read from one state
HIDDEN = 12
SAMPLE = 150  # labelled documents a language, about
SAMPLE_CHARS = 20_000  # of longer documents, training reads so many from the first letter on
STEPS, BATCH, RATE = 350, 384, 0.02
CACHE = 300_000
CHUNK_CHARS = 2_000_000
_LETTER = regex.compile(r"\p{L}")
_FOLD = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (np.tanh(0.5 * x) + 1)


def pieces(text: bytes) -> list[bytes]:
    """Words, A-Z lower-cased, cut into runs of WIDTH bytes at most, between characters."""
    ws = text.translate(_FOLD).split()
    if ws and max(map(len, ws)) > WIDTH:
        ws = [p for w in ws for p in ([w] if len(w) <= WIDTH else _cut(w))]
    return ws


def _cut(word: bytes) -> list[bytes]:
    out, at = [], 0
    while at < len(word):
        end = at + WIDTH
        while end < len(word) and word[end] & 0xC0 == 0x80:  # inside a character
            end -= 1
        out.append(word[at:end])
        at = end
    return out


def padded(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Bytes as (word, position), padded behind with 0; lengths."""
    n = np.fromiter(map(len, words), np.int64, len(words))
    x = np.frombuffer(b"".join(w.ljust(int(n.max()), b"\0") for w in words), np.uint8)
    return x.reshape(len(words), -1), n


def start(langs: int, seed: int = 7) -> dict[str, np.ndarray]:
    rng, h = np.random.default_rng(seed), HIDDEN
    p = {}
    for d in "fb":
        p["W" + d] = rng.normal(0, 0.3, (256, 3 * h))
        p["U" + d] = rng.normal(0, h**-0.5, (h, 3 * h))
        p["c" + d] = np.zeros(3 * h)
    p["V"], p["v"] = rng.normal(0, 0.2, (2 * h, langs)), np.zeros(langs)
    return {k: x.astype(np.float32) for k, x in p.items()}


def _scan(p: dict, d: str, x: np.ndarray, live: np.ndarray, tape: list | None = None) -> np.ndarray:
    """States (position, word, unit) of one direction; a word's state stays as it is on its padding."""
    h, (n, t) = HIDDEN, x.shape
    W, U, c = p["W" + d], p["U" + d], p["c" + d]
    s, out = np.zeros((n, h), np.float32), np.empty((t, n, h), np.float32)
    for i in range(t) if d == "f" else range(t - 1, -1, -1):
        a = W[x[:, i]] + c
        u = s @ U[:, : 2 * h]
        zr = _sigmoid(a[:, : 2 * h] + u)
        z, r = zr[:, :h], zr[:, h:]
        rs = r * s
        g = np.tanh(a[:, 2 * h :] + rs @ U[:, 2 * h :])
        m = live[:, i : i + 1]
        new = s + m * (1 - z) * (g - s)
        if tape is not None:
            tape.append((i, s, z, r, rs, g, m))
        s = out[i] = new
    return out


def forward(p: dict, x: np.ndarray, n: np.ndarray, tapes: dict | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Probabilities (position, word, language), the states they come from, and which positions are real."""
    live = (np.arange(x.shape[1]) < n[:, None]).astype(np.float32)
    states = np.concatenate([_scan(p, d, x, live, tapes[d] if tapes is not None else None) for d in "fb"], axis=2)
    y = states @ p["V"] + p["v"]
    y = np.exp(y - y.max(axis=2, keepdims=True))
    return y / y.sum(axis=2, keepdims=True), states, live


def gradients(p: dict, x: np.ndarray, n: np.ndarray, lang: np.ndarray) -> tuple[float, dict]:
    """Mean cross-entropy over real positions and its gradients, by backpropagation through time."""
    h, tapes = HIDDEN, {"f": [], "b": []}
    y, states, live = forward(p, x, n, tapes)
    words = np.arange(len(lang))
    weight = (live.T / live.sum())[:, :, None]
    loss = -float((np.log(y[:, words, lang] + 1e-9) * weight[:, :, 0]).sum())
    dy = y.copy()
    dy[:, words, lang] -= 1
    dy *= weight
    g = {"V": np.einsum("tnh,tnl->hl", states, dy), "v": dy.sum(axis=(0, 1))}
    dstates = dy @ p["V"].T
    for d, part in (("f", slice(0, h)), ("b", slice(h, None))):
        U = p["U" + d]
        gW, gU, gc = np.zeros_like(p["W" + d]), np.zeros_like(U), np.zeros_like(p["c" + d])
        ds = np.zeros((len(lang), h), np.float32)
        for i, s, z, r, rs, c, m in reversed(tapes[d]):
            ds = ds + dstates[i][:, part]
            dn = ds * m
            dg = dn * (1 - z) * (1 - c * c)
            drs = dg @ U[:, 2 * h :].T
            dz = -dn * (c - s) * z * (1 - z)
            dr = drs * s * r * (1 - r)
            dzr = np.concatenate([dz, dr], axis=1)
            da = np.concatenate([dzr, dg], axis=1)
            gU[:, : 2 * h] += s.T @ dzr
            gU[:, 2 * h :] += rs.T @ dg
            gc += da.sum(axis=0)
            np.add.at(gW, x[:, i], da)
            ds = ds - dn * (1 - z) + drs * r + dzr @ U[:, : 2 * h].T
        g |= {"W" + d: gW, "U" + d: gU, "c" + d: gc}
    return loss, g


def train(words: list[list[bytes]], seed: int = 7) -> dict[str, np.ndarray]:
    """Adam on batches with as many words of each language. words: the pieces seen in each language."""
    rng, p = np.random.default_rng(seed), start(len(words), seed)
    m1, m2 = ({k: np.zeros_like(v) for k, v in p.items()} for _ in range(2))
    each = max(1, BATCH // len(words))
    for t in range(1, STEPS + 1):
        batch = [(ws[i], k) for k, ws in enumerate(words) for i in rng.integers(0, len(ws), each)]
        x, n = padded([w for w, _ in batch])
        _, g = gradients(p, x, n, np.array([k for _, k in batch]))
        rate = RATE * (1 - 0.9 * t / STEPS)
        for k in p:
            m1[k] = 0.9 * m1[k] + 0.1 * g[k]
            m2[k] = 0.99 * m2[k] + 0.01 * g[k] ** 2
            p[k] = (p[k] - rate * (m1[k] / (1 - 0.9**t)) / (np.sqrt(m2[k] / (1 - 0.99**t)) + 1e-6)).astype(np.float32)
    return p


class Model:
    """langs: the learned labels in order; params: the network's arrays."""

    def __init__(self, langs: list[str], params: dict[str, np.ndarray] | None):
        self.langs, self.params = langs, params
        self.rows: dict[bytes, int] = {}
        self.sums = np.zeros((0, len(langs)), np.float32)

    def digest(self) -> str:
        return hashlib.sha256(repr(self.langs).encode() + b"".join(v.tobytes() for v in (self.params or {}).values())).hexdigest()

    def _learn(self, new: list[bytes]) -> None:
        new.sort(key=len)
        got = [self.sums[: len(self.rows)]]
        for i in range(0, len(new), 4096):
            x, n = padded(new[i : i + 4096])
            y, _, live = forward(self.params, x, n)
            got.append(np.einsum("tnl,nt->nl", y, live))
        self.rows.update((w, i) for i, w in enumerate(new, len(self.rows)))
        self.sums = np.concatenate(got)

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """Language and its probability; und and 0 for a text without a letter, or without a model."""
        langs, scores = [UND] * len(texts), np.zeros(len(texts))
        has = [i for i, t in enumerate(texts) if t and self.langs and _LETTER.search(t)]
        cut = [pieces(texts[i].encode()) for i in has]
        if len(self.rows) > CACHE:
            self.rows, self.sums = {}, self.sums[:0]
        if new := list(set().union(*cut).difference(self.rows)):
            self._learn(new)
        for i, ws in zip(has, cut, strict=True):
            y = self.sums[np.fromiter(map(self.rows.__getitem__, ws), np.int64, len(ws))].sum(axis=0, dtype=np.float64)
            k = int(y.argmax())
            langs[i], scores[i] = self.langs[k], min(1.0, float(y[k] / y.sum()))
        return langs, scores


def held_out(doc_id: F.Column) -> F.Column:
    """Documents whose labels are never learned from; a null id counts as the empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 3 == 1


def fit(docs: DataFrame, *, id_col="doc_id", text_col="text", lang_col="lang") -> Model:
    """Model from the labelled documents that are not held out.

    Uses about SAMPLE documents a language, by hash, of each SAMPLE_CHARS characters at most, and every language that labels a
    text with a letter. Without such texts the model knows no language.
    """
    d = docs.select(F.col(id_col).alias("i"), F.col(text_col).alias("t"), F.col(lang_col).alias("l"))
    d = d.where(~held_out(F.col("i")) & F.col("l").isNotNull() & F.col("t").rlike(r"\p{L}"))
    counts = [(r["l"], int(2.0**60 * min(1.0, SAMPLE / r["n"]))) for r in d.groupBy("l").agg(F.count(F.lit(1)).alias("n")).collect()]
    few = docs.sparkSession.createDataFrame(counts, "k string, below bigint")
    got = d.withColumn("h", hash60(11, F.col("i"))).join(F.broadcast(few), F.col("l") == F.col("k")).where("h < below").orderBy("h", "t").limit(2 * SAMPLE * max(1, len(counts)))
    window = F.regexp_extract("t", rf"(?s)\p{{L}}.{{0,{SAMPLE_CHARS - 1}}}", 0)
    got = got.select("l", F.when(F.length("t") > SAMPLE_CHARS, window).otherwise(F.col("t")).alias("t")).collect()
    words: dict[str, list[bytes]] = {}
    for r in sorted(got, key=lambda r: (r["l"], r["t"])):
        if _LETTER.search(r["t"]):
            words.setdefault(r["l"], []).extend(pieces(r["t"].encode()))
    langs = sorted(k for k, v in words.items() if v)
    return Model(langs, train([words[k] for k in langs]) if langs else None)


def predict(docs: DataFrame, model: Model, *, id_col="doc_id", text_col="text") -> DataFrame:
    """One row per row of docs: doc_id, held_out, lang_pred, score (mean probability of that language, 0 to 1).

    Null texts and texts without a letter: und, 0. Extra columns are ignored, repeated rows stay repeated.
    """
    shared = docs.sparkSession.sparkContext.broadcast((model.langs, model.params))  # a few thousand weights
    key = model.digest()

    def part(batches):
        for b in batches:
            own = worker_state(("langid", key), lambda: Model(*shared.value))
            texts = b.column(2).to_pylist()
            for i, j in chunks([len(t or "") for t in texts], CHUNK_CHARS):
                langs, scores = own.predict(texts[i:j])
                yield pa.RecordBatch.from_arrays([b.column(0).slice(i, j - i), b.column(1).slice(i, j - i), pa.array(langs), pa.array(scores)], names=["doc_id", "held_out", "lang_pred", "score"])

    d = docs.select(F.col(id_col).alias("doc_id"), held_out(F.col(id_col)).alias("held_out"), F.col(text_col).alias("t"))
    return d.mapInArrow(part, f"doc_id {docs.schema[id_col].dataType.simpleString()}, held_out boolean, lang_pred string, score double")


def keep_known(docs: DataFrame, model: Model, *, text_col="text", least=0.0) -> DataFrame:
    """The rows of docs, all their columns, whose text has a known language with a score of `least` or more."""
    shared = docs.sparkSession.sparkContext.broadcast((model.langs, model.params))
    at = docs.columns.index(text_col)
    key = model.digest()

    def part(batches):
        for b in batches:
            own = worker_state(("langid", key), lambda: Model(*shared.value))
            texts = b.column(at).to_pylist()
            for i, j in chunks([len(t or "") for t in texts], CHUNK_CHARS):
                langs, scores = own.predict(texts[i:j])
                yield b.slice(i, j - i).filter(pa.array([k != UND and s >= least for k, s in zip(langs, scores, strict=True)]))

    return docs.mapInArrow(part, docs.schema)


def query(spark, sf_dir: str) -> DataFrame:
    """Languages of all documents from a network fitted on those not held out."""
    docs = table(spark, sf_dir, "documents")
    return predict(docs, fit(docs))
