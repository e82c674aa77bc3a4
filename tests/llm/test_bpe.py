import hashlib
import random

import numpy as np
from twigstats import _tokenizer_assets as P
import pytest
import tiktoken

from twigstats.llm import bpe


@pytest.fixture(scope="module")
def tools():
    ranks, pattern = bpe.default_tokenizer()
    own = bpe.Bpe(ranks, pattern)
    return own, tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=own.ranks, special_tokens={})


def ids(b):
    return np.frombuffer(b, "<u4").tolist()


def test_like_tiktoken_on_odd_texts(tools):
    own, lib = tools
    rng = random.Random(5)
    texts = ["", " ", "a", "  \n\n x", "don't we'll", "été über ñandú", "😀😀 日本語", "\x1c\x85　|", "a" * 5000, " " * 3000, "ab" * 700, "x\x00y", "<|endoftext|>"]
    texts += ["".join(rng.choice("abcdefghij") for _ in range(600)), "".join(rng.choice("aab") for _ in range(900)), "0123456789" * 60]
    texts += ["".join(chr(rng.choice([rng.randrange(32, 127), rng.randrange(0xA0, 0x2FF), rng.randrange(0x4E00, 0x5000)])) for _ in range(300)) for _ in range(20)]
    got = own.encode(texts)
    assert [ids(g) for g in got] == [lib.encode_ordinary(t) for t in texts]
    assert own.decode(got) == [t.encode() for t in texts]


def test_character_classes_match(tools):
    own, lib = tools
    texts = ["".join(f"a{chr(c)} {chr(c)}1{chr(c)}\n" for c in range(a, a + 256) if not 0xD800 <= c < 0xE000) for a in [*range(0, 0x3400, 256), 0xFE00, 0xFF00, 0x1F600]]
    assert [ids(g) for g in own.encode(texts)] == [lib.encode_ordinary(t) for t in texts]


def test_frames(spark, tools):
    own, lib = tools
    rows = [(1, "Hello  world", "x"), (2, None, None), (3, "", "y"), (1, "Hello  world", "x")]
    d = spark.createDataFrame(rows, "doc_id bigint, text string, n_tokens string")
    ranks, pattern = bpe.default_tokenizer()
    enc = bpe.encode(d, ranks, pattern)
    got = sorted((r.doc_id, r.n_tokens, list(r.ids)) for r in enc.collect())
    want = lib.encode_ordinary("Hello  world")
    assert got == [(1, len(want), want), (1, len(want), want), (2, 0, []), (3, 0, [])]
    assert sorted((r.doc_id, r.text) for r in bpe.decode(enc, ranks).collect()) == [(1, "Hello  world"), (1, "Hello  world"), (2, ""), (3, "")]
    sha = {r.doc_id: r for r in bpe.round_trip(d, ranks, pattern).collect()}
    assert sha[2].decoded_sha256 == hashlib.sha256(b"").hexdigest() == sha[3].ids_sha256
    assert sha[1].decoded_sha256 == hashlib.sha256(b"Hello  world").hexdigest()
    assert bpe.round_trip(d.limit(0), ranks, pattern).count() == 0


def test_very_long_pieces(tools):
    """Pieces without a break: cut where no token reaches across, else contracted in steps, with what does not fit spilled."""
    own, lib = tools
    rng = random.Random(8)
    texts = ["".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(60_000)), "".join(chr(rng.randrange(0x4E00, 0x9FFF)) for _ in range(100_000)), "".join(rng.choice("ACGT") for _ in range(20_000)), "-=" * 20_000 + "x"]
    assert [ids(g) for g in own.encode(texts)] == [lib.encode_ordinary(t) for t in texts]
    text = "a" * 5_000_000
    got = own.encode([text])
    assert set(ids(got[0])) == set(lib.encode_ordinary("a" * 64)) and own.decode(got)[0] == text.encode()
