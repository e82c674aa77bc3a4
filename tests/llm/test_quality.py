from collections import Counter

from twigstats.llm import quality


def brute(text):
    text = text or ""
    sep = " \t\n\x0b\f\r"
    clean = "".join(" " if c in sep else c for c in text)
    ws = [w for w in clean.split(" ") if w]
    win = [tuple(ws[i : i + 3]) for i in range(len(ws) - 2)]
    n = Counter(win)
    covered = {i + k for i, x in enumerate(win) if n[x] > 1 for k in range(3)}
    lines = [line for line in text.split("\n") if line.strip(sep)]
    return len(ws), sum(map(len, ws)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(covered)


TEXTS = [None, "", " \n\t", "a", "a b c a b c", "x " * 500, "é| ü<> 　b\x1cc #", "l1 w\nl1 w\n \nl1 w\n l1 w", "a a a a", "a b a b a b", "1 2 3 4 1 2 3", " ".join(map(str, range(3000))) + " 7 8 9", "long" * 30000]


def test_against_brute_force(spark, monkeypatch):
    rows = [(i, t, "x") for i, t in enumerate(TEXTS)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string, n_words string")
    for bits in (24, 8, 2):  # few position bits: long texts take the exact route
        monkeypatch.setattr(quality, "POSITION_BITS", bits)
        got = {r.doc_id: r for r in quality.ledger(d).collect()}
        assert [(r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in (got[i] for i in range(len(TEXTS)))] == [brute(t) for t in TEXTS]
    assert quality.ledger(d.limit(0)).count() == 0


def test_policies_and_filter(spark):
    good = " ".join(f"word{i}" for i in range(60))
    rows = [(1, good, "a"), (2, "short", "b"), (3, "again and again " * 40, "c"), (4, good + " #|" * 30, None), (None, None, "d"), (1, good, "a")]
    d = spark.createDataFrame(rows, "doc_id bigint, text string, failures string")
    led = quality.ledger(d)
    base = {r.doc_id: (r.base_failed, r.kept) for r in quality.judge(led, "base", 1).collect()}
    assert base == {1: (False, True), 2: (True, False), 3: (True, False), 4: (False, True), None: (True, False)}
    assert {r.doc_id: r.kept for r in quality.judge(led).collect()}[4] is False
    assert sorted(tuple(r) for r in quality.keep_good(d).collect()) == sorted([rows[0], rows[5]])
    cost = {(r.policy, r.version, r.rule): (r.kept, r.kept_without) for r in quality.ablations(led).collect()}
    assert cost["base", 1, "few_words"] == (3, 5) and cost["standard", 2, "symbols"] == (2, 3)


def test_exact_route_of_a_long_text(spark, monkeypatch):
    """Sorting takes the words' own order: 100,000 words with repeats are one sort, not a list that grows word by word."""
    monkeypatch.setattr(quality, "POSITION_BITS", 4)
    text = " ".join(f"w{i * i % 7919}" for i in range(100_000))
    r = quality.ledger(spark.createDataFrame([(1, text)], "doc_id bigint, text string")).first()
    assert (r.n_words, r.n_repeat_words) == (100_000, brute(text)[4])
