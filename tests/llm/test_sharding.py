import zlib
from collections import Counter

from twigstats.llm import sharding


def check(spark, rows, shards, schema="doc_id bigint, text string, source string, shard int"):
    d = spark.createDataFrame(rows, schema).repartition(3)
    got = sharding.shard_rows(d, shards=shards).collect()
    assert len(got) == len(rows)
    by = {}
    for r in got:
        by.setdefault(r.shard, []).append(r)
    assert all(sorted(r.slot for r in rs) == list(range(len(rs))) for rs in by.values())
    sizes = [len(by.get(k, [])) for k in range(shards)]
    assert max(sizes) - min(sizes) <= 1 and set(by) <= set(range(shards))
    total = Counter(r.source for r in got)
    for rs in by.values():
        mine = Counter(r.source for r in rs)
        for s, n in total.items():
            assert abs(mine[s] - n * len(rs) / len(rows)) < len(total) + 1
    again = {(r.doc_id, r.source, r.size, r.text_crc32, r.shard, r.slot) for r in sharding.shard_rows(d.repartition(7), shards=shards).collect()}
    assert again == {(r.doc_id, r.source, r.size, r.text_crc32, r.shard, r.slot) for r in got}
    return got


def test_mixture_and_counts(spark):
    rows = [(i, f"text {i} é", f"s{min(i % 9, 3)}", 0) for i in range(1003)] + [(None, None, None, 0), (5, "", "s0", 0), (5, "", "s0", 0)]
    got = check(spark, rows, 8)
    for r in got:
        assert r.law == "rows" and r.grown_shard is None
    byte = {(r.doc_id, r.size, r.text_crc32) for r in got}
    assert {(i, len((t or "").encode()) + 16, zlib.crc32((t or "").encode())) for i, t, _, _ in rows} == byte


def test_small_and_empty(spark):
    check(spark, [(1, "a", "x", 0), (2, "b", "y", 0)], 5)
    d = spark.createDataFrame([], "doc_id bigint, text string, source string")
    assert sharding.shard_rows(d).count() == 0


def test_many_ranges(spark, monkeypatch):
    monkeypatch.setattr(sharding, "ROWS_A_RANGE", 7)
    check(spark, [(i, "same", "hot" if i % 3 else "cold", 0) for i in range(700)], 40)
