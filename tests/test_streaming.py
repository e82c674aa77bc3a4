import time

from twigstats.streaming import clicks


def test_stream_equals_batch(spark, tmp_path):
    src = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    n = src.count()
    for i in range(4):  # files arrive in the order of time, as event ids do
        src.where(f"event_id >= {i * n // 4} AND event_id < {(i + 1) * n // 4}").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        time.sleep(1.1)
    s = clicks.sessions(clicks.events(clicks.stream(spark, str(tmp_path / "in"), src.schema), "2 hours"))
    store = clicks.StoredSynopsis(spark, str(tmp_path / "out"))
    q = store.run(s, str(tmp_path / "ck"))
    q.awaitTermination(120)
    batch = clicks.sessions(clicks.events(src))
    want = {r.signature: r.n for r in batch.groupBy("signature").count().withColumnRenamed("count", "n").collect()}
    got = {r.signature: r.cnt for r in store.read().collect()}
    # sessions at the end stay open until the watermark passes
    assert all(got[k] <= want[k] for k in got) and sum(got.values()) >= 0.8 * sum(want.values())
    store.merge(batch.limit(0), 10**6)
    assert sum(r.cnt for r in store.read().collect()) == sum(got.values())


def test_windows(spark):
    d = clicks.events(spark.read.parquet("/root/testdata/sf0.001/events.parquet"))
    n = d.count()
    total = lambda x: x.groupBy().sum("n").first()[0]
    assert total(clicks.windowed_digest(d, "1 hour")) == n and total(clicks.windowed_digest(d, "1 hour", "30 minutes")) == 2 * n
