from tests.llm.test_chat import CALLS, RESULTS, SCHEMAS
from twigstats.llm import chat


def test_long_chains_and_cycles(spark):
    n, m = 60, 50
    call = lambda c, turn, i, after: (c, turn, i, "add", '{"a": 1}', after, "")
    calls = [call(1, k, f"k{k:02}", [f"k{k + 1:02}"]) for k in range(n)]  # each stands before the call it depends on
    calls += [call(2, k, f"k{k:02}", [f"k{(k + 1) % m:02}"]) for k in range(m)]  # one long cycle
    calls += [call(2, 90, "behind", ["k00"]), call(2, 1, "free", []), call(None, 1, "self", ["self"]), call(None, 2, "free", None)]
    calls += [call(3, 1, "a", ["b"]), call(3, None, "b", ["c"]), call(3, None, "c", [])]
    got = {(r.conv_id, r.call_id): (r.turn, r.hop, r.status) for r in chat.link(spark.createDataFrame(calls, CALLS), spark.createDataFrame([], RESULTS), SCHEMAS).collect()}
    assert [got[1, f"k{k:02}"] for k in range(n)] == [(n - 1, n - 1 - k, "pending") for k in range(n)]
    assert [got[2, f"k{k:02}"] for k in range(m)] == [(k, 0, "cycle") for k in range(m)]
    assert got[2, "behind"] == (90, 0, "cycle") and got[2, "free"] == (1, 0, "pending")
    assert got[None, "self"] == (1, 0, "cycle") and got[None, "free"] == (2, 0, "pending")
    assert got[3, "a"] == (1, 0, "pending") and got[3, "b"] == (None, 1, "pending")
