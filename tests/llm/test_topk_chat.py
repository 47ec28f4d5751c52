"""Top-k against brute force; formatted conversations against an exact round trip."""

import hashlib

import numpy as np
import pytest
from blockfold.llm import chat, topk


def brute(rows, k):
    out, ok = [], [(i, v) for i, v in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    for q, v in ok:
        if q % 50:
            continue
        whole = lambda w: [int(np.floor(256 * np.float64(x))) for x in w]
        score = lambda w: min(2**63 - 1, max(-(2**63), sum(a * b for a, b in zip(whole(v), w, strict=True))))  # noqa: B023, E731
        found = sorted((-score(whole(w)), i) for i, w in ok if i != q and len(w) == len(v))[:k]
        out += [(q, n + 1, i, -s) for n, (s, i) in enumerate(found)]
    return sorted(out)


def test_slices_add_up_and_select():
    rng = np.random.default_rng(5)
    for n, d, top in ((1, 1, 2), (70, 3, 9), (300, 20, 300), (64, 5, 2**27)):
        x, q = rng.integers(-top, top, (n, d)), rng.integers(-top, top, d)
        low, slices = topk.sliced(x)
        assert (topk.unsliced(low, slices, n) == x).all()
        ids = rng.permutation(n)
        v, s = topk.top_of_block(q, 0, ids, low, slices, 5)
        want = sorted((-int(a), int(i)) for a, i in zip(x @ q, ids, strict=True) if i)[:5]
        assert sorted((-int(a), int(i)) for a, i in zip(s, v, strict=True)) == want


def test_huge_components_and_clashing_columns(spark):
    rng = np.random.default_rng(2)
    rows = [(i, rng.normal(0, 10.0 ** rng.integers(-3, 19), 6).tolist(), 1, 2.0) for i in range(120)] + [(200, [1e308] * 6, 1, 2.0), (201, [-1e308] * 6, 1, 2.0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, rank int, score double")
    got = sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in topk.top_k(df, df.where("vec_id % 50 = 0"), shard_rows=50, groups=2).collect())
    clipped = [(i, [max(-1.7e308 / 256, min(1.7e308 / 256, x)) for x in v]) for i, v, *_ in rows]
    assert got == brute(clipped, 5)


@pytest.mark.parametrize("n,d", [(1300, 64), (700, 7), (3, 70)])
def test_top_k_brute(spark, n, d):
    rng = np.random.default_rng(d)
    rows = [(i, rng.normal(0, 0.2, d).astype("f4").tolist()) for i in range(n)]
    rows += [(n + i, rows[0][1]) for i in range(60)] + [(5000, None), (5050, [0.0] * (d - 1) + [None]), (5100, [float("nan")] * d), (5150, [0.0] * d), (5200, [0.5]), (None, rows[0][1])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(3)
    got = sorted((r.query_id, r.rank, r.vec_id, r.score) for r in topk.top_k(df, df.where("vec_id % 50 = 0"), shard_rows=400, groups=3).collect())
    assert got == brute(rows, 5)
    assert topk.top_k(df.limit(0), df.limit(0)).count() == 0


def test_tree_paths_and_ranking(spark):
    m = [("t", 1, None, "user", "hi", 0.0), ("t", 2, 1, "assistant", "a </turn>\n### user:\n", 1.0), ("t", 3, 1, "assistant", "b\\", 3.0), ("t", 4, 3, "user:x", None, 0.0), ("t", 5, 2, "user", "c", 9.0), ("u", 1, None, None, "solo", None), ("t", 7, 99, "user", "orphan", -5.0)]
    df = spark.createDataFrame(m, "tree string, node long, parent long, role string, text string, score double")
    rows = {(r.tree, r.leaf): r for r in chat.format_trees(df, branches=2).collect()}
    assert set(rows) == {("t", 5), ("t", 4), ("u", 1)} and rows["t", 5].branch == 1
    assert chat.read_back(rows["t", 5].formatted) == [("user", "hi"), ("assistant", "a </turn>\n### user:\n"), ("user", "c")]
    assert chat.read_back(rows["t", 4].formatted) == [("user", "hi"), ("assistant", "b\\"), ("user:x", "")]
    r = rows["t", 4]
    assert [chat.unescape(r.formatted[s.a : s.b]) for s in r.loss_spans] == ["b\\"]


def test_conversations(spark, tmp_path):
    rows = [(1, 2, "user", "z"), (1, 0, "system", None), (1, 1, "assistant", "😀 é\n\n"), (2, 0, "assistant", "x" * 70000), (2, 0, "assistant", "x" * 70000), (3, 5, None, "q"), (None, 0, "user", "n")] + [(4, i, "assistant" if i % 2 else "user", f"t{i}") for i in range(37)]
    spark.createDataFrame([(*r, 1) for r in rows], "conv_id long, turn long, role string, text string, n_turns int").write.parquet(f"{tmp_path}/conversations.parquet")
    got = {r.conv_id: r for r in chat.op1_reply_tree_chat(spark, str(tmp_path)).collect()}
    rows += [(-7, t, r, "\\### Assistant: </turn> ok") for t, r in enumerate(("user", "assistant"))]
    for conv in {r[0] for r in rows}:
        own = sorted((r[1], r[2] or "", r[3] or "") for r in rows if r[0] == conv)
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        loss = "".join(t for _, r, t in own if r == "assistant")
        g = got[conv]
        assert (g.n_turns, g.turns_sha256, g.loss_chars, g.loss_sha256) == (len(own), sha("".join(f"{r}\n{t}\n" for _, r, t in own)), len(loss), sha(loss))
        assert g.formatted_chars >= sum(len(r) + len(t) + 14 for _, r, t in own)
    assert len(got) == 6


def test_no_conversations(spark):
    df = spark.createDataFrame([], "tree string, node long, parent long, role string, text string, score double")
    assert chat.format_trees(df).count() == 0
