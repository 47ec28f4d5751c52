"""The automaton's hits against window sets compared one by one."""

import hashlib
import random
import re

import pytest
from blockfold.llm import decontam


def brute(docs, items, w):
    def words(t):
        return re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", bytes(b + 32 if 65 <= b <= 90 else b for b in (t or "").encode()))

    own = [(str(i), words(t)) for i, t in items]
    out = []
    for t in docs:
        d, hit, found = words(t), set(), set()
        for i, ws in own:
            k = min(w, len(ws))
            if not k:
                continue
            windows = {tuple(ws[a : a + k]) for a in range(len(ws) - k + 1)}
            for a in range(len(d) - k + 1):
                if tuple(d[a : a + k]) in windows:
                    hit |= set(range(a, a + k))
                    found.add(i)
        out.append((len(d), len(hit), sorted(found)))
    return out


@pytest.mark.parametrize("seed", range(12))
def test_hits_as_by_windows(seed):
    r = random.Random(seed)
    letters = "abc" if seed % 2 else "abcdefgh"
    say = lambda n: " ".join(r.choice(letters) for _ in range(n))
    items = [(i, say(r.randint(0, 9))) for i in range(8)] + [(8, None), (9, say(30)), (10, say(30))]
    docs = [say(r.randint(0, 60)) for _ in range(30)] + ["", items[9][1] + " x " + items[10][1]]
    w = 4 if seed % 3 else 7
    automaton = decontam.ItemAutomaton([(str(i), decontam.words_of(t)) for i, t in items], w)
    for t, (n, hit, found) in zip(docs, brute(docs, items, w), strict=True):
        spans, own = automaton.hits(decontam.words_of(t))
        assert (sum(b - a for a, b in spans), sorted(own)) == (hit, found)
        assert all(x[1] < y[0] for x, y in zip(spans, spans[1:], strict=False))


def test_operator_blocks_and_cases(spark):
    item = " ".join(f"w{i}" for i in range(20))
    other = " ".join(f"v{i}" for i in range(15))
    docs = [(1, "pad " * 30 + item.upper() + "! " + "é " * 5), (2, None), (3, ""), (4, "q " * 50000 + other), (5, "w1 w2"), (5, "w1 w2"), (None, item)]
    d = spark.createDataFrame([(i, t, "n", 7) for i, t in docs], "doc_id long, text string, n_words string, spans int")
    b = spark.createDataFrame([("10", item), ("9", other), ("2", None), ("11", item)], "item_id string, text string")
    for block_words in (400_000, 16):
        rows = sorted(decontam.find(d, b, block_words=block_words).collect(), key=str)
        got = sorted([(r.n_words, sum(s.b - s.a for s in r.spans), sorted(r.item_ids)) for r in rows])
        assert got == sorted(brute([t for _, t in docs], b.collect(), 13))
    clean = decontam.decontaminate(d, b, most_span=13)
    kept = clean.collect()
    assert clean.columns == d.columns and {(r.n_words, r.spans) for r in kept} == {("n", 7)}
    assert sorted(str(r.doc_id) for r in kept) == ["2", "3", "4", "5", "5"]
    assert next(r.text for r in kept if r.doc_id == 4).strip() == ("q " * 50000).strip()
    unnamed = spark.createDataFrame([(None, item), ("9", other)], "item_id string, text string")
    both = decontam.find(spark.createDataFrame([(1, f"{item} x {other}")], "doc_id long, text string"), unnamed).first()
    assert sum(s.b - s.a for s in both.spans) == 35 and both.item_ids == ["9"]
    assert decontam.find(d.limit(0), b).count() == 0 and {len(r.spans) for r in decontam.find(d, b.limit(0)).collect()} == {0}


def test_query_digests(spark, tmp_path):
    item = " ".join(f"w{i}" for i in range(20))
    spark.createDataFrame([(1, item), (2, "none")], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(10, item), (9, item)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    rows = {r.doc_id: r for r in decontam.op9_benchmark_decontamination(spark, str(tmp_path)).collect()}
    assert rows[1].items_sha256 == hashlib.sha256(b"10,9").hexdigest() and rows[1].contaminated and rows[1].n_items == 2
    assert rows[2].items_sha256 == hashlib.sha256(b"").hexdigest() and not rows[2].contaminated
