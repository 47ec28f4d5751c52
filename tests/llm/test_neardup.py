"""Near duplicates against all pairs compared on full sets."""

import random

import numpy as np
import pytest
from blockfold.llm import neardup, shingles


def sets_by_hand(texts):
    out = []
    for t in texts:
        w = bytes(b + 32 if 65 <= b <= 90 else b for b in (t or "").encode()).split()
        out.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())
    return out


def groups_by_hand(rows):
    sets = sets_by_hand([t for _, t in rows])
    group = {i: i for i, _ in rows}
    find = lambda x: x if group[x] == x else find(group[x])
    for a in range(len(rows)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((find(rows[a][0]), find(rows[b][0])))
                group[y] = x
    return {i: (len(s), find(i), find(i) == i) for (i, _), s in zip(rows, sets, strict=True)}


def corpus(seed, n=140):
    r = random.Random(seed)
    words = [f"w{i}é" for i in range(400)]
    rows = []
    for i in range(n):
        if rows and r.random() < 0.6:
            w = r.choice(rows)[1].split()
            for _ in range(r.choice([0, 1, 1, 2, 3, 5])):
                if w:
                    w[r.randrange(len(w))] = r.choice(words)
            if r.random() < 0.3:
                w += r.choices(words, k=r.randint(1, 10))
        else:
            w = r.choices(words, k=r.choice([0, 1, 3, 4, 5, 20, 60, 150]))
        rows.append((i * 7 % 1009, r.choice(["  ", "\t", "\n"]).join(x.upper() if r.random() < 0.1 else x for x in w)))
    return [*rows, (5000, None), (5001, ""), (5002, " \x0b "), (5003, "a b"), (5004, "A B"), (5005, "x y z\x00 q r s t")]


def test_shingles_as_by_hand():
    texts = [t for _, t in corpus(3)]
    assert [len(s) for s in shingles.shingle_sets([t or "" for t in texts])] == [len(s) for s in sets_by_hand(texts)]
    one = [s.tolist() for t in texts for s in shingles.shingle_sets([t or ""])]
    assert one == [s.tolist() for s in shingles.shingle_sets([t or "" for t in texts])]


def test_sketch_estimates():
    rng = np.random.default_rng(0)
    for share in (0.3, 0.75, 0.95):
        both = int(2000 * share)
        pool = rng.integers(0, 2**63, 4000 - both, dtype=np.uint64)
        a, b = pool[:2000], np.concatenate([pool[:both], pool[2000:]])
        truth = both / len(pool)
        got = neardup.estimate(neardup.sketch(a)[None], neardup.sketch(b)[None], np.array([2000]), np.array([2000]))[0]
        assert abs(got - truth) < 0.12


@pytest.mark.parametrize("seed", [1, 2])
def test_groups_as_by_all_pairs(spark, seed):
    rows = corpus(seed)
    d = spark.createDataFrame([(i, t, 0, "c") for i, t in rows], "doc_id long, text string, n int, component string")
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in neardup.near_duplicates(d).collect()}
    assert got == groups_by_hand(rows)


def test_odd_rows(spark):
    d = spark.createDataFrame([(None, "a b c d e f"), (3, "a b c d e f"), (2, "a b c d e f"), (2, "a b c d e f"), (9, "z " * 60000)], "doc_id long, text string")
    got = sorted(((r.doc_id, r.component_id, r.kept) for r in neardup.near_duplicates(d).collect()), key=str)
    assert got == sorted([(None, 2, False), (2, 2, True), (2, 2, True), (3, 2, False), (9, 9, True)], key=str) or got == sorted([(None, None, False), (2, 2, True), (2, 2, True), (3, 2, False), (9, 9, True)], key=str)
    assert neardup.near_duplicates(d.limit(0)).count() == 0


def test_residual_pairs_keep_every_link(spark, monkeypatch):
    """One bucket cut into many parts: no linked pair of different components is ruled out, and no pair of one component is made."""
    monkeypatch.setattr(neardup, "BLOCK", 16)
    monkeypatch.setattr(neardup, "TILE", 8)
    rng = np.random.default_rng(5)
    base = rng.integers(0, 2**63, 200, dtype=np.uint64)
    sets = [np.unique(np.concatenate([rng.permutation(base)[: 200 - k], rng.integers(0, 2**63, k, dtype=np.uint64)])) for k in rng.integers(0, 60, 90)]
    rows = [(i, i % 30, bytearray(x.astype("<u8").tobytes()), len(x)) for i, x in enumerate(sets)]
    held = spark.createDataFrame(rows, "id long, c long, own binary, n long")
    rest = held.selectExpr("0L as key", "id", "c", "n", "n as common").join(neardup._signed(held), "id")
    got = [(r.hub, r.member) for r in neardup._met(rest, 75).collect()]
    assert len(got) == len(set(got)) and all(a < b and a % 30 != b % 30 for a, b in got)
    linked = {(a, b) for b in range(90) for a in range(b) if a % 30 != b % 30 and 100 * len(np.intersect1d(sets[a], sets[b])) >= 75 * len(np.union1d(sets[a], sets[b]))}
    assert linked and linked <= set(got) and len(got) < 90 * 87 / 2
