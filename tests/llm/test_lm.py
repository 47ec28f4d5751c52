"""The model's table against a context tree worked out node by node; the base by hand."""

import math
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from blockfold.llm import lm
from blockfold.llm.common import words_spaced


def stream(text):
    return b"\n\n\n" + b" ".join(words_spaced(text)) + b"\n"


class Tree:
    """One binary context tree per byte prefix, by recursion."""

    def __init__(self, train):
        self.n = Counter()
        for t in train:
            s = stream(t)
            for i in range(3, len(s)):
                for d in range(4):
                    for j in range(8):
                        self.n[s[i - d : i], (j, s[i] >> (8 - j)), (s[i] >> (7 - j)) & 1] += 1
        self.contexts = {c for c, _, _ in self.n}

    def block(self, c, node):
        a, b = self.n[c, node, 0], self.n[c, node, 1]
        return math.lgamma(a + 0.5) + math.lgamma(b + 0.5) - 2 * math.lgamma(0.5) - math.lgamma(a + b + 1)

    def weighted(self, c, node):
        if len(c) == 3:
            return self.block(c, node)
        below = sum(self.weighted(bytes([x]) + c, node) for x in range(256) if bytes([x]) + c in self.contexts)
        return np.logaddexp(math.log(0.5) + self.block(c, node), math.log(0.5) + below)

    def one(self, c, full, node):
        a, b = self.n[c, node, 0], self.n[c, node, 1]
        kt = (b + 0.5) / (a + b + 1)
        if len(c) == 3:
            return kt
        share = math.exp(math.log(0.5) + self.block(c, node) - self.weighted(c, node))
        deeper = full[len(full) - len(c) - 1 :]
        return share * kt + (1 - share) * self.one(deeper, full, node)

    def score(self, text):
        s, total = stream(text), 0.0
        for i in range(3, len(s)):
            for j in range(8):
                p = self.one(b"", s[i - 3 : i], (j, s[i] >> (8 - j)))
                total += math.log10(p if (s[i] >> (7 - j)) & 1 else 1 - p)
        return total


TRAIN = ["the cat sat", "The dog  sat on é", "", None, "a cat"]
TEST = ["the cat", "zebra", "", None, "dog é sat the THE the", "the cat"]


@pytest.mark.parametrize("most", [1 << 16, 0])
def test_scores_by_recursion(spark, most):
    train = spark.createDataFrame([(t,) for t in TRAIN], "text string")
    docs = spark.createDataFrame([(i, t, 1.0) for i, t in enumerate(TEST)], "doc_id long, text string, score double")
    counts = lm.materialise(lm.corpus_counts(train))
    rows = {r.doc_id: r for r in lm.score(docs, counts, max_contexts=most).collect()}
    words = Counter(w for t in TRAIN for w in [*words_spaced(t or ""), None])
    n, v = sum(words.values()), len(words)
    tree = Tree([t or "" for t in TRAIN])
    for i, t in enumerate(TEST):
        own = [*words_spaced(t or ""), None]
        r = rows[i]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(own), sum(w in words for w in own), n)
        assert r.base_score == pytest.approx(sum(math.log10((words[w] + 1) / (n + v + 1)) for w in own))
        if most:
            assert r.score == pytest.approx(tree.score(t or ""), rel=1e-4)


def test_rare_words_join(spark, monkeypatch):
    docs = spark.createDataFrame([(i, f"w{i % 7} w{i} end") for i in range(40)], "doc_id long, text string")
    counts = lm.materialise(lm.corpus_counts(docs.where("doc_id < 30")))
    want = sorted(map(tuple, lm.score(docs, counts).collect()))
    monkeypatch.setattr(lm, "FREQUENT", 3)
    got = sorted(map(tuple, lm.score(docs, counts).collect()))
    assert [g[:4] for g in got] == [w[:4] for w in want] and np.allclose([g[4] for g in got], [w[4] for w in want])


def test_probabilities_sum_to_one():
    rng = np.random.default_rng(0)
    codes = rng.integers(97, 101, (500, 4)) @ np.array([1 << 24, 1 << 16, 1 << 8, 1])
    c, n = np.unique(codes, return_counts=True)
    c3, at = np.unique(c & 0xFFFFFF, return_inverse=True)
    model = lm.build((c, n.astype(float)), (c3, np.bincount(at, n)))
    assert np.allclose((10 ** model["table"].astype(float)).sum(axis=1), 1, atol=1e-4)


def test_no_training_and_no_rows(spark):
    docs = spark.createDataFrame([(1, "ab"), (None, None)], "doc_id long, text string")
    counts = lm.materialise(lm.corpus_counts(docs.limit(0).select("text")))
    rows = lm.score(docs, counts).collect()
    assert [r.score for r in rows] == pytest.approx([-3 * 8 * math.log10(2), -8 * math.log10(2)]) and {r.n_known for r in rows} == {0}
    assert lm.score(docs.limit(0), counts).count() == 0


class DeepTree(Tree):
    """The same recursion to any depth."""

    def __init__(self, train, depth):
        self.n, self.depth = Counter(), depth
        for t in train:
            s = b"\n" * depth + stream(t)[3:]
            for i in range(depth, len(s)):
                for d in range(depth + 1):
                    for j in range(8):
                        self.n[s[i - d : i], (j, s[i] >> (8 - j)), (s[i] >> (7 - j)) & 1] += 1
        self.contexts = {c for c, _, _ in self.n}

    def weighted(self, c, node):
        if len(c) == self.depth:
            return self.block(c, node)
        below = sum(self.weighted(bytes([x]) + c, node) for x in range(256) if bytes([x]) + c in self.contexts)
        return np.logaddexp(math.log(0.5) + self.block(c, node), math.log(0.5) + below)

    def one(self, c, full, node):
        kt = (self.n[c, node, 1] + 0.5) / (self.n[c, node, 0] + self.n[c, node, 1] + 1)
        if len(c) == self.depth:
            return kt
        share = math.exp(math.log(0.5) + self.block(c, node) - self.weighted(c, node))
        return share * kt + (1 - share) * self.one(full[len(full) - len(c) - 1 :], full, node)

    def score(self, text):
        s, total = b"\n" * self.depth + stream(text)[3:], 0.0
        for i in range(self.depth, len(s)):
            for j in range(8):
                p = self.one(b"", s[i - self.depth : i], (j, s[i] >> (8 - j)))
                total += math.log10(p if (s[i] >> (7 - j)) & 1 else 1 - p)
        return total


@pytest.mark.parametrize(("depth", "most"), [(3, 0), (5, 1 << 16), (5, 9)])
def test_strings_outside_the_hot_set_by_recursion(spark, depth, most):
    train = spark.createDataFrame([(t,) for t in TRAIN], "text string")
    docs = spark.createDataFrame(list(enumerate(TEST)), "doc_id long, text string")
    counts = lm.materialise(lm.corpus_counts(train, depth=depth))
    tree = DeepTree([t or "" for t in TRAIN], depth)
    for r in lm.score(docs, counts, max_contexts=most, depth=depth).collect():
        assert r.score == pytest.approx(tree.score(TEST[r.doc_id] or ""), rel=1e-9)


@pytest.mark.parametrize("chunk", [1, 5, 1000])
def test_subtrees_stay_whole(monkeypatch, chunk):
    monkeypatch.setattr(lm, "_CHUNK", chunk)
    c3 = np.sort(np.random.default_rng(1).integers(0, 6, 60))
    key = np.arange(60)
    batches = [pa.RecordBatch.from_pydict({"c3": c3[a : a + 7], "key": key[a : a + 7], "n": key[a : a + 7]}) for a in range(0, 60, 7)]
    parts = [k for k, _ in lm._whole_subtrees(batches)]
    assert np.concatenate(parts).tolist() == key.tolist() and len({(i, c) for i, k in enumerate(parts) for c in c3[k]}) == len(set(c3))
