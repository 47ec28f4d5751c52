"""Encoding against the vocabulary's own library; packing by an exact round trip; counts by brute force."""

import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from tokenizers import Tokenizer

from blockfold.llm import packing, token_counts, tokens

TEXTS = ["", None, "a", "It's  they'll 'select \n\n x", "<|endoftext|> b", "é ñ\t\t日本語 12345", "word " * 3000, "x" * 5000, "same same", "same same", "\n \n", "it'S don't"]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, "x", 3) for i, t in enumerate(TEXTS)], "doc_id long, text string, sequence_id string, length int").repartition(2)


def truth():
    t = Tokenizer.from_file(tokens.default_path())
    return [t.encode(x or "", add_special_tokens=False).ids for x in TEXTS]


def test_same_ids_as_the_vocabularys_library():
    with open(tokens.default_path(), "rb") as f:
        enc = tokens.Encoder(f.read())
    assert [enc.ids(t or "") for t in TEXTS] == truth()


@pytest.mark.parametrize("text", [" " * 2_000_000, "\n" * 2_000_000 + "a", "a" + "\t \u3000" * 700_000 + " b" + " " * 20_000 + "\nc", "x" * 2_000_000, " " * 20_000 + "<|endoftext|>" + "\n" * 15_000, "word " * 3000 + " " * 12_000 + "é" + "\r" * 9_999 + "1"])
def test_long_runs(text):
    with open(tokens.default_path(), "rb") as f:
        raw = f.read()
    assert tokens.Encoder(raw).ids(text) == Tokenizer.from_str(raw.decode()).encode(text, add_special_tokens=False).ids


def test_operators_on_long_runs(spark):
    text = "a" + " " * 1_500_000 + "b" + "\n" * 1_500_000
    df = spark.createDataFrame([(1, text)], "doc_id long, text string")
    n = len(Tokenizer.from_file(tokens.default_path()).encode(text, add_special_tokens=False).ids)
    assert [r.length for r in token_counts.histogram(df).collect()] == [n]
    assert packing.pack(df).agg({"length": "sum"}).first()[0] == n + 1


def test_packing_round_trip(docs):
    rows = packing.pack(docs, with_ids=True).collect()
    want = [[*x, 0] for x in truth()]
    pieces, sequences = defaultdict(list), defaultdict(list)
    for r in rows:
        assert r.length == len(r.ids) and r.ids_crc32 == zlib.crc32(np.array(r.ids, "<u4").tobytes()) and r.doc_tokens == len(want[r.doc_id])
        pieces[r.doc_id].append((r.start, r.ids))
        sequences[r.sequence_id].append(r)
    for i, ids in enumerate(want):
        at = 0
        for start, part in sorted(pieces[i]):
            assert start == at
            at += len(part)
        assert [x for _, p in sorted(pieces[i]) for x in p] == ids
    for own in sequences.values():
        own.sort(key=lambda r: r.offset)
        size = own[0].sequence_length
        assert size <= 1024 and size & (size - 1) == 0 and sum(r.length for r in own) == size and len({r.step_group for r in own}) == 1
        assert [r.offset for r in own] == np.cumsum([0, *[r.length for r in own]])[:-1].tolist()
    steps = Counter()
    for own in sequences.values():
        steps[own[0].step_group] += own[0].sequence_length
    assert max(steps.values()) <= 8192


def test_packing_of_nothing(spark, docs):
    assert packing.pack(docs.limit(0)).count() == 0


def test_histogram_and_limits(docs):
    lengths = sorted(map(len, truth()))
    rows = {r.length: r for r in token_counts.by_limit(token_counts.histogram(docs)).collect()}
    assert set(rows) == set(lengths)
    for limit, r in rows.items():
        assert r.n_docs == lengths.count(limit) and r.n_docs_ge == sum(x >= limit for x in lengths)
        assert r.tokens_ge == sum(x for x in lengths if x >= limit) and r.truncated_tokens == sum(min(x, limit) for x in lengths)
        assert (r.n_docs_total, r.tokens_total) == (len(lengths), sum(lengths))
    q = {r.share: r.length for r in token_counts.quantiles(token_counts.by_limit(token_counts.histogram(docs)), [0.5, 0.9, 1.0]).collect()}
    for share, got in q.items():
        assert got == min(x for x in lengths if sum(y <= x for y in lengths) >= share * len(lengths))


def test_histogram_of_nothing(docs):
    assert token_counts.by_limit(token_counts.histogram(docs.limit(0))).count() == 0
