"""Language-model scores: context-tree weighting over bytes, beside a unigram base.

The scored string of a text is its tokens: words (A-Z lower-cased, between 0x20 and
0x09-0x0D) with one blank between them and one line break as the end.  Each byte is eight
binary decisions; each decision has a tree of contexts, the 0 to ``depth`` bytes before it.
A node predicts by the Krichevsky-Trofimov estimate of its counts; a node's weighted
probability is half its own estimate's and half its children's product, so all depths are
mixed by how well each of them codes the training texts.  Training counts are fixed while
scoring.

Counts of words and of strings of depth + 1 bytes are added up per task, then across tasks,
over all training texts, and written; none is left out or merged.  All strings with the same
three bytes of context lie in one subtree, so one shuffle by those bytes works each subtree
out in whole.  Only sums over the subtrees reach the driver, which holds the contexts of up
to two bytes (65,793 at most).

``max_contexts`` and ``FREQUENT`` bound what travels to the tasks and change no result: the
logarithms of the most frequent strings and words do; all others that occur in the texts,
those never met in training too, are worked out beside the written counts and meet their
texts in a join.

Null and empty texts are the end token alone.  With no training text every word is unknown
and the model is uniform over bits.  Repeated rows are scored each; rows with a null id are
in no fold and teach nothing.  Empty tables give no rows.
"""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fold_of, materialise, table, text_slices, texts, words_spaced
from .shingles import word_hashes

FREQUENT = 1 << 18
MAX_CONTEXTS = 1 << 20
DEPTH = 5
_WORD, _GRAM = 0, 1
_END = np.int64(0x7C0FFEE123456789)  # stands for the end token among word hashes
_KEEP = 1 << 21
_CHUNK = 1 << 18
_HALF = np.log(0.5)


def byte_stream(slice_texts: list[str], depth: int = 3) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Strings of depth + 1 bytes that end at each scored byte (int64, that byte lowest), where each text's begin, and the texts' numbers of words."""
    if not 3 <= depth <= 6:
        raise ValueError("depth must be 3 to 6")
    words = [words_spaced(t) for t in slice_texts]
    parts = [b"\n" * depth + b" ".join(w) + b"\n" for w in words]
    raw = np.frombuffer(b"".join(parts), np.uint8).astype(np.int64)
    code = np.zeros(len(raw), np.int64)
    for back in range(depth + 1):
        code[back:] |= raw[: len(raw) - back] << (8 * back)
    sizes = np.array([len(p) for p in parts])
    keep = np.ones(len(raw), bool)
    first = np.cumsum(sizes) - sizes
    keep[(first[:, None] + np.arange(depth)).ravel()] = False
    return code[keep], np.cumsum(sizes - depth) - (sizes - depth), np.array([len(w) for w in words])


class _Tally:
    """Counts of keys; merged as they grow."""

    def __init__(self):
        self.keys, self.counts, self.held, self.distinct = [], [], 0, 0

    def add(self, keys, counts):
        self.keys.append(keys)
        self.counts.append(counts)
        self.held += len(keys)
        if self.held > _KEEP + 2 * self.distinct:
            self.merge()

    def merge(self):
        if self.keys:
            keys, at = np.unique(np.concatenate(self.keys), return_inverse=True)
            self.keys, self.counts = [keys], [np.bincount(at, np.concatenate(self.counts).astype(float)).astype(np.int64)]
            self.held = self.distinct = len(keys)

    def rows(self, kind, least=0):
        self.merge()
        if self.held > least:
            for at in range(0, self.held, 1 << 18):
                k, c = self.keys[0][at : at + (1 << 18)], self.counts[0][at : at + (1 << 18)]
                yield pa.RecordBatch.from_pydict({"kind": pa.array(np.full(len(k), kind, np.int32)), "key": pa.array(k.astype(np.int64)), "n": pa.array(c)})
            self.__init__()


def corpus_counts(train: DataFrame, text: str = "text", depth: int = 3) -> DataFrame:
    """(kind, key, n): counts of word hashes (kind 0, the end token among them) and strings of depth + 1 bytes (kind 1)."""

    def run(batches):
        words, grams = _Tally(), _Tally()
        for batch in batches:
            for a, b in text_slices(batch, "text", 1 << 20):
                own = texts(batch, "text", a, b)
                words.add(*np.unique(np.append(word_hashes(own)[0].view(np.int64), np.full(len(own), _END)), return_counts=True))
                grams.add(*np.unique(byte_stream(own, depth)[0], return_counts=True))
            yield from words.rows(_WORD, 2 * _KEEP)
            yield from grams.rows(_GRAM, 2 * _KEEP)
        yield from words.rows(_WORD)
        yield from grams.rows(_GRAM)

    found = train.select(F.col(text).alias("text")).mapInArrow(run, "kind int, key long, n long")
    return found.groupBy("kind", "key").agg(F.sum("n").alias("n"))


@functools.lru_cache(maxsize=1)
def _log_tables(n: int = 4096) -> tuple[np.ndarray, np.ndarray]:
    k = np.arange(1, n)
    return np.concatenate(([0.0], np.cumsum(np.log(k - 0.5)))), np.concatenate(([0.0], np.cumsum(np.log(k))))


def _log_rising(n: np.ndarray, half: bool) -> np.ndarray:
    """log of (1/2)(3/2)...(n - 1/2), or of n factorial."""
    small = _log_tables()[0 if half else 1]
    x = np.maximum(n, 1) + (0.5 if half else 1.0)
    series = (x - 0.5) * np.log(x) - x + 0.5 * np.log(2 * np.pi) + 1 / (12 * x) - 1 / (360 * x**3) - (0.5 * np.log(np.pi) if half else 0)
    return np.where(n < len(small), small[np.minimum(n, len(small) - 1).astype(np.int64)], series)


def kt_block(zeros: np.ndarray, ones: np.ndarray) -> np.ndarray:
    """Natural log of the Krichevsky-Trofimov probability of a sequence with these counts."""
    return _log_rising(zeros, True) + _log_rising(ones, True) - _log_rising(zeros + ones, False)


def bit_counts(bytes_counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(contexts, 255) counts of 0 and 1 at the nodes of the byte tree, in heap order, from (contexts, 256) byte counts."""
    zeros, ones, level = [], [], bytes_counts
    while level.shape[1] > 1:
        zeros.append(level[:, 0::2])
        ones.append(level[:, 1::2])
        level = level[:, 0::2] + level[:, 1::2]
    return np.concatenate(zeros[::-1], axis=1), np.concatenate(ones[::-1], axis=1)


def byte_logs(p_one: np.ndarray) -> np.ndarray:
    """(contexts, 256) log10 byte probabilities from (contexts, 255) probabilities of a 1 at the byte tree's nodes."""
    out, at = np.zeros((len(p_one), 1)), 0
    for _ in range(8):
        p = p_one[:, at : at + out.shape[1]]
        at += out.shape[1]
        out = np.stack([out + np.log10(1 - p), out + np.log10(p)], axis=2).reshape(len(p_one), -1)
    return out


def _dense(codes: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Contexts (sorted) and their (contexts, 256) byte counts from codes of context and byte."""
    contexts, at = np.unique(codes >> 8, return_inverse=True)
    out = np.zeros(len(contexts) * 256)
    np.add.at(out, at * 256 + (codes & 255), counts)
    return contexts, out.reshape(-1, 256)


def shallow_model(codes: np.ndarray, counts: np.ndarray, below: np.ndarray | None = None, sums: tuple | None = None) -> dict:
    """Contexts of up to two bytes from counts of 3-byte strings: rows a, b such that a 1 has probability a + b * (the deeper estimate).

    The weighted probabilities of each two-byte context's children come as ``below``, a dense
    table, or as ``sums``: contexts, nodes and logarithms.
    """
    c2, n2 = _dense(codes, counts)
    if sums is not None:
        below = np.zeros((len(c2), 255))
        below[np.searchsorted(c2, sums[0]), sums[1]] = sums[2]
    c1, at1 = np.unique(c2 & 255, return_inverse=True)
    n1 = np.zeros((len(c1), 256))
    np.add.at(n1, at1, n2)

    def level(n, below):
        """A node's own share of its estimate, the rest's share, its weighted block probability."""
        z, o = bit_counts(n)
        own = kt_block(z, o)
        weighted = np.logaddexp(_HALF + own, _HALF + below)
        share = np.exp(_HALF + own - weighted)
        return share * (o + 0.5) / (z + o + 1), 1 - share, weighted

    own2, rest2, w2 = level(n2, below)
    below1 = np.zeros((len(c1), 255))
    np.add.at(below1, at1, w2)
    own1, rest1, w1 = level(n1, below1)
    a0, b0, _ = level(n1.sum(axis=0, keepdims=True), w1.sum(axis=0, keepdims=True))
    a1, b1 = a0 + b0 * own1, b0 * rest1
    return {"c2": c2, "c1": c1, "a": np.concatenate([a1[at1] + b1[at1] * own2, a1, a0]), "b": np.concatenate([b1[at1] * rest2, b1, b0])}


def build(deep: tuple[np.ndarray, np.ndarray], shallow: tuple[np.ndarray, np.ndarray]) -> dict:
    """The model of depth 3 as one table, from counts of 4-byte and of 3-byte strings that fit in memory."""
    c3, n3 = _dense(*deep)
    z, o = bit_counts(n3)
    at2 = np.searchsorted(c2 := np.unique(shallow[0] >> 8), c3 & 0xFFFF)
    below = np.zeros((len(c2), 255))
    np.add.at(below, at2, kt_block(z, o))
    m = shallow_model(*shallow, below)
    deepest = np.concatenate([(o + 0.5) / (z + o + 1), np.full(m["a"].shape, 0.5)])
    at = np.concatenate([at2, np.arange(len(m["a"]))])
    return {"c3": c3, "c2": m["c2"], "c1": m["c1"], "table": byte_logs(m["a"][at] + m["b"][at] * deepest).astype(np.float32)}


def _low(bits: int) -> np.int64:
    return np.int64((1 << bits) - 1)


def subtrees(codes: np.ndarray, counts: np.ndarray, depth: int) -> dict:
    """Nodes of whole subtrees below three bytes of context: by (bytes, bits of the next byte), sorted keys, own share, estimate of a 1, weighted block."""
    out = {}
    for d in range(depth, 2, -1):
        codes, at = np.unique(codes & _low(8 * d + 8), return_inverse=True)
        counts = np.bincount(at, counts, minlength=len(codes))
        for j in range(8):
            key = codes >> (8 - j)
            start = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, int)
            keys = key[start]
            total = np.add.reduceat(counts, start) if len(key) else np.zeros(0)
            ones = np.add.reduceat(counts * (codes >> (7 - j) & 1), start) if len(key) else np.zeros(0)
            own = weighted = kt_block(total - ones, ones)
            if d < depth:
                child, _, _, block = out[d + 1, j]
                below = np.bincount(np.searchsorted(keys, child & _low(8 * d + j)), block, minlength=len(keys))
                weighted = np.logaddexp(_HALF + own, _HALF + below)
            share = np.exp(_HALF + own - weighted) if d < depth else np.ones(len(keys))
            out[d, j] = keys, share, (ones + 0.5) / (total + 1), weighted
    return out


def string_logs(codes: np.ndarray, nodes: dict, depth: int, shallow: dict) -> np.ndarray:
    """log10 probability of each string's last byte in its context."""
    n2, n1 = len(shallow["c2"]), len(shallow["c1"])
    row = np.full(256, n2 + n1)
    row[shallow["c1"]] = n2 + np.arange(n1)
    row = np.tile(row, 256)
    row[shallow["c2"]] = np.arange(n2)
    row = row[codes >> 8 & 0xFFFF]
    out = np.zeros(len(codes))
    for j in range(8):
        p = np.full(len(codes), 0.5)  # what a node without counts says, whatever lies below it
        for d in range(depth, 2, -1):
            keys, share, estimate, _ = nodes[d, j]
            if len(keys):
                node = (codes & _low(8 * d + 8)) >> (8 - j)
                at = np.minimum(np.searchsorted(keys, node), len(keys) - 1)
                p = np.where(keys[at] == node, share[at] * estimate[at] + (1 - share[at]) * p, p)
        node = (1 << j) - 1 + ((codes & 255) >> (8 - j))
        p = shallow["a"][row, node] + shallow["b"][row, node] * p
        out += np.log10(np.where(codes >> (7 - j) & 1, p, 1 - p))
    return out


def _by_subtree(rows: DataFrame) -> DataFrame:
    c3 = F.shiftright("key", 8).bitwiseAND(0xFFFFFF)
    return rows.withColumn("c3", c3).repartition("c3").sortWithinPartitions("c3")


def _whole_subtrees(batches):
    """Columns c3, key, n (0 where a string is asked for) of several whole subtrees at a time."""
    held, rows = [], 0
    for batch in batches:
        own = [np.asarray(batch.column(c)) for c in ("c3", "key", "n")]
        if not len(own[0]):
            continue
        held.append(own)
        rows += len(own[0])
        if rows >= _CHUNK:
            if held[0][0][0] == own[0][-1]:
                continue  # one subtree so far
            c3, key, n = (np.concatenate(x) for x in zip(*held, strict=True))
            cut = np.searchsorted(c3, c3[-1])
            yield key[:cut], n[:cut]
            held, rows = [[c3[cut:], key[cut:], n[cut:]]], len(c3) - cut
    if held:
        _, key, n = (np.concatenate(x) for x in zip(*held, strict=True))
        yield key, n


def shallow_part(grams: DataFrame, depth: int) -> dict:
    def run(batches):
        for codes, counts in _whole_subtrees(batches):
            nodes = subtrees(codes, counts, depth)
            cell = np.concatenate([(nodes[3, j][0] >> j & 0xFFFF) << 8 | (1 << j) - 1 + (nodes[3, j][0] & _low(j)) for j in range(8)])
            cell, at = np.unique(cell, return_inverse=True)
            yield pa.RecordBatch.from_pydict({"cell": pa.array(cell), "below": pa.array(np.bincount(at, np.concatenate([nodes[3, j][3] for j in range(8)]), minlength=len(cell)))})

    cells = _by_subtree(grams).mapInArrow(run, "cell long, below double").groupBy("cell").agg(F.sum("below").alias("below")).toArrow()
    three = grams.groupBy(F.col("key").bitwiseAND(0xFFFFFF).alias("key")).agg(F.sum("n").alias("n")).toArrow()
    cell = cells["cell"].to_numpy().astype(np.int64)
    c2 = cell >> 8
    return shallow_model(three["key"].to_numpy().astype(np.int64), three["n"].to_numpy().astype(np.float64), sums=(c2, cell & 255, cells["below"].to_numpy()))


def logs_of(asked: DataFrame, grams: DataFrame, depth: int, shallow) -> DataFrame:
    """(key, log) for each distinct string of ``asked``; shallow: the broadcast shallow part."""

    def run(batches):
        for codes, counts in _whole_subtrees(batches):
            met, want = counts > 0, np.sort(codes[counts == 0])
            if len(want):
                nodes = subtrees(codes[met], counts[met], depth)
                for at in range(0, len(want), _CHUNK):
                    part = want[at : at + _CHUNK]
                    yield pa.RecordBatch.from_pydict({"key": pa.array(part), "log": pa.array(string_logs(part, nodes, depth, shallow.value))})

    both = grams.select("key", "n").unionByName(asked.select("key", F.lit(0).cast("long").alias("n")))
    return _by_subtree(both).mapInArrow(run, "key long, log double")


def most_frequent(grams: DataFrame, most: int) -> DataFrame:
    """At most ``most`` of the strings or words, by steps of frequency, so no sort is needed and no task holds them all."""
    step = F.floor(F.log2("n") * 8)
    low, held = None, 0
    for r in grams.groupBy(step.alias("step")).count().orderBy(F.col("step").desc()).collect():  # a few hundred rows
        held += r["count"]
        if held > most:
            break
        low = r.step
    return grams.where(step >= low) if low is not None else grams.limit(0)


def score(docs: DataFrame, counts: DataFrame, doc_id: str = "doc_id", text: str = "text", max_contexts: int = MAX_CONTEXTS, depth: int = 3) -> DataFrame:
    """(doc_id, n_tokens, n_known, train_tokens, base_score, score, n_bytes, bits_per_byte), one row per document row.

    counts: a written table as ``corpus_counts`` gives it with the same depth.
    """
    spark = docs.sparkSession
    words = counts.where(F.col("kind") == _WORD).select("key", "n")
    total = words.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count("*").alias("v")).first()
    scale = float(np.log10(total.n + total.v + 1))
    top = most_frequent(words, FREQUENT).toArrow()
    order = np.argsort(keys := top["key"].to_numpy().astype(np.int64)) if top.num_rows else np.zeros(0, int)
    keys = keys[order] if top.num_rows else np.zeros(0, np.int64)
    logs = np.log10(top["n"].to_numpy()[order] + 1.0) if top.num_rows else np.zeros(0)
    partial = total.v > top.num_rows
    grams = counts.where(F.col("kind") == _GRAM).select("key", "n")
    shallow = spark.sparkContext.broadcast(shallow_part(grams, depth))
    hot = logs_of(most_frequent(grams, max_contexts), grams, depth, shallow).toArrow()
    order = np.argsort(hot_keys := hot["key"].to_numpy().astype(np.int64))
    shared = spark.sparkContext.broadcast((hot_keys[order], hot["log"].to_numpy()[order], keys, logs))

    def run(batches):
        hot_keys, hot_logs, known_keys, known_logs = shared.value
        row = TaskContext.get().partitionId() << 40
        for batch in batches:
            for a, b in text_slices(batch, "text", 1 << 20):
                own = texts(batch, "text", a, b)
                codes, at, n_words = byte_stream(own, depth)
                strings, place = np.unique(codes, return_inverse=True)
                pos = np.minimum(np.searchsorted(hot_keys, strings), max(0, len(hot_keys) - 1))
                warm = hot_keys[pos] == strings if len(hot_keys) else np.zeros(len(strings), bool)
                model_score = np.add.reduceat((np.where(warm, hot_logs[pos], 0.0) if len(hot_keys) else np.zeros(len(strings)))[place], at)
                cold = np.flatnonzero(~warm[place])
                cold_cuts = np.searchsorted(cold, np.append(at, len(codes)))
                n_bytes = np.diff(np.append(at, len(codes)))
                hashes, first = word_hashes(own)
                hashes = np.insert(hashes.view(np.int64), first[1:], _END)
                first = first + np.arange(len(first))
                owner = np.repeat(np.arange(len(own)), np.diff(first))
                pos = np.minimum(np.searchsorted(known_keys, hashes), max(0, len(known_keys) - 1))
                hit = known_keys[pos] == hashes if len(known_keys) else np.zeros(len(hashes), bool)
                base = np.bincount(owner[hit], known_logs[pos[hit]] if len(known_keys) else None, minlength=len(own))
                known = np.bincount(owner[hit], minlength=len(own))
                miss = ~hit & partial
                cuts = np.searchsorted(owner[miss], np.arange(len(own) + 1))
                yield pa.RecordBatch.from_pydict(
                    {
                        "row": pa.array(np.arange(row, row + len(own))),
                        "doc_id": batch.column("doc_id").slice(a, b - a),
                        "n_tokens": pa.array(n_words + 1),
                        "known": pa.array(known.astype(np.int64)),
                        "base": pa.array(base.astype(np.float64)),
                        "score": pa.array(model_score),
                        "n_bytes": pa.array(n_bytes.astype(np.int64)),
                        "rare": pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), pa.array(hashes[miss])),
                        "cold": pa.ListArray.from_arrays(pa.array(cold_cuts, pa.int32()), pa.array(codes[cold])),
                    }
                )
                row += len(own)

    narrow = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    scored = materialise(narrow.mapInArrow(run, "row long, doc_id long, n_tokens long, known long, base double, score double, n_bytes long, rare array<long>, cold array<long>"))
    cold = scored.select("row", F.explode("cold").alias("key"))
    cold_logs = materialise(logs_of(cold.select("key").distinct(), grams, depth, shallow))
    mixed = cold.join(cold_logs, "key").groupBy("row").agg(F.sum("log").alias("more_score"))
    found = scored.select("row", F.explode("rare").alias("key")).join(words, "key").groupBy("row").agg(F.count("*").alias("more_known"), F.sum(F.log10(F.col("n") + 1.0)).alias("more_base"))
    out = scored.drop("rare", "cold").join(found, "row", "left").join(mixed, "row", "left").withColumn("score", F.col("score") + F.coalesce("more_score", F.lit(0.0)))
    return out.select(
        "doc_id",
        "n_tokens",
        (F.col("known") + F.coalesce("more_known", F.lit(0))).alias("n_known"),
        F.lit(int(total.n)).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("more_base", F.lit(0.0)) - F.col("n_tokens") * F.lit(scale)).alias("base_score"),
        "score",
        "n_bytes",
        (-F.col("score") * F.lit(float(np.log2(10))) / F.col("n_bytes")).alias("bits_per_byte"),
    )


def op7_context_tree_weighting(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    counts = materialise(corpus_counts(docs.where(fold_of("doc_id", 7) != 2), depth=DEPTH))
    out = score(docs, counts, depth=DEPTH)
    return out.select("doc_id", F.coalesce(fold_of("doc_id", 7) == 2, F.lit(False)).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score", "n_bytes", "bits_per_byte")
