"""Benchmark decontamination with a generalised suffix automaton.

The normalised test items form one suffix automaton over word numbers.  Training texts
stream through it word by word; at each word the automaton holds the longest match that
ends there.  A match of ``window`` words or more means that a window of some item occurs;
the suffix link that holds its last ``window`` words names the items.  Items shorter than
a window, but not empty, count as one window of their own length.

The automaton goes to the executors as a broadcast.  Its size is checked: items are cut
into blocks of at most ``block_words`` words, each with an automaton of its own, and the
table is read once per block; hits of all blocks are added up per document.

Words: A-Z lower-cased, then runs of ``[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]``.  Null and empty
texts have no words and no hits; items of null or empty text are never found; repeated items
count each by its own id, and windows of an item without id are hit but name no item.  Empty tables give no rows (documents) or no hits (items).
``decontaminate`` keeps all columns of its input, whatever they are called.
"""

from __future__ import annotations

import re
import uuid
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table, text_slices, texts, unused

WINDOW = 13
BLOCK_WORDS = 400_000

_SPACED = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def words_of(text: str | None) -> list[bytes]:
    """Normalised words; every byte that ends one is a blank by then."""
    return (text or "").encode("utf-8", "surrogatepass").translate(_SPACED).split()


class ItemAutomaton:
    """Suffix automaton of the items' words; ``hits`` marks a document's words inside item windows."""

    def __init__(self, items: list[tuple[object, list[bytes]]], window: int = WINDOW):
        self.window = window
        self.number: dict[bytes, int] = {}
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        ends: list[tuple[object, list[int]]] = []  # the states of an item's prefixes
        for item, words in items:
            if not words:
                continue
            ids = [self.number.setdefault(w, len(self.number)) for w in words]
            last, path = 0, []
            for c in ids:
                last = self._extend(last, c)
                path.append(last)
            ends.append((item, path))
        self.shortest = min([window, *(len(p) for _, p in ends)]) if ends else 0
        self._note_items(ends)

    def _extend(self, last: int, c: int) -> int:
        nxt, link, length = self.next, self.link, self.length
        if (q := nxt[last].get(c)) is not None:
            return q if length[q] == length[last] + 1 else self._clone(last, c, q)
        new = self._state(length[last] + 1, {})
        p = last
        while p >= 0 and c not in nxt[p]:
            nxt[p][c] = new
            p = link[p]
        if p < 0:
            link[new] = 0
        else:
            q = nxt[p][c]
            link[new] = q if length[q] == length[p] + 1 else self._clone(p, c, q)
        return new

    def _state(self, length: int, edges: dict) -> int:
        self.next.append(edges)
        self.link.append(0)
        self.length.append(length)
        return len(self.length) - 1

    def _clone(self, p: int, c: int, q: int) -> int:
        copy = self._state(self.length[p] + 1, dict(self.next[q]))
        self.link[copy], self.link[q] = self.link[q], copy
        while p >= 0 and self.next[p].get(c) == q:
            self.next[p][c] = copy
            p = self.link[p]
        return copy

    def _note_items(self, ends) -> None:
        n, w = len(self.length), self.window
        by_length = sorted(range(n), key=self.length.__getitem__)
        own: list[set] = [set() for _ in range(n)]
        short: list[tuple] = [()] * n  # (words, item) of short items that end a match of this state
        brief: dict[int, list] = {}
        for item, path in ends:
            if len(path) < w:
                brief.setdefault(path[-1], []).append((len(path), item))
            else:
                for s in path:
                    own[s].add(item)
        for s in reversed(by_length):  # a suffix occurs wherever the longer string does
            if s and self.length[self.link[s]] >= w:
                own[self.link[s]] |= own[s]
        self.at_window = [0] * n
        for s in by_length[1:]:
            up = self.link[s]
            if self.length[s] >= w:
                self.at_window[s] = s if self.length[up] < w else self.at_window[up]
            short[s] = short[up] + tuple(brief.get(s, ()))
        keep = set(self.at_window)
        self.items = {s: frozenset(own[s]) for s in keep if own[s]}
        self.short = short

    def hits(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set]:
        """Disjoint rising spans ``[from, to)`` of words inside windows, and the items whose windows occur."""
        if not self.shortest or len(words) < self.shortest:
            return [], set()
        ids = np.fromiter(map(self.number.get, words, repeat(-1)), np.int64, len(words))
        edge = np.flatnonzero(np.diff(np.concatenate(([0], (ids >= 0).view(np.int8), [0]))))
        spans: list[list[int]] = []
        found: set[int] = set()
        items: set = set()
        nxt, link, length, w = self.next, self.link, self.length, self.window
        for a, b in edge.reshape(-1, 2).tolist():  # runs of words that items use at all
            if b - a < self.shortest:
                continue
            state, run = 0, 0
            for i, c in enumerate(ids[a:b].tolist(), a + 1):
                while state and c not in nxt[state]:
                    state = link[state]
                    run = length[state]
                state = nxt[state].get(c, 0)
                run = run + 1 if state else 0
                size = 0
                if run >= w:
                    found.add(self.at_window[state])
                    size = w
                for k, item in self.short[state]:
                    if k <= run:
                        items.add(item)
                        size = max(size, k)
                if size:
                    if spans and spans[-1][1] >= i - size:
                        while len(spans) > 1 and spans[-2][1] >= i - size:
                            spans.pop()
                        spans[-1][0], spans[-1][1] = min(spans[-1][0], i - size), i
                    else:
                        spans.append([i - size, i])
        for s in found:
            items |= self.items[s]
        items.discard(None)
        return [(a, b) for a, b in spans], items


def item_blocks(items: list[tuple[object, str | None]], block_words: int = BLOCK_WORDS) -> list[list]:
    """Items with their words, in blocks of at most ``block_words`` words (a longer item is a block alone)."""
    blocks, size = [[]], 0
    for item, text in items:
        words = words_of(text)
        if size and size + len(words) > block_words:
            blocks.append([])
            size = 0
        blocks[-1].append((item, words))
        size += len(words)
    return blocks


def find(
    docs: DataFrame,
    benchmark: DataFrame,
    doc_id: str = "doc_id",
    text: str = "text",
    item_id: str = "item_id",
    item_text: str = "text",
    window: int = WINDOW,
    block_words: int = BLOCK_WORDS,
) -> DataFrame:
    """(doc_id, n_words, spans, item_ids): hit spans of words and the items found, one row per document row."""
    narrow = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    return _scanned(narrow, benchmark.select(F.col(item_id).alias("i"), F.col(item_text).alias("t")), "text", ("n_words", "spans", "item_ids"), window, block_words).drop("text")


def decontaminate(
    docs: DataFrame,
    benchmark: DataFrame,
    text: str = "text",
    item_id: str = "item_id",
    item_text: str = "text",
    window: int = WINDOW,
    most_coverage: tuple[int, int] = (1, 20),
    most_span: int | None = None,
    block_words: int = BLOCK_WORDS,
) -> DataFrame:
    """``docs`` without documents whose hit words reach ``most_coverage`` (a ratio) of all; in the others,
    spans of ``most_span`` words or more are cut out of the text (None: texts stay as they are)."""
    up, down = most_coverage
    names = n_words, spans, _ = tuple(unused(docs, c) for c in ("n_words", "spans", "item_ids"))
    found = _scanned(docs, benchmark.select(F.col(item_id).alias("i"), F.col(item_text).alias("t")), text, names, window, block_words)
    hit = F.aggregate(spans, F.lit(0).cast("long"), lambda acc, s: acc + s["b"] - s["a"])
    kept = found.where(~((hit > 0) & (hit * down >= F.col(n_words) * up)))
    if most_span is not None:
        kept = _cut(kept, text, spans, most_span)
    return kept.drop(*names)


def without_spans(text: str, spans: list[tuple[int, int]]) -> str:
    """The text with the words of each span, and what lies between them, cut out."""
    raw = text.encode("utf-8", "surrogatepass")
    at = [m.span() for m in re.finditer(rb"[^ \t\n\r\x0b\x0c]+", raw.translate(_SPACED))]
    out, last = [], 0
    for a, b in spans:
        out.append(raw[last : at[a][0]])
        last = at[b - 1][1]
    return b"".join([*out, raw[last:]]).decode("utf-8", "surrogatepass")


def _cut(found: DataFrame, text: str, spans: str, most_span: int) -> DataFrame:
    def run(batches):
        for batch in batches:
            own = [without_spans(t, [(s["a"], s["b"]) for s in hits if s["b"] - s["a"] >= most_span]) if t is not None and hits else t for t, hits in zip(batch.column(text).to_pylist(), batch.column(spans).to_pylist(), strict=True)]
            yield batch.set_column(batch.schema.get_field_index(text), batch.schema.field(text), pa.array(own, batch.schema.field(text).type))

    return found.mapInArrow(run, found.schema)


#: The automata of this Python worker: one at most, since a worker runs one block of one query at a time.
_AUTOMATA: dict[str, ItemAutomaton] = {}
_SPANS = pa.list_(pa.struct([("a", pa.int64()), ("b", pa.int64())]))


def _scanned(docs: DataFrame, items: DataFrame, text: str, names: tuple[str, str, str], window: int, block_words: int) -> DataFrame:
    """``docs`` with numbers of words, spans and item ids under ``names``.  Blocks of items follow each other in one stage: no shuffle."""
    spark = docs.sparkSession
    rows = items.select(F.col("i").cast("string").alias("i"), "t").toLocalIterator(prefetchPartitions=True)
    start = (F.lit(0).cast("long"), F.array().cast("array<struct<a:long,b:long>>"), F.array().cast("array<string>"))
    out = docs.withColumns(dict(zip(names, start, strict=True)))
    for block in item_blocks(((r.i, r.t) for r in rows), block_words):
        out = _scanned_for(out, spark.sparkContext.broadcast((block, window)), text, names)
    return out


def united(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], b))
        else:
            out.append((a, b))
    return out


def _scanned_for(docs: DataFrame, shared, text: str, names: tuple[str, str, str]) -> DataFrame:
    key = uuid.uuid4().hex

    def run(batches):
        if key not in _AUTOMATA:
            _AUTOMATA.clear()
            _AUTOMATA[key] = ItemAutomaton(*shared.value)
        automaton = _AUTOMATA[key]
        for batch in batches:
            for a, b in text_slices(batch, text):
                part = batch.slice(a, b - a)
                counts, spans, items = [], [], []
                for t, before, known in zip(texts(batch, text, a, b), part.column(names[1]).to_pylist(), part.column(names[2]).to_pylist(), strict=True):
                    words = words_of(t)
                    own, found = automaton.hits(words)
                    if before:
                        own = united([*own, *((s["a"], s["b"]) for s in before)])
                    counts.append(len(words))
                    spans.append([{"a": x, "b": y} for x, y in own])
                    items.append(sorted({*found, *known}))
                new = dict(zip(names, (pa.array(counts, pa.int64()), pa.array(spans, _SPANS), pa.array(items, pa.list_(pa.string()))), strict=True))
                yield pa.RecordBatch.from_arrays([new.get(f.name, c) for f, c in zip(part.schema, part.columns, strict=True)], names=part.schema.names)

    return docs.mapInArrow(run, docs.schema)


def op9_benchmark_decontamination(spark, sf_dir):
    found = find(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    hit = F.aggregate("spans", F.lit(0).cast("long"), lambda acc, s: acc + s["b"] - s["a"])
    return found.select(
        "doc_id",
        "n_words",
        hit.alias("n_hit"),
        F.size("item_ids").cast("long").alias("n_items"),
        F.sha2(F.array_join("item_ids", ",").cast("binary"), 256).alias("items_sha256"),
        ((hit > 0) & (20 * hit >= F.col("n_words"))).alias("contaminated"),
    )
