"""Hierarchical multi-length packing.

A document is its ids and one closing id.  Whole windows of the longest tier are cut off it
at once; the rest is routed to the smallest tier (a power of two) that holds it.  Tiers are
then packed from long to short.  A piece routed to a tier is over half of that tier; the gap
behind it is filled from shorter tiers, largest piece first, the last filler cut to fit.
Where no shorter piece is left, the piece is split: its first half-tier is a full window of
the next tier down and the rest is routed again.  Every sequence is thus a full power of two
and nothing is padded; what is left at the end of a task (less than the shortest tier) is
cut into falling powers of two.  Sequences of a tier form step groups of ``step_tokens``
tokens each, so all steps but a task's last ones weigh the same.

A task reads its part of the table once and holds at most ``buffer_tokens`` ids; nothing is
shuffled, so no key can be hot.  Sequence ids carry the task's number in their upper bits.

Null and empty texts are the closing id alone.  Repeated rows are packed as often as they
occur.  Empty tables give no rows; other columns are never read.
"""

from __future__ import annotations

import zlib
from collections import defaultdict, deque

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import tokens
from .common import table, text_slices, texts

TIERS = (128, 256, 512, 1024)


class TierPacker:
    """Packs pieces ``(doc, start, ids, doc_tokens)`` into sequences; ``emit`` gets one row per piece."""

    def __init__(self, emit, tiers=TIERS, step_tokens=8192, buffer_tokens=1 << 20, base=0):
        if any(t & (t - 1) for t in tiers) or list(tiers) != sorted(set(tiers)) or step_tokens < tiers[-1]:
            raise ValueError("tiers are rising powers of two, and a step holds the longest")
        self.emit, self.tiers, self.top = emit, list(tiers), tiers[-1]
        self.step_tokens, self.buffer_tokens = step_tokens, buffer_tokens
        self.next_sequence, self.next_step = base, base
        self.open_steps: dict[int, list[int]] = {}
        self.waiting: dict[int, deque] = defaultdict(deque)
        self.held = 0

    def add(self, doc, ids) -> None:
        whole, n = len(ids) - len(ids) % self.top, len(ids)
        for at in range(0, whole, self.top):
            self.close([(doc, at, ids[at : at + self.top], n)])
        if whole < n:
            self.route((doc, whole, ids[whole:], n))
            if self.held >= self.buffer_tokens:
                self.pack()

    def route(self, piece) -> None:
        size = len(piece[2])
        self.waiting[next(t for t in self.tiers if size <= t)].append(piece)
        self.held += size

    def take(self, tier):
        piece = self.waiting[tier].popleft()
        self.held -= len(piece[2])
        return piece

    def pack(self) -> None:
        """Packs all that waits but a rest shorter than the shortest tier."""
        for level in range(len(self.tiers) - 1, 0, -1):
            tier = self.tiers[level]
            while self.waiting[tier]:
                piece = self.take(tier)
                parts, gap = [piece], tier - len(piece[2])
                while gap:
                    below = next((t for t in reversed(self.tiers[:level]) if self.waiting[t] and len(self.waiting[t][0][2]) <= gap), None)
                    if below is None:
                        below = next((t for t in self.tiers[:level] if self.waiting[t]), None)
                        if below is None:
                            break
                    doc, start, ids, n = self.take(below)
                    parts.append((doc, start, ids[:gap], n))
                    if len(ids) > gap:
                        self.route((doc, start + gap, ids[gap:], n))
                    gap -= len(parts[-1][2])
                if not gap:
                    self.close(parts)
                    continue
                for doc, start, ids, n in self.halved(parts, tier // 2):
                    self.route((doc, start, ids, n))
        least, parts, room = self.tiers[0], [], self.tiers[0]
        while self.waiting[least]:
            doc, start, ids, n = self.take(least)
            parts.append((doc, start, ids[:room], n))
            if len(ids) > room:
                self.route_first((doc, start + room, ids[room:], n))
            room -= len(parts[-1][2])
            if not room:
                self.close(parts)
                parts, room = [], least
        for piece in parts:
            self.route(piece)

    def route_first(self, piece) -> None:
        self.waiting[self.tiers[0]].appendleft(piece)
        self.held += len(piece[2])

    def halved(self, parts, half):
        """Closes the first ``half`` ids of ``parts`` as a sequence of its own and returns what is over."""
        first, rest, room = [], [], half
        for doc, start, ids, n in parts:
            if room:
                first.append((doc, start, ids[:room], n))
            if len(ids) > room:
                rest.append((doc, start + room, ids[room:], n))
            room = max(0, room - len(ids))
        self.close(first)
        return rest

    def close(self, parts) -> None:
        size = sum(len(p[2]) for p in parts)
        step = self.open_steps.get(size)
        if step is None or step[1] + size > self.step_tokens:
            step = self.open_steps[size] = [self.next_step, 0]
            self.next_step += 1
        step[1] += size
        offset = 0
        for doc, start, ids, n in parts:
            self.emit(doc, start, ids, n, self.next_sequence, offset, size, step[0])
            offset += len(ids)
        self.next_sequence += 1

    def finish(self) -> None:
        self.pack()
        rest = []
        for tier in reversed(self.tiers):
            while self.waiting[tier]:
                rest.append(self.take(tier))
        while rest:
            size = 1 << (sum(len(p[2]) for p in rest).bit_length() - 1)
            rest = self.halved(rest, size)


COLUMNS = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, sequence_length long, step_group long"


def pack(
    docs: DataFrame,
    doc_id: str = "doc_id",
    text: str = "text",
    tokenizer_path: str | None = None,
    tiers: tuple[int, ...] = TIERS,
    closing_id: int = 0,
    step_tokens: int = 8192,
    buffer_tokens: int = 1 << 20,
    with_ids: bool = False,
) -> DataFrame:
    """One row per piece: its document, place and digest, the sequence and offset it went to, the
    sequence's length and step group; ``with_ids`` adds the ids themselves."""
    shared = tokens.share(docs.sparkSession, tokenizer_path)
    names = [c.split()[0] for c in COLUMNS.split(", ")] + ["ids"] * with_ids

    def run(batches):
        enc, out = tokens.encoder(shared), []

        def emit(doc, start, ids, n, sequence, offset, size, step):
            row = (doc, start, len(ids), zlib.crc32(ids.tobytes()), n, sequence, offset, size, step)
            out.append((*row, ids.tolist()) if with_ids else row)

        def flush():
            cols = list(zip(*out, strict=True)) or [[] for _ in names]
            types = [pa.int64()] * 9 + [pa.list_(pa.int64())] * with_ids
            out.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names=names)

        packer = TierPacker(emit, tiers, step_tokens, buffer_tokens, base=TaskContext.get().partitionId() << 40)
        for batch in batches:
            for a, b in text_slices(batch, "text"):
                for doc, t in zip(batch.column("doc_id").slice(a, b - a).to_pylist(), texts(batch, "text", a, b), strict=True):
                    packer.add(doc, np.array([*enc.ids(t), closing_id], dtype="<u4"))
                if len(out) >= 1000:
                    yield flush()
        packer.finish()
        yield flush()

    narrow = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return narrow.mapInArrow(run, COLUMNS + ", ids array<long>" * with_ids)


def op8_hierarchical_packing(spark, sf_dir):
    return pack(table(spark, sf_dir, "documents"))
