"""Exact top-k by inner product over a bit-sliced index.

Index: vectors are quantised to integers and dealt to blocks of rows.  In a block, slice
(attribute, b) is the bitmap over its rows of bit b of that attribute, counted from the
block's smallest value; a block's slices are one row of the index table.

Query: every slice whose weight the query's component has as a set bit joins the column of
its power of two (complemented, where the component is negative).  The columns are added by
bitmap arithmetic: carry-save adders turn three bitmaps of a column into one and a carry in
the next, until one bitmap is left in each.  These are the slices of all rows' scores.  The
k best are selected from the most significant slice downward; rows that are equal at the
boundary are resolved by their ids, and scores are read off the slices, exact.

Queries and index meet in a grid: blocks are dealt to shards, queries to groups, each group
visits every shard and the k best of each cell are merged.  Nothing is broadcast.

A vector that is null or holds a null or a component that is not finite takes no part, nor
does a row without id.  Rows and queries whose components are so large that a score might
not fit in 64 bits are worked out apart, in integers of any size; such scores end at the
limits of a long and tie there.  Vectors are compared with those of equal length only.
Repeated rows of one id are each candidates; a query never meets rows of its own id, and
repeated query rows of one id are one query with the candidates of all.  Ties go to the
smaller id.  Empty tables give no rows.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import table

BLOCK_VALUES = 1 << 20  # components of a block of rows
_LOW, _HIGH = -(2**63), 2**63 - 1


def quantised(column: pa.Array, scale: float) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Per vector length: row numbers and floor(scale * x), as doubles, of the rows that take part."""
    sizes = np.asarray(column.value_lengths().fill_null(0)).astype(np.int64)
    values = np.asarray(column.flatten().cast(pa.float64()).fill_null(math.nan))
    first = np.cumsum(sizes) - sizes
    out = {}
    for d in np.unique(sizes[sizes > 0]).tolist():
        rows = np.flatnonzero(sizes == d)
        x = values[first[rows][:, None] + np.arange(d)]
        fine = np.isfinite(x).all(axis=1)
        with np.errstate(over="ignore"):
            x = np.clip(np.floor(x[fine] * scale), -1.7e308, 1.7e308)
        out[d] = rows[fine], x
    return out


def is_wide(x: np.ndarray) -> np.ndarray:
    """Rows whose products with any other row that is not wide might not fit the slices' 64 bits."""
    return np.abs(x).max(axis=1) ** 2 * x.shape[1] >= 2.0**60 if len(x) else np.zeros(0, bool)


def sliced(v: np.ndarray) -> tuple[int, np.ndarray]:
    """(smallest value, (attributes, bits, words)): bitmaps over the rows of integer ``v``, bit 0 first."""
    low = int(v.min())
    u = (v - low).T
    bits = max(1, int(u.max()).bit_length())
    out = np.zeros((u.shape[0], bits, (u.shape[1] + 63) // 64 * 8), np.uint8)
    for b in range(bits):
        packed = np.packbits(((u >> b) & 1).astype(np.uint8), axis=1, bitorder="little")
        out[:, b, : packed.shape[1]] = packed
    return low, out.view(np.uint64)


def unsliced(low: int, slices: np.ndarray, n: int) -> np.ndarray:
    """The integer rows again."""
    bits = np.unpackbits(slices.view(np.uint8), axis=2, bitorder="little")[:, :, :n].astype(np.int64)
    return (bits << np.arange(slices.shape[1])[None, :, None]).sum(axis=1).T + low


def added(columns: list[list[np.ndarray]]) -> np.ndarray:
    """(slices, words): the sum of all bitmaps, those of columns[w] counting 2 ** w each."""
    out, w = [], 0
    while w < len(columns):
        x = np.concatenate(columns[w]) if columns[w] else None
        carry = []
        while x is not None and len(x) > 1:
            if len(x) == 2:
                carry.append((x[0] & x[1])[None])
                x = (x[0] ^ x[1])[None]
            else:
                k = len(x) // 3
                a, b, c = x[:k], x[k : 2 * k], x[2 * k : 3 * k]
                half = a ^ b
                carry.append((a & b) | (c & half))
                x = np.concatenate([half ^ c, x[3 * k :]])
        if carry:
            if w + 1 == len(columns):
                columns.append([])
            columns[w + 1] = columns[w + 1] + carry
        out.append(x)
        w += 1
    words = next(x.shape[1] for x in out if x is not None)
    return np.concatenate([x if x is not None else np.zeros((1, words), np.uint64) for x in out])


def score_slices(q: np.ndarray, low: int, slices: np.ndarray) -> tuple[np.ndarray | None, int]:
    """(bitmaps of the rows' scores, what to add to each): None where the query is all zeros."""
    size, top = np.abs(q), (1 << slices.shape[1]) - 1
    signed = np.where((q < 0)[:, None, None], ~slices, slices)
    constant = low * int(q.sum()) - top * int(size[q < 0].sum())
    columns: list[list] = []
    for c in range(int(size.max()).bit_length()):
        own = signed[(size >> c) & 1 == 1]
        for b in range(slices.shape[1] if len(own) else 0):
            while len(columns) <= b + c:
                columns.append([])
            columns[b + c].append(own[:, b])
    return (added(columns) if columns else None), constant


def selected(scores: np.ndarray, among: np.ndarray, k: int, ids: np.ndarray) -> np.ndarray:
    """Row numbers of the k highest of the rows ``among`` (a bitmap), ties by id: from the top slice downward."""
    above, level, n_above = np.zeros_like(among), among, 0
    for s in scores[::-1]:
        ones = level & s
        n = int(np.bitwise_count(ones).sum())
        if n_above + n >= k:
            level = ones
        else:
            above, level, n_above = above | ones, level & ~s, n_above + n
    rows = lambda bitmap: np.flatnonzero(np.unpackbits(bitmap.view(np.uint8), bitorder="little"))
    edge = rows(level)  # all of one score
    if len(edge) > k - n_above:
        edge = edge[np.argsort(ids[edge], kind="stable")[: k - n_above]]
    return np.concatenate([rows(above), edge])


def _bitmap(mask: np.ndarray, words: int) -> np.ndarray:
    out = np.zeros(words * 8, np.uint8)
    packed = np.packbits(mask, bitorder="little")
    out[: len(packed)] = packed
    return out.view(np.uint64)


def top_of_block(q: np.ndarray, q_id: int, ids: np.ndarray, low: int, slices: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The query's k best of one index block: (ids, exact scores)."""
    scores, constant = score_slices(q, low, slices)
    words = slices.shape[2]
    among = _bitmap(ids != q_id, words)
    rows = selected(scores if scores is not None else np.zeros((1, words), np.uint64), among, k, ids)
    if scores is None:
        return ids[rows], np.full(len(rows), constant, np.int64)
    bits = (scores[:, rows >> 6] >> (rows & 63).astype(np.uint64)) & np.uint64(1)
    return ids[rows], (bits.astype(np.int64) << np.arange(len(scores))[:, None]).sum(axis=0) + constant


def exact_top(q: np.ndarray, q_id: int, ids: np.ndarray, x: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The same in integers of any size, for queries or rows that are too wide for slices; doubles hold them exactly."""
    own = [int(a) for a in q]
    rows = np.flatnonzero(ids != q_id)
    s = np.array([min(_HIGH, max(_LOW, sum(a * int(b) for a, b in zip(own, x[r], strict=True)))) for r in rows], np.int64)
    order = np.lexsort((ids[rows], ~s))[:k]  # ~s falls as s rises, and never overflows
    return ids[rows[order]], s[order]


_PACKED = "d int, n long, g int, ids binary, wide boolean, low long, bits int, vals binary"


def _blocks(vectors: DataFrame, scale: float, as_slices: bool) -> DataFrame:
    """Rows (id, v, g) packed by g: as index blocks (``as_slices``), or as queries, whose quantised components stay doubles, as those of wide rows do."""

    def packed(ids, x, wide, g):
        low, bits, vals = 0, 0, x.astype("<f8")
        if as_slices and not wide:
            low, vals = sliced(x.astype(np.int64))
            bits = vals.shape[1]
        return {"d": x.shape[1], "n": len(ids), "g": g, "ids": ids.astype("<i8").tobytes(), "wide": wide, "low": low, "bits": bits, "vals": vals.tobytes()}

    def run(batches):
        held: dict = {}

        def out(key):
            ids, x = (np.concatenate(c) for c in zip(*held.pop(key), strict=True))
            for at in range(0, len(ids), rows_of(key[0])):
                yield pa.RecordBatch.from_pylist([packed(ids[at : at + rows_of(key[0])], x[at : at + rows_of(key[0])], *key[1:])], schema=schema)

        rows_of = lambda d: max(64, BLOCK_VALUES // d // 64 * 64)
        for batch in batches:
            every, group = np.asarray(batch.column("id")), np.asarray(batch.column("g"))
            for d, (rows, x) in quantised(batch.column("v"), scale).items():
                kind = np.stack([is_wide(x), group[rows]], axis=1)
                for w, g in np.unique(kind, axis=0).tolist():
                    own, key = (kind == (w, g)).all(axis=1), (d, bool(w), int(g))
                    held.setdefault(key, []).append((every[rows[own]], x[own]))
                    if sum(len(i) for i, _ in held[key]) >= rows_of(d):
                        yield from out(key)
        for key in list(held):
            yield from out(key)

    schema = pa.schema([("d", pa.int32()), ("n", pa.int64()), ("g", pa.int32()), ("ids", pa.binary()), ("wide", pa.bool_()), ("low", pa.int64()), ("bits", pa.int32()), ("vals", pa.binary())])
    return vectors.mapInArrow(run, _PACKED)


def top_k(vectors: DataFrame, queries: DataFrame, vec_id: str = "vec_id", vector: str = "embedding", k: int = 5, scale: float = 256.0, shard_rows: int = 8192, groups: int = 4, most_group: int = 65536) -> DataFrame:
    """(query_id, rank, vec_id, score): for each row of ``queries`` the k rows of ``vectors`` with the highest integer inner product.

    Queries are dealt to ``groups`` groups, or to more where one would hold over ``most_group`` queries.
    """
    narrow = lambda df: df.select(F.col(vec_id).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v")).where("id is not null and v is not null")
    n_rows, n_queries = narrow(vectors).count(), narrow(queries).count()
    shards, groups = max(1, math.ceil(n_rows / shard_rows)), max(1, min(n_queries, groups), math.ceil(n_queries / most_group))
    numbers = lambda n: F.sequence(F.lit(0), F.lit(n - 1))
    group = F.pmod(F.xxhash64("id"), F.lit(groups)).cast("int")  # queries are dealt one by one, blocks of rows whole
    asked = _blocks(narrow(queries).withColumn("g", group), scale, False).withColumn("h", F.explode(numbers(shards))).withColumn("role", F.lit(0))
    given = _blocks(narrow(vectors).withColumn("g", F.lit(0)), scale, True).withColumn("h", F.pmod(F.xxhash64("ids", "wide"), F.lit(shards)).cast("int")).withColumn("g", F.explode(numbers(groups))).withColumn("role", F.lit(1))

    def run(batches):
        cell, asked, best = None, [], {}

        def flush():
            rows = [(int(i), int(v), int(s)) for i, (vs, ss) in best.items() for v, s in zip(vs, ss, strict=True)]
            return pa.RecordBatch.from_pydict({c: pa.array(x, pa.int64()) for c, x in zip(("query_id", "vec_id", "score"), list(zip(*rows, strict=True)) or [[], [], []], strict=True)})

        for batch in batches:
            for row in (r for at in range(batch.num_rows) for r in batch.slice(at, 1).to_pylist()):
                if (row["d"], row["g"], row["h"]) != cell:
                    if best:
                        yield flush()
                    cell, asked, best = (row["d"], row["g"], row["h"]), [], {}
                ids = np.frombuffer(row["ids"], "<i8")
                if row["role"] == 0:
                    asked += zip(ids.tolist(), np.frombuffer(row["vals"], "<f8").reshape(len(ids), row["d"]), [row["wide"]] * len(ids), strict=True)
                    continue
                x = slices = None
                if row["wide"]:
                    x = np.frombuffer(row["vals"], "<f8").reshape(len(ids), row["d"])
                else:
                    slices = np.frombuffer(row["vals"], np.uint64).reshape(row["d"], row["bits"], -1)
                for q_id, q, wide in asked:
                    if row["wide"] or wide:
                        if x is None:
                            x = unsliced(row["low"], slices, len(ids))
                        v, s = exact_top(q, q_id, ids, x, k)
                    else:
                        v, s = top_of_block(q.astype(np.int64), q_id, ids, row["low"], slices, k)
                    if q_id in best:
                        v, s = np.concatenate([best[q_id][0], v]), np.concatenate([best[q_id][1], s])
                    order = np.lexsort((v, ~s))[:k]
                    best[q_id] = v[order], s[order]
        if best:
            yield flush()

    cells = asked.unionByName(given.select(*asked.columns)).repartition(min(shards * groups, 1 << 14), "d", "g", "h").sortWithinPartitions("d", "g", "h", "role")
    found = cells.mapInArrow(run, "query_id long, vec_id long, score long")
    place = W.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(place)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def op3_bit_sliced_top_k(spark, sf_dir):
    vectors = table(spark, sf_dir, "embeddings")
    return top_k(vectors, vectors.where("vec_id % 50 = 0"))
