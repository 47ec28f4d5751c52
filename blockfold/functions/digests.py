"""Block ids as digests of signatures.

A signature is a set of entries (direction, label, neighbour's block).  The default family
hashes each distinct entry with two seeds and combines the hashes by exclusive or: order
does not matter, no array is built, the aggregate runs in generated code and adds up before
a shuffle.  ``md5`` and ``sha256`` hash the sorted packed set instead.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

FAMILIES = ("xx128", "md5", "sha256", "exact")
_SEEDS = (7919, 104729)


def start(family: str) -> Column:
    return F.struct(F.lit(0).cast("long").alias("hi"), F.lit(0).cast("long").alias("lo")) if family == "xx128" else F.lit("0")


def entry_lanes(*entry: str) -> list[Column]:
    """Two 64-bit hashes of an entry."""
    return [F.xxhash64(F.lit(s), *entry) for s in _SEEDS]


def from_lanes(x: Column, y: Column, own: Column | None) -> Column:
    """The new block id from the combined lanes and, with history, the node's own id."""
    parts = [x, y] if own is None else [own, x, y]
    return F.struct(F.xxhash64(F.lit(_SEEDS[0] + 1), *parts).alias("hi"), F.xxhash64(F.lit(_SEEDS[1] + 1), *parts).alias("lo"))


def packed(entries: str = "entries") -> Column:
    """Canonical text of a collected set of entries."""
    return F.to_json(F.array_sort(F.coalesce(F.col(entries), F.array())))


def of_text(family: str, text: Column) -> Column:
    return F.md5(text.cast("binary")) if family == "md5" else F.sha2(text.cast("binary"), 256)


def own_name(node: str = "node", family: str = "xx128") -> Column:
    """A block id that only this node can have, apart from all digests by its tag."""
    tagged = F.concat(F.lit("n:"), F.col(node).cast("string"))
    if family != "xx128":
        return tagged
    return F.struct(F.xxhash64(F.lit(_SEEDS[0] + 2), tagged).alias("hi"), F.xxhash64(F.lit(_SEEDS[1] + 2), tagged).alias("lo"))
