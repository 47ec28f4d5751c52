"""Signature entries and their digests: one round's new ids as one plan.

Each node's own row travels with the entries, so one aggregate by node yields old id and
combined entries, nodes without edges included, and the state needs no join of its own.
Entries are hashed first; the duplicate-free step shuffles (node, two lanes), so a hub's
entries are spread over all tasks and no label or id text travels; the combining step adds
up per task before its shuffle.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import digests

MODES = ("fw", "bw", "dual")


def entries(edges: DataFrame, state: DataFrame, mode: str, bw_edges: DataFrame | None = None) -> DataFrame:
    """(node, dir, label, nbr_block), as sets.  ``bw_edges``: another table for incoming edges, when pruned apart."""
    return raw_entries(edges, state, mode, bw_edges).distinct()


def raw_entries(edges: DataFrame, state: DataFrame, mode: str, bw_edges: DataFrame | None = None) -> DataFrame:
    if mode not in MODES:
        raise ValueError(f"mode is one of {MODES}")
    out = None
    if mode != "bw":
        near = state.select(F.col("node").alias("dst"), F.col("block").alias("nbr_block"))
        out = edges.join(near, "dst").select(F.col("src").alias("node"), F.lit("+").alias("dir"), "label", "nbr_block")
    if mode != "fw":
        near = state.select(F.col("node").alias("src"), F.col("block").alias("nbr_block"))
        back = (edges if bw_edges is None else bw_edges).join(near, "src").select(F.col("dst").alias("node"), F.lit("-").alias("dir"), "label", "nbr_block")
        out = back if out is None else out.unionByName(back)
    return out


def first_entries(edges: DataFrame, start: Column, mode: str) -> DataFrame:
    """Entries of round one, with repeats: every neighbour is in the one start block, so no join is needed."""
    parts = [edges.select(F.col(mine).alias("node"), F.lit(mark).alias("dir"), "label", start.alias("nbr_block")) for mine, mark, other in (("src", "+", "bw"), ("dst", "-", "fw")) if mode != other]
    return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])


def digest(found: DataFrame, state: DataFrame, family: str = "xx128", history: bool = True, salt: int = 0, folded: DataFrame | None = None) -> DataFrame:
    """(node, block) of the next round for the nodes of ``state``, from entries (repeats and other nodes' count nothing).

    salt: combine in two steps over this many parts of a node's entries.  folded: (node, x, y),
    lanes combined earlier from entries that no longer change.
    """
    if family != "xx128":
        return _packed_digest(found, state, family, history)
    x, y = digests.entry_lanes("dir", "label", "nbr_block")
    lanes, none = found.select("node", x.alias("x"), y.alias("y")).distinct(), F.lit(None).cast("long")
    if salt:
        part = F.pmod(F.col("x"), F.lit(salt))
        lanes = lanes.groupBy("node", part.alias("part")).agg(F.bit_xor("x").alias("x"), F.bit_xor("y").alias("y")).select("node", "x", "y")
    if folded is not None:
        lanes = lanes.unionByName(folded.select("node", "x", "y"))
    zero = F.lit(0).cast("long")
    rows = lanes.withColumns({"hi": none, "lo": none}).unionByName(state.select("node", zero.alias("x"), zero.alias("y"), "block.hi", "block.lo"))
    combined = rows.groupBy("node").agg(F.bit_xor("x").alias("x"), F.bit_xor("y").alias("y"), F.max("hi").alias("hi"), F.max("lo").alias("lo"))
    own = F.struct("hi", "lo")  # one own row for each node of ``state``, none for others
    return combined.where("hi is not null").select("node", digests.from_lanes(F.col("x"), F.col("y"), own if history else None).alias("block"))


def _packed(found: DataFrame, state: DataFrame) -> DataFrame:
    sets = found.groupBy("node").agg(F.collect_set(F.struct("dir", "label", "nbr_block")).alias("entries"))
    return state.join(sets, "node", "left").select("node", "block", digests.packed().alias("sig"))


def _packed_digest(found: DataFrame, state: DataFrame, family: str, history: bool) -> DataFrame:
    rows = _packed(found, state)
    if family == "exact":  # hash-free: the smallest node of each group of equal old id and set
        groups = rows.groupBy(*(["block", "sig"] if history else ["sig"])).agg(F.min("node").cast("string").alias("new"))
        keys = ["block", "sig"] if history else ["sig"]
        return rows.join(groups, keys).select("node", F.col("new").alias("block"))
    text = F.concat_ws("|", "block", "sig") if history else F.col("sig")
    return rows.select("node", digests.of_text(family, text).alias("block"))


def packed_signatures(found: DataFrame, state: DataFrame) -> DataFrame:
    """(node, sig): sorted entries as text, `dir|label|block` joined by `;`."""
    sets = found.groupBy("node").agg(F.array_sort(F.collect_set(F.concat_ws("|", "dir", "label", "nbr_block"))).alias("entries"))
    return state.join(sets, "node", "left").select("node", F.coalesce(F.array_join("entries", ";"), F.lit("")).alias("sig"))
