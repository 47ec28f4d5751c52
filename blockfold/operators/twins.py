"""Twins: nodes with the very same incoming and outgoing edges.

They are in one block after every round, so in joint mode one of them can stand for all: the
rounds run on the graph induced by these, and block counts stay what they were.  Two nodes
with the same edges have them to the same nodes, so that graph misses no entry.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import digests
from ..sources.graph import EdgeGraph
from .state import commit, prune_edges


@dataclass(frozen=True)
class Folded:
    graph: EdgeGraph  # the standing nodes and the edges between them
    members: DataFrame | None  # (node, rep) of all nodes; None: every node stands for itself
    several: DataFrame | None  # (node): standing nodes that stand for more than themselves


def fold(edges: DataFrame, most: float = 0.5) -> Folded:
    """The graph of these written, distinct edges, folded where at most this share of its nodes is left; nodes are the edges' ends."""
    parts = [edges.select(F.col(mine).alias("node"), F.lit(mark).alias("dir"), "label", F.col(theirs).alias("nbr")) for mine, theirs, mark in (("src", "dst", "+"), ("dst", "src", "-"))]
    x, y = digests.entry_lanes("dir", "label", "nbr")  # edges are a set, so no entry comes twice
    found = parts[0].unionByName(parts[1]).select("node", x.alias("x"), y.alias("y"))
    own = commit(found.groupBy("node").agg(F.bit_xor("x").alias("x"), F.bit_xor("y").alias("y")))
    groups = commit(own.groupBy("x", "y").agg(F.min("node").alias("rep"), F.count("*").alias("size")))
    if groups.count() > most * own.count():
        return Folded(EdgeGraph(own.select("node"), edges), None, None)
    reps = groups.select(F.col("rep").alias("node"))
    kept = commit(prune_edges(prune_edges(edges, reps, "src"), reps, "dst"))
    return Folded(EdgeGraph(reps, kept), own.join(groups, ["x", "y"]).select("node", "rep"), groups.where("size > 1").select(F.col("rep").alias("node")))
