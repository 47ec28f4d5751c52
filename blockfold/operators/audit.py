"""Correctness: stability, minimality, collisions, refinement, references for small graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import digests
from ..sources.graph import EdgeGraph
from . import signature
from .state import commit


def stability(graph: EdgeGraph, extents: DataFrame, mode: str) -> DataFrame:
    """Blocks whose members' final sets differ (none in a fixpoint)."""
    sets = signature.packed_signatures(signature.entries(graph.edges, extents, mode), extents)
    return extents.join(sets, "node").groupBy("block").agg(F.countDistinct("sig").alias("sets")).where("sets > 1")


def minimality(graph: EdgeGraph, extents: DataFrame, mode: str) -> DataFrame:
    """Final sets that several blocks share (none in the smallest summary)."""
    sets = signature.packed_signatures(signature.entries(graph.edges, extents, mode), extents)
    return extents.join(sets, "node").groupBy("sig").agg(F.countDistinct("block").alias("blocks")).where("blocks > 1")


def collisions(graph: EdgeGraph, state: DataFrame, mode: str, family: str = "xx128") -> DataFrame:
    """New ids that stand for several (old id, set) pairs in one round."""
    found = signature.entries(graph.edges, state, mode)
    hashed = signature.digest(found, state, family)
    rows = state.withColumnRenamed("block", "old").join(signature.packed_signatures(found.withColumn("nbr_block", F.to_json(F.struct("nbr_block"))), state), "node").join(hashed, "node")
    return rows.groupBy("block").agg(F.countDistinct(F.struct("old", "sig")).alias("signatures")).where("signatures > 1")


def refines(fine: DataFrame, coarse: DataFrame) -> DataFrame:
    """Blocks of ``fine`` that several blocks of ``coarse`` share (none if it refines it)."""
    both = fine.join(coarse.select("node", F.col("block").alias("other")), "node")
    return both.groupBy("block").agg(F.countDistinct("other").alias("others")).where("others > 1")


def same_partition(a: DataFrame, b: DataFrame) -> DataFrame:
    """(node, a, b) of nodes whose canonical blocks differ or that one side lacks."""
    both = a.select("node", F.col("block").alias("a")).join(b.select("node", F.col("block").alias("b")), "node", "full")
    return both.where("not (a <=> b)")


def reference_partition(nodes: list, edges: list[tuple], mode: str) -> tuple[dict, list[int]]:
    """Plain refinement in memory for small graphs: canonical block per node, blocks per round."""
    if mode == "meet":
        fw, bw = reference_partition(nodes, edges, "fw")[0], reference_partition(nodes, edges, "bw")[0]
        return _canonical({v: (fw[v], bw[v]) for v in nodes}), []
    ids, rounds = dict.fromkeys(nodes, 0), []
    while True:
        sets: dict = {v: set() for v in nodes}
        for s, p, t in edges:
            if mode != "bw":
                sets[s].add(("+", p, ids[t]))
            if mode != "fw":
                sets[t].add(("-", p, ids[s]))
        names: dict = {}
        ids = {v: names.setdefault((ids[v], frozenset(sets[v])), len(names)) for v in nodes}
        rounds.append(len(names))
        if not nodes or len(rounds) > 1 and rounds[-1] == rounds[-2]:
            return _canonical(ids), rounds


def _canonical(ids: dict) -> dict:
    first: dict = {}
    for v in sorted(ids):
        first.setdefault(ids[v], v)
    return {v: first[b] for v, b in ids.items()}


def pairwise_bisimulation(graph: EdgeGraph, mode: str) -> DataFrame:
    """(a, b): the largest relation by the definition, from all pairs of a small graph by repeated deletion.

    Independent of ids and hashes.  Limited to 300 nodes, as it starts from all pairs.
    """
    if graph.nodes.count() > 300:
        raise ValueError("the pairwise check is for at most 300 nodes")
    pairs = commit(graph.nodes.select(F.col("node").alias("a")).crossJoin(graph.nodes.select(F.col("node").alias("b"))))
    ways = [w for w, m in ((("src", "dst"), "bw"), (("dst", "src"), "fw")) if mode != m]
    while True:
        kept = pairs
        for here, there in ways:
            step = graph.edges.select(F.col(here).alias("v"), "label", F.col(there).alias("w"))
            for x, y in (("a", "b"), ("b", "a")):
                # An edge of x that no edge of y answers within the relation.
                moves = pairs.join(step.select(F.col("v").alias(x), "label", F.col("w").alias("wx")), x)
                answers = step.select(F.col("v").alias(y), "label", F.col("w").alias("wy")).join(pairs.select(F.col("a").alias("wx" if x == "a" else "wy"), F.col("b").alias("wy" if x == "a" else "wx")), "wy")
                failing = moves.join(answers.select(y, "label", "wx").distinct(), [y, "label", "wx"], "left_anti")
                kept = kept.join(failing.select("a", "b").distinct(), ["a", "b"], "left_anti")
        kept = commit(kept)
        if kept.count() == pairs.count():
            return kept
        pairs = kept


def hash_families_agree(graph: EdgeGraph, mode: str) -> DataFrame:
    """(node, families): nodes on whose block the families differ."""
    from . import refine

    out = None
    for family in digests.FAMILIES:
        own = refine.full_sweep(graph, mode, refine.Config(family=family)).extents()
        out = own if out is None else out.unionByName(own)
    return out.groupBy("node").agg(F.countDistinct("block").alias("families")).where("families > 1")
