"""Uses of a summary: label paths answered on blocks and expanded to members, profiles, lookup."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .summary import Summary


def _chain(s: Summary, labels: list[str], here: str, there: str) -> DataFrame:
    """Blocks from which a chain of block edges with these labels leads on."""
    reach = None
    for label in reversed(labels):
        step = s.block_edges.where(F.col("label") == label).select(F.col(here).alias("block"), F.col(there).alias("onward"))
        reach = (step if reach is None else step.join(reach.select(F.col("block").alias("onward")), "onward", "left_semi")).select("block").distinct()
    return reach


def _expanded(s: Summary, found: DataFrame) -> DataFrame:
    return s.extents.join(found, "block", "left_semi").select("node")


def paths_out(s: Summary, labels: list[str]) -> DataFrame:
    """Nodes with an outgoing path of these labels; exact on a forward or joint summary."""
    return _expanded(s, _chain(s, labels, "src_block", "dst_block"))


def paths_in(s: Summary, labels: list[str]) -> DataFrame:
    """Nodes at the end of an incoming path, nearest label first; exact on a backward or joint summary."""
    return _expanded(s, _chain(s, labels, "dst_block", "src_block"))


def twig(s: Summary, out_labels: list[str], in_labels: list[str]) -> DataFrame:
    """Nodes with an outgoing and an incoming path; exact on a joint summary."""
    both = _chain(s, out_labels, "src_block", "dst_block").join(_chain(s, in_labels, "dst_block", "src_block"), "block", "left_semi")
    return _expanded(s, both)


def describe(s: Summary) -> DataFrame:
    """(block, size, out_labels, in_labels, sample): a profile of every block."""
    out = s.block_edges.groupBy(F.col("src_block").alias("block")).agg(F.array_join(F.array_sort(F.collect_set("label")), ",").alias("out_labels"))
    into = s.block_edges.groupBy(F.col("dst_block").alias("block")).agg(F.array_join(F.array_sort(F.collect_set("label")), ",").alias("in_labels"))
    none = F.lit("")
    return s.blocks.join(out, "block", "left").join(into, "block", "left").select("block", "size", F.coalesce("out_labels", none).alias("out_labels"), F.coalesce("in_labels", none).alias("in_labels"), F.col("block").alias("sample"))


def label_counts(s: Summary) -> DataFrame:
    """(block, label, edges): outgoing block edges by label, and as a map with ``map_from_entries`` where wanted."""
    return s.block_edges.groupBy(F.col("src_block").alias("block"), "label").agg(F.count("*").alias("edges"))


def block_of(s: Summary, nodes: DataFrame) -> DataFrame:
    """(node, block) of the nodes asked for."""
    return s.extents.join(nodes.select("node").distinct(), "node", "left_semi")
