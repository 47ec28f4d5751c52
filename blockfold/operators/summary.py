"""The summary graph: blocks, block edges, extents; building, writing, reading."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.graph import EdgeGraph
from . import refine
from .state import commit


@dataclass(frozen=True)
class Summary:
    blocks: DataFrame  # (block, size)
    block_edges: DataFrame  # (src_block, label, dst_block)
    extents: DataFrame  # (node, block)


def blocks(extents: DataFrame) -> DataFrame:
    return extents.groupBy("block").agg(F.count("*").alias("size"))


def block_edges(edges: DataFrame, extents: DataFrame, labelled: bool = True) -> DataFrame:
    """Both ends of every edge mapped to blocks, without duplicates (dropped per task before the shuffle)."""
    to = lambda end: extents.select(F.col("node").alias(end), F.col("block").alias(f"{end}_block"))
    mapped = edges.join(to("src"), "src").join(to("dst"), "dst")
    return mapped.select("src_block", *(["label"] if labelled else []), "dst_block").distinct()


def extents_packed(extents: DataFrame) -> DataFrame:
    """(block, members): member lists, for summaries whose blocks are known to be small."""
    return extents.groupBy("block").agg(F.array_sort(F.collect_list("node")).alias("members"))


def of(result: refine.Result, labelled: bool = True) -> Summary:
    extents = commit(result.extents())
    return Summary(blocks(extents), block_edges(result.graph.edges, extents, labelled), extents)


def build(graph: EdgeGraph, mode: str = "dual", algo: str = "skip", cfg: refine.Config | None = None) -> Summary:
    run = refine.meet if mode == "meet" else None
    if run:
        return of(run(graph, cfg))
    return of((refine.skip_singletons if algo == "skip" else refine.full_sweep)(graph, mode, cfg))


def as_rows(s: Summary) -> DataFrame:
    """(kind, a, label, b): blocks with their size, block edges, extents, in one table."""
    row = lambda df, kind, a, label, b: df.select(F.lit(kind).alias("kind"), F.col(a).alias("a"), label.alias("label"), b.alias("b"))
    return (
        row(s.blocks, "block", "block", F.lit(""), F.col("size").cast("string"))
        .unionByName(row(s.block_edges, "edge", "src_block", F.col("label"), F.col("dst_block")))
        .unionByName(row(s.extents, "extent", "node", F.lit(""), F.col("block")))
    )


_PARTS = ("blocks", "block_edges", "extents")


def write(s: Summary, path: str, fmt: str = "parquet", compression: str | None = None) -> None:
    for name in _PARTS:
        w = getattr(s, name).write.mode("overwrite").format(fmt)
        (w.option("compression", compression) if compression else w).save(f"{path}/{name}")


def read(spark: SparkSession, path: str, fmt: str = "parquet") -> Summary:
    schemas = {"blocks": "block string, size long", "block_edges": "src_block string, label string, dst_block string", "extents": "node string, block string"}
    return Summary(*(spark.read.format(fmt).schema(schemas[n]).load(f"{path}/{n}") for n in _PARTS))


def register(s: Summary) -> None:
    """Temporary views for SQL users."""
    for name, view in zip(_PARTS, ("summary_blocks", "summary_edges", "summary_extents"), strict=True):
        getattr(s, name).createOrReplaceTempView(view)
