"""Counters: graph and summary sizes, blocks, rounds, work per round."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def block_sizes(state: DataFrame) -> DataFrame:
    """(block, size, first): one aggregate gives sizes, lone nodes and each block's smallest node."""
    return state.groupBy("block").agg(F.count("*").alias("size"), F.min("node").alias("first"))


def counts(state: DataFrame, count: str = "sizes") -> tuple[int, int | None]:
    """(blocks, singletons) in one action: by the map of sizes, or (blocks, None) by counting distinct ids alone."""
    if count == "distinct":
        return state.agg(F.countDistinct("block").alias("n")).first().n, None
    r = state.groupBy("block").agg(F.count("*").alias("size")).agg(F.count("*").alias("b"), F.count_if(F.col("size") == 1).alias("s")).first()
    return r.b, r.s


def counts_folded(state: DataFrame, several: DataFrame) -> tuple[int, int]:
    """(blocks, singletons) where the nodes of ``several`` stand for more than themselves."""
    sizes = block_sizes(state).join(several.select(F.col("node").alias("first"), F.lit(True).alias("more")), "first", "left")
    r = sizes.agg(F.count("*").alias("b"), F.count_if((F.col("size") == 1) & F.col("more").isNull()).alias("s")).first()
    return r.b, r.s


def counts_of(sizes: DataFrame) -> tuple[int, int]:
    """(blocks, singletons) of a table of sizes."""
    r = sizes.agg(F.count("*").alias("b"), F.count_if(F.col("size") == 1).alias("s")).first()
    return r.b, r.s


def degrees(edges: DataFrame) -> DataFrame:
    """(node, out_degree, in_degree)."""
    both = edges.select(F.col("src").alias("node"), F.lit(1).alias("o"), F.lit(0).alias("i")).unionByName(edges.select(F.col("dst").alias("node"), F.lit(0).alias("o"), F.lit(1).alias("i")))
    return both.groupBy("node").agg(F.sum("o").cast("long").alias("out_degree"), F.sum("i").cast("long").alias("in_degree"))


def graph_stats(nodes: DataFrame, edges: DataFrame, view: str) -> DataFrame:
    """(view, nodes, edges, labels, max_out, max_in)."""
    d = degrees(edges).agg(F.max("out_degree").alias("max_out"), F.max("in_degree").alias("max_in"))
    e = edges.agg(F.count("*").alias("edges"), F.countDistinct("label").alias("labels"))
    n = nodes.agg(F.count("*").alias("nodes"))
    return n.crossJoin(e).crossJoin(d).select(F.lit(view).alias("view"), "nodes", "edges", "labels", F.coalesce("max_out", F.lit(0)).alias("max_out"), F.coalesce("max_in", F.lit(0)).alias("max_in"))  # one row each


def summary_stats(nodes: DataFrame, edges: DataFrame, blocks: DataFrame, block_edges: DataFrame) -> DataFrame:
    """(nodes, edges, blocks, block_edges, node_ratio, edge_ratio); ratios are what is kept."""
    one = lambda df, c: df.agg(F.count("*").alias(c))
    joined = one(nodes, "nodes").crossJoin(one(edges, "edges")).crossJoin(one(blocks, "blocks")).crossJoin(one(block_edges, "block_edges"))  # one row each
    return joined.select("*", F.round(F.col("blocks") / F.col("nodes"), 6).alias("node_ratio"), F.round(F.col("block_edges") / F.col("edges"), 6).alias("edge_ratio"))


def broadcast_size(extents: DataFrame) -> DataFrame:
    """(blocks, nodes): blocks of several members and the nodes in them, what a broadcast of their ids would carry."""
    sizes = extents.groupBy("block").agg(F.count("*").alias("size")).where("size > 1")
    return sizes.agg(F.count("*").alias("blocks"), F.coalesce(F.sum("size"), F.lit(0)).alias("nodes"))


def written_bytes(df: DataFrame) -> int:
    """Bytes on disk of the files that ``df`` reads."""
    spark = df.sparkSession
    path = spark._jvm.org.apache.hadoop.fs.Path
    conf = spark._jsc.hadoopConfiguration()
    return sum((p := path(f)).getFileSystem(conf).getFileStatus(p).getLen() for f in df.inputFiles())


def heap_peak(spark, reset: bool = False) -> float:
    """MB of heap at the peak since the last reset, over the pools of this JVM (local mode: of everything)."""
    pools = [p for p in spark._jvm.java.lang.management.ManagementFactory.getMemoryPoolMXBeans() if str(p.getType().toString()).startswith("Heap")]
    if reset:
        spark._jvm.java.lang.System.gc()
        for p in pools:
            p.resetPeakUsage()
    return sum(p.getPeakUsage().getUsed() for p in pools) / 1e6


def plan_text(df: DataFrame, mode: str = "formatted") -> str:
    """The plan as ``explain`` shows it."""
    return df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), mode)
