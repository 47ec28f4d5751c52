"""Per-round tables: written cuts of the lineage, start, freezing, pruning.

A state is a table (node, block).  Each round's state is written to the folder that all
executors share and read back, so plans stay of constant size and lost executors cost one
round at most.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

_LOCAL: list[tempfile.TemporaryDirectory] = []


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; only a local session without it gets a temporary folder."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if where:
        return where
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not _LOCAL:
        _LOCAL.append(tempfile.TemporaryDirectory(prefix="blockfold-"))
        atexit.register(_LOCAL[0].cleanup)
    return "file://" + _LOCAL[0].name


def commit(df: DataFrame, partition_by: str | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it back."""
    spark, path = df.sparkSession, f"{shared_dir(df.sparkSession)}/round-{uuid.uuid4().hex}"
    writer = df.write.option("compression", "zstd")
    (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def keep(df: DataFrame, storage: str = "written") -> DataFrame:
    """A round's table, written to the shared folder; with "memory" also held in memory while it is read (what does not fit, on disk)."""
    if storage not in ("written", "memory"):
        raise ValueError("storage is 'written' or 'memory'")
    return commit(df) if storage == "written" else commit(df).persist(StorageLevel.MEMORY_AND_DISK)


def observed(df: DataFrame, **measures: Column) -> tuple[DataFrame, dict]:
    """``df`` written and read back, and aggregates over its rows that are counted while it is written."""
    watch = Observation()
    out = commit(df.observe(watch, *(c.alias(k) for k, c in measures.items())))
    return out, watch.get


def discard(df: DataFrame) -> None:
    """Removes what ``commit`` wrote for ``df``; for tables that nothing reads any more."""
    root, spark = shared_dir(df.sparkSession), df.sparkSession
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if folder.rsplit("/", 1)[1].startswith("round-") and folder.split(":", 1)[-1].lstrip("/").startswith(root.split(":", 1)[-1].lstrip("/")):
            path = spark._jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def initial(nodes: DataFrame, start: Column) -> DataFrame:
    """All nodes in one block."""
    return nodes.select("node", start.alias("block"))


def split_singletons(state: DataFrame, sizes: DataFrame, storage: str = "written") -> tuple[DataFrame, DataFrame]:
    """(members of larger blocks, nodes alone in theirs).

    sizes: (block, size, first): a lone block's first is its member, so the lone nodes come
    from the sizes without a join.
    """
    fresh = keep(lone(sizes), storage)
    return state.join(fresh.select("node"), "node", "left_anti"), fresh


def lone(sizes: DataFrame) -> DataFrame:
    """(node, block) of the nodes alone in their block."""
    return sizes.where("size = 1").select(F.col("first").alias("node"), "block")


def prune_edges(edges: DataFrame, receivers: DataFrame, end: str) -> DataFrame:
    """Edges whose receiving ``end`` (src or dst) is still to be hashed."""
    return edges.join(receivers.select(F.col("node").alias(end)), end, "left_semi").select("src", "label", "dst")
