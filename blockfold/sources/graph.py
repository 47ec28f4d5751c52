"""The graph model: a node table and a set of labelled edges, with readers, checks and layouts.

Edges are a set of (src, label, dst): parallel labels between two nodes are legal, repeated
rows are one edge.  A row with a null end is rejected and counted; a null label is ''.
Nodes without edges are legal, so the node table is an input of its own.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.state import commit

EDGE_SCHEMA = T.StructType([T.StructField(c, T.StringType()) for c in ("src", "label", "dst")])


@dataclass(frozen=True)
class EdgeGraph:
    nodes: DataFrame  # (node), distinct
    edges: DataFrame  # (src, label, dst), distinct

    def committed(self) -> EdgeGraph:
        return EdgeGraph(commit(self.nodes), commit(self.edges))


def accepted(edges: DataFrame) -> DataFrame:
    """Edges under the null policy, as a set."""
    return edges.where("src is not null and dst is not null").select("src", F.coalesce("label", F.lit("")).alias("label"), "dst").distinct()


def rejected(edges: DataFrame) -> DataFrame:
    """(rows, rejected): how many rows the null policy turns away."""
    return edges.agg(F.count("*").alias("rows"), F.count(F.when(F.col("src").isNull() | F.col("dst").isNull(), 1)).alias("rejected"))


def violations(edges: DataFrame) -> DataFrame:
    """(src, dst, labels): ordered pairs with several labels, which the strict model forbids."""
    return edges.groupBy("src", "dst").agg(F.countDistinct("label").alias("labels")).where("labels > 1")


def from_edges(edges: DataFrame, nodes: DataFrame | None = None, strict: bool = False) -> EdgeGraph:
    """A graph of these edges; ``nodes`` adds nodes without edges."""
    own = accepted(edges)
    if strict and violations(own).limit(1).count():
        raise ValueError("several labels on one ordered pair of nodes")
    ends = own.select(F.col("src").alias("node")).unionByName(own.select(F.col("dst").alias("node")))
    if nodes is not None:
        ends = ends.unionByName(nodes.select("node").where("node is not null"))
    return EdgeGraph(ends.distinct(), own)


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_edge_list(spark: SparkSession, path: str, sep: str = "\t") -> DataFrame:
    """Delimited text with three columns; fields may be quoted."""
    return spark.read.csv(path, schema=EDGE_SCHEMA, sep=sep, quote='"', escape='"', emptyValue="")


def read_triples(spark: SparkSession, path: str) -> DataFrame:
    """Lines ``<subject> <predicate> <object> .`` or with a quoted literal as object; other lines give no edge."""
    pattern = r'^\s*<([^>]*)>\s+<([^>]*)>\s+(?:<([^>]*)>|"((?:[^"\\]|\\.)*)"\S*)\s*\.\s*$'
    part = lambda i: F.regexp_extract("value", pattern, i)
    lines = spark.read.text(path).where(F.col("value").rlike(pattern))
    return lines.select(part(1).alias("src"), part(2).alias("label"), F.when(part(3) != "", part(3)).otherwise(part(4)).alias("dst"))


def read(spark: SparkSession, path: str, fmt: str) -> DataFrame:
    """JSON lines, ORC or Parquet edges."""
    reader = spark.read.schema(EDGE_SCHEMA)
    return {"json": reader.json, "orc": reader.orc, "parquet": reader.parquet}[fmt](path)


def ranked(nodes: DataFrame) -> DataFrame:
    """(node, node_id): dense ids in the order of labels, from a range sort and one count per partition on the driver."""
    ordered = commit(nodes.repartitionByRange("node").sortWithinPartitions("node").select("node", F.spark_partition_id().alias("p"), F.monotonically_increasing_id().alias("m")))
    counts = ordered.groupBy("p").agg(F.min("m").alias("low"), F.count("*").alias("n")).orderBy("p").collect()  # one row per partition
    offsets, at = [], 0
    for r in counts:
        offsets.append((r.p, r.low, at))
        at += r.n
    base = nodes.sparkSession.createDataFrame(offsets or [(0, 0, 0)], "p int, low long, base long")
    return commit(ordered.join(F.broadcast(base), "p").select("node", (F.col("m") - F.col("low") + F.col("base")).alias("node_id")))


def encode(graph: EdgeGraph) -> tuple[EdgeGraph, DataFrame]:
    """The graph over dense long ids, and the dictionary (node, node_id).

    Ids follow the order of labels, so the smallest id of a block is its smallest label.
    """
    names = ranked(graph.nodes)
    to = lambda end: names.select(F.col("node").alias(end), F.col("node_id").alias(f"{end}_id"))
    edges = graph.edges.join(to("src"), "src").join(to("dst"), "dst").select(F.col("src_id").alias("src"), "label", F.col("dst_id").alias("dst"))
    return EdgeGraph(names.select(F.col("node_id").alias("node")), edges), names


def decode(rows: DataFrame, names: DataFrame, columns: list[str]) -> DataFrame:
    """Labels in place of ids in these columns."""
    for c in columns:
        rows = rows.join(names.select(F.col("node_id").alias(c), F.col("node").alias(f"{c}__")), c).drop(c).withColumnRenamed(f"{c}__", c)
    return rows


def shard(edges: DataFrame, intervals: int) -> DataFrame:
    """Edges with the interval of their target: equal parts of the targets in order, exact by rank; sorted by source within each."""
    ranks = ranked(edges.select(F.col("dst").alias("node")).distinct())
    placed = ranks.withColumn("interval", F.floor(F.col("node_id") * intervals / F.lit(max(1, ranks.count()))).cast("int"))
    limits = placed.groupBy("interval").agg(F.min("node").alias("low"), F.max("node").alias("high"))  # one row per interval
    return edges.join(F.broadcast(limits), F.col("dst").between(F.col("low"), F.col("high"))).select("src", "label", "dst", "interval").repartition(intervals, "interval").sortWithinPartitions("interval", "src", "label", "dst")


def write_sharded(edges: DataFrame, path: str, intervals: int) -> None:
    """A folder per interval, so that readers of some intervals skip the others."""
    shard(edges, intervals).write.mode("overwrite").partitionBy("interval").parquet(path)


def write_bucketed(edges: DataFrame, name: str, buckets: int, end: str = "dst") -> None:
    """A table bucketed by receiver: joins and aggregates by that end need no exchange of edges."""
    edges.write.mode("overwrite").bucketBy(buckets, end).sortBy(end).saveAsTable(name)
