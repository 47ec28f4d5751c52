"""Edges as streams: duplicates under a watermark, windows, summaries per window, state, joins.

The methods themselves are batch; these serve users whose edges arrive over time.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import refine, summary
from ..operators.state import commit
from ..sources.graph import EdgeGraph, from_edges

EDGE_EVENTS = "src string, label string, dst string, ts timestamp"


def edge_stream(spark: SparkSession, folder: str, schema: str = EDGE_EVENTS, files_per_trigger: int | None = None) -> DataFrame:
    """Parquet files of a folder as a stream of edges with their time."""
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", files_per_trigger) if files_per_trigger else reader).parquet(folder)


def dedup_edges(edges: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each edge once within the watermark; state older than ``delay`` is dropped."""
    return edges.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["src", "label", "dst"])


def windowed_edges(edges: DataFrame, width: str, slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """(start, label, edges) per tumbling or sliding window; rows later than ``delay`` are dropped and counted in the query's progress."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return edges.withWatermark("ts", delay).groupBy(w.alias("w"), "label").agg(F.count("*").alias("edges")).select(F.col("w.start").alias("start"), "label", "edges")


def late_rows(query) -> int:
    """Rows that a running or ended query has dropped as later than its watermark, from its progress reports."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def session_edges(edges: DataFrame, gap: str, delay: str = "1 hour") -> DataFrame:
    """(src, start, edges) per session of a source."""
    return edges.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "src").agg(F.count("*").alias("edges")).select("src", F.col("w.start").alias("start"), "edges")


def summarise_windows(edges: DataFrame, width: str, sink: Callable[[DataFrame], None], mode: str = "dual") -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` function: the summary of each window's edges within the batch, as rows with their window.

    A window whose edges come in several batches gets a summary of each batch's part, told apart by ``batch``.
    """

    def run(batch: DataFrame, batch_id: int) -> None:
        own = commit(batch.select(F.window("ts", width).start.alias("start"), "src", "label", "dst"))
        for r in own.select("start").distinct().orderBy("start").toLocalIterator():
            g = from_edges(own.where(F.col("start") == F.lit(r.start))).committed()
            sink(summary.as_rows(summary.build(g, mode)).withColumn("start", F.lit(r.start)).withColumn("batch", F.lit(batch_id)))

    return run


def running_degrees(edges: DataFrame) -> DataFrame:
    """(src, edges, last): for every source its edges so far and its latest time, kept as state across batches."""

    def update(key: tuple, batches, state: GroupState):
        n, last = state.get if state.exists else (0, pd.Timestamp.min)
        for b in batches:
            n, last = n + len(b), max(last, b["ts"].max())
        state.update((n, last))
        yield pd.DataFrame({"src": [key[0]], "edges": [n], "last": [last]})

    return edges.groupBy("src").applyInPandasWithState(update, "src string, edges long, last timestamp", "edges long, last timestamp", "update", GroupStateTimeout.NoTimeout)


def with_kinds(edges: DataFrame, kinds: DataFrame) -> DataFrame:
    """Stream-static join: each edge with the kind of its source.  kinds: (node, kind)."""
    return edges.join(kinds.select(F.col("node").alias("src"), "kind"), "src", "left")


def followed_by(first: DataFrame, then: DataFrame, within: str, delay: str = "1 hour") -> DataFrame:
    """Stream-stream join: pairs (src, first, then) of a source's edges where the second comes at most ``within`` later."""
    a = first.select(F.col("src").alias("a_src"), F.col("dst").alias("first"), F.col("ts").alias("a_ts")).withWatermark("a_ts", delay)
    b = then.select(F.col("src").alias("b_src"), F.col("dst").alias("then"), F.col("ts").alias("b_ts")).withWatermark("b_ts", delay)
    return a.join(b, F.expr(f"a_src = b_src AND b_ts >= a_ts AND b_ts <= a_ts + INTERVAL {within}")).select(F.col("a_src").alias("src"), "first", "then")


def refreshed(graph: EdgeGraph, added: DataFrame, before: list[DataFrame], mode: str = "dual") -> list[DataFrame]:
    """The k-bounded states after edges were added: round by round only nodes near a changed one are hashed again.

    before: the old graph's states of rounds 1..k (node, block) with history.  A node's id of
    round j can change only if its edges changed, or its own or a neighbour's id of round j - 1.
    """
    from ..functions import digests
    from ..operators import signature
    from ..operators.state import initial

    whole = from_edges(graph.edges.unionByName(added), graph.nodes).committed()
    touched = commit(added.select(F.col("src").alias("node")).unionByName(added.select(F.col("dst").alias("node"))).distinct())
    state, changed, out = initial(whole.nodes, digests.start("xx128")), touched.limit(0), []
    for old in before:
        near = touched.unionByName(changed)
        if mode != "bw":
            near = near.unionByName(whole.edges.join(changed.select(F.col("node").alias("dst")), "dst", "left_semi").select(F.col("src").alias("node")))
        if mode != "fw":
            near = near.unionByName(whole.edges.join(changed.select(F.col("node").alias("src")), "src", "left_semi").select(F.col("dst").alias("node")))
        near = commit(near.distinct())
        fw = whole.edges.join(near.select(F.col("node").alias("src")), "src", "left_semi").select("src", "label", "dst")
        bw = whole.edges.join(near.select(F.col("node").alias("dst")), "dst", "left_semi").select("src", "label", "dst")
        found = signature.raw_entries(bw, state, "bw") if mode == "bw" else signature.raw_entries(fw, state, mode, bw)
        again = signature.digest(found, state.join(near, "node", "left_semi"), "xx128", True)
        now = commit(again.unionByName(old.join(near, "node", "left_anti").select("node", "block")))
        changed = commit(now.join(old.withColumnRenamed("block", "was"), "node", "left").where("not (block <=> was)").select("node"))
        state = now
        out.append(now)
    return out


def states(graph: EdgeGraph, rounds: int, mode: str = "dual") -> list[DataFrame]:
    """The states of rounds 1..k of a graph, as ``refreshed`` takes them."""
    from ..functions import digests
    from ..operators.state import initial

    state, out = initial(graph.nodes, digests.start("xx128")), []
    for _ in range(rounds):
        state = commit(refine.round_full(graph, state, mode, refine.Config()))
        out.append(state)
    return out
