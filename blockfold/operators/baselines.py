"""The competing layouts and execution styles.  Each runs its own loop to the same fixpoint."""

from __future__ import annotations

import uuid
from time import perf_counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import digests
from ..sources.graph import EdgeGraph
from . import measures, refine, signature
from .refine import Config, Result
from .state import commit, initial, shared_dir


def _loop(graph: EdgeGraph, step, cfg: Config) -> Result:
    """step(state, k) gives the next state; the same end test as everywhere."""
    state, n, rounds = initial(graph.nodes, digests.start(cfg.family)), graph.nodes.count(), []
    while refine._goes_on(rounds, n, cfg):
        began = perf_counter()
        state = step(state, len(rounds))
        blocks, singletons = measures.counts(state)
        refine._record(rounds, blocks, singletons, began, visited=n, live_edges=None)
    return Result(graph, state, rounds)


def edge_resident(graph: EdgeGraph, mode: str = "dual", cfg: Config | None = None) -> Result:
    """Ids live on the edges, four to each: a round reads one pair, writes the other, then they swap.

    The whole edge table is rewritten every round; that is this layout's cost.  Nodes without
    edges keep a row of their own.
    """
    cfg, zero = cfg or Config(), digests.start("xx128")
    held = {"edges": commit(graph.edges.select("src", "label", "dst", zero.alias("s0"), zero.alias("d0"), zero.alias("s1"), zero.alias("d1")))}

    def step(state: DataFrame, k: int) -> DataFrame:
        edges, now, new = held["edges"], k % 2, 1 - k % 2
        parts = []
        if mode != "bw":
            parts.append(edges.select(F.col("src").alias("node"), F.lit("+").alias("dir"), "label", F.col(f"d{now}").alias("nbr_block")))
        if mode != "fw":
            parts.append(edges.select(F.col("dst").alias("node"), F.lit("-").alias("dir"), "label", F.col(f"s{now}").alias("nbr_block")))
        found = parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])
        after = commit(signature.digest(found, state, "xx128", cfg.history))
        to = lambda end, name: after.select(F.col("node").alias(end), F.col("block").alias(name))
        kept = edges.select("src", "label", "dst", f"s{now}", f"d{now}")
        held["edges"] = commit(kept.join(to("src", f"s{new}"), "src").join(to("dst", f"d{new}"), "dst").select("src", "label", "dst", "s0", "d0", "s1", "d1"))
        return after

    return _loop(graph, step, cfg)


def map_reduce_single(graph: EdgeGraph, splits: int = 4, cfg: Config | None = None) -> Result:
    """Forward only, many map tasks, one reduce task, compressed text between rounds.

    ``splits`` files of output let the next round read in parallel; 1 cannot be split.
    """
    cfg = cfg or Config()
    spark, root = graph.nodes.sparkSession, f"{shared_dir(graph.nodes.sparkSession)}/mr-{uuid.uuid4().hex}"

    def step(state: DataFrame, k: int) -> DataFrame:
        near = state.select(F.col("node").alias("dst"), F.col("block").alias("nbr_block"))
        messages = graph.edges.join(near, "dst").select(F.col("src").alias("node"), F.lit("+").alias("dir"), "label", "nbr_block")
        one = messages.repartition(1)  # the single reducer
        after = signature.digest(one, state.repartition(1), "xx128", cfg.history).coalesce(1)
        path = f"{root}/{k}"
        after.repartition(splits).write.option("compression", "gzip").json(path)
        return spark.read.schema(after.schema).json(path)

    return _loop(graph, step, cfg)


def map_reduce_cluster(graph: EdgeGraph, cfg: Config | None = None) -> Result:
    """Forward only, ids copied on edges, all nodes in every round, everything shuffled and written between rounds."""
    cfg = cfg or Config()

    def step(state: DataFrame, k: int) -> DataFrame:
        carried = commit(graph.edges.join(state.select(F.col("node").alias("dst"), F.col("block").alias("dst_block")).hint("shuffle_hash"), "dst"))
        found = carried.select(F.col("src").alias("node"), F.lit("+").alias("dir"), "label", F.col("dst_block").alias("nbr_block"))
        return commit(signature.digest(found, state, "xx128", cfg.history))

    return _loop(graph, step, cfg)


def skew_balanced(graph: EdgeGraph, salts: int = 8, cfg: Config | None = None) -> Result:
    """Forward only, with the entries of large nodes split by salt and combined in two steps."""
    cfg = cfg or Config()

    def step(state: DataFrame, k: int) -> DataFrame:
        return commit(signature.digest(signature.raw_entries(graph.edges, state, "fw"), state, "xx128", cfg.history, salts))

    return _loop(graph, step, cfg)


def message_passing(graph: EdgeGraph, mode: str = "dual", cfg: Config | None = None) -> Result:
    """Nodes send their ids along edges: an explicit message table from one scan of the edges."""
    cfg = cfg or Config()

    def step(state: DataFrame, k: int) -> DataFrame:
        sends = []
        if mode != "bw":
            sends.append(F.struct(F.col("dst").alias("sender"), F.col("src").alias("node"), F.lit("+").alias("dir")))
        if mode != "fw":
            sends.append(F.struct(F.col("src").alias("sender"), F.col("dst").alias("node"), F.lit("-").alias("dir")))
        routes = graph.edges.select("label", F.explode(F.array(*sends)).alias("m")).select("m.sender", "m.node", "m.dir", "label")
        messages = routes.join(state.select(F.col("node").alias("sender"), F.col("block").alias("nbr_block")), "sender")
        return commit(signature.digest(messages.select("node", "dir", "label", "nbr_block"), state, "xx128", cfg.history))

    return _loop(graph, step, cfg)


def stable_block_skip(graph: EdgeGraph, mode: str = "dual", cfg: Config | None = None) -> Result:
    """Skips nodes none of whose neighbours changed their id in the last round (our reading of the rival optimisation).

    Touched nodes are grouped by old id and full set.  Untouched members of a block stay one
    group and keep its id; where all of a block is touched, its largest group (then the one
    with the smallest node) keeps it, so that few ids change.
    """
    cfg = cfg or Config()
    n, rounds = graph.nodes.count(), []
    state = commit(initial(graph.nodes, digests.start("xx128")).withColumn("changed", F.lit(True)))
    while refine._goes_on(rounds, n, cfg):
        began = perf_counter()
        touched = state.select("node") if not rounds else _receivers(graph, state.where("changed").select("node"), mode)
        touched = commit(touched)
        old = state.select("node", "block")
        mine = old.join(touched, "node", "left_semi")
        fw = graph.edges.join(touched.select(F.col("node").alias("src")), "src", "left_semi").select("src", "label", "dst")
        bw = graph.edges.join(touched.select(F.col("node").alias("dst")), "dst", "left_semi").select("src", "label", "dst")
        found = signature.raw_entries(fw, old, mode, bw) if mode != "bw" else signature.raw_entries(bw, old, "bw")
        hashed = commit(signature.digest(found, mine, "xx128", True).withColumnRenamed("block", "new").join(mine, "node"))
        groups = hashed.groupBy("block", "new").agg(F.count("*").alias("size"), F.min("node").alias("first"))
        largest = groups.groupBy("block").agg(F.min_by("new", F.struct((-F.col("size")).alias("s"), "first")).alias("largest"), F.sum("size").alias("hit"))
        whole = old.groupBy("block").agg(F.count("*").alias("all")).join(largest, "block").where("hit = all").select("block", "largest")
        moved = hashed.join(whole, "block", "left").select("node", F.when(F.col("new") == F.col("largest"), F.col("block")).otherwise(F.col("new")).alias("next"))
        state = commit(old.join(moved, "node", "left").select("node", F.coalesce("next", "block").alias("block"), (F.col("next").isNotNull() & (F.col("next") != F.col("block"))).alias("changed")))
        blocks, singletons = measures.counts(state)
        refine._record(rounds, blocks, singletons, began, visited=touched.count(), live_edges=None)
    return Result(graph, state.select("node", "block"), rounds)


def _receivers(graph: EdgeGraph, changed: DataFrame, mode: str) -> DataFrame:
    parts = []
    if mode != "bw":
        parts.append(graph.edges.join(changed.select(F.col("node").alias("dst")), "dst", "left_semi").select(F.col("src").alias("node")))
    if mode != "fw":
        parts.append(graph.edges.join(changed.select(F.col("node").alias("src")), "src", "left_semi").select(F.col("dst").alias("node")))
    return (parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])).distinct()
