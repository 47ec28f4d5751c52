"""Partition refinement: the full sweep, the singleton skip and the meet of both directions.

Every round is one plan over the last round's written state (the loop's only barrier), and
one action that brings back two numbers, blocks and singletons.  The loop ends when the
number of blocks is the same after two rounds; the first comparison has no round before it,
so a graph of one block takes two rounds and an empty graph one.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from time import perf_counter

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import digests
from ..sources.graph import EdgeGraph
from . import finish, measures, signature
from .state import commit, initial, keep, lone, observed, prune_edges, split_singletons


@dataclass
class Config:
    """Options of both loops; those below ``storage`` are the skip loop's alone."""

    family: str = "xx128"
    history: bool = True
    max_rounds: int | None = None
    salt: int = 0
    count: str = "sizes"
    compare_initial: bool = False
    stop_discrete: bool = False
    resident: bool = False  # full sweep: edges held on disk in the order of either end, so that no round moves or sorts them
    storage: str = "written"  # or "memory"
    skip_lag: int = 1
    fold: str | bool = "seen"  # entries from frozen nodes: "seen" once, then dropped; True: combined apart; False: read in every round
    exchange: str = "shuffle"
    broadcast_rows: int = 2_000_000  # more active nodes than this are shuffled, not broadcast
    count_live: bool = False
    least_alone: float = 0.05  # lone nodes leave the loop once they are this share of the active ones (at once where visits are counted)
    compact: float = 0.5  # live edges are rewritten when the active nodes shrank by this share
    finish_rows: int = 1 << 20  # once no more live entries and nodes than this are left, one task ends the loop (0: never)


@dataclass
class Result:
    """Final ids, one record per round, and the graph they belong to."""

    graph: EdgeGraph
    state: DataFrame
    rounds: list[dict] = field(default_factory=list)
    names: Callable[[DataFrame], DataFrame] | None = None  # puts the nodes' names in the place of their ids

    def extents(self) -> DataFrame:
        """(node, block) with each block named by its smallest node."""
        state = self.names(self.state) if self.names else self.state
        names = state.groupBy("block").agg(F.min("node").alias("name"))
        return state.join(names, "block").select("node", F.col("name").alias("block"))

    def history(self, *columns: str) -> DataFrame:
        spark = self.state.sparkSession
        kinds = {"round": "int", "seconds": "double"}
        schema = ", ".join(f"{c} {kinds.get(c, 'long')}" for c in columns)
        return spark.createDataFrame([tuple(r[c] for c in columns) for r in self.rounds], schema)


def round_full(graph: EdgeGraph, state: DataFrame, mode: str, cfg: Config, first: bool = False, bw_edges: DataFrame | None = None) -> DataFrame:
    """All nodes' next ids, read from the last round's only."""
    found = signature.first_entries(graph.edges, digests.start(cfg.family), mode) if first else signature.raw_entries(graph.edges, state, mode, bw_edges)
    return signature.digest(found, state, cfg.family, cfg.history, cfg.salt)


def converged(before: int | None, now: int) -> bool:
    return before == now


def _record(rounds: list[dict], blocks: int, singletons: int | None, began: float, **more) -> None:
    if rounds and blocks < rounds[-1]["blocks"]:
        raise RuntimeError("fewer blocks than in the round before: two signatures share a hash")
    larger = None if singletons is None else blocks - singletons
    rounds.append({"round": len(rounds) + 1, "blocks": blocks, "singletons": singletons, "non_singletons": larger, "seconds": perf_counter() - began, **more})


def _goes_on(rounds: list[dict], n: int, cfg: Config) -> bool:
    if cfg.max_rounds is not None and len(rounds) >= cfg.max_rounds:
        return False
    if not rounds:
        return True
    before = rounds[-2]["blocks"] if len(rounds) > 1 else (min(n, 1) if cfg.compare_initial else None)
    now = rounds[-1]["blocks"]
    return not (converged(before, now) or n == 0 or cfg.stop_discrete and now == n)


def full_sweep(graph: EdgeGraph, mode: str = "dual", cfg: Config | None = None, several: DataFrame | None = None) -> Result:
    """The first variation: every node in every round.  ``several``: nodes that stand for more than themselves, never alone in a block."""
    cfg = cfg or Config()
    if mode == "meet":
        return meet(graph, cfg)
    state, n, rounds = initial(graph.nodes, digests.start(cfg.family)), graph.nodes.count(), []
    m = graph.edges.count() if cfg.count_live else None
    by = lambda end: graph.edges.repartition(end).sortWithinPartitions(end).persist(StorageLevel.DISK_ONLY)
    held = {end: by(end) for end, other in (("dst", "bw"), ("src", "fw")) if mode != other} if cfg.resident else {}
    near = EdgeGraph(graph.nodes, held.get("dst", graph.edges))
    while _goes_on(rounds, n, cfg):
        began = perf_counter()
        state = keep(round_full(near if rounds else graph, state, mode, cfg, not rounds, held.get("src")), cfg.storage)
        blocks, singletons = measures.counts(state, cfg.count) if several is None else measures.counts_folded(state, several)
        _record(rounds, blocks, singletons, began, visited=n, live_edges=m)
    for df in held.values():
        df.unpersist()
    return Result(graph, state, rounds)


def meet(graph: EdgeGraph, cfg: Config | None = None) -> Result:
    """Nodes that are equivalent forward and equivalent backward: both partitions' common refinement."""
    fw, bw = full_sweep(graph, "fw", cfg), full_sweep(graph, "bw", cfg)
    joined = fw.state.select("node", F.col("block").alias("f")).join(bw.state.select("node", F.col("block").alias("b")), "node")
    return Result(graph, commit(joined.select("node", F.struct("f", "b").alias("block"))), [])


def skip_singletons(graph: EdgeGraph, mode: str = "dual", cfg: Config | None = None) -> Result:
    """The second variation: a node alone in its block keeps its id and leaves the loop.

    A round writes the active nodes' ids once, and beside them the nodes found alone just
    now; those are appended to the frozen ones, which no later round rewrites.  By default a
    frozen node's last id is read once more and then no longer: it is in its neighbours' own
    ids from then on, so it can tell no two of them apart again.  What is left are entries
    between active nodes; they are rewritten when the active nodes shrank by ``compact``, and
    once few enough are left, one task runs the remaining rounds.

    With lag 2 a fresh lone node is visited, not re-hashed, once more.  Without history, and
    for the broadcast, frozen nodes take a name of their own, so ids of later rounds cannot
    meet it; without history their ids are read in every round.
    """
    cfg = cfg or Config()
    fold = cfg.fold if cfg.fold != "seen" or cfg.history and cfg.exchange == "shuffle" else False
    named = cfg.exchange == "broadcast" or not cfg.history
    ends_in_task = fold == "seen" and cfg.finish_rows and cfg.family == "xx128" and cfg.skip_lag == 1 and not cfg.count_live
    n, rounds = graph.nodes.count(), []
    after = active = initial(graph.nodes, digests.start(cfg.family))
    active_n, after_n, frozen, frozen_n, waiting = n, n, [], 0, 0
    live, live_n, kept_at = None, None, n  # (node, dir, label, nbr): entries that can still change
    acc, expected = None, False
    while _goes_on(rounds, n, cfg):
        began = perf_counter()
        m = _live_count(graph.edges, active, mode) if cfg.count_live else None
        if active_n == 0:
            _record(rounds, frozen_n, frozen_n, began, visited=waiting if cfg.skip_lag == 2 else 0, live_edges=m)
            waiting = 0
            continue
        if active_n <= (1 - cfg.compact) * kept_at:
            active = keep(active, cfg.storage)  # read three times from here on
            # Nodes frozen before the last round say nothing new; while they are few, the rounds' own joins drop them.
            heard = (after if after_n <= 0.8 * kept_at else None) if fold == "seen" else active if fold else None
            live, seen = observed(_live_entries(graph, live, active, heard, mode), rows=F.count(F.lit(1)))
            live_n, kept_at = seen["rows"], active_n
        if ends_in_task and live is not None and live_n + active_n <= cfg.finish_rows:
            last, more = finish.run(after, active, live, rounds, frozen_n, n, cfg)
            rounds += more
            return Result(graph, _union([*frozen, last]), rounds)
        states = after if fold == "seen" else active if fold else _union([active, *frozen])
        found = signature.first_entries(graph.edges, digests.start(cfg.family), mode) if not rounds else _skip_entries(graph, live, active, states, mode, cfg, active_n)
        after = keep(signature.digest(found, active, cfg.family, cfg.history, cfg.salt, acc), cfg.storage)
        # Once many nodes were alone, more will be: their sizes are written at once, and counted from there.
        sizes = keep(measures.block_sizes(after), cfg.storage) if expected else None
        blocks, alone = measures.counts_of(sizes) if expected else measures.counts(after)
        after_n, expected = active_n, alone > 0.01 * active_n
        active, all_n, all_alone = after, blocks + frozen_n, alone + frozen_n
        visited, waiting = active_n + (waiting if cfg.skip_lag == 2 else 0), alone
        if alone > (0 if cfg.count_live or cfg.skip_lag == 2 else cfg.least_alone) * active_n:
            if sizes is None:
                active, fresh = split_singletons(after, measures.block_sizes(after), cfg.storage)
            else:
                fresh = lone(sizes)
                active = after.join(fresh.select("node"), "node", "left_anti")
            if named:
                fresh = fresh.select("node", digests.own_name("node", cfg.family).alias("block"))
            frozen.append(fresh)
            frozen_n, active_n = frozen_n + alone, active_n - alone
            if fold is True:
                acc, live = _folded(acc, _live_entries(graph, live, active, None, mode), fresh)
        _record(rounds, all_n, all_alone, began, visited=visited, live_edges=m)
    return Result(graph, _union([*frozen, active]), rounds)


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _live_count(edges: DataFrame, active: DataFrame, mode: str) -> int:
    """Edges with a receiver that will be re-hashed."""
    on = active.select("node", F.lit(True).alias("on"))
    flagged = edges
    if mode != "bw":
        flagged = flagged.join(on.select(F.col("node").alias("src"), F.col("on").alias("s")), "src", "left")
    if mode != "fw":
        flagged = flagged.join(on.select(F.col("node").alias("dst"), F.col("on").alias("d")), "dst", "left")
    keep = F.col("s").isNotNull() if mode == "fw" else F.col("d").isNotNull() if mode == "bw" else F.col("s").isNotNull() | F.col("d").isNotNull()
    return flagged.where(keep).count()


def _live_entries(graph: EdgeGraph, live: DataFrame | None, active: DataFrame, heard: DataFrame | None, mode: str) -> DataFrame:
    """(node, dir, label, nbr): entries whose receiver is active; ``heard``: the nodes whose id is still of use to others."""
    if live is None:
        parts = [prune_edges(graph.edges, active, mine).select(F.col(mine).alias("node"), F.lit(mark).alias("dir"), "label", F.col(theirs).alias("nbr")) for mine, theirs, mark, other in (("src", "dst", "+", "bw"), ("dst", "src", "-", "fw")) if mode != other]
        live = _union(parts)
    else:
        live = live.join(active.select("node"), "node", "left_semi")
    if heard is not None:
        live = live.join(heard.select(F.col("node").alias("nbr")), "nbr", "left_semi")
    return live.select("node", "dir", "label", "nbr")


def _skip_entries(graph: EdgeGraph, live: DataFrame | None, active: DataFrame, states: DataFrame, mode: str, cfg: Config, active_n: int) -> DataFrame:
    if cfg.exchange != "broadcast":
        if live is None:
            return signature.raw_entries(graph.edges, states, mode)
        return live.join(states.select(F.col("node").alias("nbr"), F.col("block").alias("nbr_block")), "nbr").select("node", "dir", "label", "nbr_block")
    live = _live_entries(graph, live, active, None, mode)
    shared = F.broadcast(active) if active_n <= cfg.broadcast_rows else active
    near = shared.select(F.col("node").alias("nbr"), F.col("block").alias("known"))
    return live.join(near, "nbr", "left").select("node", "dir", "label", F.coalesce("known", digests.own_name("nbr", cfg.family)).alias("nbr_block"))


def _folded(acc: DataFrame | None, live: DataFrame, fresh: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Entries from nodes frozen just now never change again: combine them once per receiver and drop them.

    Each such entry is unique to its sender, so no duplicate can cancel out.
    """
    entry = live.join(fresh.select(F.col("node").alias("nbr"), F.col("block").alias("nbr_block")), "nbr")
    x, y = digests.entry_lanes("dir", "label", "nbr_block")
    moved = entry.select("node", x.alias("x"), y.alias("y"))
    moved = moved if acc is None else moved.unionByName(acc)
    left = live.join(fresh.select(F.col("node").alias("nbr")), "nbr", "left_anti").select("node", "dir", "label", "nbr")
    return commit(moved.groupBy("node").agg(F.bit_xor("x").alias("x"), F.bit_xor("y").alias("y"))), commit(left)
