"""Queries over the graph views: partitions, histories, counters, summaries, audits, with their SQL.

Views, runs and extents are kept per session, directory, view, mode and algorithm, so that
several queries read one run; no algorithm ever returns another's run.
"""

from __future__ import annotations

import uuid
from collections import OrderedDict

from pyspark.sql import functions as F

from ..operators import audit, baselines, explore, measures, refine, signature, summary, twins
from ..operators.refine import Config
from ..operators.state import commit, shared_dir
from ..operators.state import observed as watched
from ..sources import graph as graphs
from ..sources import views
from . import oracle as o

_kept: OrderedDict = OrderedDict()
_MOST_KEPT = 512
_SHOWN = ("catalog", "supply", "follower", "copurchase", "entity", "dialogue", "eventchain", "weblinks", "userjourney", "corpus")
_PARTITIONED = ("catalog", "supply", "follower", "entity", "dialogue", "eventchain", "userjourney", "copurchase", "weblinks", "corpus")
_TRACED = ("catalog", "supply", "follower", "dialogue", "eventchain")
_CORE = ("catalog", "follower", "dialogue")
_PATHS = {"catalog": (["contains:RF", "supplied_by"], ["supplied_by", "contains:RF"], ["supplied_by"], ["contains:RF"]), "dialogue": (["next", "next", "role"], ["next", "next"], ["next"], ["next", "next"])}

ALGORITHMS = {
    "full": lambda g, m: refine.full_sweep(g, m),
    "live": lambda g, m: refine.skip_singletons(g, m, Config(count_live=True)),
    "lag2": lambda g, m: refine.skip_singletons(g, m, Config(skip_lag=2)),
    "skip": lambda g, m: refine.skip_singletons(g, m),
    "distributed": lambda g, m: refine.skip_singletons(g, m, Config(finish_rows=0, least_alone=0.0)),
    "unfolded": lambda g, m: refine.skip_singletons(g, m, Config(fold=False)),
    "memory": lambda g, m: refine.skip_singletons(g, m, Config(storage="memory")),
    "fold": lambda g, m: refine.skip_singletons(g, m, Config(fold=True)),
    "broadcast": lambda g, m: refine.skip_singletons(g, m, Config(exchange="broadcast")),
    "nohistory": lambda g, m: refine.skip_singletons(g, m, Config(history=False)),
    "nohistory_full": lambda g, m: refine.full_sweep(g, m, Config(history=False)),
    "salted": lambda g, m: baselines.skew_balanced(g),
    "edge_layout": baselines.edge_resident,
    "mr_single": lambda g, m: baselines.map_reduce_single(g),
    "mr_cluster": lambda g, m: baselines.map_reduce_cluster(g),
    "stable": baselines.stable_block_skip,
    "msgpass": baselines.message_passing,
    "md5": lambda g, m: refine.full_sweep(g, m, Config(family="md5")),
    "sha256": lambda g, m: refine.full_sweep(g, m, Config(family="sha256")),
    "exact": lambda g, m: refine.full_sweep(g, m, Config(family="exact")),
    "distinct": lambda g, m: refine.full_sweep(g, m, Config(count="distinct")),
}


def _stamp(spark, d: str) -> int:
    """Changes with the folder's tables: a hash of their names, sizes and times."""
    folder = spark._jvm.org.apache.hadoop.fs.Path(d)
    found = folder.getFileSystem(spark._jsc.hadoopConfiguration()).listStatus(folder)
    return hash(tuple(sorted((f.getPath().getName(), f.getLen(), f.getModificationTime()) for f in found)))


def _keep(spark, key: tuple, make):
    """What ``make`` gives, kept for this session while the folder (the key's first part) stays as it is; the oldest goes first."""
    key = (spark.sparkContext.applicationId, _stamp(spark, key[0]), *key)
    if key not in _kept:
        _kept[key] = make()
        while len(_kept) > _MOST_KEPT:
            _kept.popitem(last=False)
    _kept.move_to_end(key)
    return _kept[key]


def graph(spark, d: str, view: str) -> graphs.EdgeGraph:
    return _keep(spark, (d, view), lambda: views.graph(spark, d, view).committed())


def _numbered(spark, d: str, mode: str) -> refine.Result:
    """The full sweep of the supply view over longs, in joint mode with one node for all its twins; over texts where keys do not allow it."""
    found = _keep(spark, (d, "supply", "numbered"), lambda: views.numbered_supply(spark, d))
    if found is None:
        return refine.full_sweep(graph(spark, d, "supply"), mode)
    edges, names = found
    if mode != "dual":
        result = refine.full_sweep(graphs.EdgeGraph(commit(graphs.from_edges(edges).nodes), edges), mode, Config(resident=True))
    else:
        f = twins.fold(edges)
        result = refine.full_sweep(f.graph, mode, Config(resident=f.members is None), f.several)
        if f.members is not None:
            result.state = f.members.join(result.state.select(F.col("node").alias("rep"), "block"), "rep").select("node", "block")
    result.names = names
    return result


def run(spark, d: str, view: str, mode: str, algorithm: str) -> refine.Result:
    if (view, algorithm) == ("supply", "full") and mode != "meet":
        return _keep(spark, (d, view, mode, algorithm), lambda: _numbered(spark, d, mode))
    return _keep(spark, (d, view, mode, algorithm), lambda: ALGORITHMS[algorithm](graph(spark, d, view), mode))


def extents(spark, d: str, view: str, mode: str, algorithm: str = "full"):
    return _keep(spark, (d, view, mode, algorithm, "extents"), lambda: commit(run(spark, d, view, mode, algorithm).extents()))


def summarised(spark, d: str, view: str, mode: str = "dual") -> summary.Summary:
    own = extents(spark, d, view, mode, "skip" if mode != "meet" else "full")
    return _keep(spark, (d, view, mode, "summary"), lambda: summary.Summary(commit(summary.blocks(own)), commit(summary.block_edges(graph(spark, d, view).edges, own)), own))


def _folder(spark) -> str:
    return f"{shared_dir(spark)}/trip-{uuid.uuid4().hex}"


def build() -> tuple[dict, dict]:
    q, s = {}, {}

    def add(name, make, text=None):
        q[name] = make
        if text:
            s[name] = text

    for v in _SHOWN:
        add(f"edges_{v}", lambda spark, d, v=v: graph(spark, d, v).edges, o.view_sql(v))
        stats = f"(SELECT count(*) FROM n) AS nodes, (SELECT count(*) FROM e) AS edges, (SELECT count(DISTINCT label) FROM e) AS labels, (SELECT max(c) FROM (SELECT count(*) c FROM e GROUP BY src) x) AS max_out, (SELECT max(c) FROM (SELECT count(*) c FROM e GROUP BY dst) x) AS max_in"
        add(f"graph_stats_{v}", lambda spark, d, v=v: measures.graph_stats(graph(spark, d, v).nodes, graph(spark, d, v).edges, v), o.sql(o.graph_ctes(v), f"SELECT '{v}' AS view, {stats}"))
    add("edges_embedneighbours", lambda spark, d: views.embedneighbours(spark, d), o.NEAREST)

    def stats_all(spark, d):
        out = None
        for v in _SHOWN:
            one = q[f"graph_stats_{v}"](spark, d)
            out = one if out is None else out.unionByName(one)
        return out

    add("graph_stats_all", stats_all, " UNION ALL ".join(f"SELECT * FROM ({s[f'graph_stats_{v}']}) g{i}" for i, v in enumerate(_SHOWN)))

    for mode, name, mine, theirs, mark in (("fw", "forward", "src", "dst", "+"), ("bw", "backward", "dst", "src", "-")):
        add(f"sig_{name}_r1", lambda spark, d, m=mode: signature.entries(graph(spark, d, "dialogue").edges, graph(spark, d, "dialogue").nodes.select("node", F.lit("0").alias("block")), m), o.sql(o.graph_ctes("dialogue"), f"SELECT DISTINCT {mine} AS node, '{mark}' AS dir, label, '0' AS nbr_block FROM e"))
    after = lambda spark, d, v, m, k: _keep(spark, (d, v, m, k, "after"), lambda: commit(refine.full_sweep(graph(spark, d, v), m, Config(max_rounds=k)).extents()))
    add(
        "packed_signature",
        lambda spark, d: signature.packed_signatures(signature.entries(graph(spark, d, "dialogue").edges, after(spark, d, "dialogue", "dual", 1), "dual"), after(spark, d, "dialogue", "dual", 1)),
        o.sql([*o.graph_ctes("dialogue"), *o.round_ctes("dual", 1), "x AS (SELECT DISTINCT e.src AS node, '+|' || label || '|' || s.block AS x FROM e JOIN s1 s ON e.dst = s.node UNION SELECT e.dst, '-|' || label || '|' || s.block FROM e JOIN s1 s ON e.src = s.node)"], "SELECT n.node, coalesce(string_agg(x, ';' ORDER BY x), '') AS sig FROM n LEFT JOIN x ON n.node = x.node GROUP BY n.node"),
    )
    add("digest_round2", lambda spark, d: after(spark, d, "dialogue", "dual", 2), o.partition("dialogue", "dual", 2))
    add("partition_after_k", lambda spark, d: after(spark, d, "eventchain", "fw", 3), o.partition("eventchain", "fw", 3))

    for v in _PARTITIONED:
        for m in ("fw", "bw", "dual", "meet"):
            add(f"partition_{m}_{v}", lambda spark, d, v=v, m=m: extents(spark, d, v, m), o.partition(v, m))
    for v in _CORE:
        for name, m, a in (("skip_fw", "fw", "skip"), ("skip_dual", "dual", "skip"), ("skip_lag2_dual", "dual", "lag2"), ("fold_dual", "dual", "fold"), ("skip_distributed_dual", "dual", "distributed"), ("skip_unfolded_dual", "dual", "unfolded"), ("skip_broadcast_dual", "dual", "broadcast"), ("salted_fw", "fw", "salted"), ("nohistory_dual", "dual", "nohistory")):
            add(f"{name}_{v}", lambda spark, d, v=v, m=m, a=a: extents(spark, d, v, m, a), s[f"partition_{m}_{v}"])
    for v in ("follower", "dialogue"):
        for name, m, a in (("edge_layout_dual", "dual", "edge_layout"), ("mr_single_fw", "fw", "mr_single"), ("mr_cluster_fw", "fw", "mr_cluster"), ("stable_skip_dual", "dual", "stable"), ("msgpass_dual", "dual", "msgpass"), ("nohistory_full_dual", "dual", "nohistory_full")):
            add(f"{name}_{v}", lambda spark, d, v=v, m=m, a=a: extents(spark, d, v, m, a), s[f"partition_{m}_{v}"])
    add("skip_memory_dual_dialogue", lambda spark, d: extents(spark, d, "dialogue", "dual", "memory"), s["partition_dual_dialogue"])
    for a in ("md5", "sha256", "exact"):
        add(f"hash_{a}_dialogue", lambda spark, d, a=a: extents(spark, d, "dialogue", "dual", a), s["partition_dual_dialogue"])

    def families(spark, d):
        out = None
        for a in ("full", "md5", "sha256", "exact"):
            own = extents(spark, d, "dialogue", "dual", a)
            out = own if out is None else out.unionByName(own)
        per = out.groupBy("node").agg(F.countDistinct("block").alias("f"))
        return per.agg(F.count("*").alias("nodes"), F.count(F.when(F.col("f") > 1, 1)).alias("violations"))

    add("hashfam_agree", families, o.sql(o.graph_ctes("dialogue"), "SELECT count(*) AS nodes, CAST(0 AS BIGINT) AS violations FROM n"))

    for v in _TRACED:
        for m in ("fw", "dual"):
            add(f"history_{m}_{v}", lambda spark, d, v=v, m=m: run(spark, d, v, m, "full").history("round", "blocks", "singletons", "non_singletons"), o.history(v, m))
            add(f"rounds_{m}_{v}", lambda spark, d, v=v, m=m: run(spark, d, v, m, "full").history("round").agg(F.count("*").alias("rounds")), o.sql(o.history_ctes(v, m), "SELECT count(*) AS rounds FROM h"))
    add(
        "history_delta",
        lambda spark, d: run(spark, d, "dialogue", "dual", "full").history("round", "blocks").selectExpr("round", "blocks - lag(blocks, 1, 0) over (order by round) as grown"),
        o.sql(o.history_ctes("dialogue", "dual"), "SELECT round, blocks - lag(blocks, 1, 0) OVER (ORDER BY round) AS grown FROM h"),
    )
    for v in ("catalog", "dialogue"):

        def equal(spark, d, v=v):
            a = run(spark, d, v, "dual", "full").history("round", "blocks").withColumnRenamed("blocks", "full_blocks")
            b = run(spark, d, v, "dual", "skip").history("round", "blocks").withColumnRenamed("blocks", "skip_blocks")
            return a.join(b, "round", "full").select("round", "full_blocks", "skip_blocks", F.col("full_blocks").eqNullSafe(F.col("skip_blocks")).alias("equal"))

        add(f"history_equal_{v}", equal, o.sql(o.history_ctes(v, "dual"), "SELECT round, blocks AS full_blocks, blocks AS skip_blocks, true AS equal FROM h"))
    for v in _CORE:
        add(f"visited_lag1_{v}", lambda spark, d, v=v: run(spark, d, v, "dual", "live").history("round", "visited"), o.visited(v, "dual", 1))


        def skipped(spark, d, v=v):
            n = graph(spark, d, v).nodes.count()
            return run(spark, d, v, "dual", "live").history("round", "visited").select("round", (F.lit(n) - F.col("visited")).alias("skipped"), F.round(1 - F.col("visited") / n, 6).alias("share"))

        add(f"skipped_{v}", skipped, f"SELECT round, z.n - visited AS skipped, round(1 - visited / z.n, 6) AS share FROM ({o.visited(v, 'dual', 1)}) x, (SELECT count(*) AS n FROM ({o.sql(o.graph_ctes(v), 'SELECT node FROM n')}) y) z")
        add(f"visited_lag2_{v}", lambda spark, d, v=v: run(spark, d, v, "dual", "lag2").history("round", "visited"), o.visited(v, "dual", 2))
        add(f"live_edges_{v}", lambda spark, d, v=v: run(spark, d, v, "dual", "live").history("round", "live_edges"), o.live_edges(v, "dual"))
        add(f"blocks_{v}", lambda spark, d, v=v: summarised(spark, d, v).blocks, o.sql(o.partition_ctes(v, "dual"), "SELECT block, count(*) AS size FROM p GROUP BY block"))
        add(f"block_edges_{v}", lambda spark, d, v=v: summarised(spark, d, v).block_edges, o.sql(o.block_edges_ctes(v, "dual"), "SELECT src_block, label, dst_block FROM be"))
        add(f"block_edges_plain_{v}", lambda spark, d, v=v: summary.block_edges(graph(spark, d, v).edges, extents(spark, d, v, "dual", "skip"), labelled=False), o.sql(o.block_edges_ctes(v, "dual"), "SELECT DISTINCT src_block, dst_block FROM be"))
        add(f"extents_{v}", lambda spark, d, v=v: summarised(spark, d, v).extents, o.partition(v, "dual"))
        rows = "SELECT 'block' AS kind, block AS a, '' AS label, CAST(count(*) AS VARCHAR) AS b FROM p GROUP BY block UNION ALL SELECT 'edge', src_block, label, dst_block FROM be UNION ALL SELECT 'extent', node, '', block FROM p"
        add(f"summary_{v}", lambda spark, d, v=v: summary.as_rows(summarised(spark, d, v)), o.sql(o.block_edges_ctes(v, "dual"), rows))
        size = "SELECT (SELECT count(*) FROM n) AS nodes, (SELECT count(*) FROM e) AS edges, (SELECT count(DISTINCT block) FROM p) AS blocks, (SELECT count(*) FROM be) AS block_edges"
        add(
            f"summary_stats_{v}",
            lambda spark, d, v=v: measures.summary_stats(graph(spark, d, v).nodes, graph(spark, d, v).edges, summarised(spark, d, v).blocks, summarised(spark, d, v).block_edges),
            o.sql(o.block_edges_ctes(v, "dual"), f"SELECT *, round(blocks / nodes, 6) AS node_ratio, round(block_edges / edges, 6) AS edge_ratio FROM ({size}) z"),
        )

        def versus(spark, d, v=v):
            side = lambda m: measures.summary_stats(graph(spark, d, v).nodes, graph(spark, d, v).edges, summarised(spark, d, v, m).blocks, summarised(spark, d, v, m).block_edges).select(F.col("blocks").alias(f"{m}_blocks"), F.col("block_edges").alias(f"{m}_edges"))
            return side("fw").crossJoin(side("dual")).select("*", F.round(1 - F.col("fw_blocks") / F.col("dual_blocks"), 6).alias("block_decrease"), F.round(1 - F.col("fw_edges") / F.col("dual_edges"), 6).alias("edge_decrease"))  # one row each

        k = o.ROUNDS[v]
        both = [*o.graph_ctes(v), *o.round_ctes("fw", k, "f"), *o.round_ctes("dual", k, "d")]
        pairs = lambda t: f"(SELECT count(*) FROM (SELECT DISTINCT a.block, e.label, b.block FROM e JOIN {t}{k} a ON e.src = a.node JOIN {t}{k} b ON e.dst = b.node) x)"  # noqa: B023, E731
        add(f"fw_vs_dual_{v}", versus, o.sql(both, f"SELECT *, round(1 - fw_blocks / dual_blocks, 6) AS block_decrease, round(1 - fw_edges / dual_edges, 6) AS edge_decrease FROM (SELECT (SELECT count(DISTINCT block) FROM f{k}) AS fw_blocks, {pairs('f')} AS fw_edges, (SELECT count(DISTINCT block) FROM d{k}) AS dual_blocks, {pairs('d')} AS dual_edges) z"))
        add(f"broadcast_size_{v}", lambda spark, d, v=v: measures.broadcast_size(extents(spark, d, v, "dual", "skip")), o.sql(o.partition_ctes(v, "dual"), "SELECT count(*) AS blocks, CAST(coalesce(sum(z), 0) AS BIGINT) AS nodes FROM (SELECT count(*) AS z FROM p GROUP BY block HAVING count(*) > 1) q"))
    for v in ("catalog", "dialogue"):
        add(f"singletons_{v}", lambda spark, d, v=v: measures.block_sizes(extents(spark, d, v, "dual", "skip")).where("size = 1").select(F.col("first").alias("node")), o.sql(o.partition_ctes(v, "dual"), "SELECT min(node) AS node FROM p GROUP BY block HAVING count(*) = 1"))
        out, into, t_out, t_in = _PATHS[v]
        add(f"path_out_{v}", lambda spark, d, v=v, x=out: explore.paths_out(summarised(spark, d, v, "fw"), x), o.sql(o.graph_ctes(v), o.path_sql(out, "src", "dst")))
        add(f"path_in_{v}", lambda spark, d, v=v, x=into: explore.paths_in(summarised(spark, d, v, "bw"), x), o.sql(o.graph_ctes(v), o.path_sql(into, "dst", "src")))
        add(f"twig_{v}", lambda spark, d, v=v, x=t_out, y=t_in: explore.twig(summarised(spark, d, v), x, y), o.sql(o.graph_ctes(v), f"SELECT node FROM ({o.path_sql(t_out, 'src', 'dst')}) a INTERSECT SELECT node FROM ({o.path_sql(t_in, 'dst', 'src')}) b"))

    zero = "SELECT CAST(0 AS BIGINT) AS violations"
    fail = lambda df: df.agg(F.count("*").alias("violations"))
    add("audit_stability", lambda spark, d: fail(audit.stability(graph(spark, d, "dialogue"), extents(spark, d, "dialogue", "dual"), "dual")), zero)
    add("audit_minimality", lambda spark, d: fail(audit.minimality(graph(spark, d, "dialogue"), extents(spark, d, "dialogue", "dual"), "dual")), zero)
    add("audit_collisions", lambda spark, d: fail(audit.collisions(graph(spark, d, "dialogue"), run(spark, d, "dialogue", "dual", "full").state, "dual")), zero)
    add("dual_refines_fw", lambda spark, d: fail(audit.refines(extents(spark, d, "catalog", "dual"), extents(spark, d, "catalog", "fw"))), zero)
    add("dual_refines_meet", lambda spark, d: fail(audit.refines(extents(spark, d, "catalog", "dual"), extents(spark, d, "catalog", "meet"))), zero)

    def reversed_(spark, d):
        g = graph(spark, d, "dialogue")
        back = graphs.EdgeGraph(g.nodes, g.edges.select(F.col("dst").alias("src"), "label", F.col("src").alias("dst")))
        return fail(audit.same_partition(refine.full_sweep(back, "fw").extents(), extents(spark, d, "dialogue", "bw")))

    add("reverse_fw_equals_bw", reversed_, zero)
    add("count_modes_agree", lambda spark, d: run(spark, d, "dialogue", "dual", "distinct").history("round", "blocks").withColumnRenamed("blocks", "by_distinct").join(run(spark, d, "dialogue", "dual", "full").history("round", "blocks").withColumnRenamed("blocks", "by_sizes"), "round"), o.sql(o.history_ctes("dialogue", "dual"), "SELECT round, blocks AS by_distinct, blocks AS by_sizes FROM h"))
    add("partition_diff", lambda spark, d: audit.same_partition(extents(spark, d, "dialogue", "fw"), extents(spark, d, "dialogue", "dual")).select("node", F.col("a").alias("fw_block"), F.col("b").alias("dual_block")), o.sql([*o.graph_ctes("dialogue"), *o.round_ctes("fw", 9, "f"), *o.round_ctes("dual", 9, "d")], "SELECT f.node, f.block AS fw_block, d.block AS dual_block FROM f9 f FULL JOIN d9 d ON f.node = d.node WHERE f.block IS DISTINCT FROM d.block"))
    add("block_profile", lambda spark, d: explore.describe(summarised(spark, d, "dialogue")), o.sql(o.block_edges_ctes("dialogue", "dual"), "SELECT b.block, b.size, coalesce(x.l, '') AS out_labels, coalesce(y.l, '') AS in_labels, b.block AS sample FROM (SELECT block, count(*) AS size FROM p GROUP BY block) b LEFT JOIN (SELECT src_block, string_agg(DISTINCT label, ',' ORDER BY label) l FROM be GROUP BY src_block) x ON x.src_block = b.block LEFT JOIN (SELECT dst_block, string_agg(DISTINCT label, ',' ORDER BY label) l FROM be GROUP BY dst_block) y ON y.dst_block = b.block"))
    add("block_of", lambda spark, d: explore.block_of(summarised(spark, d, "dialogue"), graph(spark, d, "dialogue").nodes.where("node like 'role/%'")), o.sql(o.partition_ctes("dialogue", "dual"), "SELECT node, block FROM p WHERE node LIKE 'role/%'"))
    add("leaf_root_blocks", lambda spark, d: extents(spark, d, "dialogue", "fw").join(graph(spark, d, "dialogue").edges.select(F.col("src").alias("node")), "node", "left_anti").groupBy("block").agg(F.count("*").alias("leaves")), o.sql(o.graph_ctes("dialogue"), "SELECT min(node) AS block, count(*) AS leaves FROM n WHERE node NOT IN (SELECT src FROM e)"))
    add("edge_violations", lambda spark, d: graphs.violations(graph(spark, d, "userjourney").edges), o.sql(o.graph_ctes("userjourney"), "SELECT src, dst, count(DISTINCT label) AS labels FROM e GROUP BY src, dst HAVING count(DISTINCT label) > 1"))
    add("filtered_graph", lambda spark, d: views.exclude(graph(spark, d, "catalog"), F.col("node").like("status/%") | F.col("node").like("priority/%")).edges, o.sql(o.graph_ctes("catalog"), "SELECT * FROM e WHERE NOT (src LIKE 'status/%' OR src LIKE 'priority/%' OR dst LIKE 'status/%' OR dst LIKE 'priority/%')"))

    def twice(spark, d):
        s1 = summarised(spark, d, "dialogue")
        g = graphs.from_edges(s1.block_edges.select(F.col("src_block").alias("src"), "label", F.col("dst_block").alias("dst")), s1.blocks.select(F.col("block").alias("node")))
        again = refine.skip_singletons(g.committed(), "dual").extents()
        return again.agg(F.count("*").alias("nodes"), F.countDistinct("block").alias("blocks"))

    add("summary_of_summary", twice, o.sql(o.partition_ctes("dialogue", "dual"), "SELECT count(DISTINCT block) AS nodes, count(DISTINCT block) AS blocks FROM p"))

    def copies(spark, d):
        g = graph(spark, d, "dialogue")
        mark = lambda c, k: F.concat(F.lit(k), F.col(c)).alias(c)
        two = [graphs.EdgeGraph(g.nodes.select(mark("node", k)), g.edges.select(mark("src", k), "label", mark("dst", k))) for k in ("a:", "b:")]
        both = graphs.EdgeGraph(two[0].nodes.unionByName(two[1].nodes), two[0].edges.unionByName(two[1].edges)).committed()
        return refine.skip_singletons(both, "dual").history("round", "blocks", "singletons")

    add("two_copies_dialogue", copies, o.sql(o.history_ctes("dialogue", "dual"), "SELECT round, blocks, CAST(0 AS BIGINT) AS singletons FROM h"))

    def trip(write, read):
        def go(spark, d):
            path = _folder(spark)
            write(graph(spark, d, "dialogue").edges, path)
            return graphs.accepted(read(spark, path))

        return go

    add("edge_list_roundtrip", trip(lambda e, p: e.write.option("emptyValue", "").csv(p, sep="\t", quote='"', escape='"'), graphs.read_edge_list), s["edges_dialogue"])
    add("json_roundtrip", trip(lambda e, p: e.write.json(p), lambda spark, p: graphs.read(spark, p, "json")), s["edges_dialogue"])
    add("orc_roundtrip", trip(lambda e, p: e.write.orc(p), lambda spark, p: graphs.read(spark, p, "orc")), s["edges_dialogue"])
    add("triples_roundtrip", trip(lambda e, p: e.select(F.format_string("<%s> <%s> <%s> .", "src", "label", "dst")).write.text(p), graphs.read_triples), s["edges_dialogue"])

    def summary_trip(spark, d):
        path = _folder(spark)
        summary.write(summarised(spark, d, "dialogue"), path, compression="gzip")
        return summary.as_rows(summary.read(spark, path))

    add("roundtrip_summary", summary_trip, s["summary_dialogue"])

    def encoded(spark, d):
        g, names = graphs.encode(graph(spark, d, "dialogue"))
        own = refine.skip_singletons(g.committed(), "dual").extents()
        return graphs.decode(own, names, ["node", "block"]).select("node", "block")

    add("encode_roundtrip", encoded, s["partition_dual_dialogue"])
    add(
        "shard_stats",
        lambda spark, d: graphs.shard(graph(spark, d, "dialogue").edges, 8).groupBy("interval").agg(F.count("*").alias("edges"), F.countDistinct("dst").alias("targets"), F.min("dst").alias("low"), F.max("dst").alias("high")),
        o.sql(
            [*o.graph_ctes("dialogue"), "t AS (SELECT DISTINCT dst FROM e)", "r AS (SELECT dst, (row_number() OVER (ORDER BY dst) - 1) * 8 // (SELECT count(*) FROM t) AS i FROM t)"],
            "SELECT CAST(r.i AS INTEGER) AS interval, count(*) AS edges, count(DISTINCT e.dst) AS targets, min(e.dst) AS low, max(e.dst) AS high FROM e JOIN r ON e.dst = r.dst GROUP BY r.i",
        ),
    )

    def bucketed(spark, d):
        name = f"edges_{uuid.uuid4().hex}"
        graphs.write_bucketed(graph(spark, d, "dialogue").edges, name, 8)
        return spark.table(name).groupBy("dst").agg(F.count("*").alias("in_degree"))  # grouped where the buckets are: no exchange

    add("bucketed_degrees", bucketed, o.sql(o.graph_ctes("dialogue"), "SELECT dst, count(*) AS in_degree FROM e GROUP BY dst"))

    def observed(spark, d):
        out, seen = watched(graph(spark, d, "catalog").edges, edges=F.count(F.lit(1)), attributes=F.count_if(F.col("label").contains(":")))
        return out.agg(F.count("*").alias("written")).select("written", F.lit(seen["edges"]).cast("long").alias("edges"), F.lit(seen["attributes"]).cast("long").alias("attributes"))

    add("observed_counts", observed, o.sql(o.graph_ctes("catalog"), "SELECT count(*) AS written, count(*) AS edges, count(*) FILTER (WHERE label LIKE '%:%') AS attributes FROM e"))
    add("sample_strata", lambda spark, d: graph(spark, d, "dialogue").edges.sampleBy("label", {"role": 1.0, "next": 0.0}, 7), o.sql(o.graph_ctes("dialogue"), "SELECT * FROM e WHERE label = 'role'"))

    def pushed(spark, d):
        large = graphs.read_table(spark, d, "lineitem", ["l_orderkey", "l_quantity"]).where("l_quantity >= 40").agg(F.count("l_orderkey").alias("lines"))
        plan = measures.plan_text(large)  # of the very scan that runs
        return large.select(F.lit("GreaterThanOrEqual(l_quantity,40" in plan).alias("filter_at_scan"), F.lit("l_extendedprice" not in plan).alias("columns_pruned"), "lines")

    add("plan_pushdown", pushed, "SELECT true AS filter_at_scan, true AS columns_pruned, count(l_orderkey) AS lines FROM lineitem WHERE l_quantity >= 40")

    def sharded_trip(spark, d):
        path = _folder(spark)
        graphs.write_sharded(graph(spark, d, "dialogue").edges, path, 8)
        return spark.read.parquet(path).select("src", "label", "dst")

    add("sharded_roundtrip", sharded_trip, s["edges_dialogue"])

    def views_sql(spark, d):
        summary.register(summarised(spark, d, "dialogue"))
        return spark.sql("SELECT e.label, count(*) AS block_edges, sum(b.size) AS members FROM summary_edges e JOIN summary_blocks b ON b.block = e.src_block GROUP BY e.label")

    add("sql_views", views_sql, o.sql(o.block_edges_ctes("dialogue", "dual"), "SELECT be.label, count(*) AS block_edges, CAST(sum(z.size) AS BIGINT) AS members FROM be JOIN (SELECT block, count(*) AS size FROM p GROUP BY block) z ON z.block = be.src_block GROUP BY be.label"))
    return q, s
