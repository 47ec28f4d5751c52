"""Toy graphs with known blocks, the given views' published counts, equality of all variants."""

import numpy as np
import pytest
from blockfold.operators import audit, baselines, explore, measures, refine, summary
from blockfold.operators.refine import Config
from blockfold.sources import graph as graphs
from blockfold.sources import views

SF = "/root/testdata/sf0.001"
TOYS = {  # edges; then (blocks, rounds) for fw, bw, dual, and blocks for meet
    "cycle": ([("a", "", "b"), ("b", "", "c"), ("c", "", "a")], (1, 2), (1, 2), (1, 2), 1),
    "path": ([("a", "", "b"), ("b", "", "c")], (3, 3), (3, 3), (3, 2), 3),
    "joint": ([("v", "p", "w"), ("v2", "p", "w2"), ("u", "q", "w")], (3, 2), (3, 2), (5, 3), 4),
    "sets": ([("a", "p", "b"), ("a", "p", "c"), ("d", "p", "e")], (2, 2), (2, 2), (2, 2), 2),
    "labels": ([("a", "p", "b"), ("c", "q", "d")], (3, 2), (3, 2), (4, 2), 4),
    "parallel": ([("a", "p", "b"), ("a", "q", "b"), ("c", "p", "d")], (3, 2), (3, 2), (4, 2), 4),
    "loops": ([("a", "p", "a"), ("b", "p", "c"), ("c", "p", "b")], (1, 2), (1, 2), (1, 2), 1),
    "hub": ([("h", "p", f"l{i}") for i in range(5)], (2, 2), (2, 2), (2, 2), 2),
}


def toy(spark, edges, nodes=()):
    e = spark.createDataFrame(edges, "src string, label string, dst string")
    return graphs.from_edges(e, spark.createDataFrame([(n,) for n in nodes], "node string") if nodes else None).committed()


def partition(result):
    return {r.node: r.block for r in result.extents().collect()}


@pytest.mark.parametrize("name", TOYS)
def test_toys(spark, name):
    edges, *want, meet = TOYS[name]
    g = toy(spark, edges)
    for mode, (blocks, rounds) in zip(("fw", "bw", "dual"), want, strict=True):
        r = refine.full_sweep(g, mode)
        assert (r.rounds[-1]["blocks"], len(r.rounds)) == (blocks, rounds)
        nodes = sorted({x for s, _, t in edges for x in (s, t)})
        assert (partition(r), [x["blocks"] for x in r.rounds]) == audit.reference_partition(nodes, edges, mode)
    assert len(set(partition(refine.meet(g)).values())) == meet


def test_isolated_and_empty(spark):
    g = toy(spark, [("a", "p", "b")], ["z"])
    assert partition(refine.full_sweep(g, "fw")) == {"a": "a", "b": "b", "z": "b"} and partition(refine.full_sweep(g, "bw")) == {"a": "a", "b": "b", "z": "a"}
    assert len(set(partition(refine.skip_singletons(g, "dual")).values())) == 3
    empty = toy(spark, [])
    for run in (refine.full_sweep, refine.skip_singletons):
        r = run(empty, "dual")
        assert [x["blocks"] for x in r.rounds] == [0] and r.extents().count() == 0


def test_null_policy_and_strict(spark):
    e = spark.createDataFrame([("a", None, "b"), (None, "p", "b"), ("a", "", "b"), ("a", "q", "b")], "src string, label string, dst string")
    assert {tuple(r) for r in graphs.accepted(e).collect()} == {("a", "", "b"), ("a", "q", "b")}
    with pytest.raises(ValueError):
        graphs.from_edges(e, strict=True)


@pytest.fixture(scope="module")
def dialogue(spark):
    return views.graph(spark, SF, "dialogue").committed()


def test_variants_agree(spark, dialogue):
    full = {m: refine.full_sweep(dialogue, m, Config(count_live=True)) for m in ("fw", "dual")}
    assert full["fw"].rounds[-1]["blocks"] == 9 and full["dual"].rounds[-1]["blocks"] == 42 and full["dual"].rounds[-1]["singletons"] == 22
    runs = [("dual", refine.skip_singletons(dialogue, "dual", c)) for c in (Config(count_live=True), Config(skip_lag=2), Config(fold=True), Config(exchange="broadcast"), Config(history=False), Config(finish_rows=0, least_alone=0.0, compact=0.1), Config(fold=False, salt=4, storage="memory"))]
    runs += [("dual", baselines.edge_resident(dialogue, "dual")), ("dual", baselines.stable_block_skip(dialogue, "dual")), ("fw", baselines.map_reduce_single(dialogue, 2)), ("fw", baselines.skew_balanced(dialogue))]
    for mode, r in runs:
        assert [x["blocks"] for x in r.rounds] == [x["blocks"] for x in full[mode].rounds] and partition(r) == partition(full[mode])
    lag1, lag2 = ([x["visited"] for x in r.rounds] for _, r in runs[:2])
    assert lag2[1:] == lag1[:-1] and lag2[0] == lag1[0]
    assert all(b <= a for a, b in zip(lag1, lag1[1:], strict=False))


def test_summary_is_stable_minimal_and_answers_paths(spark, dialogue):
    s = summary.build(dialogue, "dual")
    assert s.blocks.count() == 42 and s.block_edges.count() == 70 and s.extents.count() == dialogue.nodes.count()
    assert audit.stability(dialogue, s.extents, "dual").count() == 0 == audit.minimality(dialogue, s.extents, "dual").count()
    e = [(r.src, r.label, r.dst) for r in dialogue.edges.collect()]
    after = {x for x, p, _ in e if p == "role"}
    assert {r.node for r in explore.paths_out(s, ["next", "role"]).collect()} == {x for x, p, y in e if p == "next" and y in after}
    assert measures.summary_stats(dialogue.nodes, dialogue.edges, s.blocks, s.block_edges).first().blocks == 42


def test_definition_by_pairs(spark):
    edges = [("a", "p", "b"), ("c", "p", "d"), ("e", "p", "e"), ("a", "q", "d"), ("f", "p", "b")]
    g = toy(spark, edges)
    nodes = sorted({x for s, _, t in edges for x in (s, t)})
    for mode in ("fw", "bw", "dual"):
        want, _ = audit.reference_partition(nodes, edges, mode)
        assert {(r.a, r.b) for r in audit.pairwise_bisimulation(g, mode).collect()} == {(x, y) for x in nodes for y in nodes if want[x] == want[y]}


def test_encode_keeps_the_partition(spark, dialogue):
    coded, names = graphs.encode(dialogue)
    own = graphs.decode(refine.skip_singletons(coded.committed(), "dual").extents(), names, ["node", "block"])
    assert {r.node: r.block for r in own.collect()} == partition(refine.full_sweep(dialogue, "dual"))


def test_collision_is_reported(spark, dialogue):
    with pytest.raises(RuntimeError):
        rounds = [{"blocks": 5}]
        refine._record(rounds, 4, 0, 0.0)


def test_embedding_neighbours_are_exact(spark, tmp_path):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(300, 6))
    x[7], x[11] = 2 * x[3], 0.0
    spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)] + [(900, None), (901, [1.0, None])], "vec_id long, embedding array<double>").write.parquet(f"{tmp_path}/embeddings.parquet")
    norm = np.linalg.norm(x, axis=1)
    cos = x @ x.T / np.maximum(np.outer(norm, norm), 1e-300)
    cos[np.arange(300), np.arange(300)] = cos[:, 11] = -9
    want = {(f"vec/{i}", f"vec/{j}") for i in range(300) if i != 11 for j in np.lexsort((np.arange(300), -cos[i].round(12)))[:5]}
    for sizes in ({}, {"shard_rows": 70, "group_rows": 40}):
        rows = views.embedneighbours(spark, str(tmp_path), **sizes).collect()
        assert len(rows) == 299 * 5 and {(r.src, r.dst) for r in rows} == want


def test_rounds_in_one_task_equal_the_distributed_ones(spark, dialogue):
    full = refine.full_sweep(dialogue, "dual", Config(max_rounds=6))
    r = refine.skip_singletons(dialogue, "dual", Config(least_alone=0.0, compact=0.05, max_rounds=6))
    assert [(x["blocks"], x["singletons"]) for x in r.rounds] == [(x["blocks"], x["singletons"]) for x in full.rounds] and partition(r) == partition(full)
    assert [x["visited"] for x in r.rounds][:4] == [90, 90, 86, 79]


def test_early_end_storage_and_counts(spark):
    g = toy(spark, [("a", "p", "b"), ("b", "p", "c")])
    for run in (refine.full_sweep, refine.skip_singletons):
        assert len(run(g, "dual", Config(stop_discrete=True)).rounds) == 1 and len(run(g, "dual").rounds) == 2
    assert partition(refine.full_sweep(g, "fw", Config(storage="memory"))) == partition(refine.full_sweep(g, "fw"))
    assert [r["singletons"] for r in refine.full_sweep(g, "fw", Config(count="distinct")).rounds] == [None] * 3
    with pytest.raises(ValueError):
        refine.full_sweep(g, "fw", Config(storage="disk"))
