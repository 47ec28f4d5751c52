"""The supply view over longs: the same edges, rounds and blocks as over texts, with twins folded and without."""

import pytest
from blockfold.operators import refine, twins
from blockfold.plans import graph_queries
from blockfold.sources import graph as graphs
from blockfold.sources import views
from test_graphs import SF, partition


@pytest.fixture(scope="module")
def text(spark):
    return views.graph(spark, SF, "supply").committed()


def test_numbered_edges_and_limits(spark, text):
    edges, names = views.numbered_supply(spark, SF)
    named = names(names(edges.withColumnRenamed("src", "node")).withColumnsRenamed({"node": "src", "dst": "node"})).withColumnRenamed("node", "dst")
    assert edges.schema["src"].dataType.simpleString() == "bigint"
    assert {tuple(r) for r in named.select("src", "label", "dst").collect()} == {tuple(r) for r in text.edges.collect()}
    assert views.numbered_supply(spark, SF, most=5) is None


def test_queries_over_longs(spark, text):
    full = refine.full_sweep(text, "dual")
    run = graph_queries.run(spark, SF, "supply", "dual", "full")
    assert run.names is not None
    assert [(r["blocks"], r["singletons"]) for r in run.rounds] == [(r["blocks"], r["singletons"]) for r in full.rounds]
    assert partition(run) == partition(full)


def test_twins_stand_for_each_other(spark):
    rows = [(f"c{i}", "p", x) for i in range(4) for x in ("a", "b")] + [("d", "p", "a"), ("a", "q", "z"), ("b", "q", "z"), ("c9", "p", "b"), ("e1", "p", "h"), ("e2", "p", "h"), ("e3", "p", "h")]
    g = graphs.from_edges(spark.createDataFrame(rows, "src string, label string, dst string")).committed()
    f = twins.fold(g.edges, most=0.9)
    assert {(r.node, r.rep) for r in f.members.collect()} >= {(f"c{i}", "c0") for i in range(4)} | {("e2", "e1")}
    full, folded = refine.full_sweep(g, "dual"), refine.full_sweep(f.graph, "dual", None, f.several)
    assert [(r["blocks"], r["singletons"]) for r in folded.rounds] == [(r["blocks"], r["singletons"]) for r in full.rounds]
    assert twins.fold(g.edges, most=0.1).members is None
    held = refine.full_sweep(g, "dual", refine.Config(resident=True))
    assert partition(held) == partition(full) and held.rounds[-1]["singletons"] == full.rounds[-1]["singletons"]
