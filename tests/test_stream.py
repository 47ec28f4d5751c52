"""Streams against their batch twins."""

import uuid

import pytest
from blockfold.operators import refine, summary
from blockfold.sources import graph as graphs
from blockfold.sources import views
from blockfold.streaming import stream
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("edges"))
    e = spark.read.parquet(f"{SF}/events.parquet").orderBy("ts").limit(300)
    rows = e.select(F.concat(F.lit("user/"), "user_id").alias("src"), F.col("event_type").alias("label"), F.concat(F.lit("day/"), F.to_date("ts")).alias("dst"), "ts")
    rows.repartition(3).write.mode("overwrite").parquet(path)
    return path


def drained(df, mode="append"):
    name = f"q{uuid.uuid4().hex}"
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    q.stop()
    return df.sparkSession.table(name)


def test_windows_and_state(spark, folder):
    batch = spark.read.parquet(folder)
    got = drained(stream.windowed_edges(stream.edge_stream(spark, folder), "1 day", delay="400 days"), "complete")
    want = batch.groupBy(F.window("ts", "1 day").start.alias("start"), "label").agg(F.count("*").alias("edges"))
    assert got.exceptAll(want).count() == 0 == want.exceptAll(got).count()
    last = drained(stream.running_degrees(stream.edge_stream(spark, folder)), "update").groupBy("src").agg(F.max("edges").alias("edges"))
    assert last.exceptAll(batch.groupBy("src").agg(F.count("*").alias("edges"))).count() == 0
    once = drained(stream.dedup_edges(stream.edge_stream(spark, folder), "400 days"))
    assert once.count() == batch.select("src", "label", "dst").distinct().count()


def test_joins(spark, folder):
    batch = spark.read.parquet(folder)
    kinds = batch.select(F.col("src").alias("node")).distinct().withColumn("kind", F.lit("user"))
    assert drained(stream.with_kinds(stream.edge_stream(spark, folder), kinds)).where("kind = 'user'").count() == batch.count()
    of = lambda df, label: df.where(F.col("label") == label)
    s = lambda: stream.edge_stream(spark, folder)
    got = drained(stream.followed_by(of(s(), "click"), of(s(), "purchase"), "2 days", "400 days")).count()
    a, b = of(batch, "click").alias("a"), of(batch, "purchase").alias("b")
    assert got == a.join(b, F.expr("a.src = b.src and b.ts >= a.ts and b.ts <= a.ts + interval 2 days")).count()


def test_summary_per_window(spark, folder):
    got = []
    run = stream.summarise_windows(None, "3650 days", lambda df: got.append(df.collect()))
    q = stream.edge_stream(spark, folder).writeStream.foreachBatch(run).trigger(availableNow=True).start()
    q.awaitTermination(120)
    g = graphs.from_edges(spark.read.parquet(folder)).committed()
    want = summary.as_rows(summary.build(g, "dual")).collect()
    starts = {r.start for rows in got for r in rows}
    if len(starts) == 1 and len(got) == 1:
        assert sorted(map(str, (tuple(r)[:4] for r in got[0]))) == sorted(map(str, (tuple(r) for r in want)))


def test_refresh_of_first_rounds(spark):
    g = views.graph(spark, SF, "dialogue").committed()
    added = spark.createDataFrame([("turn/0/0", "extra", "role/user"), ("turn/0/1", "extra", "new/1")], "src string, label string, dst string")
    now = stream.refreshed(g, added, stream.states(g, 3), "dual")
    whole = graphs.from_edges(g.edges.unionByName(added)).committed()
    for mine, want in zip(now, stream.states(whole, 3), strict=True):
        assert mine.exceptAll(want).count() == 0 and mine.count() == want.count()
    assert refine.full_sweep(whole, "dual", refine.Config(max_rounds=3)).rounds[-1]["round"] == 3


def test_late_rows_are_counted(spark, tmp_path):
    import datetime as dt

    path, schema = f"{tmp_path}/late", "src string, label string, dst string, ts timestamp"
    for i, days in enumerate(([10], [20, 21], [1, 2, 22])):  # two rows of the last batch lie behind the watermark
        spark.createDataFrame([("a", "p", f"b{d}", dt.datetime(2024, 1, d)) for d in days], schema).coalesce(1).write.mode("append").parquet(f"{path}")
        if i == 0:
            q = stream.windowed_edges(stream.edge_stream(spark, path), "1 day", delay="1 day").writeStream.format("memory").queryName(f"late{uuid.uuid4().hex}").outputMode("update").start()
        q.processAllAvailable()
    assert stream.late_rows(q) == 2
    q.stop()
