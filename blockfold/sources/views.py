"""Graph views over the given tables.  Node ids are ``kind/key``."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..shipping import ship
from ..operators.state import commit
from .graph import EdgeGraph, accepted, from_edges, ranked, read_table


def _id(kind: str, key: str | Column) -> Column:
    return F.concat(F.lit(f"{kind}/"), (F.col(key) if isinstance(key, str) else key).cast("string"))


def _rule(df: DataFrame, src: Column, label: str | Column, dst: Column) -> DataFrame:
    return df.select(src.alias("src"), (F.lit(label) if isinstance(label, str) else label).alias("label"), dst.alias("dst"))


def _valued(df: DataFrame, kind: str, key: str, attribute: str, column: str, plain: bool = False) -> DataFrame:
    label = F.lit(attribute) if plain else F.concat(F.lit(f"{attribute}:"), F.col(column))
    return _rule(df, _id(kind, key), label, _id(attribute, column))


def _union(rules: list[DataFrame]) -> DataFrame:
    out = rules[0]
    for r in rules[1:]:
        out = out.unionByName(r)
    return out


def _keys_and_attributes(spark: SparkSession, d: str, plain: bool) -> list[DataFrame]:
    t = lambda name: read_table(spark, d, name)
    nation, region = t("nation"), t("region").select("r_regionkey", "r_name")
    placed = nation.join(F.broadcast(region), nation.n_regionkey == region.r_regionkey)  # five regions
    return [
        _rule(t("customer"), _id("customer", "c_custkey"), "in_nation", _id("nation", "c_nationkey")),
        _rule(t("supplier"), _id("supplier", "s_suppkey"), "in_nation", _id("nation", "s_nationkey")),
        _rule(placed, _id("nation", "n_nationkey"), F.lit("in_region") if plain else F.concat(F.lit("in_region:"), F.col("r_name")), _id("region", "n_regionkey")),
        _valued(t("customer"), "customer", "c_custkey", "segment", "c_mktsegment", plain),
        _rule(t("orders"), _id("order", "o_orderkey"), "placed_by", _id("customer", "o_custkey")),
        _valued(t("orders"), "order", "o_orderkey", "status", "o_orderstatus", plain),
        _valued(t("orders"), "order", "o_orderkey", "priority", "o_orderpriority", plain),
        _valued(t("part"), "part", "p_partkey", "brand", "p_brand", plain),
        _valued(t("part"), "part", "p_partkey", "type", "p_type", plain),
    ]


def catalog(spark: SparkSession, d: str) -> DataFrame:
    large = read_table(spark, d, "lineitem").where("l_quantity >= 40")
    flags = F.concat(F.lit("contains:"), F.col("l_returnflag"), F.col("l_linestatus"))
    return _union([*_keys_and_attributes(spark, d, False), _rule(large, _id("order", "l_orderkey"), flags, _id("part", "l_partkey")), _rule(large, _id("part", "l_partkey"), "supplied_by", _id("supplier", "l_suppkey"))])


def supply(spark: SparkSession, d: str) -> DataFrame:
    t = lambda name: read_table(spark, d, name)
    return _supply(t, t("part"), _id)


def _supply(t: Callable, part: DataFrame, _id: Callable) -> DataFrame:
    line = t("lineitem")
    return _union(
        [
            _rule(t("orders"), _id("order", "o_orderkey"), "placed_by", _id("customer", "o_custkey")),
            _rule(t("customer"), _id("customer", "c_custkey"), "in_nation", _id("nation", "c_nationkey")),
            _rule(t("supplier"), _id("supplier", "s_suppkey"), "in_nation", _id("nation", "s_nationkey")),
            _rule(t("nation"), _id("nation", "n_nationkey"), "in_region", _id("region", "n_regionkey")),
            _rule(line, _id("order", "l_orderkey"), "contains", _id("part", "l_partkey")),
            _rule(line, _id("order", "l_orderkey"), "shipped_by", _id("supplier", "l_suppkey")),
            _rule(part, _id("part", "p_partkey"), "brand", _id("brand", "p_brand")),
            _rule(part, _id("part", "p_partkey"), "type", _id("type", "p_type")),
        ]
    )


_KINDS = ("order", "customer", "supplier", "part", "nation", "region", "brand", "type")
_KEYS = {"orders": ("o_orderkey", "o_custkey"), "customer": ("c_custkey", "c_nationkey"), "supplier": ("s_suppkey", "s_nationkey"), "nation": ("n_nationkey", "n_regionkey"), "lineitem": ("l_orderkey", "l_partkey", "l_suppkey"), "part": ("p_partkey",)}


def numbered_supply(spark: SparkSession, d: str, most: int = 1 << 60) -> tuple[DataFrame, Callable[[DataFrame], DataFrame]] | None:
    """The supply view's edges over longs, key * 8 + kind, and what puts names in the place of ids in ``node``; None where a key is no integer below ``most``.

    A long is made from its key and tells it again, so no dictionary of nodes is sorted or
    joined; only brands and types, whose keys are texts, are ranked.
    """
    tables = {name: read_table(spark, d, name) for name in _KEYS}
    whole = ("tinyint", "smallint", "int", "bigint")
    for name, keys in _KEYS.items():
        if any(tables[name].schema[k].dataType.simpleString() not in whole for k in keys):
            return None
        ends = tables[name].agg(*[f(F.col(k).cast("long")) for k in keys for f in (F.min, F.max)]).first()
        if any(x is not None and not -most < x < most for x in ends):
            return None
    part, texts = tables["part"].select("p_partkey", "p_brand", "p_type"), None
    for kind in ("brand", "type"):
        column, no = f"p_{kind}", _KINDS.index(kind)
        values = ranked(part.select(F.col(column).alias("node")).where("node is not null").distinct())
        part = part.join(values.select(F.col("node").alias(column), F.col("node_id").alias("rank__")), column, "left").drop(column).withColumnRenamed("rank__", column)
        named = values.select((F.col("node_id") * 8 + no).alias("node"), _id(kind, "node").alias("text"))
        texts = named if texts is None else texts.unionByName(named)
    number = lambda kind, key: F.col(key).cast("long") * 8 + _KINDS.index(kind)
    edges = commit(accepted(_supply(tables.__getitem__, part, number)))

    def names(rows: DataFrame) -> DataFrame:
        kind, key = F.pmod("node", F.lit(8)), F.shiftright("node", 3).cast("string")
        prefix = F.element_at(F.array(*[F.lit(f"{k}/") for k in _KINDS]), (kind + 1).cast("int"))
        out = rows.join(texts, "node", "left").withColumn("node", F.coalesce("text", F.concat(prefix, key)))
        return out.select(*rows.columns)

    return edges, names


def _next_parts(spark: SparkSession, d: str, least: float | None) -> DataFrame:
    line = read_table(spark, d, "lineitem")
    line = line if least is None else line.where(F.col("l_quantity") >= least)
    order = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    after = line.select("l_partkey", F.lead("l_partkey").over(order).alias("after")).where("after is not null and after <> l_partkey")
    return _rule(after, _id("part", "l_partkey"), "", _id("part", "after"))


def follower(spark: SparkSession, d: str) -> DataFrame:
    return _next_parts(spark, d, 38)


def copurchase(spark: SparkSession, d: str) -> DataFrame:
    return _next_parts(spark, d, None)


def entity(spark: SparkSession, d: str) -> DataFrame:
    return _union(_keys_and_attributes(spark, d, True))


def dialogue(spark: SparkSession, d: str) -> DataFrame:
    turns = read_table(spark, d, "conversations", ["conv_id", "turn", "role"])
    turn = F.concat_ws("/", F.lit("turn"), F.col("conv_id").cast("string"), F.col("turn").cast("string"))
    known = turns.select("conv_id", "turn").distinct()
    after = known.join(known.select("conv_id", (F.col("turn") - 1).alias("turn")), ["conv_id", "turn"], "left_semi")
    onward = F.concat_ws("/", F.lit("turn"), F.col("conv_id").cast("string"), (F.col("turn") + 1).cast("string"))
    return _union([_rule(turns, turn, "role", _id("role", "role")), _rule(after, turn, "next", onward)])


def eventchain(spark: SparkSession, d: str) -> DataFrame:
    events = read_table(spark, d, "events", ["event_id", "ts", "user_id", "event_type"])
    after = F.lead("event_id").over(W.partitionBy("user_id").orderBy("ts", "event_id"))
    return _rule(events.withColumn("after", after).where("after is not null"), _id("event", "event_id"), F.col("event_type"), _id("event", "after"))


def weblinks(spark: SparkSession, d: str) -> DataFrame:
    pages = read_table(spark, d, "pages", ["page_id", "url", "html"])
    links = pages.select("page_id", F.explode(F.array_distinct(F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)"))).alias("href"))
    host, lang = F.regexp_extract("url", r"://([^/]*)", 1), F.regexp_extract("html", r'lang="([^"]*)"', 1)
    return _union(
        [
            _rule(links, _id("page", "page_id"), "href", _id("path", "href")),
            _rule(pages, _id("page", "page_id"), "host", _id("host", host)),
            _rule(pages.where(F.col("html").rlike('lang="')), _id("page", "page_id"), "lang", _id("lang", lang)),
        ]
    )


def userjourney(spark: SparkSession, d: str) -> DataFrame:
    events = read_table(spark, d, "events", ["ts", "user_id", "event_type"])
    return _rule(events, _id("user", "user_id"), F.col("event_type"), _id("day", F.date_format("ts", "yyyy-MM-dd")))


def corpus(spark: SparkSession, d: str) -> DataFrame:
    docs, labels = read_table(spark, d, "documents", ["doc_id", "lang", "source"]), read_table(spark, d, "labels", ["doc_id", "quality", "toxic"])
    rule = lambda df, c: _rule(df, _id("doc", "doc_id"), c, _id(c, c))
    return _union([rule(docs, "lang"), rule(docs, "source"), rule(labels, "quality"), rule(labels, "toxic")])


def _nearest(k: int) -> Callable:
    """Per cell of the grid: its queries' k best among its candidates, ties to the smaller id."""

    def best_of(q, q_ids, x, ids, best):
        rough = q @ x.T
        rough[q_ids[:, None] == ids[None, :]] = -np.inf
        # The product only chooses; what is within its error of the k-th best is summed again in one order.
        least = np.partition(rough, -k, axis=1)[:, -k] if rough.shape[1] > k else np.full(len(q), -np.inf)
        least = np.maximum(least, [b[1][-1] if len(b[1]) == k else -np.inf for b in best]) - 1e-9
        for i in range(len(q)):
            at = np.flatnonzero((rough[i] >= least[i]) & (rough[i] > -np.inf))
            if len(at):
                v = np.concatenate([best[i][0], ids[at]])
                c = np.concatenate([best[i][1], np.cumsum(q[i] * x[at], axis=1)[:, -1]])
                order = np.lexsort((v, -c))[:k]
                best[i] = (v[order], c[order])

    def run(batches):
        cell, q, q_ids, best = None, None, None, []

        def found():
            sizes = [len(v) for v, _ in best]
            return pa.RecordBatch.from_pydict({"a": pa.array(np.repeat(q_ids, sizes)), "b": pa.array(np.concatenate([v for v, _ in best])), "cos": pa.array(np.concatenate([c for _, c in best]))})

        for batch in batches:
            keys = np.stack([np.asarray(batch.column(c)).astype(np.int64) for c in ("d", "g", "h", "role")], axis=1)
            ids = np.asarray(batch.column("id"))
            cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1).tolist(), len(keys)]
            for a, b in ((s, e) for m, n in zip(cuts, cuts[1:], strict=False) for s in range(m, n, 1024) for e in [min(n, s + 1024)]):
                if tuple(keys[a, :3]) != cell:
                    if best:
                        yield found()
                    cell, q, q_ids, best = tuple(keys[a, :3]), None, None, []
                x = batch.column("u").slice(a, b - a).flatten().to_numpy().reshape(b - a, keys[a, 0])
                if keys[a, 3] == 0:
                    q, q_ids = (x, ids[a:b]) if q is None else (np.concatenate([q, x]), np.concatenate([q_ids, ids[a:b]]))
                    best += [(np.zeros(0, np.int64), np.zeros(0))] * (b - a)
                elif q is not None:
                    best_of(q, q_ids, x, ids[a:b], best)
        if best:
            yield found()

    return run


def embedneighbours(spark: SparkSession, d: str, k: int = 5, shard_rows: int = 8192, group_rows: int = 2048) -> DataFrame:
    """The k nearest vectors by cosine, exact: every vector is compared with all others of its length.

    Candidates are dealt to shards, vectors as queries to groups; each group visits every
    shard and the k best of each cell are merged.  Work grows with the square of the rows.
    A vector that is null or zero, or holds a null or a component that is not finite, has no
    cosine and takes no part, nor does a row without id.
    """
    ship(spark)
    v = read_table(spark, d, "embeddings", ["vec_id", "embedding"]).where("vec_id is not null and embedding is not null")
    v = v.select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").cast("array<double>").alias("v"))
    v = v.where(F.forall("v", lambda x: F.coalesce(F.abs(x) < float("inf"), F.lit(False))))
    v = v.withColumn("norm", F.sqrt(F.aggregate("v", F.lit(0.0), lambda acc, x: acc + x * x))).where("norm > 0")
    unit = v.select("id", F.size("v").alias("d"), F.transform("v", lambda x: x / F.col("norm")).alias("u"))
    n = unit.count()
    shards, groups = max(1, -(-n // shard_rows)), max(1, -(-n // group_rows))
    dealt = lambda parts, salt: F.pmod(F.xxhash64("id", F.lit(salt)), F.lit(parts)).cast("int")
    every = lambda parts: F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))
    asked = unit.withColumn("g", dealt(groups, 0)).withColumn("h", every(shards)).withColumn("role", F.lit(0))
    given = unit.withColumn("h", dealt(shards, 1)).withColumn("g", every(groups)).withColumn("role", F.lit(1))
    cells = asked.unionByName(given).repartition("d", "g", "h").sortWithinPartitions("d", "g", "h", "role")
    near = cells.mapInArrow(_nearest(k), "a long, b long, cos double")
    best = near.withColumn("r", F.row_number().over(W.partitionBy("a").orderBy(F.col("cos").desc(), "b"))).where(F.col("r") <= k)
    return _rule(best, _id("vec", "a"), "", _id("vec", "b"))


VIEWS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (catalog, supply, follower, copurchase, entity, dialogue, eventchain, weblinks, userjourney, corpus, embedneighbours)
}


def graph(spark: SparkSession, d: str, view: str) -> EdgeGraph:
    return from_edges(VIEWS[view](spark, d))


def exclude(g: EdgeGraph, predicate: Column) -> EdgeGraph:
    """The graph without the nodes that meet ``predicate`` (over ``node``) and without their edges."""
    gone = g.nodes.where(predicate)
    by = lambda end: gone.select(F.col("node").alias(end))
    return EdgeGraph(g.nodes.join(gone, "node", "left_anti"), g.edges.join(by("src"), "src", "left_anti").join(by("dst"), "dst", "left_anti").select("src", "label", "dst"))
