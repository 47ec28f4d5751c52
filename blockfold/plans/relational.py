"""The operators around the methods: scans, filters, joins, aggregates, windows, sets, functions.

Each query stands beside the SQL that states its result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import udfs
from ..operators import measures
from ..sources.graph import read_table as t
from . import oracle as o
from .graph_queries import extents, graph


def filter_edges(edges: DataFrame, labels: list[str] | None = None, like: str | None = None, between: tuple[str, str] | None = None) -> DataFrame:
    """Edges by label list, label pattern, and source range."""
    if labels is not None:
        edges = edges.where(F.col("label").isin(labels))
    if like is not None:
        edges = edges.where(F.col("label").like(like))
    if between is not None:
        edges = edges.where(F.col("src").between(*between))
    return edges


def induced(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Edges with both ends among ``nodes``."""
    by = lambda end: nodes.select(F.col("node").alias(end))
    return edges.join(by("src"), "src", "left_semi").join(by("dst"), "dst", "left_semi").select("src", "label", "dst")


def as_of(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, value: str) -> DataFrame:
    """Each left row with the last ``value`` of its key at or before its time: one union, one window, no range join."""
    a = left.withColumns({"at__": F.col(left_time), "side__": F.lit(1), "v__": F.lit(None).cast(right.schema[value].dataType)})
    b = right.select(key, F.col(right_time).alias("at__"), F.lit(0).alias("side__"), F.col(value).alias("v__"))
    both = a.unionByName(b, allowMissingColumns=True)
    order = W.partitionBy(key).orderBy("at__", "side__").rowsBetween(W.unboundedPreceding, W.currentRow)
    return both.withColumn(value, F.last("v__", ignorenulls=True).over(order)).where("side__ = 1").drop("at__", "side__", "v__")


def overlapping(spans: DataFrame, key: str, low: str, high: str, width: int) -> DataFrame:
    """Pairs of spans of one key that overlap: met by bucket of ``width``, kept in the first bucket they share."""
    cell = F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width)))
    s = spans.withColumn("cell", cell)
    a = s.select(key, "cell", *[F.col(c).alias(f"a_{c}") for c in ("id", low, high)])
    b = s.select(key, "cell", *[F.col(c).alias(f"b_{c}") for c in ("id", low, high)])
    met = a.join(b, [key, "cell"]).where((F.col("a_id") < F.col("b_id")) & (F.col(f"a_{low}") <= F.col(f"b_{high}")) & (F.col(f"b_{low}") <= F.col(f"a_{high}")))
    return met.where(F.col("cell") == F.floor(F.greatest(f"a_{low}", f"b_{low}") / width)).select(key, "a_id", "b_id")


def build() -> tuple[dict, dict]:
    q, s = {}, {}

    def add(name, make, text=None):
        q[name] = make
        if text:
            s[name] = text

    e = lambda spark, d, v="dialogue": graph(spark, d, v).edges
    on = lambda text, v="dialogue": o.sql(o.graph_ctes(v), text)
    add("scan_prune", lambda spark, d: t(spark, d, "lineitem", ["l_orderkey", "l_quantity"]).where("l_quantity >= 45"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity >= 45")
    add("filter_labels", lambda spark, d: filter_edges(e(spark, d), ["role"]), on("SELECT * FROM e WHERE label IN ('role')"))
    add("filter_like", lambda spark, d: filter_edges(e(spark, d, "catalog"), like="contains:%"), on("SELECT * FROM e WHERE label LIKE 'contains:%'", "catalog"))
    add("filter_range", lambda spark, d: filter_edges(e(spark, d), between=("turn/1", "turn/2")), on("SELECT * FROM e WHERE src BETWEEN 'turn/1' AND 'turn/2'"))
    add("filter_regex", lambda spark, d: e(spark, d).where(F.col("dst").rlike("^role/(user|system)$")), on("SELECT * FROM e WHERE regexp_matches(dst, '^role/(user|system)$')"))
    add("label_values", lambda spark, d: t(spark, d, "customer").select("c_custkey", F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal") < 5000, "low").otherwise("high").alias("standing")), "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'low' ELSE 'high' END AS standing FROM customer")
    add("induced_subgraph", lambda spark, d: induced(e(spark, d), graph(spark, d, "dialogue").nodes.where("node like 'turn/1%'")), on("SELECT * FROM e WHERE src LIKE 'turn/1%' AND dst LIKE 'turn/1%'"))
    add("reverse_graph", lambda spark, d: e(spark, d).select(F.col("dst").alias("src"), "label", F.col("src").alias("dst")), on("SELECT dst AS src, label, src AS dst FROM e"))

    joined = "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey"
    cust = lambda spark, d: t(spark, d, "customer", ["c_custkey", "c_mktsegment"]).withColumnRenamed("c_custkey", "o_custkey")
    for hint in ("merge", "shuffle_hash"):
        add(f"join_inner_{hint}", lambda spark, d, h=hint: t(spark, d, "orders", ["o_orderkey", "o_custkey"]).join(cust(spark, d).hint(h), "o_custkey").select("o_orderkey", "c_mktsegment"), joined)
    add("join_broadcast", lambda spark, d: t(spark, d, "nation").join(F.broadcast(t(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name"), "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
    add("join_left", lambda spark, d: t(spark, d, "orders", ["o_orderkey"]).join(t(spark, d, "lineitem", ["l_orderkey"]).groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.count("*").alias("items")), "o_orderkey", "left").select("o_orderkey", F.coalesce("items", F.lit(0)).alias("items")), "SELECT o_orderkey, coalesce(n, 0) AS items FROM orders LEFT JOIN (SELECT l_orderkey, count(*) n FROM lineitem GROUP BY 1) l ON l_orderkey = o_orderkey")
    add("roots", lambda spark, d: graph(spark, d, "dialogue").nodes.join(e(spark, d).select(F.col("dst").alias("node")), "node", "left_anti"), on("SELECT node FROM n WHERE node NOT IN (SELECT dst FROM e)"))
    add("leaves", lambda spark, d: graph(spark, d, "dialogue").nodes.join(e(spark, d).select(F.col("src").alias("node")), "node", "left_anti"), on("SELECT node FROM n WHERE node NOT IN (SELECT src FROM e)"))
    add("two_hop", lambda spark, d: e(spark, d).alias("a").join(e(spark, d).alias("b"), F.col("a.dst") == F.col("b.src")).select(F.col("a.src").alias("src"), F.col("b.dst").alias("dst")).distinct(), on("SELECT DISTINCT a.src, b.dst FROM e a JOIN e b ON a.dst = b.src"))
    add("pairs_theta", lambda spark, d: t(spark, d, "nation").alias("a").join(t(spark, d, "nation").alias("b"), F.expr("a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b")), "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
    add("range_interval", lambda spark, d: t(spark, d, "part", ["p_partkey", "p_size"]).join(F.broadcast(spark.range(0, 5).select((F.col("id") * 10 + 1).alias("low"), (F.col("id") * 10 + 10).alias("high"), F.col("id").alias("interval"))), F.col("p_size").between(F.col("low"), F.col("high"))).groupBy("interval").agg(F.count("*").alias("parts")), "SELECT i AS interval, count(*) AS parts FROM part JOIN (SELECT CAST(range AS BIGINT) AS i FROM range(5)) r ON p_size BETWEEN i * 10 + 1 AND i * 10 + 10 GROUP BY i")

    def asof(spark, d):
        ev = t(spark, d, "events", ["event_id", "user_id", "ts"])
        buys = t(spark, d, "events", ["event_id", "user_id", "ts", "event_type"]).where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("last_purchase"))
        return as_of(ev, buys, "user_id", "ts", "ts", "last_purchase").select("event_id", "last_purchase")

    add("asof_purchase", asof, "SELECT e.event_id, p.last_purchase FROM events e ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS last_purchase FROM events WHERE event_type = 'purchase' GROUP BY user_id, ts) p ON e.user_id = p.user_id AND e.ts >= p.ts")

    def overlap(spark, d):
        ev = t(spark, d, "events").select(F.col("event_id").alias("id"), "event_type", F.unix_timestamp("ts").alias("low"), (F.unix_timestamp("ts") + 600).alias("high"))
        return overlapping(ev, "event_type", "low", "high", 1200).groupBy("event_type").agg(F.count("*").alias("pairs"))

    add("interval_overlap", overlap, "WITH x AS (SELECT event_id AS id, event_type, CAST(floor(epoch(ts)) AS BIGINT) AS low, CAST(floor(epoch(ts)) AS BIGINT) + 600 AS high FROM events) SELECT a.event_type, count(*) AS pairs FROM x a JOIN x b ON a.event_type = b.event_type AND a.id < b.id AND a.low <= b.high AND b.low <= a.high GROUP BY a.event_type")
    add("join_nullsafe", lambda spark, d: t(spark, d, "documents", ["doc_id"]).join(t(spark, d, "labels", ["doc_id", "quality"]), "doc_id", "left").groupBy("quality").agg(F.count("*").alias("docs")).alias("a").join(spark.createDataFrame([(None, "none"), (0, "bad"), (1, "good")], "quality int, name string").alias("b"), F.col("a.quality").eqNullSafe(F.col("b.quality"))).select("name", "docs"), "SELECT CASE WHEN quality IS NULL THEN 'none' WHEN quality = 0 THEN 'bad' ELSE 'good' END AS name, count(*) AS docs FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id GROUP BY 1")

    add("degree_catalog", lambda spark, d: measures.degrees(e(spark, d, "catalog")), on("SELECT node, (SELECT count(*) FROM e WHERE src = node) AS out_degree, (SELECT count(*) FROM e WHERE dst = node) AS in_degree FROM n", "catalog"))
    add("labels_per_node", lambda spark, d: e(spark, d, "catalog").groupBy("src").agg(F.countDistinct("label").alias("labels"), F.countDistinct("dst").alias("targets")), on("SELECT src, count(DISTINCT label) AS labels, count(DISTINCT dst) AS targets FROM e GROUP BY src", "catalog"))
    add("label_sets", lambda spark, d: e(spark, d, "catalog").groupBy("src").agg(F.array_join(F.array_sort(F.collect_set("label")), ",").alias("labels")), on("SELECT src, string_agg(DISTINCT label, ',' ORDER BY label) AS labels FROM e GROUP BY src", "catalog"))
    add("bit_aggregates", lambda spark, d: t(spark, d, "orders").groupBy("o_orderstatus").agg(F.bit_xor("o_orderkey").alias("x"), F.bit_or("o_orderkey").alias("o"), F.bit_and("o_orderkey").alias("a")), "SELECT o_orderstatus, bit_xor(o_orderkey) AS x, bit_or(o_orderkey) AS o, bit_and(o_orderkey) AS a FROM orders GROUP BY o_orderstatus")
    kinds = lambda spark, d: extents(spark, d, "dialogue", "dual").groupBy("block").agg(F.count("*").alias("size"), F.min(F.substring_index("node", "/", 1)).alias("kind")).withColumn("alone", F.when(F.col("size") == 1, "yes").otherwise("no"))
    ksql = [*o.partition_ctes("dialogue", "dual"), "b AS (SELECT block, count(*) AS size, min(split_part(node, '/', 1)) AS kind, CASE WHEN count(*) = 1 THEN 'yes' ELSE 'no' END AS alone FROM p GROUP BY block)"]
    agg = "count(*) AS blocks, CAST(sum(size) AS BIGINT) AS nodes"
    add("stats_cube", lambda spark, d: kinds(spark, d).cube("kind", "alone").agg(F.count("*").alias("blocks"), F.sum("size").alias("nodes")), o.sql(ksql, f"SELECT kind, alone, {agg} FROM b GROUP BY CUBE (kind, alone)"))
    add("stats_rollup", lambda spark, d: kinds(spark, d).rollup("kind", "alone").agg(F.count("*").alias("blocks"), F.sum("size").alias("nodes")), o.sql(ksql, f"SELECT kind, alone, {agg} FROM b GROUP BY ROLLUP (kind, alone)"))
    add("stats_gsets", lambda spark, d: kinds(spark, d).groupingSets([["kind"], ["alone"]], "kind", "alone").agg(F.count("*").alias("blocks"), F.sum("size").alias("nodes")), o.sql(ksql, f"SELECT kind, alone, {agg} FROM b GROUP BY GROUPING SETS ((kind), (alone))"))
    add("label_pivot", lambda spark, d: t(spark, d, "orders").groupBy("o_orderstatus").pivot("o_orderpriority", ["1-URGENT", "2-HIGH"]).count().select("o_orderstatus", F.coalesce("1-URGENT", F.lit(0)).alias("urgent"), F.coalesce("2-HIGH", F.lit(0)).alias("high")), "SELECT o_orderstatus, count(*) FILTER (WHERE o_orderpriority = '1-URGENT') AS urgent, count(*) FILTER (WHERE o_orderpriority = '2-HIGH') AS high FROM orders GROUP BY 1")
    add("approx_counts", lambda spark, d: e(spark, d, "catalog").agg(F.approx_count_distinct("src").alias("sources"), F.percentile_approx(F.length("src"), 0.5).alias("middle")))
    add("extent_stats", lambda spark, d: kinds(spark, d).groupBy("kind").agg(F.min("size").alias("least"), F.max("size").alias("most"), F.round(F.avg("size"), 6).alias("mean"), F.max_by("block", F.struct("size", "block")).alias("largest"), F.count_if(F.col("size") == 1).alias("lone")), o.sql(ksql, "SELECT kind, min(size) AS least, max(size) AS most, round(avg(size), 6) AS mean, arg_max(block, (size, block)) AS largest, count(*) FILTER (WHERE size = 1) AS lone FROM b GROUP BY kind"))

    ranks = "row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt"
    add("rank_blocks", lambda spark, d: kinds(spark, d).withColumn("kind", F.col("kind")).selectExpr("kind", "block", *[x.replace("OVER w", "OVER (PARTITION BY kind ORDER BY size DESC, block)") for x in ranks.split(", ")]), o.sql(ksql, f"SELECT kind, block, {ranks} FROM b WINDOW w AS (PARTITION BY kind ORDER BY size DESC, block)"))
    add("running_blocks", lambda spark, d: kinds(spark, d).select("kind", "block", F.sum("size").over(W.partitionBy("kind").orderBy("block").rowsBetween(-2, 0)).alias("moving"), F.sum("size").over(W.partitionBy("kind").orderBy("block").rowsBetween(W.unboundedPreceding, 0)).alias("running")), o.sql(ksql, "SELECT kind, block, CAST(sum(size) OVER (PARTITION BY kind ORDER BY block ROWS 2 PRECEDING) AS BIGINT) AS moving, CAST(sum(size) OVER (PARTITION BY kind ORDER BY block ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM b"))
    add("topk_blocks", lambda spark, d: kinds(spark, d).orderBy(F.col("size").desc(), "block").limit(5).select("block", "size"), o.sql(ksql, "SELECT block, size FROM b ORDER BY size DESC, block LIMIT 5"))
    ends = lambda spark, d, c: e(spark, d).select(F.col(c).alias("node"))
    for name, f, op in (("intersect", "intersect", "INTERSECT"), ("except", "subtract", "EXCEPT"), ("except_all", "exceptAll", "EXCEPT ALL"), ("intersect_all", "intersectAll", "INTERSECT ALL")):
        add(f"setop_{name}", lambda spark, d, f=f: getattr(ends(spark, d, "src"), f)(ends(spark, d, "dst")), on(f"SELECT src AS node FROM e {op} SELECT dst FROM e"))
    add("setop_union", lambda spark, d: ends(spark, d, "src").union(ends(spark, d, "dst")).distinct(), on("SELECT src AS node FROM e UNION SELECT dst FROM e"))

    add("fn_string", lambda spark, d: t(spark, d, "part").select("p_partkey", F.upper(F.substring("p_name", 1, 4)).alias("head"), F.length("p_name").alias("size"), F.regexp_replace("p_brand", "[^0-9]", "").alias("digits"), F.concat_ws("-", "p_type", "p_brand").alias("both"), F.split("p_name", " ")[0].alias("first")), "SELECT p_partkey, upper(substring(p_name, 1, 4)) AS head, CAST(length(p_name) AS INTEGER) AS size, regexp_replace(p_brand, '[^0-9]', '', 'g') AS digits, concat_ws('-', p_type, p_brand) AS both, split_part(p_name, ' ', 1) AS first FROM part")
    add("fn_date", lambda spark, d: t(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month_start"), F.datediff("o_orderdate", F.lit("1992-01-01")).alias("days")), "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month_start, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days FROM orders")
    add("fn_math", lambda spark, d: measures.degrees(e(spark, d, "catalog")).select("node", F.floor(F.log2(F.col("out_degree") + 1)).alias("bucket"), F.pmod("in_degree", F.lit(8)).alias("salt"), F.round(F.sqrt("in_degree"), 6).alias("root")), on("SELECT node, CAST(floor(log2(o + 1)) AS BIGINT) AS bucket, i % 8 AS salt, round(sqrt(i), 6) AS root FROM (SELECT node, (SELECT count(*) FROM e WHERE src = node) AS o, (SELECT count(*) FROM e WHERE dst = node) AS i FROM n) q", "catalog"))
    add("fn_array", lambda spark, d: t(spark, d, "pages").select("page_id", F.array_distinct(F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")).alias("h")).select("page_id", F.size("h").cast("long").alias("links"), F.size(F.filter("h", lambda x: F.length(x) > 5)).cast("long").alias("long_links")), "SELECT page_id, CAST(len(h) AS BIGINT) AS links, (SELECT count(*) FROM (SELECT unnest(h) AS x) u WHERE length(x) > 5) AS long_links FROM (SELECT page_id, list_distinct(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS h FROM pages) q")
    add("fn_map", lambda spark, d: e(spark, d, "catalog").groupBy("src", "label").agg(F.count("*").alias("c")).groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("label", "c"))).alias("m")).select("src", F.size("m").cast("long").alias("labels"), F.coalesce(F.try_element_at("m", F.lit("placed_by")), F.lit(0)).alias("placed")), on("SELECT src, count(DISTINCT label) AS labels, count(*) FILTER (WHERE label = 'placed_by') AS placed FROM e GROUP BY src", "catalog"))
    add("fn_json", lambda spark, d: t(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k")), "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
    add("fn_md5", lambda spark, d: e(spark, d).select("src", F.md5("src").alias("m"), F.sha2("src", 256).alias("s")).distinct(), on("SELECT DISTINCT src, md5(src) AS m, sha256(src) AS s FROM e"))
    add("udf_url", lambda spark, d: t(spark, d, "pages").select("page_id", udfs.normalise_url(F.col("url")).alias("url")), "SELECT page_id, lower(regexp_extract(url, '^([a-z]+://[^/]*)', 1)) || regexp_replace(regexp_extract(url, '^[a-z]+://[^/]*([^?#]*)', 1), '/$', '') AS url FROM pages")
    add("udtf_links", lambda spark, d: udfs.links(spark, t(spark, d, "pages")), "SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages")
    add("udaf_reference", lambda spark, d: udfs.per_group_reference(e(spark, d).where("label = 'next'").withColumn("grp", F.split("src", "/")[1])), on("SELECT split_part(src, '/', 2) AS grp, count(DISTINCT src) + 1 AS blocks FROM e WHERE label = 'next' GROUP BY 1"))
    add("sql_text", lambda spark, d: spark.sql("SELECT label, count(*) AS edges FROM {e} WHERE label <> :skip GROUP BY label", args={"skip": "role"}, e=e(spark, d)), on("SELECT label, count(*) AS edges FROM e WHERE label <> 'role' GROUP BY label"))
    add("unpivot_edges", lambda spark, d: t(spark, d, "part", ["p_partkey", "p_brand", "p_type"]).unpivot("p_partkey", ["p_brand", "p_type"], "label", "value"), "SELECT p_partkey, 'p_brand' AS label, p_brand AS value FROM part UNION ALL SELECT p_partkey, 'p_type', p_type FROM part")
    add("sample_nodes", lambda spark, d: graph(spark, d, "catalog").nodes.sample(0.1, 7))

    def nulls(spark, d):
        from ..sources.graph import rejected

        after = F.lead("event_id").over(W.partitionBy("user_id").orderBy("ts", "event_id"))  # null behind a user's last event
        return rejected(t(spark, d, "events", ["event_id", "ts", "user_id"]).select(F.col("event_id").alias("src"), F.lit("").alias("label"), after.alias("dst")))

    add("null_policy", nulls, "SELECT count(*) AS rows, count(*) FILTER (WHERE event_id IS NULL OR nxt IS NULL) AS rejected FROM (SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) q")

    ts = lambda spark, d: t(spark, d, "events")
    fmt = lambda c: F.date_format(c, "yyyy-MM-dd HH:mm:ss")
    add("win_tumbling", lambda spark, d: ts(spark, d).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("edges")).select(fmt("w.start").alias("start"), "event_type", "edges"), "SELECT strftime(time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01'), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS edges FROM events GROUP BY 1, 2")
    add("win_sliding", lambda spark, d: ts(spark, d).groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("edges")).select(fmt("w.start").alias("start"), "edges"), "SELECT strftime(b - INTERVAL 1 DAY * k, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS edges FROM (SELECT time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') AS b FROM events) q, (VALUES (0), (1)) v(k) GROUP BY 1")
    add("win_session", lambda spark, d: ts(spark, d).groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("edges")).select("user_id", fmt("w.start").alias("start"), "edges"), "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS edges FROM (SELECT *, sum(n) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS n FROM events) a) b GROUP BY user_id, g")
    return q, s
