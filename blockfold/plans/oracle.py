"""DuckDB texts that state results independently of the engine: no hashes, rounds unrolled.

A block's id is the smallest node of the group of equal (old block, ordered list of distinct
entries), so ids of both sides agree without sharing any code.
"""

from __future__ import annotations

ROUNDS = {"catalog": 6, "supply": 11, "follower": 10, "entity": 6, "dialogue": 9, "eventchain": 14, "userjourney": 4, "copurchase": 4, "weblinks": 4, "corpus": 4}

_ATTR = [
    "SELECT 'customer/' || c_custkey, 'in_nation', 'nation/' || c_nationkey FROM customer",
    "SELECT 'supplier/' || s_suppkey, 'in_nation', 'nation/' || s_nationkey FROM supplier",
    "SELECT 'nation/' || n_nationkey, 'in_region{:r_name}', 'region/' || n_regionkey FROM nation JOIN region ON n_regionkey = r_regionkey",
    "SELECT 'customer/' || c_custkey, 'segment{:c_mktsegment}', 'segment/' || c_mktsegment FROM customer",
    "SELECT 'order/' || o_orderkey, 'placed_by', 'customer/' || o_custkey FROM orders",
    "SELECT 'order/' || o_orderkey, 'status{:o_orderstatus}', 'status/' || o_orderstatus FROM orders",
    "SELECT 'order/' || o_orderkey, 'priority{:o_orderpriority}', 'priority/' || o_orderpriority FROM orders",
    "SELECT 'part/' || p_partkey, 'brand{:p_brand}', 'brand/' || p_brand FROM part",
    "SELECT 'part/' || p_partkey, 'type{:p_type}', 'type/' || p_type FROM part",
]


def _attributes(plain: bool) -> list[str]:
    out = []
    for rule in _ATTR:
        head, mark, rest = rule.partition("{:")
        if mark:
            column, _, tail = rest.partition("}'")
            rule = head + "'" + tail if plain else f"{head}:' || {column}{tail}"
        out.append(rule)
    return out


def _next_part(where: str) -> str:
    order = "PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice"
    return f"SELECT 'part/' || l_partkey, '', 'part/' || nxt FROM (SELECT l_partkey, lead(l_partkey) OVER ({order}) nxt FROM lineitem {where}) q WHERE nxt IS NOT NULL AND nxt <> l_partkey"


_RULES = {
    "catalog": [
        *_attributes(False),
        "SELECT 'order/' || l_orderkey, 'contains:' || l_returnflag || l_linestatus, 'part/' || l_partkey FROM lineitem WHERE l_quantity >= 40",
        "SELECT 'part/' || l_partkey, 'supplied_by', 'supplier/' || l_suppkey FROM lineitem WHERE l_quantity >= 40",
    ],
    "supply": [
        "SELECT 'order/' || o_orderkey, 'placed_by', 'customer/' || o_custkey FROM orders",
        "SELECT 'customer/' || c_custkey, 'in_nation', 'nation/' || c_nationkey FROM customer",
        "SELECT 'supplier/' || s_suppkey, 'in_nation', 'nation/' || s_nationkey FROM supplier",
        "SELECT 'nation/' || n_nationkey, 'in_region', 'region/' || n_regionkey FROM nation",
        "SELECT 'order/' || l_orderkey, 'contains', 'part/' || l_partkey FROM lineitem",
        "SELECT 'order/' || l_orderkey, 'shipped_by', 'supplier/' || l_suppkey FROM lineitem",
        "SELECT 'part/' || p_partkey, 'brand', 'brand/' || p_brand FROM part",
        "SELECT 'part/' || p_partkey, 'type', 'type/' || p_type FROM part",
    ],
    "follower": [_next_part("WHERE l_quantity >= 38")],
    "copurchase": [_next_part("")],
    "entity": _attributes(True),
    "dialogue": [
        "SELECT 'turn/' || conv_id || '/' || turn, 'role', 'role/' || role FROM conversations",
        "SELECT 'turn/' || a.conv_id || '/' || a.turn, 'next', 'turn/' || b.conv_id || '/' || b.turn FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
    ],
    "eventchain": ["SELECT 'event/' || event_id, event_type, 'event/' || nxt FROM (SELECT event_id, event_type, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) nxt FROM events) q WHERE nxt IS NOT NULL"],
    "weblinks": [
        "SELECT 'page/' || page_id, 'href', 'path/' || unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) FROM pages",
        "SELECT 'page/' || page_id, 'host', 'host/' || regexp_extract(url, '://([^/]*)', 1) FROM pages",
        "SELECT 'page/' || page_id, 'lang', 'lang/' || regexp_extract(html, 'lang=\"([^\"]*)\"', 1) FROM pages WHERE html LIKE '%lang=\"%'",
    ],
    "userjourney": ["SELECT 'user/' || user_id, event_type, 'day/' || strftime(ts, '%Y-%m-%d') FROM events"],
    "corpus": [
        "SELECT 'doc/' || doc_id, 'lang', 'lang/' || lang FROM documents",
        "SELECT 'doc/' || doc_id, 'source', 'source/' || source FROM documents",
        "SELECT 'doc/' || doc_id, 'quality', 'quality/' || quality FROM labels",
        "SELECT 'doc/' || doc_id, 'toxic', 'toxic/' || toxic FROM labels",
    ],
}

#: The five nearest vectors of each by cosine, ties to the smaller id.
NEAREST = """WITH v AS MATERIALIZED (
  SELECT vec_id, [CAST(x AS DOUBLE) for x in embedding] AS q FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), u AS MATERIALIZED (SELECT * FROM v WHERE len(q) > 0 AND list_inner_product(q, q) > 0),
s AS (SELECT a.vec_id AS a, b.vec_id AS b, list_cosine_similarity(a.q, b.q) AS c FROM u a JOIN u b ON a.vec_id <> b.vec_id AND len(a.q) = len(b.q))
SELECT 'vec/' || a AS src, '' AS label, 'vec/' || b AS dst FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY c DESC, b) AS r FROM s) x WHERE r <= 5"""


def view_sql(view: str) -> str:
    """The view's edges as a set of (src, label, dst)."""
    return "SELECT DISTINCT * FROM (" + " UNION ALL ".join(_RULES[view]) + ") r(src, label, dst)"


def graph_ctes(view: str, edges: str | None = None) -> list[str]:
    return [f"e AS MATERIALIZED ({edges or view_sql(view)})", "n AS MATERIALIZED (SELECT src AS node FROM e UNION SELECT dst FROM e)"]


def round_ctes(mode: str, rounds: int, tag: str = "s") -> list[str]:
    out = [f"{tag}0 AS MATERIALIZED (SELECT node, '0' AS block FROM n)"]
    for k in range(1, rounds + 1):
        entry = lambda mine, theirs, mark: f"SELECT e.{mine} AS node, '{mark}' || e.label || chr(1) || s.block AS x FROM e JOIN {tag}{k - 1} s ON e.{theirs} = s.node"  # noqa: B023, E731
        parts = [entry("src", "dst", "+")] * (mode != "bw") + [entry("dst", "src", "-")] * (mode != "fw")
        out.append(f"{tag}t{k} AS MATERIALIZED (SELECT node, string_agg(x, chr(2) ORDER BY x) AS sig FROM (SELECT DISTINCT node, x FROM ({' UNION ALL '.join(parts)}) u) d GROUP BY node)")
        out.append(f"{tag}{k} AS MATERIALIZED (SELECT s.node, min(s.node) OVER (PARTITION BY s.block, t.sig) AS block FROM {tag}{k - 1} s LEFT JOIN {tag}t{k} t ON s.node = t.node)")
    return out


def sql(ctes: list[str], final: str) -> str:
    return "WITH " + ",\n".join(ctes) + "\n" + final


def partition_ctes(view: str, mode: str, rounds: int | None = None) -> list[str]:
    """CTEs that end in ``p``: (node, block)."""
    k = rounds or ROUNDS[view]
    if mode == "meet":
        both = "p AS MATERIALIZED (SELECT f.node, min(f.node) OVER (PARTITION BY f.block, b.block) AS block FROM f{0} f JOIN b{0} b ON f.node = b.node)".format(k)
        return [*graph_ctes(view), *round_ctes("fw", k, "f"), *round_ctes("bw", k, "b"), both]
    return [*graph_ctes(view), *round_ctes(mode, k), f"p AS MATERIALIZED (SELECT node, block FROM s{k})"]


def partition(view: str, mode: str, rounds: int | None = None) -> str:
    return sql(partition_ctes(view, mode, rounds), "SELECT node, block FROM p")


def history_ctes(view: str, mode: str) -> list[str]:
    """CTEs that end in ``h``: rounds up to the first that repeats its predecessor's count."""
    k = ROUNDS[view]
    per = " UNION ALL ".join(f"SELECT CAST({i} AS INTEGER) AS round, count(*) AS blocks, count(*) FILTER (WHERE z = 1) AS singletons FROM (SELECT block, count(*) AS z FROM s{i} GROUP BY block) q" for i in range(1, k + 1))
    return [
        *graph_ctes(view),
        *round_ctes(mode, k),
        f"every AS MATERIALIZED ({per})",
        "h AS MATERIALIZED (SELECT * FROM every WHERE round <= (SELECT min(round) FROM (SELECT round, blocks, lag(blocks) OVER (ORDER BY round) AS before FROM every) q WHERE blocks = before))",
    ]


def history(view: str, mode: str) -> str:
    return sql(history_ctes(view, mode), "SELECT round, blocks, singletons, blocks - singletons AS non_singletons FROM h")


def visited(view: str, mode: str, lag: int) -> str:
    return sql(history_ctes(view, mode), f"SELECT h.round, (SELECT count(*) FROM n) - coalesce(b.singletons, 0) AS visited FROM h LEFT JOIN h b ON b.round = h.round - {lag}")


def live_edges(view: str, mode: str) -> str:
    ends = {"fw": "e.src = a.node", "bw": "e.dst = a.node", "dual": "e.src = a.node OR e.dst = a.node"}[mode]
    parts = ["SELECT CAST(1 AS INTEGER) AS round, count(*) AS live_edges FROM e"]
    for k in range(2, ROUNDS[view] + 1):
        alone = f"SELECT min(node) AS node FROM s{k - 1} GROUP BY block HAVING count(*) = 1"
        keep = {"fw": "src NOT IN (SELECT node FROM z)", "bw": "dst NOT IN (SELECT node FROM z)", "dual": "NOT (src IN (SELECT node FROM z) AND dst IN (SELECT node FROM z))"}[mode]
        parts.append(f"SELECT CAST({k} AS INTEGER), count(*) FROM (WITH z AS ({alone}) SELECT 1 FROM e WHERE {keep}) q")
    del ends
    return sql([*history_ctes(view, mode), f"l AS ({' UNION ALL '.join(parts)})"], "SELECT round, live_edges FROM l WHERE round <= (SELECT max(round) FROM h)")


def block_edges_ctes(view: str, mode: str) -> list[str]:
    return [*partition_ctes(view, mode), "be AS MATERIALIZED (SELECT DISTINCT a.block AS src_block, e.label, b.block AS dst_block FROM e JOIN p a ON e.src = a.node JOIN p b ON e.dst = b.node)"]


def path_sql(labels: list[str], here: str, there: str) -> str:
    """Nodes of the base graph with such a path, without any summary."""
    froms = " ".join(f"JOIN e e{i} ON e{i}.{here} = e{i - 1}.{there}" for i in range(1, len(labels)))
    where = " AND ".join(f"e{i}.label = '{label}'" for i, label in enumerate(labels))
    return f"SELECT DISTINCT e0.{here} AS node FROM e e0 {froms} WHERE {where}"
