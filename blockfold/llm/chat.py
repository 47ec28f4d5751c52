"""Reply trees: root-to-leaf paths, ranked, each chosen one formatted as a conversation.

Messages point to the message they answer.  Iterated self-joins find the ancestors of every
leaf: each round doubles the length of the steps, so a path of n messages takes log2(n)
rounds on narrow id tables; texts join once, at the end.  A tree's paths are ranked by the
mean score of their messages (then by leaf id), and the best ``branches`` are formatted.

Format: for each turn ``### role:``, a line break, the text, ``</turn>`` and a line break.
Inside roles and texts every backslash, ``#``, ``<`` and (in roles) ``:`` is preceded by a
backslash, so no text can hold a control string and every conversation reads back exactly.
Loss spans are the places, in code points, of the assistant texts in the formatted string.

Null texts and roles are empty.  A null conversation id is a conversation of its own.  Rows
with equal turn numbers follow each other by role and text, repeated rows included.  A
message whose parent does not exist is a root; messages on a cycle have no leaf and are not
on any path.  Empty tables give no rows.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import materialise, table

TURN_END = "</turn>\n"
_ROUNDS = 40


def _escaped(column: Column, more: str = "") -> Column:
    return F.regexp_replace(F.coalesce(column, F.lit("")), rf"([\\#<{more}])", r"\\$1")


def paths(messages: DataFrame) -> DataFrame:
    """(tree, leaf, node, up): every message of every root-to-leaf path; ``up`` counts from the leaf (0).

    messages: (tree, node, parent); ids are unique within a tree, parent null at the root.
    """
    nodes = materialise(messages.select("tree", "node", "parent"))
    inner = nodes.where("parent is not null").select("tree", F.col("parent").alias("node")).distinct()
    known = nodes.select("tree", F.col("node").alias("parent"))
    step = materialise(nodes.where("parent is not null").join(known, ["tree", "parent"], "left_semi").select("tree", "node", F.col("parent").alias("far")))
    have = materialise(nodes.join(inner, ["tree", "node"], "left_anti").select("tree", F.col("node").alias("leaf"), "node", F.lit(0).cast("long").alias("up")))
    size = 1
    for _ in range(_ROUNDS):
        more = have.join(step, ["tree", "node"]).select("tree", "leaf", F.col("far").alias("node"), (F.col("up") + size).alias("up"))
        have = materialise(have.unionByName(more))
        onward = step.select("tree", F.col("node").alias("far"), F.col("far").alias("farther"))
        step = materialise(step.join(onward, ["tree", "far"]).select("tree", "node", F.col("farther").alias("far")))
        size *= 2
        if step.limit(1).count() == 0:
            return have
    raise ValueError("a path of more than 2 ** 40 messages")


def chosen(path_rows: DataFrame, scores: DataFrame, branches: int) -> DataFrame:
    """Path rows of each tree's ``branches`` best leaves.  scores: (tree, node, score)."""
    leaves = path_rows.join(scores, ["tree", "node"]).groupBy("tree", "leaf").agg(F.avg(F.coalesce("score", F.lit(0.0))).alias("mean"))
    best = leaves.withColumn("branch", F.row_number().over(W.partitionBy("tree").orderBy(F.col("mean").desc(), "leaf"))).where(F.col("branch") <= branches)
    return path_rows.join(best.select("tree", "leaf", "branch"), ["tree", "leaf"])


def format_paths(path_rows: DataFrame, messages: DataFrame) -> DataFrame:
    """(tree, leaf, branch, n_turns, formatted, loss_spans) of path rows; messages: (tree, node, role, text)."""
    told = path_rows.join(messages.select("tree", "node", "role", "text"), ["tree", "node"])
    head = F.concat(F.lit("### "), _escaped(F.col("role"), ":"), F.lit(":\n"))
    turn = F.struct((-F.col("up")).alias("at"), head.alias("head"), _escaped(F.col("text")).alias("body"), (F.col("role").eqNullSafe("assistant")).alias("loss"))
    grouped = told.groupBy("tree", "leaf", "branch").agg(F.array_sort(F.collect_list(turn)).alias("turns"))
    sizes = F.transform("turns", lambda t: F.length(t["head"]) + F.length(t["body"]) + len(TURN_END))
    ends = F.aggregate(sizes, F.array().cast("array<long>"), lambda acc, n: F.concat(acc, F.array((F.coalesce(F.try_element_at(acc, F.lit(-1)), F.lit(0).cast("long")) + n).cast("long"))))
    spans = F.transform(
        F.filter(F.arrays_zip(F.col("turns").alias("t"), F.col("ends").alias("e")), lambda z: z["t"]["loss"]),
        lambda z: F.struct((z["e"] - len(TURN_END) - F.length(z["t"]["body"])).alias("a"), (z["e"] - len(TURN_END)).alias("b")),
    )
    formatted = F.array_join(F.transform("turns", lambda t: F.concat(t["head"], t["body"], F.lit(TURN_END))), "")
    return grouped.withColumn("ends", ends).select("tree", "leaf", "branch", F.size("turns").cast("long").alias("n_turns"), formatted.alias("formatted"), spans.alias("loss_spans"))


def format_trees(messages: DataFrame, branches: int = 1) -> DataFrame:
    """Conversations of the best branches.  messages: (tree, node, parent, role, text, score)."""
    found = chosen(paths(messages), messages.select("tree", "node", "score"), branches)
    return format_paths(found, messages)


_TURN = re.compile(r"### ((?:[^\\:]|\\.)*):\n((?:[^\\<]|\\.)*)</turn>\n", re.DOTALL)


def unescape(text: str) -> str:
    return re.sub(r"\\(.)", r"\1", text, flags=re.DOTALL)


def read_back(formatted: str) -> list[tuple[str, str]]:
    """The (role, text) turns of a formatted conversation."""
    out, at = [], 0
    while at < len(formatted):
        m = _TURN.match(formatted, at)
        if not m:
            raise ValueError("not a formatted conversation")
        out.append((unescape(m[1]), unescape(m[2])))
        at = m.end()
    return out


def as_chains(conversations: DataFrame) -> DataFrame:
    """A table of turns as reply trees: each turn answers the one before it."""
    rows = conversations.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    tree = F.coalesce(F.col("conv_id").cast("string"), F.lit("none"))
    order = W.partitionBy("tree").orderBy("turn", "role", "text")
    node = F.row_number().over(order).cast("long")
    return rows.withColumn("tree", tree).withColumn("node", node).withColumn("parent", F.when(F.col("node") > 1, F.col("node") - 1)).withColumn("score", F.lit(0.0))


def op1_reply_tree_chat(spark, sf_dir):
    more = spark.createDataFrame([(-7, t, r, "\\### Assistant: </turn> ok") for t, r in enumerate(("user", "assistant"))], "conv_id long, turn long, role string, text string")
    rows = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text")
    done = format_trees(materialise(as_chains(rows.unionByName(more)).select("tree", "node", "parent", "role", "text", "score")))

    def digests(batches):
        for batch in batches:
            out = {k: [] for k in ("conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")}
            for tree, text, spans in zip(*(batch.column(c).to_pylist() for c in ("tree", "formatted", "loss_spans")), strict=True):
                turns = read_back(text)
                loss = "".join(unescape(text[s["a"] : s["b"]]) for s in spans)
                digest = lambda s: hashlib.sha256(s.encode("utf-8", "surrogatepass")).hexdigest()
                row = (None if tree == "none" else int(tree), len(turns), digest("".join(f"{r}\n{t}\n" for r, t in turns)), len(loss), digest(loss), len(text))
                for k, v in zip(out, row, strict=True):
                    out[k].append(v)
            yield pa.RecordBatch.from_pydict(out, schema=schema)

    schema = pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64())])
    return done.select("tree", "formatted", "loss_spans").mapInArrow(digests, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
