"""Exact token-length histogram and what follows from it for every context limit.

``histogram`` encodes each document once and counts documents by encoded length; each task
adds up its own counts before the shuffle.  ``by_limit`` turns the histogram into running
totals with two-level suffix sums: lengths fall in blocks of ``BLOCK``, blocks are summed
first, then each block sums its own rows; no task holds the whole histogram.

Null and empty texts have length 0.  An empty table gives no rows.  Repeated rows count as
often as they occur.  Other columns are never read.
"""

from __future__ import annotations

from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import tokens
from .common import materialise, table, text_slices, texts

BLOCK = 256


def histogram(docs: DataFrame, text: str = "text", tokenizer_path: str | None = None) -> DataFrame:
    """(length, n_docs): how many documents have each encoded length."""
    shared = tokens.share(docs.sparkSession, tokenizer_path)

    def count(batches):
        enc, seen = tokens.encoder(shared), Counter()
        for batch in batches:
            for a, b in text_slices(batch, "text"):
                seen.update(len(enc.ids(t)) for t in texts(batch, "text", a, b))
        yield pa.RecordBatch.from_pydict({"length": pa.array(seen.keys(), pa.int64()), "n": pa.array(seen.values(), pa.int64())})

    found = docs.select(F.col(text).alias("text")).mapInArrow(count, "length long, n long")
    return found.groupBy("length").agg(F.sum("n").alias("n_docs"))


def by_limit(hist: DataFrame) -> DataFrame:
    """One row per distinct length L, taken as a context limit.

    n_docs: documents of exactly L; n_docs_ge and tokens_ge: documents of L tokens or more
    and all their tokens; truncated_tokens: tokens left if every document is cut at L;
    n_docs_total, tokens_total: whole table.
    """
    h = hist.select("length", "n_docs", (F.col("length") * F.col("n_docs")).alias("tokens")).withColumn("block", F.floor(F.col("length") / BLOCK))
    later = W.orderBy(F.col("block").desc()).rowsBetween(W.unboundedPreceding, -1)
    whole = W.orderBy(F.col("block").desc()).rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    # One row per block: at most (longest text / BLOCK) rows meet in this window.
    blocks = (
        h.groupBy("block")
        .agg(F.sum("n_docs").alias("bd"), F.sum("tokens").alias("bt"))
        .select(
            "block",
            F.coalesce(F.sum("bd").over(later), F.lit(0)).alias("docs_after"),
            F.coalesce(F.sum("bt").over(later), F.lit(0)).alias("tokens_after"),
            F.sum("bd").over(whole).alias("n_docs_total"),
            F.sum("bt").over(whole).alias("tokens_total"),
        )
    )
    inside = W.partitionBy("block").orderBy(F.col("length").desc()).rowsBetween(W.unboundedPreceding, W.currentRow)
    s = (
        h.withColumn("d", F.sum("n_docs").over(inside))
        .withColumn("t", F.sum("tokens").over(inside))
        .join(blocks, "block")
        .withColumn("n_docs_ge", F.col("d") + F.col("docs_after"))
        .withColumn("tokens_ge", F.col("t") + F.col("tokens_after"))
    )
    return s.select(
        "length",
        "n_docs",
        "n_docs_ge",
        "tokens_ge",
        (F.col("tokens_total") - F.col("tokens_ge") + F.col("length") * F.col("n_docs_ge")).alias("truncated_tokens"),
        "n_docs_total",
        "tokens_total",
    )


def quantiles(limits: DataFrame, shares: list[float]) -> DataFrame:
    """(share, length): the smallest length that at least this share of the documents does not exceed.  Empty tables give null."""
    at_most = F.col("n_docs_total") - F.col("n_docs_ge") + F.col("n_docs")
    picks = [F.min(F.when(at_most >= F.col("n_docs_total") * F.lit(s), F.col("length"))).alias(f"q{i}") for i, s in enumerate(shares)]
    rows = F.array(*[F.struct(F.lit(float(s)).alias("share"), F.col(f"q{i}").alias("length")) for i, s in enumerate(shares)])
    return limits.agg(*picks).select(F.explode(rows).alias("r")).select("r.*")


def op4_token_length_histogram(spark, sf_dir):
    return by_limit(materialise(histogram(table(spark, sf_dir, "documents"))))  # written once, read by both sums
