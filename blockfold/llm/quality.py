"""Quality scores from a regularised quadratic discriminant over document statistics.

Each text gives a row of transformed statistics (logs of sizes, square roots of shares).
Class means and covariances come from sums over all labelled rows, added up per task and
then across tasks.  A class's covariance is shrunk towards the mean variance times the
identity of standardised statistics; its Cholesky factor is kept, and the score is the
logistic of the difference of the classes' Gaussian log densities plus log priors.

Null and empty texts have the statistics of an empty text and are scored like all others.
Rows without label, and labels other than 0 and 1, teach nothing; repeated labels count as
often as they occur.  Where a class has no row, every score is 0.5.  ``score`` replaces columns
of the input that are called score or predicted; ``keep_good`` keeps all columns as they are.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fold_of, materialise, table, text_slices, texts, unused, widened

STATISTICS = (
    "log_bytes", "log_words", "log_lines", "word_length", "upper_share", "digit_share", "stop_share", "symbol_share",
    "bang_share", "pipe_share", "non_ascii_share", "blank_share", "distinct_words", "top_word_share", "repeated_lines", "capital_words",
)
_KIND = np.zeros(256, np.uint8)
_KIND[[b for b in range(65, 91)]] = 1
_KIND[[b for b in range(48, 58)]] = 2
_KIND[[*b".,;:'"]] = 3
_KIND[[b for b in range(33, 127) if not chr(b).isalnum() and b not in b".,;:'!|"]] = 4
_KIND[[*b"!"]] = 5
_KIND[[*b"|"]] = 6
_KIND[128:] = 7
_KIND[[*b" \t\n\r\x0b\x0c"]] = 8


# What a short text's shares are drawn towards, as if so many bytes and words of ordinary prose stood behind it.
_PRIOR_BYTES, _PRIOR_WORDS, _LEAST_BYTES, _LEAST_WORDS = 100, 20, 200, 30
_PRIOR_KINDS = np.array([0.78, 0.02, 0.0, 0.02, 0.0, 0.0, 0.0, 0.02, 0.16])
_PRIOR_DISTINCT, _PRIOR_TOP, _PRIOR_CAPITAL = 0.85, 0.08, 0.15


def statistics(text: str) -> list[float]:
    raw = text.encode("utf-8", "surrogatepass")
    words, lines = raw.split(), raw.split(b"\n")
    kinds = np.bincount(_KIND[np.frombuffer(raw, np.uint8)], minlength=9) + _PRIOR_BYTES * _PRIOR_KINDS
    kinds /= len(raw) + _PRIOR_BYTES
    seen: dict[bytes, int] = {}
    for w in words:
        seen[w] = seen.get(w, 0) + 1
    n = len(words)
    smooth = lambda count, prior: ((count + prior * _PRIOR_WORDS) / (n + _PRIOR_WORDS)) ** 0.5
    return [
        np.log(max(len(raw), _LEAST_BYTES)),
        np.log(max(n, _LEAST_WORDS)),
        np.log(max(len(lines), 3)),
        np.log((len(raw) + 6 * _PRIOR_WORDS) / (n + _PRIOR_WORDS)),
        *np.sqrt(kinds[1:]),
        smooth(len(seen), _PRIOR_DISTINCT),
        smooth(max(seen.values(), default=0), _PRIOR_TOP),
        ((len(lines) - len(set(lines))) / (len(lines) + 3)) ** 0.5,
        smooth(sum(w[:1].isupper() for w in words), _PRIOR_CAPITAL),
    ]


def with_statistics(docs: DataFrame, text: str = "text", x: str = "x", keep_text: bool = False) -> DataFrame:
    """``docs`` with the text's statistics as column ``x``, in place of the text or beside it."""
    names = [c for c in docs.columns if c not in ([] if keep_text else [text])]

    def run(batches):
        for batch in batches:
            for a, b in text_slices(batch, text):
                found = pa.array([statistics(t) for t in texts(batch, text, a, b)], pa.list_(pa.float64()))
                part = batch.slice(a, b - a)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), found], names=[*names, x])

    return docs.mapInArrow(run, widened(docs.select(*names), f"{x} array<double>"))


def fit(rows: DataFrame, label: str = "label", shrink: float = 0.1) -> dict | None:
    """Means, Cholesky factors and log terms per class, from rows (x, label)."""
    d = len(STATISTICS)

    def moments(batches):
        sums = {0: np.zeros(1 + d + d * d), 1: np.zeros(1 + d + d * d)}
        for batch in batches:
            if not batch.num_rows:
                continue
            x, y = np.array(batch.column("x").to_pylist()), np.array(batch.column("y").to_pylist())
            for c in sums:
                own = x[y == c]
                sums[c] += np.concatenate(([len(own)], own.sum(axis=0), (own.T @ own).ravel()))
        for c, v in sums.items():
            yield pa.RecordBatch.from_pydict({"c": pa.array([c] * len(v), pa.int32()), "at": pa.array(range(len(v)), pa.int32()), "v": pa.array(v, pa.float64())})

    found = rows.select("x", F.col(label).cast("int").alias("y")).where("y in (0, 1)").mapInArrow(moments, "c int, at int, v double").groupBy("c", "at").agg(F.sum("v").alias("v"))
    sums = np.zeros((2, 1 + d + d * d))
    for r in found.collect():  # 2 * (1 + d + d * d) rows
        sums[r.c, r["at"]] = r.v
    n = sums[:, 0]
    if n.min() < 1:
        return None
    mean = sums[:, 1 : 1 + d] / n[:, None]
    second = sums[:, 1 + d :].reshape(2, d, d)
    total = sums.sum(axis=0)
    centre = total[1 : 1 + d] / total[0]
    spread = np.sqrt(np.maximum(np.diag(total[1 + d :].reshape(d, d)) / total[0] - centre**2, 1e-9))
    parts = []
    for c in (0, 1):
        cov = (second[c] / n[c] - np.outer(mean[c], mean[c])) / np.outer(spread, spread)
        cov = (1 - shrink) * cov + shrink * max(np.trace(cov) / d, 1e-6) * np.eye(d)
        root = np.linalg.cholesky(cov)
        parts.append({"mean": (mean[c] - centre) / spread, "inverse_root": np.linalg.inv(root), "log": float(np.log(n[c] / n.sum()) - np.log(np.diag(root)).sum())})
    return {"centre": centre, "spread": spread, "classes": parts}


def probability(model: dict | None, x: np.ndarray) -> np.ndarray:
    """P(class 1) for rows of statistics."""
    if model is None or not len(x):
        return np.full(len(x), 0.5)
    z = (x - model["centre"]) / model["spread"]
    density = [m["log"] - 0.5 * (((z - m["mean"]) @ m["inverse_root"].T) ** 2).sum(axis=1) for m in model["classes"]]
    return 1 / (1 + np.exp(np.clip(density[0] - density[1], -700, 700)))


def score(rows: DataFrame, model: dict | None) -> DataFrame:
    """``rows`` with ``x`` replaced by ``score`` (0 to 1) and ``predicted``."""
    rows = rows.drop("score", "predicted")
    names = [c for c in rows.columns if c != "x"]

    def run(batches):
        for batch in batches:
            p = probability(model, np.array(batch.column("x").to_pylist()).reshape(batch.num_rows, len(STATISTICS)))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), pa.array(p, pa.float64()), pa.array((p >= 0.5).astype(np.int32), pa.int32())], names=[*names, "score", "predicted"])

    return rows.mapInArrow(run, widened(rows.drop("x"), "score double, predicted int"))


def keep_good(docs: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id", least: float = 0.5) -> DataFrame:
    """``docs`` without the texts whose score is below ``least``, by a model learned from those that ``labels`` marks.

    Statistics are worked out once and written beside the rows; only they go to Python again.
    """
    x = unused(docs, "x")
    seen = materialise(with_statistics(docs, text, x, keep_text=True))
    model = learn(seen.select(F.col(doc_id).alias("doc_id"), F.col(x).alias("x")), labels)

    @F.pandas_udf("double")
    def chance(found: pd.Series) -> pd.Series:
        return pd.Series(probability(model, np.stack(found.to_list()) if len(found) else np.zeros((0, len(STATISTICS)))))

    return seen.where(chance(F.col(x)) >= least).select(*docs.columns)


def learn(stats: DataFrame, labels: DataFrame) -> dict | None:
    """Fit on rows (doc_id, x) that ``labels`` (doc_id, quality) mark, outside the held-out fold."""
    marks = labels.select("doc_id", F.col("quality").alias("label")).where(F.col("label").isNotNull() & (fold_of("doc_id", 3) != 1))
    return fit(stats.select("doc_id", "x").join(marks, "doc_id"))


def op5_quadratic_discriminant_quality(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    stats = materialise(with_statistics(docs.select("doc_id", "text")))
    out = score(stats, learn(stats, table(spark, sf_dir, "labels")))
    return out.select("doc_id", F.coalesce(fold_of("doc_id", 3) == 1, F.lit(False)).alias("held_out"), "score", "predicted")
