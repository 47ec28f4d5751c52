"""Language identification by nearest centroids of TF-IDF n-gram vectors.

A text's letters (lower-cased; every other run is one blank) give bigrams and trigrams,
hashed to ``dims`` cells.  Cell weights are log-damped counts times inverse document
frequency, scaled to unit length.  Each language has several centroids, found by spherical
k-means; a text takes the language of the centroid with the largest cosine.  It is rejected
if that cosine falls below the language's bound, or if it has no letter.  The bound is
``reject_share`` of the ``reject_quantile`` of the cosines that the language's own fitting
texts of ``SHORT`` n-grams or more reach; for shorter texts it falls with the square root of
their n-grams, as the cosine of a short text does.

Document frequencies cover every training document.  The centroids are fitted on at most
``fit_rows`` documents per language (the lowest 64-bit hashes of id and text, so that the rule
is one at every size and rows tie only if they are equal), which bounds what the driver holds.
Whole texts are read in each pass; nothing is shuffled but one row per n-gram cell and task
and the narrow rows that may be among the lowest.

Null texts, empty texts and texts without a letter get ``und``, score 0, rejected.  Rows
without language teach nothing.  With no training row every text is ``und``.  Ties between
languages go to the first in alphabetical order.  Columns of the input that are called
lang_pred, score or rejected are replaced by ``predict`` and kept by ``keep_known``.
"""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import fold_of, materialise, table, text_slices, texts, unused, widened

DIMS = 4096
FIT_ROWS = 400
CENTROIDS = 3
MAX_LANGUAGES = 1000
SHORT = 64
_LETTER = regex.compile(r"\p{L}")
_BUCKET_BITS = 12


@functools.lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    """For every code point: is it a letter?"""
    out = np.zeros(0x110000, dtype=bool)
    everything = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    out[np.frombuffer("".join(_LETTER.findall(everything)).encode("utf-32-le"), "<u4")] = True
    return out


def gram_counts(batch_texts: list[str], dims: int = DIMS) -> np.ndarray:
    """(texts, dims) counts of hashed letter bigrams and trigrams."""
    joined = " \x00 ".join(t.lower() for t in batch_texts) + " \x00"
    code = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), "<u4")
    owner = np.cumsum(code == 0)  # texts may hold U+0000 themselves
    if int(owner[-1]) != len(batch_texts):
        return np.concatenate([gram_counts([t.replace("\x00", " ")], dims) for t in batch_texts])
    owner = np.concatenate(([0], owner[:-1]))
    c = np.where(_letters()[np.minimum(code, 0x10FFFF)], code, np.uint32(32))
    keep = np.ones(len(c), dtype=bool)
    keep[1:] = (c[1:] != 32) | (c[:-1] != 32)
    c, owner = c[keep].astype(np.uint64), owner[keep]
    mix = np.uint64(0x9E3779B97F4A7C15)
    shift = np.uint64(64 - int(dims).bit_length() + 1)
    two = (c[:-1] << np.uint64(21)) | c[1:]
    three = (two[:-1] << np.uint64(21)) | c[2:]
    total = np.zeros(len(batch_texts) * dims, dtype=np.int64)
    for grams, own, last in ((two, owner[:-1], owner[1:]), (three, owner[:-2], owner[2:])):
        same = own == last
        cell = ((grams ^ (grams >> np.uint64(29))) * mix) >> shift
        total += np.bincount(own[same] * dims + cell[same].astype(np.int64), minlength=len(total))
    return total.reshape(len(batch_texts), dims)


def unit_vectors(counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    v = np.log1p(counts) * idf
    norm = np.linalg.norm(v, axis=1, keepdims=True)
    return np.divide(v, norm, out=np.zeros_like(v), where=norm > 0)


def spherical_centroids(v: np.ndarray, k: int, rounds: int = 8) -> np.ndarray:
    """At most k unit centroids; the first is the mean's nearest row, each next the row farthest from those before."""
    seeds = [int(np.argmax(v @ v.sum(axis=0)))]
    while len(seeds) < min(k, len(v)):
        seeds.append(int(np.argmin((v @ v[seeds].T).max(axis=1))))
    centre = v[seeds]
    for _ in range(rounds):
        nearest = (v @ centre.T).argmax(axis=1)
        centre = np.stack([v[nearest == j].sum(axis=0) if (nearest == j).any() else centre[j] for j in range(len(centre))])
        centre = centre / np.maximum(np.linalg.norm(centre, axis=1, keepdims=True), 1e-12)
    return centre


def _chunks(batch: pa.RecordBatch):
    """Slices small enough for a dense (texts, dims) table."""
    for a, b in text_slices(batch, "text", 1 << 20):
        for s in range(a, b, 512):
            yield s, min(b, s + 512)


def fit(train: DataFrame, text: str = "text", lang: str = "lang", doc_id: str = "doc_id", dims: int = DIMS, fit_rows: int = FIT_ROWS, centroids: int = CENTROIDS, reject_share: float = 0.5, reject_quantile: float = 0.01) -> dict:
    """The model: languages, their centroids with inverse document frequencies folded in apart, and each language's rejection bound."""
    rows = train.select(F.col(lang).cast("string").alias("lang"), F.col(text).alias("text"), F.xxhash64(F.col(doc_id).cast("string"), F.col(text)).alias("h")).where(F.col("lang").isNotNull() & F.col("text").isNotNull())
    # The fit_rows-th lowest hash of each language lies in the bucket where the counts pass fit_rows; only rows up to it are sorted.
    bucket = F.shiftright("h", 64 - _BUCKET_BITS)
    per = rows.groupBy("lang", bucket.alias("b")).count()
    if per.select("lang").distinct().limit(MAX_LANGUAGES + 1).count() > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    last: dict[str, list[int]] = {}
    for r in per.orderBy("lang", "b").toLocalIterator():
        if r.lang not in last or last[r.lang][1] < fit_rows:
            last[r.lang] = [r.b, last.get(r.lang, [0, 0])[1] + r["count"]]
    if not last:
        return {"languages": [], "centres": np.zeros((0, dims)), "owner": np.zeros(0, int), "idf": np.ones(dims), "least": np.zeros(0)}
    ends = train.sparkSession.createDataFrame([(k, v[0]) for k, v in last.items()], "lang string, b long")
    low = rows.select("lang", "h").join(F.broadcast(ends), "lang").where(bucket <= F.col("b"))
    place = F.row_number().over(W.partitionBy("lang").orderBy("h"))
    limits = {r.lang: r.h for r in low.withColumn("place", place).where(F.col("place") <= fit_rows).groupBy("lang").agg(F.max("h").alias("h")).collect()}  # one row per language

    def count(batches):
        df, n, room = np.zeros(dims, np.int64), 0, dict.fromkeys(limits, fit_rows)
        for batch in batches:
            for a, b in _chunks(batch):
                own = gram_counts(texts(batch, "text", a, b), dims)
                df += (own > 0).sum(axis=0)
                n += b - a
                langs, hs = batch.column("lang").slice(a, b - a).to_pylist(), batch.column("h").slice(a, b - a).to_pylist()
                pick = [i for i, (l, h) in enumerate(zip(langs, hs, strict=True)) if l in limits and h <= limits[l]]
                pick = [i for i in pick if (room.__setitem__(langs[i], room[langs[i]] - 1), room[langs[i]] >= 0)[1]]
                if pick:
                    yield pa.RecordBatch.from_pydict({"cell": pa.array([-2] * len(pick), pa.int32()), "n": pa.array([1] * len(pick), pa.int64()), "lang": [langs[i] for i in pick], "h": pa.array([hs[i] for i in pick], pa.int64()), "tf": pa.array([np.minimum(own[i], 65535).astype("<u2").tobytes() for i in pick], pa.binary())})
        yield pa.RecordBatch.from_pydict({"cell": pa.array(range(-1, dims), pa.int32()), "n": pa.array([n, *df.tolist()], pa.int64()), "lang": pa.array([None] * (dims + 1), pa.string()), "h": pa.array([None] * (dims + 1), pa.int64()), "tf": pa.array([None] * (dims + 1), pa.binary())})

    seen = materialise(rows.select("lang", "text", "h").mapInArrow(count, "cell int, n long, lang string, h long, tf binary"))
    df = np.zeros(dims + 1)
    for r in seen.where("cell >= -1").groupBy("cell").agg(F.sum("n").alias("n")).collect():  # dims + 1 rows
        df[r.cell + 1] = r.n
    idf = np.log((1 + df[0]) / (1 + df[1:])) + 1
    sample: dict[str, list[np.ndarray]] = {k: [] for k in sorted(limits)}
    for r in seen.where("cell = -2").select("lang", "h", "tf").orderBy("lang", "h").toLocalIterator():
        if len(sample[r.lang]) < fit_rows:
            sample[r.lang].append(np.frombuffer(r.tf, "<u2"))
    languages = [k for k, v in sample.items() if v]
    return centroids_of({k: np.stack(sample[k]) for k in languages}, idf, centroids, reject_share, reject_quantile)


def centroids_of(sample: dict[str, np.ndarray], idf: np.ndarray, centroids: int = CENTROIDS, reject_share: float = 0.5, reject_quantile: float = 0.01) -> dict:
    """The model from each language's (texts, cells) counts."""
    centres, owner, least = [], [], np.zeros(len(sample))
    for i, counts in enumerate(sample.values()):
        counts = counts[counts.any(axis=1)].astype(float)
        if not len(counts):
            continue
        v = unit_vectors(counts, idf)
        own = spherical_centroids(v, centroids)
        cos, grams = (v @ own.T).max(axis=1), counts.sum(axis=1)
        # A short text's cosine is set beside the longer ones' by the same square root.
        least[i] = reject_share * np.quantile(cos / np.sqrt(np.minimum(grams, SHORT) / SHORT), reject_quantile)
        centres.append(own)
        owner += [i] * len(own)
    stacked = np.concatenate(centres) if centres else np.zeros((0, len(idf)))
    return {"languages": list(sample), "centres": stacked, "owner": np.array(owner, int), "idf": idf, "least": least}


def nearest(model: dict, batch_texts: list[str]) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Per text its language, the best cosine, and whether it is rejected."""
    has = np.array([_LETTER.search(t) is not None for t in batch_texts], bool)
    best, score, least = np.zeros(len(has), int), np.zeros(len(has)), np.zeros(len(has))
    if len(model["centres"]) and has.any():
        counts = gram_counts(batch_texts, model["centres"].shape[1])
        cos = unit_vectors(counts, model["idf"]) @ model["centres"].T
        at = cos.argmax(axis=1)
        best, score = model["owner"][at], np.clip(cos[np.arange(len(has)), at], 0, 1)
        least = model["least"][best] * np.sqrt(np.minimum(counts.sum(axis=1), SHORT) / SHORT)
    known = has & bool(len(model["centres"]))
    return [model["languages"][i] if k else "und" for i, k in zip(best, known, strict=True)], np.where(known, score, 0.0), ~known | (score < least)


def predict(docs: DataFrame, model: dict, text: str = "text", names: tuple[str, str, str] = ("lang_pred", "score", "rejected")) -> DataFrame:
    """``docs`` (narrow them first) with the predicted language, the best cosine and the rejection, under ``names``."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    docs = docs.drop(*(c for c in docs.columns if c.lower() in names))
    columns = [*docs.columns, *names]

    def run(batches):
        for batch in batches:
            for a, b in _chunks(batch):
                lang, score, rejected = nearest(shared.value, texts(batch, text, a, b))
                yield pa.RecordBatch.from_arrays([*batch.slice(a, b - a).columns, pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(rejected, pa.bool_())], names=columns)

    return docs.mapInArrow(run, widened(docs, "{} string, {} double, {} boolean".format(*names)))


def keep_known(docs: DataFrame, model: dict, text: str = "text") -> DataFrame:
    """``docs`` without the texts that the model rejects; columns stay as they are."""
    names = tuple(unused(docs, c) for c in ("lang_pred", "score", "rejected"))
    return predict(docs, model, text, names).where(f"not `{names[2]}`").drop(*names)


def learned_from(docs: DataFrame) -> DataFrame:
    return docs.where(F.col("lang").isNotNull() & (fold_of("doc_id", 4) != 2))


def op6_nearest_centroid_language(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    narrow = docs.select("doc_id", F.col("text"))
    out = predict(narrow, fit(learned_from(docs)))
    return out.select("doc_id", F.coalesce(fold_of("doc_id", 4) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score", "rejected")
