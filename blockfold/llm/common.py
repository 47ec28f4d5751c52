"""Helpers shared by the corpus operators: table access, lineage cuts, text batches."""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..shipping import ship

_LOCAL_DIRS: list[tempfile.TemporaryDirectory] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's ``spark.checkpoint.dir``.

    Only where that is unset (local tests) a temporary folder of this machine stands in.
    """
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not where:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        if not _LOCAL_DIRS:
            _LOCAL_DIRS.append(tempfile.TemporaryDirectory(prefix="blockfold-"))
            atexit.register(_LOCAL_DIRS[0].cleanup)
        where = "file://" + _LOCAL_DIRS[0].name
    return where


def materialise(df: DataFrame) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: a lineage cut that outlives executors."""
    spark = df.sparkSession
    ship(spark)
    path = f"{shared_dir(spark)}/stage-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


@contextlib.contextmanager
def small_batches(spark: SparkSession, rows: int = 1000):
    """Jobs started inside hand at most ``rows`` rows at a time to Python, so long texts do not add up."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, min(rows, int(before)) if int(before) > 0 else rows)
    try:
        yield
    finally:
        spark.conf.set(name, before)


def widened(df: DataFrame, more: str) -> T.StructType:
    """The schema of ``df`` with more columns behind it."""
    return T.StructType([*df.schema.fields, *T.StructType.fromDDL(more).fields])


def unused(df: DataFrame, name: str) -> str:
    """``name``, with underscores behind it until no column of ``df`` is called so (case does not matter)."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def fold_of(column, parts: int):
    """crc32 of the id as text, modulo ``parts`` (null ids fall in no fold)."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % parts


def text_slices(batch: pa.RecordBatch, column: str, max_bytes: int = 4 << 20) -> Iterator[tuple[int, int]]:
    """Row ranges of a batch that hold about ``max_bytes`` of text each, so working memory follows bytes and not rows."""
    col = batch.column(column)
    sizes = np.asarray(pc.fill_null(pc.binary_length(col), 0), dtype=np.int64)
    cut = np.cumsum(sizes) // max_bytes
    bounds = np.flatnonzero(np.diff(cut)) + 1
    edges = [0, *bounds.tolist(), batch.num_rows]
    for a, b in zip(edges, edges[1:], strict=False):
        if b > a:
            yield a, b


def texts(batch: pa.RecordBatch, column: str, a: int, b: int) -> list[str]:
    """Rows a..b of a text column; null counts as empty."""
    return [t if t is not None else "" for t in batch.column(column).slice(a, b - a).to_pylist()]


def rows_batch(schema: pa.Schema, columns: Iterable) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)


# Tables of A-Z lower-casing over bytes.  The set of bytes that end a word differs by operator.
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def words_spaced(text: str) -> list[bytes]:
    """Words between ASCII white space (0x20, 0x09-0x0D), A-Z lower-cased, as UTF-8."""
    return text.encode("utf-8", "surrogatepass").translate(LOWER).split()
