"""What the operators of this subpackage share: table access, lineage cuts, Arrow batches."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Text bytes that one numpy step handles; larger batches are sliced, so memory follows this, not the batch.
SLICE_BYTES = 1 << 19
SLICE_ROWS = 512


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Rows of one Arrow batch: whole texts are long, and a batch is held several times on its way.
BATCH_ROWS = 1_000


def small_batches(spark: SparkSession) -> None:
    """A run-time setting of the session; a smaller one of the user's stays."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= BATCH_ROWS:
        spark.conf.set(key, str(BATCH_ROWS))


def documents(docs: DataFrame) -> DataFrame:
    """doc_id and text only (null text: empty); every other column, whatever its name, is left behind before the first exchange."""
    small_batches(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir. Where it is unset, as in tests, a local session gets a folder of its own that goes with the process; a cluster must name one."""
    where = spark.conf.get("spark.checkpoint.dir", None) or getattr(spark, "_own_shared_dir", None)
    if not where:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = spark._own_shared_dir = tempfile.mkdtemp(prefix="shared_")
        atexit.register(shutil.rmtree, where, ignore_errors=True)
    return where


#: Paths of cuts made inside each open `scratch`, innermost last.
_open: list[list[str]] = []


def delete(spark: SparkSession, path: str) -> None:
    """Through Hadoop's file systems, wherever the folder is."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[None]:
    """Cuts made inside go at its end: for work whose result is written down elsewhere by then."""
    _open.append([])
    try:
        yield
    finally:
        for path in _open.pop():
            delete(spark, path)


def cut(df: DataFrame) -> DataFrame:
    """Cuts the lineage: writes a Parquet table to the shared folder and reads it again, so that lost executors cost a read and no recomputation."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/cut-{uuid.uuid4().hex}"
    if _open:
        _open[-1].append(path)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def slices(lengths: list[int] | np.ndarray, max_bytes: int = SLICE_BYTES, max_rows: int = SLICE_ROWS) -> Iterator[tuple[int, int]]:
    """Consecutive row ranges of at most max_bytes (or one row) and max_rows."""
    first, held = 0, 0
    for i, n in enumerate(lengths):
        if i > first and (held + n > max_bytes or i - first >= max_rows):
            yield first, i
            first, held = i, 0
        held += n
    if first < len(lengths):
        yield first, len(lengths)


def text_slices(batch: pa.RecordBatch, column: str = "text") -> Iterator[tuple[pa.RecordBatch, list[str]]]:
    """The batch in small slices, each with its texts (a column, or a field of a struct: row.text) as Python strings; null: empty."""
    name, _, field = column.partition(".")
    texts = batch.column(name).field(field) if field else batch.column(name)
    size = np.asarray(pa.compute.fill_null(pa.compute.binary_length(texts), 0))
    for a, b in slices(size):
        part = batch.slice(a, b - a)
        yield part, [t or "" for t in texts.slice(a, b - a).to_pylist()]


def map_arrow(df: DataFrame, step: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    return df.mapInArrow(step, schema)
