"""What the operators share: reading tables, the shared folder, and cutting Arrow batches by bytes."""

from __future__ import annotations

import atexit
import ctypes
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that a worker handles at a time.
SLICE_BYTES = 8 << 20
#: Bytes and rows of an Arrow batch between an executor and its Python workers.
BATCH_BYTES, BATCH_ROWS = 4 << 20, 4_000


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """One of the given tables, pruned to the columns named."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. Only a local session without one gets a temporary folder, which goes with the driver."""
    given = spark.conf.get("spark.checkpoint.dir", None)
    if not given:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        if found.isDefined():
            given = found.get()
        elif spark.sparkContext.master.startswith("local"):
            given = tempfile.mkdtemp(prefix="ontorank-")
            atexit.register(shutil.rmtree, given, True)
        else:
            raise ValueError("spark.checkpoint.dir isn't set: a cluster needs a folder that driver and executors share")
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(given)
    return given.rstrip("/")


def shared_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"


#: Folders written and not yet deleted.
_WRITTEN: list[str] = []


def materialize(df: DataFrame, what: str, by: str | None = None) -> DataFrame:
    """Writes df to the shared folder and reads it back: lineage ends there and survives lost executors. by: a column of few values whose rows are read apart."""
    spark = df.sparkSession
    path = shared_path(spark, what)
    _WRITTEN.append(path)
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def written() -> int:
    """A mark: how many folders are there by now."""
    return len(_WRITTEN)


def remove_written(spark: SparkSession, since: int, upto: int) -> None:
    """Deletes what was written between two marks, once nothing reads it any more."""
    for path in _WRITTEN[since:upto]:
        remove(spark, path)
    del _WRITTEN[since:upto]


def broadcast_if_small(df: DataFrame, rows: int = 2_000_000) -> DataFrame:
    """df, to be broadcast if it has at most so many rows; reads no more than needed to tell."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def join_to_groups(left: DataFrame, groups: DataFrame, key: str, size: str, total: int, hot: int = 1_000, most_hot: int = 100_000) -> DataFrame:
    """left with the columns of groups (one row for each key), without rows whose key isn't there.

    groups tells in the column `size` how many rows of left have the key. Keys of more than `hot` rows (or their 1 / most_hot,
    so there are at most most_hot of them) are broadcast, so no task gets all of a large group; the others are shuffled.
    """
    limit = max(hot, total // most_hot)
    large = groups.where(F.col(size) > limit)
    if large.isEmpty():
        return left.join(groups, key)
    few = F.broadcast(large)
    cold = left.join(few.select(key), key, "left_anti").join(groups.where(F.col(size) <= limit), key)
    return left.join(few, key).unionByName(cold)


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def held_out(doc_id: Column) -> Column:
    """True for the third of the documents that no model may learn from."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def ascii_lower(text: Column) -> Column:
    """Lower-cases A-Z alone. lower() does the same on pure ASCII and is much faster there."""
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))


def give_back() -> None:
    """Returns freed memory to the system: workers are kept for other tasks, and both allocators hold on to their peak."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def map_arrow(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema) -> DataFrame:
    """mapInArrow by batches of few bytes, so that memory on both sides of the pipe depends neither on rows nor on long texts."""
    df.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    df.sparkSession.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))

    def tidied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b
            del b
            give_back()

    def bounded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(tidied(batches))
        give_back()

    return df.mapInArrow(bounded, schema)


def slices(batch: pa.RecordBatch, column: str, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The batch in runs of rows of about `most` bytes in the column; a longer row stands alone."""
    if not batch.num_rows:
        return
    import pyarrow.compute as pc

    size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    part = (np.cumsum(size) - 1).clip(0) // most
    edges = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
    for a, b in zip(edges, edges[1:]):
        yield batch.slice(a, b - a)
