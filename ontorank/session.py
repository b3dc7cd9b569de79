"""Session helpers: the shared folder, cutting lineage, and what is computed once for a session."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.core.broadcast import Broadcast
from pyspark.sql import DataFrame, SparkSession, functions

#: Rows of a side that is broadcast, at most.
BROADCAST_ROWS = 2_000_000
_KEPT: dict[tuple, tuple[tuple, object]] = {}
#: Folders written and values shared since a scratch scope was opened, innermost last; None where these shall stay.
_SCRATCH: list[list[str | Broadcast] | None] = []
#: Where a folder that the driver can list by itself is; None for one that only Hadoop can.
_LOCAL: dict[tuple[str, str], str | None] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir. Only a local session without one gets a temporary folder, which goes with the driver."""
    jsc = spark.sparkContext._jsc.sc()
    if not jsc.getCheckpointDir().isDefined():
        given = spark.conf.get("spark.checkpoint.dir", None)
        if not given:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("spark.checkpoint.dir isn't set: a cluster needs a folder that driver and executors share")
            given = tempfile.mkdtemp(prefix="ontorank-")
            atexit.register(shutil.rmtree, given, True)
        spark.sparkContext.setCheckpointDir(given)
    return jsc.getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """df computed once, written to the shared folder and read back: later plans start there, and lost executors don't matter."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{uuid.uuid4().hex}"
    if _SCRATCH and _SCRATCH[-1] is not None:
        _SCRATCH[-1].append(path)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def share(spark: SparkSession, value: object) -> Broadcast:
    """value, broadcast; a scratch scope takes it away."""
    out = spark.sparkContext.broadcast(value)
    if _SCRATCH and _SCRATCH[-1] is not None:
        _SCRATCH[-1].append(out)
    return out


@contextmanager
def scratch(spark: SparkSession) -> Iterator[None]:
    """What is cut or shared inside is deleted at the end; for work whose result doesn't read it any more."""
    _SCRATCH.append([])
    try:
        yield
    finally:
        for x in _SCRATCH.pop() or ():
            if isinstance(x, str):
                remove(spark, x)
            else:
                x.destroy()


def remove(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def version(spark: SparkSession, folder: str) -> tuple:
    """Names, sizes and times of what a folder holds, so that indexes of tables that change are built anew."""
    whole = (spark.sparkContext.applicationId, folder)
    if whole not in _LOCAL:
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
        uri = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).makeQualified(where).toUri()
        _LOCAL[whole] = uri.getPath() if uri.getScheme() == "file" else None
    if (at := _LOCAL[whole]) is not None:  # a call to the JVM for each file's each property takes many times as long
        if not os.path.exists(at):
            return ()
        with os.scandir(at) as files:
            return tuple(sorted((f.name, f.stat().st_size, f.stat().st_mtime_ns) for f in files))
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    fs = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(where):
        return ()
    return tuple(sorted((f.getPath().getName(), f.getLen(), f.getModificationTime()) for f in fs.listStatus(where)))


def kept(spark: SparkSession, key: tuple, make: Callable[[], DataFrame]) -> DataFrame:
    """The result of make(), cut, once for a session and key (ontology indexes are asked for again and again)."""
    return remembered(spark, key, lambda: cut(make()))


def remembered(spark: SparkSession, key: tuple, make: Callable[[], object]):
    """What make() gives, once for a session and key.

    A key that begins with a folder holds as long as that folder's files stay as they are.
    """
    state = version(spark, key[0]) if isinstance(key[0], str) and "/" in key[0] else ()
    whole = (spark.sparkContext.applicationId, *key)
    if whole not in _KEPT or _KEPT[whole][0] != state:
        _SCRATCH.append(None)
        try:
            _KEPT[whole] = (state, make())
        finally:
            _SCRATCH.pop()
    return _KEPT[whole][1]


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> bool:
    """Whether df has at most so many rows; reads no more than needed to tell."""
    return df.limit(rows + 1).count() <= rows


def hinted(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df, to be broadcast if it has at most so many rows."""
    return functions.broadcast(df) if small(df, rows) else df
