"""The folder that all executors share, checked broadcasts, and the memory of Python workers."""

from __future__ import annotations

import ctypes
import os
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def shared_dir(spark: SparkSession) -> str:
    """A fresh path below spark.checkpoint.dir. Where that is unset, a local folder serves a local session (tests); on a cluster it is an error."""
    sc = spark.sparkContext
    root = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not root:
        if not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir isn't set: executors need a folder that they share")
        root = "file://" + tempfile.mkdtemp(prefix="pairlens-")
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(root)
    return f"{root.rstrip('/')}/{uuid.uuid4().hex}"


def materialise(df: DataFrame) -> DataFrame:
    """Write once as Parquet in the shared folder and read again: cuts lineage and survives lost executors."""
    path = shared_dir(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def packed(docs: DataFrame, **columns: str) -> DataFrame:
    """(row STRUCT of all columns, named columns): so that no column of the input can clash with an operator's own."""
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), *[F.col(f"`{c}`").alias(k) for k, c in columns.items()])


def unpacked(rows: DataFrame, *extra: str) -> DataFrame:
    """The struct's columns again, then the extra ones. A column of the input that has the name of an extra one gets as many ``_in`` at its end as make it unique."""
    names = rows.schema["row"].dataType.names
    taken, out = {*names, *extra}, []
    for c in names:
        to = c
        while to in extra or to != c and to in taken:
            to += "_in"
        taken.add(to)
        out.append(F.col(f"row.`{c}`").alias(to))
    return rows.select(*out, *extra)


def id_of(docs: DataFrame, name: str) -> Column:
    """An id column as BIGINT where it is integral, else as it is."""
    c = F.col(f"`{name}`")
    return c.cast("bigint") if isinstance(docs.schema[name].dataType, T.IntegralType) else c


def id_type(docs: DataFrame, name: str) -> str:
    kind = docs.schema[name].dataType
    return "BIGINT" if isinstance(kind, T.IntegralType) else kind.simpleString()


def integer_id(docs: DataFrame, name: str) -> Column:
    """An id column as BIGINT; a TypeError for ids that aren't integral."""
    if not isinstance(docs.schema[name].dataType, (T.IntegralType, T.NullType)):
        raise TypeError(f"{name} is {docs.schema[name].dataType.simpleString()}; this operator needs integer ids")
    return F.col(f"`{name}`").cast("bigint")


#: Rows of (BIGINT) ids up to which a side is broadcast; beyond it the same join shuffles.
BROADCAST_IDS = 4_000_000


def keyed_join(left: DataFrame, ids: DataFrame, on: str, how: str, n_ids: int) -> DataFrame:
    """Join by a narrow id table whose row count was measured: broadcast if small, else a shuffle join."""
    return left.join(F.broadcast(ids) if n_ids <= BROADCAST_IDS else ids, on, how)


#: What a Python worker keeps between tasks, by name: how to let go of it.
CACHES: dict[str, Callable[[], None]] = {}


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], *keep: str):
    """``run`` for mapInArrow, for workers that go from operator to operator: it begins by dropping the caches that it doesn't name, and
    ends by giving freed memory back to the system, which neither Arrow's pool nor malloc does by itself."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for name, clear in CACHES.items():
            if name not in keep:
                clear()
        try:
            yield from run(batches)
        finally:
            give_back()

    return task


def storage(uri: str):
    """(Arrow file system, path) of a folder or file: local, hdfs, or an object store, whatever executors share."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(re.sub(r"^s3[an]://", "s3://", uri) if "://" in uri or uri.startswith("file:") else os.path.abspath(uri))


def give_back() -> None:
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        return  # no glibc: nothing to trim
