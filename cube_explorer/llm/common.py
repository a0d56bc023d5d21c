"""Shared plumbing: tables, intermediate results that outlive a lost executor, Arrow helpers."""

from __future__ import annotations

import ctypes
import gc
import re
import tempfile
import time
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Every white-space character that separates words: space, tab to carriage return.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster names in ``spark.checkpoint.dir``; one of our own only where that is unset."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not getattr(spark, "_own_shared_dir", None):
        if not re.fullmatch(r"local(\[[^,\]]*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        spark._own_shared_dir = "file://" + tempfile.mkdtemp(prefix="cube_explorer_")
    return spark._own_shared_dir


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Writes ``df`` as Parquet in the shared folder and reads it back: lineage ends there, and any executor can read it."""
    path = f"{shared_dir(df.sparkSession)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def settled(df: DataFrame, tag: str) -> DataFrame:
    """As :func:`materialise`; the shuffle files that ``df`` took are deleted too, which Spark does once the driver has collected their plans as garbage."""
    out = materialise(df, tag)
    del df
    gc.collect()
    for pause in (0.2, 0):  # what held the plans goes after the first collection, the plans at the second
        out.sparkSession._jvm.System.gc()
        time.sleep(pause)
    return out


def discard(*dfs: DataFrame | None) -> None:
    """Deletes what :func:`materialise` wrote; only for results that nothing reads any more."""
    for df in dfs:
        path = getattr(df, "_written_at", None)
        if path:
            spark = df.sparkSession
            jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
            jpath.getFileSystem(spark._jsc.hadoopConfiguration()).delete(jpath, True)


def as_binary(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of each text, null as empty."""
    return [b"" if x is None else x for x in column.cast(pa.binary()).to_pylist()]


def as_texts(column: pa.Array) -> list[str]:
    return ["" if x is None else x for x in column.to_pylist()]


def slices(batches: Iterator[pa.RecordBatch], column: str, max_bytes: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Cuts batches so that ``column`` holds about ``max_bytes`` a slice: memory follows the slice, not the batch."""
    for batch in batches:
        rows = batch.num_rows
        if not rows:
            continue
        size = max(1, batch.column(batch.schema.get_field_index(column)).nbytes)
        step = max(1, int(rows * max_bytes / size))
        for at in range(0, rows, step):
            yield batch.slice(at, step)


def row_slices(batch: pa.RecordBatch, max_bytes: int) -> Iterator[pa.RecordBatch]:
    """Cuts a batch so that a slice holds about ``max_bytes`` in all columns."""
    step = max(1, int(batch.num_rows * max_bytes / max(1, batch.nbytes)))
    for at in range(0, batch.num_rows, step):
        yield batch.slice(at, step)


def give_back() -> None:
    """Hands freed memory back to the system at the end of a group, since a worker that's used again would keep it."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def finite_vector(vector: Column) -> Column:
    """True for vectors that hold only finite components and aren't zero; null, empty and zero vectors: false."""
    ok = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return F.coalesce(ok & F.exists(vector, lambda x: x != 0), F.lit(False))
