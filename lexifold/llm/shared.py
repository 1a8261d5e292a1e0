"""Helpers that every operator of this subpackage uses: shared tables, row keys, Arrow output."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Stands for a null doc_id inside the operators: it sorts before every other id.
NO_ID = -(1 << 63)
#: Rows of a table that may be broadcast; beyond it Spark's own join strategy is left to decide.
MAX_BROADCAST_ROWS = 100_000


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir, or a local one where it is unset (tests)."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="lexifold-"))
    return f"{sc.getCheckpointDir()}/{uuid.uuid4().hex}"


def materialise(df: DataFrame) -> DataFrame:
    """Write a table to the shared folder and read it back; cuts the lineage and survives lost executors."""
    path = shared_dir(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def id_key(name: str = "doc_id") -> Column:
    return F.coalesce(F.col(name).cast("long"), F.lit(NO_ID))


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def small(df: DataFrame) -> DataFrame:
    """Mark a table for broadcast if it is counted to be small; else leave it as it is."""
    return F.broadcast(df) if df.limit(MAX_BROADCAST_ROWS + 1).count() <= MAX_BROADCAST_ROWS else df


def input_bytes(df: DataFrame) -> int:
    """Spark's own estimate of a table's size; needs no job."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def bucket_count(df: DataFrame, per_bucket: int = 4 << 20, least: int = 128, most: int = 1 << 20) -> int:
    """Exchange buckets so that each holds a bounded share of the table."""
    return int(min(most, max(least, input_bytes(df) // per_bucket)))


def groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[tuple[object, pa.Table]]:
    """Runs of equal keys of a partition that is sorted by ``key``; one group is in memory at a time."""
    held: list[pa.RecordBatch] = []
    current = None
    for batch in batches:
        if not batch.num_rows:
            continue
        col = batch.column(batch.schema.get_field_index(key)).to_numpy(zero_copy_only=False)
        cuts = [0, *(np.flatnonzero(col[1:] != col[:-1]) + 1).tolist(), batch.num_rows]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            if held and col[a] != current:
                yield current, pa.Table.from_batches(held)
                held = []
            current = col[a]
            held.append(batch.slice(a, b - a))
    if held:
        yield current, pa.Table.from_batches(held)


def tidy(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same batches; memory that was freed goes back to the system when the task ends.

    Spark keeps Python workers for later tasks, and what they hold on to counts against the executor all the time.
    """
    try:
        yield from batches
    finally:
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL("libc.so.6").malloc_trim(0)
        except (OSError, AttributeError):  # another C library
            pass


def lists_of(values: np.ndarray, cuts: np.ndarray) -> list[bytes]:
    """One binary per stretch of ``values`` between consecutive cuts."""
    raw, w = np.ascontiguousarray(values).tobytes(), values.dtype.itemsize
    return [raw[a * w : b * w] for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)]


def squeeze(raw: bytes) -> bytes:
    """Compressed with its length in front; smaller than what the exchange's own codec makes of it."""
    return len(raw).to_bytes(4, "little") + pa.compress(raw, codec="zstd", asbytes=True)


def unsqueeze(packed: bytes) -> bytes:
    return pa.decompress(packed[4:], int.from_bytes(packed[:4], "little"), codec="zstd", asbytes=True)
