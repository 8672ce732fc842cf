"""What the operators of this subpackage share: bounded Arrow slices and shared-folder stages."""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from treequery.functions.shipping import ship
from treequery.functions.staging import fresh_folder, stage

__all__ = ["bounded", "crc32_mod", "fresh_folder", "gathered", "read_table", "ship", "stage", "two_columns", "utf8_bytes", "whole"]


BATCH_ROWS = 2000
BATCH_BYTES = 1 << 20


def bound_batches(spark: SparkSession) -> None:
    """Arrow batches of at most BATCH_ROWS rows and about BATCH_BYTES bytes: with texts in them, Spark's defaults hold tens of megabytes on both sides."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(key, "10000"))
    if now <= 0 or now > BATCH_ROWS:
        spark.conf.set(key, str(BATCH_ROWS))
    size = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark.conf.get(size, None) is None:
        spark.conf.set(size, str(BATCH_BYTES))


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    bound_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def two_columns(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, text) whatever else the table has; a null text counts as empty."""
    ship(df.sparkSession)
    bound_batches(df.sparkSession)
    return df.select(
        F.col(id_col).cast("long").alias("doc_id"),
        F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"),
    )


def crc32_mod(id_col: Column, modulus: int) -> Column:
    """Remainder of the crc32 of an id written as text."""
    return F.crc32(F.coalesce(id_col.cast("string"), F.lit("")).cast("binary")) % modulus


def bounded(batches: Iterable[pa.RecordBatch], column: str, limit: int) -> Iterator[pa.RecordBatch]:
    """Cuts batches so that each holds about `limit` bytes of `column`; a longer single value stays whole."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
        group = (np.cumsum(sizes, dtype=np.int64) - sizes) // limit
        cuts = np.flatnonzero(np.diff(group)) + 1
        for a, b in zip(np.r_[0, cuts], np.r_[cuts, batch.num_rows], strict=True):
            yield batch.slice(a, b - a)
    release()


def release() -> None:
    """Gives free memory back at the end of a task: workers live on, and an executor holds several."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries do so by themselves
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def gathered(batches: Iterable[pa.RecordBatch], column: str, limit: int) -> Iterator[pa.Table]:
    """Joins small batches into tables of about `limit` bytes of `column`."""
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in bounded(batches, column, limit):
        size += pc.sum(pc.binary_length(batch.column(column))).as_py() or 0
        held.append(batch)
        if size >= limit:
            yield pa.Table.from_batches(held)
            held, size = [], 0
    if held:
        yield pa.Table.from_batches(held)


def whole(column: pa.ChunkedArray | pa.Array) -> pa.Array:
    """One array, of the small-offset type where that is possible."""
    out = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return out if isinstance(out, pa.Array) else pa.concat_arrays(out.chunks)


def utf8_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all strings of a column without nulls in one array, and where each starts (one more entry at the end)."""
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8)[at[0] : at[-1]] if data is not None and at[-1] > at[0] else np.empty(0, np.uint8)
    return raw, at - at[0]
