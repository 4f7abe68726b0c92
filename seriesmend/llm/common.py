"""What several operators share: reading tables, scratch tables, Arrow columns as NumPy arrays."""

from __future__ import annotations

import ctypes
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from seriesmend.session import materialise, shared_folder  # noqa: F401

#: Stands for a null document id inside Python workers; sorts after every real id.
NULL_ID = np.iinfo(np.int64).max


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def trim() -> None:
    """Gives freed memory back; for the end of a task, as the worker lives on and other operators run in it."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library


def release(shared) -> None:
    """Drops a worker's copy of a broadcast value, which it would keep for other operators' tasks; it is read again on need."""
    shared.__dict__.pop("_value", None)


def width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def source_bytes(df: DataFrame) -> int:
    """Catalyst's estimate of what df reads: the sizes of its sources, where they are known. No job runs."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = [int(leaves.apply(i).stats().sizeInBytes()) for i in range(leaves.size())]
    return sum(x for x in sizes if x < 1 << 60)  # a source of unknown size claims the largest


def spread(df: DataFrame, bytes_each: int) -> int:
    """Partitions to deal df to: the session's number, and more where the input is larger."""
    return max(width(df.sparkSession), min(200_000, math.ceil(source_bytes(df) / bytes_each)))


def join_facts(rows: DataFrame, facts: DataFrame, key: str | list[str], count: str, total: int, most: int = 50_000) -> DataFrame:
    """rows with what facts says of their keys; facts: one row a key, with `count`, how many of the `total` rows have it.

    A key of more than total / most rows is hot. There are fewer than `most` of those, so their facts go to all tasks
    and their rows stay where they are; only rows of other keys are dealt by key, which none of them can overload."""
    keys, cut = [key] if isinstance(key, str) else key, max(1, total // most)
    hot = F.broadcast(facts.where(F.col(count) > cut))
    return rows.join(hot, keys).unionByName(rows.join(F.broadcast(facts.where(F.col(count) > cut).select(*keys)), keys, "left_anti").join(facts.where(F.col(count) <= cut), keys))


def unused(df: DataFrame, name: str) -> str:
    """A column name like `name` that df doesn't have in any case of letters."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def id_and_text(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns an operator needs, under fixed names; extra columns never clash."""
    return df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))


def ids_of(column: pa.Array) -> np.ndarray:
    return column.fill_null(int(NULL_ID)).to_numpy(zero_copy_only=False).astype(np.int64)


def ids_back(ids: np.ndarray) -> pa.Array:
    return pa.array(ids, pa.int64(), mask=ids == NULL_ID)


def byte_texts(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of each text, null as empty."""
    return column.cast(pa.large_binary()).fill_null(b"").to_pylist()


def blob_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All texts of a column end to end as bytes, and the n + 1 offsets; no copy where Arrow allows."""
    column = column.cast(pa.large_binary()).fill_null(b"")
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    if data is None or len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]], offsets - offsets[0]


def binary_column(blob: np.ndarray, offsets: np.ndarray) -> pa.Array:
    """A binary column over pieces of one buffer, without a loop over rows."""
    offsets = np.ascontiguousarray(offsets, np.int32)
    return pa.Array.from_buffers(pa.binary(), len(offsets) - 1, [None, pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(blob))])


def slices(batch: pa.RecordBatch, column: str, most_bytes: int):
    """The batch in runs of rows of about most_bytes of text each; a longer text stands alone."""
    if batch.num_rows == 0:
        return
    _, offsets = blob_of(batch.column(column))
    start = 0
    while start < batch.num_rows:
        stop = int(np.searchsorted(offsets, offsets[start] + most_bytes, side="right")) - 1
        stop = min(max(stop, start + 1), batch.num_rows)
        yield batch.slice(start, stop - start)
        start = stop


def halves(batch: pa.RecordBatch, most_bytes: int):
    """The batch in runs of rows of at most most_bytes, whatever its columns; a larger row stands alone."""
    if batch.num_rows <= 1 or batch.nbytes <= most_bytes:
        yield batch
    else:
        middle = batch.num_rows // 2
        yield from halves(batch.slice(0, middle), most_bytes)
        yield from halves(batch.slice(middle), most_bytes)


def ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Positions start, start + 1, ... of each run, run after run."""
    total = int(lengths.sum())
    if total == 0:
        return np.zeros(0, np.int64)
    ends = np.cumsum(lengths)
    return np.arange(total, dtype=np.int64) + np.repeat(starts - (ends - lengths), lengths)
