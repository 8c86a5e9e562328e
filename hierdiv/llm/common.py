"""Helpers shared by the training-data operators: tables, shared folders, Arrow batches."""

from __future__ import annotations

import atexit
import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from functools import wraps

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: Bytes of text that a kernel works on at once; a longer document is a piece of its own.
PIECE_BYTES = 2 << 20
#: Bytes of an Arrow batch where a table is stored; JVM and Python each hold several batches a task.
BATCH_BYTES = 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Where the session names none, one is set for a session of one machine (tests); on a cluster that is an error.
    """
    where = spark.conf.get("spark.checkpoint.dir", None)
    if where is None:
        kept = spark.sparkContext._jsc.sc().getCheckpointDir()
        if kept.isDefined():
            return kept.get()
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = f"file://{tempfile.mkdtemp(prefix='hierdiv-')}"
        spark.sparkContext.setCheckpointDir(where)
    return where


_SWEPT: set[str] = set()


def _delete(spark: SparkSession, path: str) -> None:
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)


def _sweep(spark: SparkSession, path: str) -> None:
    if spark.sparkContext._jsc is not None:
        _delete(spark, path)


@contextmanager
def settings(spark: SparkSession, **values: str):
    """Settings of the session for what is run inside, named with underscores for dots."""
    values = {k.replace("_", "."): v for k, v in values.items()}
    before = {k: spark.conf.get(k, None) for k in values}
    for k, v in values.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def shuffles_dropped(spark: SparkSession):
    """What is run inside leaves no shuffle files behind. Else they stay until the driver happens to collect garbage, and a chain of
    writes holds those of all its steps on disk at once."""
    return settings(spark, spark_sql_classic_shuffleDependency_fileCleanup_enabled="true")


def returned() -> None:
    """Gives freed memory back to the system; allocators keep it otherwise, in each of an executor's idle Python workers."""
    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


def returning(kernel: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]):
    """The kernel, with the memory that it freed returned when a task ends."""

    @wraps(kernel)
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from kernel(batches)
        finally:
            returned()

    return run


def stored(df: DataFrame, name: str) -> DataFrame:
    """Writes df as Parquet in the shared folder and reads it again: lineage ends here, and a lost
    executor costs the tasks it ran, not what stands above them. Its shuffles end with the write.
    Tables not discarded before go when the application ends."""
    spark = df.sparkSession
    own = f"{shared_dir(spark)}/tables/{spark.sparkContext.applicationId}"
    if own not in _SWEPT:
        _SWEPT.add(own)
        atexit.register(_sweep, spark, own)
    path = f"{own}/{name}-{uuid.uuid4().hex}"
    with shuffles_dropped(spark), settings(spark, spark_sql_execution_arrow_maxBytesPerBatch=str(BATCH_BYTES)):
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Removes tables of ``stored`` that nothing will read again."""
    for df in tables:
        if (path := getattr(df, "_stored_at", None)) is not None:
            _delete(df.sparkSession, path)


def pieces(batches: Iterator[pa.RecordBatch], column: str, limit: int = PIECE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cuts batches between rows so that the text of each piece stays near ``limit`` bytes."""
    for batch in batches:
        if not batch.num_rows:
            continue
        offsets = text_offsets(batch.column(column))
        at = 0
        while at < batch.num_rows:
            end = int(np.searchsorted(offsets, offsets[at] + limit, side="right")) - 1
            end = min(max(end, at + 1), batch.num_rows)
            yield batch.slice(at, end - at)
            at = end


def text_offsets(column: pa.Array) -> np.ndarray:
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    raw = np.frombuffer(column.buffers()[1], dtype=np.int64 if wide else np.int32)
    return raw[column.offset : column.offset + len(column) + 1].astype(np.int64)


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a text column and the offsets of its rows; a null row is empty."""
    if column.null_count:
        column = column.fill_null("")
    offsets = text_offsets(column)
    data = column.buffers()[2]
    whole = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    return whole[offsets[0] : offsets[-1]], offsets - offsets[0]


def partitions_for(df: DataFrame) -> int:
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions", "200"))


def fresh_name(name: str, taken) -> str:
    """``name``, with underscores put before it until no column of ``taken`` is called so (in either case, as Spark compares)."""
    known = {c.lower() for c in taken}
    while name.lower() in known:
        name = f"_{name}"
    return name
