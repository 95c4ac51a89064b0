"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import os
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: Upper bounds of one Arrow batch handed to Python, so that a run of very long
#: documents can't fill a worker's memory.
BATCH_ROWS = 2500
BATCH_BYTES = 2 << 20
#: Rows that a Parquet scan decodes at once, and bytes of a row group: texts are long, and large arrays make an executor's heap grow for good.
SCAN_ROWS = 512
GROUP_BYTES = 16 << 20
#: Rows of a table of known size that a task takes at least: small tables needn't have a task and a file for each shuffle partition.
TASK_ROWS = 4096

#: The ASCII white space that separates words.
LOWER_ASCII = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))


#: Broadcasts of operators that came before; executors fetch one again if an earlier result is read once more.
_sent: list = []


def broadcast(spark: SparkSession, value):
    """A broadcast that executors drop when the next operator begins."""
    _sent.append(spark.sparkContext.broadcast(value))
    return _sent[-1]


def prepare(spark: SparkSession, batch_bytes: int = BATCH_BYTES) -> None:
    """Set the run-time settings that bound batches, and free what earlier operators have broadcast."""
    while _sent:
        old = _sent.pop()
        if old._sc is spark.sparkContext and old._sc._jsc is not None:
            old.unpersist()
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(batch_bytes))
    spark.conf.set("spark.sql.parquet.columnarReaderBatchSize", str(SCAN_ROWS))


def shared_dir(spark: SparkSession, name: str) -> str:
    """A new folder below spark.checkpoint.dir, which all executors share.

    Where the setting is absent (a single machine, as in tests), a folder
    below /tmp/checkpoints is used and set as the checkpoint folder.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = "file:///tmp/checkpoints/skewgraph"
        if spark.sparkContext.getCheckpointDir() is None:
            spark.sparkContext.setCheckpointDir(root)
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex[:12]}"


def gathered(df: DataFrame, rows: int, task_rows: int = TASK_ROWS) -> DataFrame:
    """df, of at most so many rows, in no more tasks than they are worth; large tables keep their partitions.

    Not for what a Python function makes of a sort-merge join: its sorts keep their memory until the task ends.
    """
    return df.coalesce(max(1, -(-rows // task_rows)))


def stored(df: DataFrame, name: str, rows: int | None = None, task_rows: int = TASK_ROWS) -> DataFrame:
    """Write a table to the shared folder and read it back: lineage ends here. rows: a bound on its rows, where one is known."""
    spark = df.sparkSession
    if rows is not None:
        df = gathered(df, rows, task_rows)
    path = shared_dir(spark, name)
    df.write.option("parquet.block.size", GROUP_BYTES).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def file_system(uri: str):
    """The file system of a URI, and the path in it. Works on executors."""
    from pyarrow import fs

    if "://" not in uri and not uri.startswith("file:"):
        return fs.LocalFileSystem(), uri
    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    return fs.FileSystem.from_uri(uri)


#: What operators keep in a worker, and how to drop it; workers go from one operator to the next.
_kept: dict[str, Callable[[], None]] = {}


def keeps(owner: str, drop: Callable[[], None]) -> None:
    _kept[owner] = drop


def entering(owner: str = "") -> None:
    """Drop what other operators have kept in this worker."""
    others = [name for name in _kept if name != owner]
    for name in others:
        _kept.pop(name)()
    if others:
        trim()


def trim() -> None:
    """Give memory that this process no longer uses back to the machine."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def tidied(parts: Iterator[pa.RecordBatch], owner: str = "") -> Iterator[pa.RecordBatch]:
    """The batches of a partition; at its end, memory that the worker no longer uses goes back to the machine."""
    entering(owner)
    try:
        yield from parts
    finally:
        trim()


def utf8(column: pa.Array) -> list[bytes | None]:
    """The values of a string column as UTF-8, without decoding them."""
    return column.cast(pa.binary()).to_pylist()


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def batches(rows: Iterator[tuple], schema: pa.Schema, size: int = 2000) -> Iterator[pa.RecordBatch]:
    """Gather tuples into record batches."""
    held: list[tuple] = []
    for row in rows:
        held.append(row)
        if len(held) >= size:
            yield batch_of(held, schema)
            held = []
    if held:
        yield batch_of(held, schema)


def batch_of(rows: list[tuple], schema: pa.Schema) -> pa.RecordBatch:
    columns = list(zip(*rows)) if rows else [()] * len(schema)
    return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(columns, schema)], schema=schema)


def tokenizer_path(name: str) -> str:
    """Where a public vocabulary file lies on this machine."""
    from skewgraph import _tokenizer_assets

    return _tokenizer_assets.path(name)


def exists(path: str) -> bool:
    return os.path.exists(path)
