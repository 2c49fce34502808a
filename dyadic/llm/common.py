"""Shared helpers: the folder that driver and executors share, and Arrow row blocks."""

from __future__ import annotations

import ctypes
import gc
import os
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors can reach: ``spark.checkpoint.dir``.

    Only where the setting is absent on a single-machine session (as in tests)
    a folder of our own is made.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None) or None
    if folder is None and spark.sparkContext.getCheckpointDir():
        folder = spark.sparkContext.getCheckpointDir()
    if folder is None:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        folder = "file://" + os.path.join(tempfile.gettempdir(), "checkpoints", uuid.uuid4().hex)
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def fresh_folder(spark: SparkSession, name: str) -> str:
    """A path of its own below the shared folder."""
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def remove_folder(spark: SparkSession, path: str) -> None:
    """Deletes a folder of ours through Hadoop's file system."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def tidy(spark: SparkSession) -> None:
    """Gives back what finished jobs have left in the driver: broadcasts, generated classes, freed memory of its Python."""
    spark.sparkContext._jvm.java.lang.System.gc()
    gc.collect()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc
    if trim is not None:
        trim(0)


def checkpointed(df: DataFrame) -> DataFrame:
    """Cuts the lineage through the shared folder; survives lost executors."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def free_names(columns: list[str], *wanted: str) -> list[str]:
    """Names for columns of our own beside the given ones, none of which they clash with."""
    taken, out = {c.lower() for c in columns}, []
    for name in wanted:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


def row_blocks(batches: Iterator[pa.RecordBatch], text: str, max_bytes: int) -> Iterator[pa.RecordBatch]:
    """Cuts Arrow batches into blocks of whole rows with about ``max_bytes`` of text.

    A single text longer than that is a block of its own.
    """
    for batch in batches:
        column = batch.column(batch.schema.get_field_index(text))
        sizes = pc.binary_length(column).fill_null(0).to_numpy(zero_copy_only=False)
        first = 0
        total = 0
        for i, n in enumerate(sizes.tolist()):
            if i > first and total + n > max_bytes:
                yield batch.slice(first, i - first)
                first, total = i, 0
            total += n
        if first < batch.num_rows:
            yield batch.slice(first)


def gathered_blocks(batches: Iterator[pa.RecordBatch], text: str, max_bytes: int) -> Iterator[pa.RecordBatch]:
    """The same with blocks that go on over Arrow batches, so that few are much smaller than ``max_bytes``."""
    held: list[pa.RecordBatch] = []
    total = 0

    def joined() -> pa.RecordBatch:
        return held[0] if len(held) == 1 else pa.Table.from_batches(held).combine_chunks().to_batches()[0]

    for block in row_blocks(batches, text, max_bytes):
        n = pc.sum(pc.binary_length(block.column(block.schema.get_field_index(text)))).as_py() or 0
        if held and total + n > max_bytes:
            yield joined()
            held, total = [], 0
        held.append(block)
        total += n
    if held:
        yield joined()


def written(df: DataFrame, path: str) -> DataFrame:
    """Cuts the lineage by a table in the shared folder: small results are few files, so the next step has few tasks."""
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def utf8_buffer(column: pa.Array):
    """Bytes of a string column, and the offsets of its rows (nulls count as empty)."""
    import numpy as np

    column = column.fill_null("") if column.null_count else column
    if pa.types.is_large_string(column.type):
        column = column.cast(pa.string())
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = column.buffers()[2]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]] if len(offsets) else raw[:0], offsets - offsets[0]


def map_blocks(df: DataFrame, columns: list[str], schema: str, make: Callable, text: str = "text", max_bytes: int = 8 << 20) -> DataFrame:
    """Runs ``make()`` once per task, and what it returns on each block of rows.

    ``make`` builds the task's state (tables, memo) and returns a function from
    a RecordBatch to a RecordBatch, or to a list of them.
    """

    def run(batches):
        work = make()
        for block in row_blocks(batches, text, max_bytes):
            out = work(block)
            yield from out if isinstance(out, list) else [out]

    return df.select(*columns).mapInArrow(run, schema)
