"""Helpers of the training-data operators: shared storage, table reading, Arrow batching."""

from __future__ import annotations

import sys
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words everywhere in this subpackage: runs without space, tab, line feed, vertical tab, form feed, carriage return.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``. Where it is unset, a local session gets a temporary one and a cluster an error."""
    sc = spark.sparkContext
    configured = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not configured:
        if sc.master.split("[")[0] != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        configured = tempfile.mkdtemp(prefix="proxgraph-checkpoint-")
        sc.setCheckpointDir(configured)
    elif not sc.getCheckpointDir():
        sc.setCheckpointDir(configured)
    return configured


def fresh_dir(spark: SparkSession, label: str) -> str:
    """A new folder under the shared one, not yet created."""
    return f"{shared_dir(spark).rstrip('/')}/{label}-{uuid.uuid4().hex}"


def pin(df: DataFrame) -> DataFrame:
    """Compute once and keep in the shared checkpoint folder: survives lost executors, cuts lineage."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def drop_dir(spark: SparkSession, folder: str) -> None:
    """Remove a folder that this session wrote, with all it holds."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def slices(batches: Iterator[pa.RecordBatch], column: str, rows: int = 512, size: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Parts of batches with at most ``rows`` rows and ``size`` bytes in a string or binary column; a longer value comes alone.

    Spark bounds the bytes of its own batches; kernels that hold several objects for each word need a lower bound.
    """
    for batch in batches:
        ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        at = 0
        while at < batch.num_rows:
            before = int(ends[at - 1]) if at else 0
            end = max(at + 1, min(at + rows, int(np.searchsorted(ends, before + size, "right"))))
            yield batch.slice(at, end - at)
            at = end


def worker_cache() -> dict:
    """A dictionary that lives as long as the Python worker, over all its tasks. For pure, rebuildable values only."""
    return sys.__dict__.setdefault("_proxgraph_worker_cache", {})


def open_fs(uri: str):
    """(file system, path) of a URI or local path, for files written by tasks."""
    from pyarrow import fs

    if "://" not in uri and not uri.startswith("file:"):
        return fs.LocalFileSystem(), uri
    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri.removeprefix("file:").lstrip("/")
    return fs.FileSystem.from_uri(uri)


def texts_of(column: pa.Array) -> list[str]:
    """Python strings; null becomes the empty text."""
    return [x if x is not None else "" for x in column.to_pylist()]


def word_count(text: Column) -> Column:
    """Column: number of words of a text (null: 0), inside code generation.

    Every word collapses to one mark, then the white space goes; what is left is counted.
    """
    marks = F.regexp_replace(F.coalesce(text, F.lit("")), WORD, "w")
    return F.length(F.translate(marks, " \t\n\x0b\f\r", "")).cast("long")


def keyed_runs(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[pa.Table]:
    """Regroup batches of key-sorted rows so that no run of equal keys is cut; each table holds whole runs."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        column = batch.column(batch.schema.get_field_index(key))
        last = column[batch.num_rows - 1]
        if held and held[-1].column(held[-1].schema.get_field_index(key))[held[-1].num_rows - 1] != column[0]:
            yield pa.Table.from_batches(held)
            held = []
        start = batch.num_rows - 1
        values = column.to_numpy(zero_copy_only=False)
        while start > 0 and values[start - 1] == last.as_py():
            start -= 1
        if start > 0:
            head = [*held, batch.slice(0, start)]
            held = [batch.slice(start)]
            yield pa.Table.from_batches(head)
        else:
            held.append(batch)
    if held:
        yield pa.Table.from_batches(held)
