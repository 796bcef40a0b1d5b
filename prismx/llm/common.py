"""Helpers shared by the training-data operators: table reading, shared staging, Arrow slices."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows handled at once inside an Arrow batch, so that Python objects of one slice stay small.
SLICE_ROWS = 128


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables."""
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir`` of the session.

    Where it is unset, a temporary folder is used in local mode only; on a cluster the
    warehouse, which is shared too, takes its place.
    """
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir", None) or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if spark.sparkContext.master.startswith("local[") or spark.sparkContext.master == "local":
        global _local_dir
        if _local_dir is None or not os.path.isdir(_local_dir):
            _local_dir = tempfile.mkdtemp(prefix="prismx-stage-")
            atexit.register(shutil.rmtree, _local_dir, ignore_errors=True)
        return f"file://{_local_dir}"
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_prismx_stage"


_local_dir: str | None = None
_staged: list[str] = []


def stage_path(spark: SparkSession, name: str) -> str:
    """A fresh path below the shared folder."""
    path = f"{shared_dir(spark)}/prismx/{uuid.uuid4().hex}-{name}"
    _staged.append(path)
    return path


def staged(df: DataFrame, name: str, **options) -> DataFrame:
    """The rows of ``df``, written once to the shared folder and read from there.

    This cuts lineage: a lost executor costs the unfinished tasks of the next step only.
    """
    spark = df.sparkSession
    path = stage_path(spark, name)
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def forget_staged(spark: SparkSession) -> None:
    """Deletes what :func:`staged` has written so far; call it when no result is read any more."""
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    while _staged:
        path = jvm.org.apache.hadoop.fs.Path(_staged.pop())
        path.getFileSystem(conf).delete(path, True)


def slices(batches: Iterator[pa.RecordBatch], rows: int = SLICE_ROWS) -> Iterator[pa.RecordBatch]:
    """The batches cut into short slices; empty batches vanish. Memory that a batch took goes back after it."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)
        del batch
        pa.default_memory_pool().release_unused()


def raw_bytes(column: pa.Array) -> list[bytes | None]:
    """UTF-8 bytes of a string column."""
    kind = pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()
    return column.cast(kind).to_pylist()


def text_key(column) -> F.Column:
    """A 128-bit key of a text (null counts as empty): rows with equal texts share it."""
    return F.unhex(F.md5(F.coalesce(F.col(column) if isinstance(column, str) else column, F.lit(""))))


def free_name(taken, wish: str) -> str:
    """``wish``, with underscores before it until no column of ``taken`` has that name (case counts not)."""
    lower = {c.lower() for c in taken}
    while wish.lower() in lower:
        wish = "_" + wish
    return wish
