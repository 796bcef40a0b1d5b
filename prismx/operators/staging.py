"""Written intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_local: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; unset, a temporary folder in local mode and the warehouse elsewhere."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir", None) or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if spark.sparkContext.master.startswith("local[") or spark.sparkContext.master == "local":
        if not _local:
            _local.append(tempfile.mkdtemp(prefix="prismx-core-"))
            atexit.register(shutil.rmtree, _local[0], ignore_errors=True)
        return f"file://{_local[0]}"
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_prismx_stage"


def staged(df: DataFrame, name: str) -> DataFrame:
    """The rows of ``df`` written once and read from there: lineage is cut, and lost tasks rerun alone."""
    path = f"{shared_dir(df.sparkSession)}/prismx/{uuid.uuid4().hex}-{name}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
