"""Matrices on disk: cells in any of Spark's formats, with their size beside them, and bucketed tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..operators.matrix import MatrixFrame

SCHEMA = "i long, j long, v {}"


def write_matrix(a: MatrixFrame, path: str, fmt: str = "parquet", partition_by: str | None = None) -> None:
    """Cells sorted by place inside files (so ranges skip row groups) and a small table with the size."""
    cells = a.cells.sortWithinPartitions("i", "j")
    writer = cells.write.format(fmt)
    (writer.partitionBy(partition_by) if partition_by else writer).save(f"{path}/cells")
    kind = a.cells.schema["v"].dataType.simpleString()
    a.cells.sparkSession.createDataFrame([(a.rows, a.cols, fmt, kind)], "rows long, cols long, fmt string, kind string").coalesce(1).write.json(f"{path}/size")


def read_matrix(spark: SparkSession, path: str) -> MatrixFrame:
    size = spark.read.schema("rows long, cols long, fmt string, kind string").json(f"{path}/size").first()
    cells = spark.read.schema(SCHEMA.format(size.kind)).format(size.fmt).load(f"{path}/cells")
    return MatrixFrame(cells, size.rows, size.cols)


def write_bucketed(cells: DataFrame, name: str, buckets: int, by: str = "j") -> None:
    """A table whose rows are dealt by ``by``: joins on it with a table of as many buckets move nothing."""
    cells.write.bucketBy(buckets, by).sortBy(by).mode("overwrite").format("parquet").saveAsTable(name)
