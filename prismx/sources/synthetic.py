"""Dense matrices from a rule, as a column expression over a range and as a data source of its own."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.matrix import MatrixFrame

# Fixed values of the rule: entry(i, j) = (BY_ROW * i + BY_COLUMN * j + seed) mod SPAN - HALF.
BY_ROW, BY_COLUMN, SPAN, HALF = 7919, 104729, 201, 100

SQL = f"SELECT r AS i, c AS j, ({BY_ROW} * r + {BY_COLUMN} * c + {{seed}}) % {SPAN} - {HALF} AS v FROM range({{rows}}) a(r), range({{cols}}) b(c)"


def synthetic(spark: SparkSession, rows: int, cols: int, seed: int) -> MatrixFrame:
    """Cells of the rule; nothing is exchanged and any part can be made anywhere."""
    i, j = F.floor(F.col("id") / cols), F.col("id") % cols
    cells = spark.range(rows * cols).select(i.alias("i"), j.alias("j")).select("i", "j", ((F.col("i") * BY_ROW + F.col("j") * BY_COLUMN + seed) % SPAN - HALF).alias("v"))
    return MatrixFrame(cells, rows, cols)


class SyntheticMatrix(DataSource):
    """``spark.read.format("prismx_synthetic")`` with options rows, cols, seed and parts."""

    @classmethod
    def name(cls) -> str:
        return "prismx_synthetic"

    def schema(self) -> str:
        return "i long, j long, v long"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(*(int(self.options.get(k, d)) for k, d in (("rows", 1), ("cols", 1), ("seed", 0), ("parts", 4))))


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, rows: int, cols: int, seed: int, parts: int):
        self.rows, self.cols, self.seed, self.parts = rows, cols, seed, max(1, parts)

    def partitions(self) -> list[InputPartition]:
        return [_Range(self.rows * k // self.parts, self.rows * (k + 1) // self.parts) for k in range(self.parts)]

    def read(self, partition: _Range):
        import numpy as np
        import pyarrow as pa

        step = max(1, (1 << 16) // max(1, self.cols))
        for lo in range(partition.lo, partition.hi, step):
            i = np.repeat(np.arange(lo, min(lo + step, partition.hi)), self.cols)
            j = np.tile(np.arange(self.cols), len(i) // max(1, self.cols))
            yield pa.record_batch({"i": pa.array(i), "j": pa.array(j), "v": pa.array((i * BY_ROW + j * BY_COLUMN + self.seed) % SPAN - HALF)})
