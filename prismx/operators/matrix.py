"""A matrix as a DataFrame of cells with its size known from metadata, never from a scan.

Cells are ``(i, j, v)``; a missing cell is zero. Integer values make exact products.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Dense entries that a task fills at once.
FILL_WORDS = 1 << 22


def whole_runs(batches: Iterator[pa.RecordBatch], keys: int, most: int) -> Iterator[list[np.ndarray]]:
    """Columns of sorted rows, cut only where the first ``keys`` columns change, about ``most`` rows at once."""
    held: list[list[np.ndarray]] = []
    size = 0
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append([c.to_numpy(zero_copy_only=False) for c in batch.columns])
        size += batch.num_rows
        if size < most:
            continue
        columns = [np.concatenate(c) for c in zip(*held, strict=True)]
        change = np.zeros(size, bool)
        for c in columns[:keys]:
            change[1:] |= c[1:] != c[:-1]
        cut = int(np.flatnonzero(change)[-1]) if change.any() else 0
        if cut:
            yield [c[:cut] for c in columns]
        held, size = [[c[cut:] for c in columns]], size - cut
    if size:
        yield [np.concatenate(c) for c in zip(*held, strict=True)]


def _kind(cells: DataFrame) -> tuple[str, str]:
    """Spark and numpy type of values: integers stay exact, single precision stays single, all else is double."""
    name = cells.schema["v"].dataType.typeName()
    return ("long", "<i8") if name in ("byte", "short", "integer", "long") else ("float", "<f4") if name == "float" else ("double", "<f8")


@dataclass(frozen=True)
class MatrixFrame:
    """``by_row`` holds ``(i, x array)`` where rows are kept whole; ``twin`` is what this is the transpose of.

    ``stored`` is a bound on the cells that metadata gives where most cells are absent. ``blocks``
    holds the same cells as dense blocks, where a product left them so, and ``factors`` the two
    matrices that it is the product of, where their inner dimension is short.
    """

    cells: DataFrame
    rows: int
    cols: int
    by_row: DataFrame | None = field(default=None, compare=False, repr=False)
    twin: MatrixFrame | None = field(default=None, compare=False, repr=False)
    stored: int | None = field(default=None, compare=False)
    blocks: DataFrame | None = field(default=None, compare=False, repr=False)
    factors: tuple[MatrixFrame, MatrixFrame] | None = field(default=None, compare=False, repr=False)

    # -- making ---------------------------------------------------------------------------------------

    @staticmethod
    def from_cells(df: DataFrame, rows: int, cols: int, i: str = "i", j: str = "j", v: str = "v") -> MatrixFrame:
        """Cells of the same place are added up; null values are absent cells."""
        named = df.select(F.col(i).cast("long").alias("i"), F.col(j).cast("long").alias("j"), F.col(v).alias("v")).where(F.col("v").isNotNull())
        return MatrixFrame(named.groupBy("i", "j").agg(F.sum("v").alias("v")), rows, cols)

    @staticmethod
    def from_rows(df: DataFrame, ident: str, array: str, rows: int, width: int) -> MatrixFrame:
        """Rows given as arrays; each must have ``width`` entries. Nothing is exchanged."""
        checked = df.select(F.col(ident).cast("long").alias("i"), F.when(F.size(array) == width, F.col(array)).otherwise(F.raise_error(F.lit("a row has another width"))).alias("x"))
        return MatrixFrame(checked.select("i", F.posexplode("x").alias("j", "v")).select("i", F.col("j").cast("long").alias("j"), "v"), rows, width, by_row=checked)

    @staticmethod
    def from_pairs(df: DataFrame, row: str, col: str, weight: str | None = None) -> tuple[MatrixFrame, DataFrame, DataFrame]:
        """A labelled matrix and the dictionaries ``(index, key)`` of its rows and columns, in key order.

        Keys are dealt to ranges; an index is the number of keys in the ranges before plus the
        place in its own range, so no task sees all keys.
        """

        def dictionary(key: str) -> DataFrame:
            from .staging import staged

            keys = df.select(F.col(key).alias("key")).where("key is not null").distinct()
            dealt = staged(keys.repartitionByRange("key").withColumn("part", F.spark_partition_id()), "keys")
            sizes = dealt.groupBy("part").agg(F.count("*").alias("n"))  # a row per range
            before = sizes.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
            place = F.row_number().over(Window.partitionBy("part").orderBy("key")) - 1
            return dealt.withColumn("place", place).join(F.broadcast(before), "part").select("key", (F.col("before") + F.col("place")).cast("long").alias("index"))

        rows, cols = dictionary(row), dictionary(col)
        value = F.col(weight) if weight else F.lit(1).cast("long")
        cells = df.select(F.col(row).alias("r"), F.col(col).alias("c"), value.alias("v"))
        cells = cells.join(rows.select(F.col("key").alias("r"), F.col("index").alias("i")), "r").join(cols.select(F.col("key").alias("c"), F.col("index").alias("j")), "c")
        return MatrixFrame.from_cells(cells, rows.count(), cols.count()), rows, cols

    # -- forms ----------------------------------------------------------------------------------------

    def to_tiles(self, block: int = 512) -> DataFrame:
        """``(ti, tj, nr, nc, data array<double>)``, dense and row-major; tiles without cells are left out."""
        rows, cols = self.rows, self.cols
        dealt = self.cells.select(F.floor(F.col("i") / block).cast("int").alias("ti"), F.floor(F.col("j") / block).cast("int").alias("tj"), "i", "j", F.col("v").cast("double").alias("v"))
        dealt = dealt.repartition("ti", "tj").sortWithinPartitions("ti", "tj")

        def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for ti, tj, i, j, v in whole_runs(batches, 2, FILL_WORDS >> 4):
                starts = np.flatnonzero(np.concatenate([[True], (ti[1:] != ti[:-1]) | (tj[1:] != tj[:-1])]))
                for a, b in zip(starts, [*starts[1:], len(ti)], strict=True):
                    y, x = int(ti[a]), int(tj[a])
                    nr, nc = min(block, rows - y * block), min(block, cols - x * block)
                    data = np.zeros((nr, nc))
                    np.add.at(data, (i[a:b] - y * block, j[a:b] - x * block), v[a:b])
                    one = [pa.array([n], pa.int32()) for n in (y, x, nr, nc)]
                    yield pa.RecordBatch.from_arrays([*one, pa.ListArray.from_arrays(pa.array([0, nr * nc], pa.int32()), pa.array(data.ravel()))], names=["ti", "tj", "nr", "nc", "data"])

        return dealt.mapInArrow(fill, "ti int, tj int, nr int, nc int, data array<double>")

    @staticmethod
    def from_tiles(tiles: DataFrame, rows: int, cols: int, block: int = 512) -> MatrixFrame:
        flat = tiles.select("ti", "tj", "nc", F.posexplode("data").alias("at", "v")).where("v <> 0")
        i, j = F.col("ti").cast("long") * block + F.floor(F.col("at") / F.col("nc")), F.col("tj").cast("long") * block + F.col("at") % F.col("nc")
        return MatrixFrame(flat.select(i.alias("i"), j.alias("j"), "v"), rows, cols)

    def to_rows(self) -> DataFrame:
        """``(i, x array)`` of rows with cells; absent cells are zero. Cells of one row meet in one exchange."""
        width, (spark_kind, kind) = self.cols, _kind(self.cells)
        dealt = self.cells.select("i", "j", F.col("v").cast(spark_kind).alias("v")).repartition("i").sortWithinPartitions("i")

        def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for i, j, v in whole_runs(batches, 1, 1 << 16):
                names, at = np.unique(i, return_inverse=True)
                step = max(1, FILL_WORDS // width)
                for a in range(0, len(names), step):
                    n = min(step, len(names) - a)
                    mine = (at >= a) & (at < a + n)
                    x = np.zeros((n, width), kind)
                    np.add.at(x, (at[mine] - a, j[mine]), v[mine])
                    ends = pa.array(np.arange(0, x.size + 1, width, dtype=np.int32))
                    yield pa.record_batch({"i": pa.array(names[a : a + n]), "x": pa.ListArray.from_arrays(ends, pa.array(x.ravel()))})

        return dealt.mapInArrow(fill, f"i long, x array<{spark_kind}>")

    def to_numpy(self, most: int = 10_000_000) -> np.ndarray:
        """The dense array on the driver; refused where it has more than ``most`` entries."""
        if self.rows * self.cols > most:
            raise ValueError(f"{self.rows} x {self.cols} entries are more than {most}")
        cells = self.cells.toPandas()
        out = np.zeros((self.rows, self.cols), cells["v"].to_numpy().dtype if len(cells) else float)
        np.add.at(out, (cells["i"].to_numpy(), cells["j"].to_numpy()), cells["v"].to_numpy())
        return out

    # -- algebra --------------------------------------------------------------------------------------

    def _with(self, cells: DataFrame, rows: int | None = None, cols: int | None = None) -> MatrixFrame:
        return MatrixFrame(cells, self.rows if rows is None else rows, self.cols if cols is None else cols)

    def _alike(self, other: MatrixFrame) -> None:
        if (self.rows, self.cols) != (other.rows, other.cols):
            raise ValueError(f"shapes {self.rows} x {self.cols} and {other.rows} x {other.cols} differ")

    def transpose(self) -> MatrixFrame:
        return self.twin or MatrixFrame(self.cells.select(F.col("j").alias("i"), F.col("i").alias("j"), "v"), self.cols, self.rows, twin=self, stored=self.stored)

    def scale(self, alpha) -> MatrixFrame:
        return self._with(self.cells.select("i", "j", (F.col("v") * alpha).alias("v")))

    def add(self, other: MatrixFrame, alpha=1, beta=1) -> MatrixFrame:
        self._alike(other)
        both = self.scale(alpha).cells.unionByName(other.scale(beta).cells)
        return self._with(both.groupBy("i", "j").agg(F.sum("v").alias("v")))

    def sub(self, other: MatrixFrame) -> MatrixFrame:
        return self.add(other, 1, -1)

    def hadamard(self, other: MatrixFrame) -> MatrixFrame:
        self._alike(other)
        b = other.cells.withColumnRenamed("v", "w")
        return self._with(self.cells.join(b, ["i", "j"]).select("i", "j", (F.col("v") * F.col("w")).alias("v")))

    def prune(self) -> MatrixFrame:
        return self._with(self.cells.where("v <> 0"))

    def sub_matrix(self, rows: tuple[int, int], cols: tuple[int, int]) -> MatrixFrame:
        """Half-open ranges; they reach the scan as filters where cells are columns of it."""
        kept = self.cells.where((F.col("i") >= rows[0]) & (F.col("i") < rows[1]) & (F.col("j") >= cols[0]) & (F.col("j") < cols[1]))
        return MatrixFrame(kept.select((F.col("i") - rows[0]).alias("i"), (F.col("j") - cols[0]).alias("j"), "v"), rows[1] - rows[0], cols[1] - cols[0])

    def diag(self) -> DataFrame:
        return self.cells.where("i = j").select("i", "v")

    def trace(self) -> DataFrame:
        return self.diag().agg(F.sum("v").alias("trace"))

    def norm(self, kind: str = "fro") -> DataFrame:
        size = F.abs("v").cast("double")
        if kind == "fro":
            return self.cells.agg(F.sqrt(F.sum(size * size)).alias("norm"))
        if kind == "max":
            return self.cells.agg(F.max(size).alias("norm"))
        side = {"one": "j", "inf": "i"}[kind]
        return self.cells.groupBy(side).agg(F.sum(size).alias("s")).agg(F.max("s").alias("norm"))

    def row_sums(self) -> DataFrame:
        return self.cells.groupBy("i").agg(F.sum("v").alias("v"))

    def col_sums(self) -> DataFrame:
        return self.cells.groupBy("j").agg(F.sum("v").alias("v"))

    def matvec(self, x: DataFrame) -> DataFrame:
        """A times a vector ``(j, x)``; the planner broadcasts the vector where it is small."""
        return self.cells.join(x, "j").groupBy("i").agg(F.sum(F.col("v") * F.col("x")).alias("v"))

    def top(self, n: int) -> DataFrame:
        return self.cells.orderBy(F.desc("v"), "i", "j").limit(n)

    def top_per_row(self, n: int) -> DataFrame:
        rank = F.row_number().over(Window.partitionBy("i").orderBy(F.desc("v"), "j"))
        return self.cells.withColumn("rank", rank).where(F.col("rank") <= n)


def vstack(parts: list[MatrixFrame]) -> MatrixFrame:
    """One below the other."""
    if len({p.cols for p in parts}) != 1:
        raise ValueError("stacked matrices need equal widths")
    at, cells = 0, None
    for p in parts:
        moved = p.cells.select((F.col("i") + at).alias("i"), "j", "v")
        cells = moved if cells is None else cells.unionByName(moved)
        at += p.rows
    return MatrixFrame(cells, at, parts[0].cols)


def hstack(parts: list[MatrixFrame]) -> MatrixFrame:
    """One beside the other."""
    return vstack([p.transpose() for p in parts]).transpose()
