"""Comparators: products by fixed work grids, by the inner index, by a library, and on one machine."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from ..operators.matrix import MatrixFrame
from ..operators.multiply import aligned_cells, fused, multiply, sum_partials
from ..plans.recursion import Shape, build_plan
from .search import best_work_grid, candidates


def _on_grid(a: MatrixFrame, b: MatrixFrame, pm: int, pk: int, pn: int) -> MatrixFrame:
    if a.cols != b.rows:
        raise ValueError(f"inner dimensions {a.cols} and {b.rows} differ")
    return MatrixFrame(fused(a, b, (pm, pk, pn)), a.rows, b.cols)


def grid2d(a: MatrixFrame, b: MatrixFrame, pr: int, pc: int, stationary: str = "C") -> MatrixFrame:
    """Panels on a pr x pc grid: the named matrix stays in its blocks, the other two travel along rows and columns."""
    return _on_grid(a, b, *{"C": (pr, 1, pc), "A": (pr, pc, 1), "B": (1, pr, pc)}[stationary])


def grid3d(a: MatrixFrame, b: MatrixFrame, workers: int) -> MatrixFrame:
    """As near a cube of workers as the number allows, whatever the shape."""
    options = [(p, q, workers // p // q) for p in range(1, workers + 1) if workers % p == 0 for q in range(1, workers // p + 1) if workers // p % q == 0]
    return _on_grid(a, b, *min(options, key=lambda g: (max(g) - min(g), g)))


def layered(a: MatrixFrame, b: MatrixFrame, workers: int, layers: int) -> MatrixFrame:
    """``layers`` copies of a square grid, each with its share of the inner dimension."""
    side = int((workers // layers) ** 0.5)
    if side * side * layers != workers:
        raise ValueError("workers must be a square number times the layers")
    return _on_grid(a, b, side, layers, side)


def grid3d_panel(a: MatrixFrame, b: MatrixFrame, pm: int, pk: int, pn: int) -> MatrixFrame:
    """Panels on a given three-dimensional grid: each layer runs its slice of the inner dimension."""
    return _on_grid(a, b, pm, pk, pn)


def best_grid(a: MatrixFrame, b: MatrixFrame, workers: int) -> MatrixFrame:
    """The panel grid, with the matrix in place and the sides that move the fewest words."""
    _, name, pr, pc = min(candidates(Shape(a.rows, a.cols, b.cols), workers))
    return grid2d(a, b, pr, pc, name)


def square_recursive(a: MatrixFrame, b: MatrixFrame, workers: int) -> MatrixFrame:
    """All three dimensions cut in two at once, whatever the shape; workers must be a power of eight."""
    order, p = [], workers
    while p > 1:
        if p % 8:
            raise ValueError("workers must be a power of eight")
        order += list("nmk")
        p //= 8
    return multiply(a, b, workers, order=order)


def split_to_squares(a: MatrixFrame, b: MatrixFrame, most_leaves: int = 4096) -> MatrixFrame:
    """The prism cut into cubes as wide as its smallest dimension."""
    side = min(a.rows, a.cols, b.cols)
    grid = tuple(max(1, round(d / side)) for d in (a.rows, a.cols, b.cols))
    if np.prod(grid) > most_leaves:
        raise ValueError("too many squares")
    return _on_grid(a, b, *grid)


def local(a: MatrixFrame, b: MatrixFrame, most: int = 10_000_000) -> MatrixFrame:
    """One machine's library: one task gets all cells, in panels of the inner dimension, and holds the product.

    Refused where the product has more than ``most`` entries; the operands may have any number.
    """
    if a.rows * b.cols > most:
        raise ValueError(f"{a.rows} x {b.cols} entries are more than {most}")
    return MatrixFrame(aligned_cells(a, b, tasks=1), a.rows, b.cols)


def relational(a: MatrixFrame, b: MatrixFrame) -> MatrixFrame:
    """What SQL users write: join on the inner index, group by place. Right for sparse matrices."""
    x = a.cells.select("i", F.col("j").alias("t"), "v")
    y = b.cells.select(F.col("i").alias("t"), "j", F.col("v").alias("w"))
    return MatrixFrame(x.join(y, "t").groupBy("i", "j").agg(F.sum(F.col("v") * F.col("w")).alias("v")), a.rows, b.cols)


def outer_products(a: MatrixFrame, b: MatrixFrame, workers: int) -> MatrixFrame:
    """Only the inner dimension is cut: no input is copied, all of C is summed."""
    return _on_grid(a, b, 1, workers, 1)


def by_rows(a: MatrixFrame, b: MatrixFrame, workers: int) -> MatrixFrame:
    """Only the rows are cut: every worker has all of B."""
    return _on_grid(a, b, workers, 1, 1)


def library_blocks(a: MatrixFrame, b: MatrixFrame, block: int = 1024, transpose_a: bool = False) -> MatrixFrame:
    """Spark's own distributed block matrices. Values pass through doubles."""
    from pyspark.mllib.linalg.distributed import CoordinateMatrix, MatrixEntry

    def blocks(m: MatrixFrame):
        entries = m.cells.select("i", "j", F.col("v").cast("double").alias("v")).rdd.map(lambda r: MatrixEntry(r.i, r.j, r.v))
        return CoordinateMatrix(entries, m.rows, m.cols).toBlockMatrix(block, block)

    left = blocks(a).transpose() if transpose_a else blocks(a)
    product = left.multiply(blocks(b)).toCoordinateMatrix()
    cells = product.entries.map(lambda e: (int(e.i), int(e.j), float(e.value))).toDF("i long, j long, v double")
    whole = a.cells.schema["v"].dataType.typeName() in ("integer", "long")
    cells = cells.select("i", "j", F.round("v").cast("long").alias("v")) if whole else cells
    return MatrixFrame(cells, a.cols if transpose_a else a.rows, b.cols)


__all__ = ["best_grid", "best_work_grid", "build_plan", "by_rows", "candidates", "grid2d", "grid3d", "grid3d_panel", "layered", "library_blocks", "local", "outer_products", "relational", "split_to_squares", "square_recursive", "sum_partials"]
