"""Where cells live: the recursive layout of a plan, block-free cyclic grids, bands of rows, and the way between them.

A matrix has a role in a product (A, B or C), since the recursive layout follows the plan's cuts of
that role's dimensions: halves lie on matching halves of the workers, and a block's cells are dealt
in turn to the leaves that share it. Homes are expressions of a cell's place, so no table of homes
is kept, and a conversion is one exchange by the new home.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.recursion import SplitPlan
from .matrix import MatrixFrame

LAYOUTS = ("recursive", "cyclic", "rows")


def side_of(workers: int) -> tuple[int, int]:
    """The sides of the grid nearest to a square that has all workers."""
    side = max(d for d in range(1, int(workers**0.5) + 1) if workers % d == 0)
    return side, workers // side


def extent(plan: SplitPlan, role: str) -> tuple[int, int]:
    """Rows and columns of a role's matrix."""
    m, k, n = (int(d) for d in (plan.shape.m, plan.shape.k, plan.shape.n))
    return {"A": (m, k), "B": (k, n), "C": (m, n)}[role]


def digits(plan: SplitPlan, role: str) -> tuple[Column, Column]:
    """Which block of the plan's cuts a cell ``(i, j)`` is in."""
    pm, pk, pn = plan.grid
    parts = {"A": (pm, pk), "B": (pk, pn), "C": (pm, pn)}[role]
    return tuple(F.floor(((F.col(c) + 1) * F.lit(p) - 1) / F.lit(size)) for c, p, size in zip("ij", parts, extent(plan, role), strict=True))


def sharers(plan: SplitPlan, role: str) -> int:
    """How many leaves read (or, for C, add to) a block."""
    pm, pk, pn = plan.grid
    return {"A": pn, "B": pm, "C": pk}[role]


def leaf_of(plan: SplitPlan, role: str, first: Column, second: Column, share: Column) -> Column:
    """The leaf with the given digits of a role's block, and the digit of the dimension that the role lacks."""
    _, pk, pn = plan.grid
    am, ak, an = {"A": (first, second, share), "B": (share, first, second), "C": (first, share, second)}[role]
    return (am * pk + ak) * pn + an


def home(plan: SplitPlan, role: str, layout: str) -> Column:
    """The worker that a cell ``(i, j)`` of a role's matrix lives on."""
    if layout == "recursive":
        share = F.pmod(F.col("i") + F.col("j"), F.lit(sharers(plan, role)))
        return leaf_of(plan, role, *digits(plan, role), share).cast("int")
    if layout == "cyclic":
        side, other = side_of(plan.workers)
        return (F.pmod(F.col("i"), F.lit(side)) * other + F.pmod(F.col("j"), F.lit(other))).cast("int")
    if layout == "rows":
        return F.floor(((F.col("i") + 1) * F.lit(plan.workers) - 1) / F.lit(extent(plan, role)[0])).cast("int")
    raise ValueError(f"layout is one of {', '.join(LAYOUTS)}")


def place(matrix: MatrixFrame, plan: SplitPlan, role: str, layout: str = "recursive") -> DataFrame:
    """``(i, j, v, home)`` with partition h holding the cells of home h."""
    if (matrix.rows, matrix.cols) != extent(plan, role):
        raise ValueError(f"a {matrix.rows} x {matrix.cols} matrix has no part as {role} in the plan")
    return matrix.cells.select("i", "j", "v", home(plan, role, layout).alias("home")).repartitionById(plan.workers, "home")


def convert_layout(placed: DataFrame, plan: SplitPlan, role: str, to: str, kept: bool = False) -> DataFrame:
    """Cells of ``place`` in another layout, by one exchange; with ``kept`` the old home stays as ``came_from``."""
    moved = placed.select("i", "j", "v", *([F.col("home").alias("came_from")] if kept else []), home(plan, role, to).alias("home"))
    return moved.repartitionById(plan.workers, "home")
