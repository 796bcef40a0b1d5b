"""Lower bounds, regimes and comparators' costs, as Spark columns over frames of shapes.

Frames have columns ``m, k, n, p`` and, where memory matters, ``mem`` (words; null: unlimited).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def ordered(frame: DataFrame) -> DataFrame:
    """``frame`` with d1 <= d2 <= d3."""
    dims = F.sort_array(F.array(*[F.col(c).cast("double") for c in "mkn"]))
    return frame.withColumns({f"d{i + 1}": F.element_at(dims, i + 1) for i in range(3)})


def regime(mode: str = "algorithm") -> Column:
    """1, 2 or 3 large dimensions; the bounds' proofs cut at twice the algorithm's thresholds."""
    p, d1, d2, d3 = (F.col(c).cast("double") for c in ("p", "d1", "d2", "d3"))
    if mode == "algorithm":
        return F.when(p <= d3 / d2, 1).when(p <= d2 * d3 / (d1 * d1), 2).otherwise(3)
    if mode == "bound":
        return F.when(p < 2 * d3 / d2, 1).when(p < 2 * d2 * d3 / (d1 * d1), 2).otherwise(3)
    raise ValueError("mode is algorithm or bound")


def _cells() -> Column:
    return F.col("d1") * F.col("d2") * F.col("d3")


def bound_one() -> Column:
    return F.col("d1") * F.col("d2")


def bound_two() -> Column:
    return F.sqrt(F.col("d1") * F.col("d1") * F.col("d2") * F.col("d3") / F.col("p"))


def bound_three() -> Column:
    memory = F.coalesce(_cells() / (F.col("p") * F.sqrt(F.col("mem").cast("double"))), F.lit(0.0))
    return memory + F.pow(_cells() / F.col("p"), F.lit(2.0 / 3.0))


def bound(mode: str = "algorithm") -> Column:
    """The asymptotic bound of the frame's regime, its constant taken as one."""
    return F.when(regime(mode) == 1, bound_one()).when(regime(mode) == 2, bound_two()).otherwise(bound_three())


def explicit_one() -> Column:
    """With constants, for two workers or more: the busiest worker's least traffic."""
    return F.least(F.lit(7.0 / 50.0) * F.col("d1") * F.col("d2"), F.col("d2") * F.col("d3") / (4 * F.col("p")), F.col("d1") * F.col("d3") / (4 * F.col("p")))


def explicit_two() -> Column:
    return F.least(F.lit((2.0 / 3.0) ** 0.5 - 0.5**0.5) * bound_two(), F.col("d2") * F.col("d3") / (2 * F.col("p")))


def explicit_three() -> Column:
    memory = F.coalesce(_cells() / (F.lit(2.0 * 2.0**0.5) * F.col("p") * F.sqrt(F.col("mem").cast("double"))) - F.col("mem"), F.lit(0.0))
    return F.greatest(memory, F.pow(_cells() / F.col("p"), F.lit(2.0 / 3.0)) - F.col("d2") * F.col("d3") / F.col("p"), F.lit(0.0))


def latency_bound() -> Column:
    mem = F.col("mem").cast("double")
    return F.when(regime() == 3, F.coalesce(_cells() / (F.col("p") * mem * F.sqrt(mem)), F.lit(0.0)) + 1).otherwise(F.lit(1.0))


def grid2d_table() -> Column:
    """The published asymptotic cost of the 2D panel grid: the same in all regimes."""
    return bound_two()


def grid3d_panel_table() -> Column:
    """The published asymptotic cost of the 3D panel grid."""
    return F.when(regime() == 3, bound_three()).otherwise(bound_two())


def grid_words(pm: Column, pk: Column, pn: Column) -> Column:
    """Words that a worker of a work grid receives: replicas of A and B, and partial sums of C."""
    m, k, n = (F.col(c).cast("double") for c in "mkn")
    return m * k / (pm * pk) * (1 - 1 / pn) + k * n / (pk * pn) * (1 - 1 / pm) + m * n / (pm * pn) * (1 - 1 / pk)


def panel_words(pr: Column, pc: Column, stationary: str) -> Column:
    """Words that a worker of a pr x pc panel grid receives, with the named matrix in place."""
    m, k, n = (F.col(c).cast("double") for c in "mkn")
    by_row, by_col = 1 - 1 / pc, 1 - 1 / pr
    a = {"C": m * k / pr * by_row, "A": None, "B": m * k / pr * by_row}[stationary]
    b = {"C": k * n / pc * by_col, "A": k * n / pc * by_col, "B": None}[stationary]
    c = {"C": None, "A": m * n / pr * by_row, "B": m * n / pc * by_col}[stationary]
    parts = [x for x in (a, b, c) if x is not None]
    return parts[0] + parts[1]


def scaling_range() -> tuple[Column, Column]:
    """Worker numbers between which time can fall as 1/P, for three large dimensions."""
    m, k, n, mem = (F.col(c).cast("double") for c in ("m", "k", "n", "mem"))
    return (m * n + m * k + n * k) / mem, m * n * k / (mem * F.sqrt(mem))
