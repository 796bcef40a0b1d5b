"""Queries that time: rates, repeats, the split between moving and computing, threads of one machine.

Their rows can't be stated in SQL; tests check their shape and that results agree.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from statistics import mean

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from ..baselines import grid2d, outer_products
from ..operators.matrix import MatrixFrame
from ..operators.multiply import aligned, arrived, fitted, fused
from ..plans.recursion import build_plan
from ..registry import Registry
from .catalogue import fixed_rows, matrix

REGISTRY = Registry()


def seconds(run: Callable[[], DataFrame]) -> float:
    """Time to make all rows of a frame and drop them."""
    began = time.perf_counter()
    run().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def breakdown(a: MatrixFrame, b: MatrixFrame, grid: tuple[int, int, int], kind: str = "<i8") -> tuple[float, float]:
    """Seconds to bring both operands to the leaves, and seconds of the whole product beyond that.

    Both are timed as one job each that ends in the same leaves, the first once to warm up.
    The product is made to its last cell: no fold stands for its cells.
    """
    grid = fitted(grid, a, b, whole=grid[1] == 1)
    _, moved = (seconds(lambda: arrived(a, b, grid, kind)) for _ in range(2))
    whole = seconds(lambda: fused(a, b, grid))
    return moved, max(0.0, whole - moved)


@REGISTRY.query("cm_breakdown")
def time_breakdown(spark: SparkSession, sf: str, sides: tuple[int, ...] = (2,)) -> DataFrame:
    """Moving and computing, for three shapes, by the splitter's grid and by a square panel grid of each side."""
    rows = []
    for name, x, y in (("one_large", "Et", "E"), ("two_large", "E", "Et"), ("three_large", "S1", "S2")):
        a, b = matrix(spark, sf, x), matrix(spark, sf, y)
        for side in sides:
            for method, grid in (("splitter", build_plan(a.rows, a.cols, b.cols, side**2).grid), ("panels", (side, 1, side))):
                rows.append((name, method, side**2, *breakdown(a, b, grid)))
    return spark.createDataFrame(rows, "shape string, method string, workers int, moving_s double, computing_s double")


@REGISTRY.query("wl_breakdown")
def breakdown_of_few_and_many(spark: SparkSession, sf: str) -> DataFrame:
    """The same on 4 and on 64 workers."""
    return time_breakdown(spark, sf, (2, 8))


@REGISTRY.query("cm_rate")
def rate(spark: SparkSession, sf: str) -> DataFrame:
    """Rates of the tall product by three routes, in billions of operations a second."""
    rows = fixed_rows(spark, sf).persist()
    k = rows.count()
    a = MatrixFrame.from_rows(rows, "i", "x", k, 64)
    ways = {"aligned": lambda: aligned(rows, 64), "outer": lambda: outer_products(a.transpose(), a, 4).cells, "panels": lambda: grid2d(a.transpose(), a, 2, 2).cells}
    out = []
    for name, run in ways.items():
        seconds(run)
        s = seconds(run)
        out.append((name, s, 2.0 * 64 * 64 * k / s / 1e9))
    rows.unpersist()
    best = min(s for _, s, _ in out)
    return spark.createDataFrame([(n, s, r, best / s) for n, s, r in out], "way string, seconds double, gflops double, of_best double")


@REGISTRY.query("cm_repeat")
def repeats(spark: SparkSession, sf: str) -> DataFrame:
    """Mean and spread of five runs after a warm-up, with caches cleared before each."""
    times = []
    for _ in range(6):
        spark.catalog.clearCache()
        times.append(seconds(lambda: aligned(fixed_rows(spark, sf), 64)))
    times = times[1:]
    return spark.createDataFrame([(len(times), mean(times), (max(times) - min(times)) / mean(times))], "runs int, mean_s double, spread double")


@REGISTRY.query("bl_vendor_threads")
def threads(spark: SparkSession, sf: str) -> DataFrame:
    """One machine's library with 1, 2 and 4 threads on slices of the rows; the results are the same."""
    a = matrix(spark, sf, "L1").to_numpy().astype(np.float64)
    b = matrix(spark, sf, "L2").to_numpy().astype(np.float64)
    exact, out = a @ b, []
    for n in (1, 2, 4):
        began = time.perf_counter()
        with ThreadPoolExecutor(n) as pool:
            parts = list(pool.map(lambda x: x @ b, np.array_split(a, n)))
        out.append((n, time.perf_counter() - began, bool((np.vstack(parts) == exact).all())))
    return spark.createDataFrame(out, "threads int, seconds double, same boolean")
