"""Table functions for SQL: the steps of a plan and the leaves it ends in."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..plans.recursion import LEAF_SCHEMA, STEP_SCHEMA, build_plan, leaf_rows, step_rows


@udtf(returnType=STEP_SCHEMA)
class SplitPlanTable:
    def eval(self, m: int, k: int, n: int, p: int, mem: float):
        yield from step_rows(build_plan(m, k, n, p, mem))


@udtf(returnType=LEAF_SCHEMA)
class SplitLeavesTable:
    def eval(self, m: int, k: int, n: int, p: int):
        yield from leaf_rows(build_plan(m, k, n, p))


def register(spark: SparkSession) -> None:
    """Makes ``split_plan(m, k, n, p, mem)`` and ``split_leaves(m, k, n, p)`` known to SQL."""
    spark.udtf.register("split_plan", SplitPlanTable)
    spark.udtf.register("split_leaves", SplitLeavesTable)
