"""What really moves: cells with the worker they live on and the leaves that need them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.recursion import SplitPlan
from .layouts import digits, extent, home, leaf_of, sharers


def layout_rows(spark: SparkSession, plan: SplitPlan, layout: str = "recursive") -> DataFrame:
    """``(role, i, j, d1, d2, home)``: every cell of the three matrices, the digits of its block, and its home."""
    out = None
    for role in "ABC":
        rows, cols = extent(plan, role)
        cells = spark.range(rows * cols).select(F.floor(F.col("id") / cols).alias("i"), (F.col("id") % cols).alias("j"))
        d1, d2 = digits(plan, role)
        part = cells.select(F.lit(role).alias("role"), "i", "j", d1.alias("d1"), d2.alias("d2"), home(plan, role, layout).alias("home"))
        out = part if out is None else out.unionByName(part)
    return out


def _met(spark: SparkSession, plan: SplitPlan, layout: str) -> DataFrame:
    """Every cell with every leaf that reads it (or, for C, adds to it)."""
    by_role = lambda f: F.when(F.col("role") == "A", f("A")).when(F.col("role") == "B", f("B")).otherwise(f("C"))
    met = layout_rows(spark, plan, layout).withColumn("x", F.explode(F.sequence(F.lit(0), by_role(lambda r: F.lit(sharers(plan, r))) - 1)))
    return met.withColumn("leaf", by_role(lambda r: leaf_of(plan, r, F.col("d1"), F.col("d2"), F.col("x"))))


def received(spark: SparkSession, plan: SplitPlan, layout: str = "recursive") -> DataFrame:
    """``(to, words)``: copies of inputs that a worker doesn't own, and partial sums for cells that it owns."""
    moved = _met(spark, plan, layout).where(F.col("home") != F.col("leaf"))
    to = F.when(F.col("role") == "C", F.col("home")).otherwise(F.col("leaf"))
    return moved.groupBy(to.alias("to")).agg(F.count("*").alias("words"))


def home_words(spark: SparkSession, plan: SplitPlan, layout: str = "recursive") -> DataFrame:
    """``words`` that a worker receives on average."""
    return received(spark, plan, layout).agg(F.avg("words").alias("words"))


def message_pairs(spark: SparkSession, plan: SplitPlan) -> DataFrame:
    """``messages`` of a worker: for each step, its partner across the step's digit."""
    workers = spark.range(plan.workers).withColumnRenamed("id", "worker")
    stride, parts = plan.workers, []
    for s in plan.steps:
        if s.kind == "B":
            stride //= s.factor
            parts.append(F.array(*[F.floor(F.col("worker") / (stride * s.factor)) * stride * s.factor + F.pmod(F.col("worker") + t * stride, F.lit(stride * s.factor)) for t in range(1, s.factor)]))
    partners = workers.select("worker", F.explode(F.flatten(F.array(*parts))).alias("partner")).distinct()
    return partners.groupBy("worker").agg(F.count("*").alias("n")).agg(F.max("n").alias("messages"))
