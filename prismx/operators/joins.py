"""Joins around matrices: by strategy, as of a time, and within an interval."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .staging import staged

#: Rows of a side that are broadcast at once.
BROADCAST_ROWS = 1_000_000


def join_with(left: DataFrame, right: DataFrame, on, how: str = "inner", strategy: str = "auto") -> DataFrame:
    """A join with a hint; ``broadcast`` first counts the side, and sends one of more than BROADCAST_ROWS in parts."""
    if strategy == "broadcast":
        parts = -(-right.count() // BROADCAST_ROWS)
        if parts > 1:
            return _joined_by_parts(left, right, on, how, parts + parts // 8)
        right = F.broadcast(right)
    elif strategy in ("hash", "merge"):
        right = right.hint({"hash": "shuffle_hash", "merge": "merge"}[strategy])
    elif strategy != "auto":
        raise ValueError(f"no strategy {strategy}")
    return left.join(right, on, how)


def _joined_by_parts(left: DataFrame, right: DataFrame, on, how: str, parts: int) -> DataFrame:
    """An inner join with one part of ``right`` broadcast after the other, dealt by a hash of whole rows.

    What each part meets is written before the next one is sent, so driver and executors hold one
    at a time. Parts are disjoint and together the side, hence no pair is lost or told twice.
    """
    if how != "inner":
        raise ValueError("the side is too large to broadcast whole, and only inner joins can take it in parts")
    own, out = F.pmod(F.xxhash64(*right.columns), F.lit(parts)), None
    for part in range(parts):
        met = staged(left.join(F.broadcast(right.where(own == part)), on, how), "met")
        out = met if out is None else out.unionByName(met)
    return out


def asof_join(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """``left`` with the last ``value`` of ``right`` at or before ``ts``, by key, in one pass over both.

    The two are stacked, sorted once by key and time, and the last value is carried along.
    """
    rows = left.withColumns({"__v": F.lit(None).cast(right.schema[value].dataType), "__q": F.lit(1)}).select(by, ts, "__v", "__q", F.struct(*left.columns).alias("__l"))
    facts = right.select(by, ts, F.col(value).alias("__v"), F.lit(0).alias("__q"), F.lit(None).cast(rows.schema["__l"].dataType).alias("__l"))
    last = F.last("__v", ignorenulls=True).over(Window.partitionBy(by).orderBy(ts, "__q").rowsBetween(Window.unboundedPreceding, 0))
    return rows.unionByName(facts).withColumn("__last", last).where("__q = 1").select("__l.*", F.col("__last").alias(value))


def interval_join(left: DataFrame, right: DataFrame, ts: str, other: str, seconds: int) -> DataFrame:
    """Pairs whose times are within ``seconds``: by equal time buckets, so the join is hashed, not nested."""
    a = left.withColumn("__b", F.explode(F.array(*[F.floor(F.unix_micros(F.col(ts).cast("timestamp")) / (seconds * 1_000_000)) + d for d in (-1, 0, 1)])))
    b = right.withColumn("__b", F.floor(F.unix_micros(F.col(other).cast("timestamp")) / (seconds * 1_000_000)))
    far = F.abs(F.unix_micros(F.col(ts).cast("timestamp")) - F.unix_micros(F.col(other).cast("timestamp")))
    return a.join(b, "__b").where(far <= seconds * 1_000_000).drop("__b")
