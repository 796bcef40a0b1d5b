"""Functions on array columns: built-ins where they can say it, Arrow UDFs beside them."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType


def dot(a: Column, b: Column) -> Column:
    """Inner product in double precision, added from left to right."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def norm2(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def cosine(a: Column, b: Column) -> Column:
    return dot(a, b) / F.nullif(norm2(a) * norm2(b), F.lit(0.0))


def axpy(alpha, x: Column, y: Column) -> Column:
    return F.zip_with(x, y, lambda p, q: p.cast("double") * alpha + q.cast("double"))


def _unit(flat: np.ndarray, width: int) -> np.ndarray:
    x = flat.astype(np.float64).reshape(-1, width)
    size = np.sqrt((x * x).sum(1, keepdims=True))
    return x / np.where(size == 0, 1, size)


@F.arrow_udf(ArrayType(DoubleType()))
def normalise(a: pa.Array) -> pa.Array:
    """Unit vectors of arrays of equal lengths; zero vectors stay zero."""
    if not len(a):
        return pa.array([], pa.list_(pa.float64()))
    width = len(a[0])
    x = _unit(a.flatten().to_numpy(zero_copy_only=False), width)
    return pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, width, dtype=np.int32)), pa.array(x.ravel()))


@F.pandas_udf(ArrayType(DoubleType()))
def normalise_pd(a: pd.Series) -> pd.Series:
    """The same through pandas."""
    return a.map(lambda v: _unit(np.asarray(v), len(v))[0])


def vec_sum(df: DataFrame, keys: list[str], array: str, name: str = "x") -> DataFrame:
    """Element-wise sums of arrays by group: positions are grouped, so sums combine before the exchange."""
    parts = df.select(*keys, F.posexplode(array).alias("at", "v")).groupBy(*keys, "at").agg(F.sum("v").alias("v"))
    packed = parts.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("at", "v"))).alias("p"))
    return packed.select(*keys, F.transform("p", lambda p: p["v"]).alias(name))
