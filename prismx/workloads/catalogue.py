"""The matrices of the workloads, built from the given tables, each with the SQL that states its cells.

Values are integers (counts, sums of integer quantities, or coordinates in fixed point), so
products are exact and any engine must agree on every cell.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.matrix import MatrixFrame
from ..sources.synthetic import SQL as SYN_SQL
from ..sources.synthetic import synthetic

FIXED = 16384
BUCKETS = 192
SIDE = 256
FIRST_HOUR = "2024-01-01 00:00:00"


def table(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf.rstrip('/')}/{name}.parquet")


def fixed_rows(spark: SparkSession, sf: str, scale: int = FIXED) -> DataFrame:
    """``(i, x array<bigint>)``: coordinates of vectors in fixed point."""
    vec = F.transform("embedding", lambda c: F.floor(c.cast("double") * scale + 0.5))
    return table(spark, sf, "embeddings").select(F.col("vec_id").alias("i"), vec.alias("x"))


def _size(spark: SparkSession, sf: str, name: str) -> int:
    return table(spark, sf, name).count()  # answered by file footers


def embedding(spark: SparkSession, sf: str, scale: int = FIXED) -> MatrixFrame:
    return MatrixFrame.from_rows(fixed_rows(spark, sf, scale), "i", "x", _size(spark, sf, "embeddings"), 64)


def _summed(df: DataFrame, i, j, v) -> DataFrame:
    return df.groupBy(i.cast("long").alias("i"), j.cast("long").alias("j")).agg(F.sum(v).cast("long").alias("v"))


def supplier_part(spark: SparkSession, sf: str) -> MatrixFrame:
    line = table(spark, sf, "lineitem")
    return MatrixFrame(_summed(line, F.col("l_suppkey"), F.col("l_partkey"), F.col("l_quantity")), _size(spark, sf, "supplier"), _size(spark, sf, "part"), stored=_size(spark, sf, "lineitem"))


def order_bucket(spark: SparkSession, sf: str) -> MatrixFrame:
    line = table(spark, sf, "lineitem")
    return MatrixFrame(_summed(line, F.col("l_orderkey"), F.col("l_partkey") % BUCKETS, F.col("l_quantity")), _size(spark, sf, "orders"), BUCKETS, stored=_size(spark, sf, "lineitem"))


def order_part(spark: SparkSession, sf: str) -> MatrixFrame:
    line = table(spark, sf, "lineitem")
    return MatrixFrame(_summed(line, F.col("l_orderkey"), F.col("l_partkey"), F.col("l_quantity")), _size(spark, sf, "orders"), _size(spark, sf, "part"), stored=_size(spark, sf, "lineitem"))


def customer_part(spark: SparkSession, sf: str) -> MatrixFrame:
    line = table(spark, sf, "lineitem").join(table(spark, sf, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return MatrixFrame(_summed(line, F.col("o_custkey"), F.col("l_partkey"), F.col("l_quantity")), _size(spark, sf, "customer"), _size(spark, sf, "part"), stored=_size(spark, sf, "lineitem"))


def customer_supplier(spark: SparkSession, sf: str) -> MatrixFrame:
    line = table(spark, sf, "lineitem").join(table(spark, sf, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return MatrixFrame(_summed(line, F.col("o_custkey"), F.col("l_suppkey"), F.col("l_quantity")), _size(spark, sf, "customer"), _size(spark, sf, "supplier"), stored=_size(spark, sf, "lineitem"))


def nation_nation(spark: SparkSession, sf: str) -> MatrixFrame:
    line = table(spark, sf, "lineitem").join(table(spark, sf, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    line = line.join(table(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(table(spark, sf, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    return MatrixFrame(_summed(line, F.col("s_nationkey"), F.col("c_nationkey"), F.col("l_quantity")), 25, 25)


def text_buckets(spark: SparkSession, sf: str, name: str = "documents", ident: str = "doc_id") -> MatrixFrame:
    words = table(spark, sf, name).select(F.col(ident).alias("i"), F.explode(F.split("text", " ")).alias("w")).where("w <> ''")
    bucket = F.conv(F.substring(F.md5("w"), 1, 4), 16, 10).cast("int") % BUCKETS
    return MatrixFrame(_summed(words, F.col("i"), bucket, F.lit(1)), _size(spark, sf, name), BUCKETS)


def hour_user(spark: SparkSession, sf: str) -> MatrixFrame:
    events = table(spark, sf, "events")
    hour = F.floor((F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lit(FIRST_HOUR).cast("timestamp"))) / 3_600_000_000)
    users = table(spark, sf, "events").agg((F.max("user_id") + 1).alias("n")).first().n or 1
    return MatrixFrame(_summed(events, hour, F.col("user_id"), F.lit(1)), 720, users, stored=_size(spark, sf, "events"))


def line_buckets(spark: SparkSession, sf: str, row: str, col: str) -> MatrixFrame:
    """Quantities by two keys in 256 buckets each: a square of a size that doesn't grow with the lines."""
    line = table(spark, sf, "lineitem")
    return MatrixFrame(_summed(line, F.col(row) % SIDE, F.col(col) % SIDE, F.col("l_quantity")), SIDE, SIDE)


def order_shapes(spark: SparkSession, sf: str) -> DataFrame:
    """``(name, m, k, n)``: customers, orders and days of each priority and status, a few dozen shapes at most."""
    orders = table(spark, sf, "orders")
    name = F.concat_ws(" ", "o_orderpriority", "o_orderstatus").alias("name")
    return orders.groupBy(name).agg(F.countDistinct("o_custkey").alias("m"), F.count("*").alias("k"), F.countDistinct(F.col("o_orderdate").cast("date")).alias("n"))


def line_features(spark: SparkSession, sf: str) -> DataFrame:
    """``(x array<bigint>)``: one, quantity, floor of price, discount and tax in hundredths of each line."""
    columns = [F.lit(1), F.col("l_quantity"), F.floor("l_extendedprice"), F.round(F.col("l_discount") * 100), F.round(F.col("l_tax") * 100)]
    return table(spark, sf, "lineitem").select(F.array(*[c.cast("long") for c in columns]).alias("x"))


def label_onehot(spark: SparkSession, sf: str) -> MatrixFrame:
    cells = table(spark, sf, "embeddings").select(F.col("vec_id").alias("i"), F.col("label").cast("long").alias("j"), F.lit(1).cast("long").alias("v"))
    return MatrixFrame(cells, n := _size(spark, sf, "embeddings"), 10, stored=n)


def customer_nation(spark: SparkSession, sf: str) -> MatrixFrame:
    cells = table(spark, sf, "customer").select(F.col("c_custkey").alias("i"), F.col("c_nationkey").cast("long").alias("j"), F.lit(1).cast("long").alias("v"))
    return MatrixFrame(cells, n := _size(spark, sf, "customer"), 25, stored=n)


def supplier_nation(spark: SparkSession, sf: str) -> MatrixFrame:
    cells = table(spark, sf, "supplier").select(F.col("s_suppkey").alias("i"), F.col("s_nationkey").cast("long").alias("j"), F.lit(1).cast("long").alias("v"))
    return MatrixFrame(cells, n := _size(spark, sf, "supplier"), 25, stored=n)


# -- SQL ------------------------------------------------------------------------------------------------

ORDER_SHAPES_SQL = "SELECT concat_ws(' ', o_orderpriority, o_orderstatus) AS name, count(DISTINCT o_custkey) AS m, count(*) AS k, count(DISTINCT CAST(o_orderdate AS DATE)) AS n FROM orders GROUP BY 1"
_LINES = "lineitem JOIN orders ON l_orderkey = o_orderkey"


def embedding_sql(scale: int = FIXED) -> str:
    return f"SELECT vec_id AS i, u - 1 AS j, CAST(floor(CAST(x AS DOUBLE) * {scale} + 0.5) AS BIGINT) AS v FROM (SELECT vec_id, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS u FROM embeddings)"


def text_sql(name: str = "documents", ident: str = "doc_id") -> str:
    return f"SELECT {ident} AS i, CAST(('0x' || substr(md5(w), 1, 4)) AS INT) % {BUCKETS} AS j, CAST(count(*) AS BIGINT) AS v FROM (SELECT {ident}, unnest(string_split(text, ' ')) AS w FROM {name}) WHERE w <> '' GROUP BY 1, 2"


@dataclass(frozen=True)
class Entry:
    build: Callable[[SparkSession, str], MatrixFrame]
    sql: str


CATALOGUE = {
    "E": Entry(embedding, embedding_sql()),
    "E7": Entry(lambda s, d: embedding(s, d, 128), embedding_sql(128)),
    "QSP": Entry(supplier_part, "SELECT l_suppkey AS i, l_partkey AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM lineitem GROUP BY 1, 2"),
    "OB": Entry(order_bucket, f"SELECT l_orderkey AS i, l_partkey % {BUCKETS} AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM lineitem GROUP BY 1, 2"),
    "OP": Entry(order_part, "SELECT l_orderkey AS i, l_partkey AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM lineitem GROUP BY 1, 2"),
    "CP": Entry(customer_part, f"SELECT o_custkey AS i, l_partkey AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM {_LINES} GROUP BY 1, 2"),
    "CS": Entry(customer_supplier, f"SELECT o_custkey AS i, l_suppkey AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM {_LINES} GROUP BY 1, 2"),
    "NN": Entry(nation_nation, f"SELECT s_nationkey AS i, c_nationkey AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM {_LINES} JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2"),
    "DH": Entry(text_buckets, text_sql()),
    "BH": Entry(lambda s, d: text_buckets(s, d, "benchmark", "item_id"), text_sql("benchmark", "item_id")),
    "HU": Entry(hour_user, f"SELECT CAST(floor((epoch_us(ts) - epoch_us(TIMESTAMP '{FIRST_HOUR}')) / 3600000000) AS BIGINT) AS i, user_id AS j, CAST(count(*) AS BIGINT) AS v FROM events GROUP BY 1, 2"),
    "OH": Entry(label_onehot, "SELECT vec_id AS i, label AS j, 1 AS v FROM embeddings"),
    "CN": Entry(customer_nation, "SELECT c_custkey AS i, c_nationkey AS j, 1 AS v FROM customer"),
    "SN": Entry(supplier_nation, "SELECT s_suppkey AS i, s_nationkey AS j, 1 AS v FROM supplier"),
    "L1": Entry(lambda s, d: line_buckets(s, d, "l_partkey", "l_orderkey"), f"SELECT l_partkey % {SIDE} AS i, l_orderkey % {SIDE} AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM lineitem GROUP BY 1, 2"),
    "L2": Entry(lambda s, d: line_buckets(s, d, "l_orderkey", "l_suppkey"), f"SELECT l_orderkey % {SIDE} AS i, l_suppkey % {SIDE} AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM lineitem GROUP BY 1, 2"),
    "S1": Entry(lambda s, d: synthetic(s, 256, 256, 1), SYN_SQL.format(rows=256, cols=256, seed=1)),
    "S2": Entry(lambda s, d: synthetic(s, 256, 256, 2), SYN_SQL.format(rows=256, cols=256, seed=2)),
}


def matrix(spark: SparkSession, sf: str, name: str) -> MatrixFrame:
    """A matrix of the catalogue; a T at the end of a name means its transpose."""
    if name in CATALOGUE:
        return CATALOGUE[name].build(spark, sf)
    return CATALOGUE[name.removesuffix("t")].build(spark, sf).transpose()


def cells_sql(name: str) -> str:
    if name in CATALOGUE:
        return CATALOGUE[name].sql
    return f"SELECT j AS i, i AS j, v FROM ({CATALOGUE[name.removesuffix('t')].sql})"


def product_sql(*names: str, keep: str = "v <> 0") -> str:
    """SQL for the cells of the product of catalogue matrices, from left to right."""
    ctes = [f"m0 AS ({cells_sql(names[0])})"]
    for t, name in enumerate(names[1:], 1):
        ctes.append(f"f{t} AS ({cells_sql(name)})")
        ctes.append(f"m{t} AS (SELECT a.i, b.j, CAST(sum(CAST(a.v AS HUGEINT) * b.v) AS BIGINT) AS v FROM m{t - 1} a JOIN f{t} b ON a.j = b.i GROUP BY 1, 2)")
    return f"WITH {', '.join(ctes)} SELECT CAST(i AS BIGINT) AS i, CAST(j AS BIGINT) AS j, v FROM m{len(names) - 1} WHERE {keep}"
