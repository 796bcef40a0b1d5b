"""Queries for what surrounds the products: scans, sinks, conversions, joins, aggregates, windows, functions."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import axpy, cosine, dot, norm2, normalise, normalise_pd, register, vec_sum
from ..operators.joins import asof_join, interval_join, join_with
from ..operators.matrix import MatrixFrame
from ..operators.multiply import sum_partials
from ..operators.staging import shared_dir
from ..registry import Registry
from ..sources import SyntheticMatrix, read_matrix, synthetic, write_bucketed, write_matrix
from .catalogue import cells_sql, matrix, product_sql, table
from .plan_sql import followed

REGISTRY = Registry()
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def same_sql(name: str, text: str, spark_text: str | None = None) -> None:
    """Registers SQL that both engines run; ``{table}`` names a table of the given folder."""

    def run(spark: SparkSession, sf: str) -> DataFrame:
        return spark.sql((spark_text or text).format(**{t: f"parquet.`{sf.rstrip('/')}/{t}.parquet`" for t in TABLES}))

    REGISTRY.add(name, run, text.format(**{t: t for t in TABLES}))


def frame_query(name: str, sql: str):
    return REGISTRY.query(name, sql)


# -- scans, sources, sinks ------------------------------------------------------------------------------


@frame_query("op_scan_cells", cells_sql("QSP"))
def scan_cells(spark: SparkSession, sf: str) -> DataFrame:
    line = table(spark, sf, "lineitem").select("l_suppkey", "l_partkey", F.col("l_quantity").cast("long").alias("q"))
    return MatrixFrame.from_cells(line, 1, 1, "l_suppkey", "l_partkey", "q").cells


@frame_query("op_scan_rows", cells_sql("E"))
def scan_rows(spark: SparkSession, sf: str) -> DataFrame:
    return matrix(spark, sf, "E").cells


@frame_query("op_scan_edges", "SELECT r.i, c.i AS j, CAST(sum(1) AS BIGINT) AS v FROM customer JOIN (SELECT c_mktsegment AS key, row_number() OVER (ORDER BY c_mktsegment) - 1 AS i FROM customer GROUP BY 1) r ON r.key = c_mktsegment JOIN (SELECT n_name AS key, n_nationkey, row_number() OVER (ORDER BY n_name) - 1 AS i FROM nation WHERE n_nationkey IN (SELECT c_nationkey FROM customer)) c ON c.n_nationkey = c_nationkey GROUP BY 1, 2")
def scan_edges(spark: SparkSession, sf: str) -> DataFrame:
    named = table(spark, sf, "customer").join(table(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    return MatrixFrame.from_pairs(named, "c_mktsegment", "n_name")[0].cells


@frame_query("op_src_random", cells_sql("S1"))
def random_source(spark: SparkSession, sf: str) -> DataFrame:
    spark.dataSource.register(SyntheticMatrix)
    return spark.read.format("prismx_synthetic").option("rows", 256).option("cols", 256).option("seed", 1).load()


@frame_query("op_src_range", cells_sql("S2"))
def range_source(spark: SparkSession, sf: str) -> DataFrame:
    return synthetic(spark, 256, 256, 2).cells


@frame_query("op_src_formats", " UNION ALL ".join(f"SELECT '{f}' AS fmt, CAST(count(*) AS BIGINT) AS cells, CAST(sum(v) AS BIGINT) AS total FROM ({cells_sql('NN')})" for f in ("csv", "json", "orc", "parquet")))
def formats(spark: SparkSession, sf: str) -> DataFrame:
    a, out = matrix(spark, sf, "NN"), None
    for fmt in ("csv", "json", "orc", "parquet"):
        path = f"{shared_dir(spark)}/prismx/{uuid.uuid4().hex}-{fmt}"
        write_matrix(a, path, fmt)
        part = read_matrix(spark, path).cells.agg(F.count("*").alias("cells"), F.sum("v").alias("total")).select(F.lit(fmt).alias("fmt"), "cells", "total")
        out = part if out is None else out.unionByName(part)
    return out


@frame_query("op_sink_parquet", cells_sql("QSP"))
def sink_parquet(spark: SparkSession, sf: str) -> DataFrame:
    path = f"{shared_dir(spark)}/prismx/{uuid.uuid4().hex}-matrix"
    write_matrix(matrix(spark, sf, "QSP"), path)
    return read_matrix(spark, path).cells


@frame_query("op_sink_bucket", product_sql("NN", "NN"))
def sink_bucket(spark: SparkSession, sf: str) -> DataFrame:
    """Two bucketed tables joined on the inner index without an exchange of either."""
    a, names = matrix(spark, sf, "NN").cells, [f"prismx_{side}_{uuid.uuid4().hex}" for side in "ab"]
    write_bucketed(a, names[0], 4, "j")
    write_bucketed(a, names[1], 4, "i")
    x, y = spark.table(names[0]), spark.table(names[1]).select(F.col("i").alias("t"), F.col("j").alias("c"), F.col("v").alias("w"))
    return x.hint("merge").join(y, x.j == y.t).groupBy("i", "c").agg(F.sum(F.col("v") * F.col("w")).alias("v")).select("i", F.col("c").alias("j"), "v").where("v <> 0")


@frame_query("op_sink_dense", f"SELECT CAST(25 AS BIGINT) AS rows, CAST(25 AS BIGINT) AS cols, CAST(sum(v) AS BIGINT) AS total, true AS refused FROM ({cells_sql('NN')})")
def sink_dense(spark: SparkSession, sf: str) -> DataFrame:
    a = matrix(spark, sf, "NN")
    x = a.to_numpy()
    try:
        a.to_numpy(most=10)
        refused = False
    except ValueError:
        refused = True
    return spark.createDataFrame([(x.shape[0], x.shape[1], int(x.sum()), refused)], "rows long, cols long, total long, refused boolean")


@frame_query("op_view", f"SELECT i, CAST(sum(v) AS BIGINT) AS v FROM ({cells_sql('NN')}) GROUP BY i")
def view(spark: SparkSession, sf: str) -> DataFrame:
    matrix(spark, sf, "NN").cells.createOrReplaceTempView("prismx_nn")
    return spark.sql("SELECT i, sum(v) AS v FROM prismx_nn GROUP BY i")


@frame_query("op_meta", "SELECT (SELECT count(*) FROM supplier) AS rows, (SELECT count(*) FROM part) AS cols")
def meta(spark: SparkSession, sf: str) -> DataFrame:
    path = f"{shared_dir(spark)}/prismx/{uuid.uuid4().hex}-meta"
    write_matrix(matrix(spark, sf, "QSP"), path)
    back = read_matrix(spark, path)
    return spark.createDataFrame([(back.rows, back.cols)], "rows long, cols long")


# -- forms and algebra ----------------------------------------------------------------------------------

_A, _B = cells_sql("S1"), cells_sql("S2")
for _name, _block in (("op_to_tiles", 100), ("op_to_cells", 64)):
    REGISTRY.add(_name, lambda spark, sf, b=_block: MatrixFrame.from_tiles(matrix(spark, sf, "S1").to_tiles(b), 256, 256, b).cells.withColumn("v", F.col("v").cast("long")), f"SELECT i, j, v FROM ({_A}) WHERE v <> 0")
REGISTRY.add("op_to_rows", lambda spark, sf: matrix(spark, sf, "NN").to_rows().select("i", F.size("x").alias("width"), F.aggregate("x", F.lit(0).cast("long"), lambda s, v: s + v).alias("total")), f"SELECT i, 25 AS width, CAST(sum(v) AS BIGINT) AS total FROM ({cells_sql('NN')}) GROUP BY i")
REGISTRY.add("op_submatrix", lambda spark, sf: matrix(spark, sf, "S1").sub_matrix((10, 60), (100, 200)).cells, f"SELECT i - 10 AS i, j - 100 AS j, v FROM ({_A}) WHERE i >= 10 AND i < 60 AND j >= 100 AND j < 200")
REGISTRY.add("op_hstack", lambda spark, sf: __import__("prismx.operators.matrix", fromlist=["hstack"]).hstack([matrix(spark, sf, "S1"), matrix(spark, sf, "S2")]).cells, f"SELECT i, j, v FROM ({_A}) UNION ALL SELECT i, j + 256, v FROM ({_B})")
REGISTRY.add("op_transpose", lambda spark, sf: matrix(spark, sf, "S1t").cells, f"SELECT j AS i, i AS j, v FROM ({_A})")
REGISTRY.add("op_scale", lambda spark, sf: matrix(spark, sf, "S1").scale(3).cells, f"SELECT i, j, 3 * v AS v FROM ({_A})")
REGISTRY.add("op_add", lambda spark, sf: matrix(spark, sf, "S1").add(matrix(spark, sf, "S2"), 2, 5).cells, f"SELECT a.i, a.j, 2 * a.v + 5 * b.v AS v FROM ({_A}) a JOIN ({_B}) b ON a.i = b.i AND a.j = b.j")
REGISTRY.add("op_sub", lambda spark, sf: matrix(spark, sf, "S1").sub(matrix(spark, sf, "S2")).cells, f"SELECT a.i, a.j, a.v - b.v AS v FROM ({_A}) a JOIN ({_B}) b ON a.i = b.i AND a.j = b.j")
REGISTRY.add("op_hadamard", lambda spark, sf: matrix(spark, sf, "S1").hadamard(matrix(spark, sf, "S2")).cells, f"SELECT a.i, a.j, a.v * b.v AS v FROM ({_A}) a JOIN ({_B}) b ON a.i = b.i AND a.j = b.j")
REGISTRY.add("op_prune_zero", lambda spark, sf: matrix(spark, sf, "S1").prune().cells, f"SELECT i, j, v FROM ({_A}) WHERE v <> 0")
REGISTRY.add("op_diag", lambda spark, sf: matrix(spark, sf, "S1").diag(), f"SELECT i, v FROM ({_A}) WHERE i = j")
REGISTRY.add("op_trace", lambda spark, sf: matrix(spark, sf, "S1").trace(), f"SELECT CAST(sum(v) AS BIGINT) AS trace FROM ({_A}) WHERE i = j")


def _norms(spark: SparkSession, sf: str) -> DataFrame:
    a, out = matrix(spark, sf, "S1"), None
    for kind in ("fro", "one", "inf", "max"):
        part = a.norm(kind).select(F.lit(kind).alias("kind"), F.floor(F.col("norm") * 1000 + 0.5).alias("norm"))
        out = part if out is None else out.unionByName(part)
    return out


REGISTRY.add("op_norm", _norms, f"WITH a AS ({_A}) SELECT kind, CAST(floor(x * 1000 + 0.5) AS BIGINT) AS norm FROM (SELECT 'fro' AS kind, sqrt(sum(v * v)) AS x FROM a UNION ALL SELECT 'one', max(s) FROM (SELECT CAST(sum(abs(v)) AS DOUBLE) AS s FROM a GROUP BY j) UNION ALL SELECT 'inf', max(s) FROM (SELECT CAST(sum(abs(v)) AS DOUBLE) AS s FROM a GROUP BY i) UNION ALL SELECT 'max', CAST(max(abs(v)) AS DOUBLE) FROM a)")
REGISTRY.add("op_rowsum", lambda spark, sf: matrix(spark, sf, "OB").row_sums(), f"SELECT i, CAST(sum(v) AS BIGINT) AS v FROM ({cells_sql('OB')}) GROUP BY i")
REGISTRY.add("op_colsum", lambda spark, sf: matrix(spark, sf, "OB").col_sums(), f"SELECT j, CAST(sum(v) AS BIGINT) AS v FROM ({cells_sql('OB')}) GROUP BY j")
REGISTRY.add("op_matvec", lambda spark, sf: matrix(spark, sf, "OB").matvec(spark.range(192).select(F.col("id").alias("j"), (F.col("id") + 1).alias("x"))), f"SELECT i, CAST(sum(v * (j + 1)) AS BIGINT) AS v FROM ({cells_sql('OB')}) GROUP BY i")
REGISTRY.add("op_sort_cells", lambda spark, sf: matrix(spark, sf, "NN").cells.orderBy(F.desc("v"), "i", "j"), cells_sql("NN"))
REGISTRY.add("op_limit", lambda spark, sf: matrix(spark, sf, "QSP").cells.orderBy("i", "j").limit(50), f"SELECT i, j, v FROM ({cells_sql('QSP')}) ORDER BY i, j LIMIT 50")
REGISTRY.add("op_topk_global", lambda spark, sf: matrix(spark, sf, "QSP").top(25), f"SELECT i, j, v FROM ({cells_sql('QSP')}) ORDER BY v DESC, i, j LIMIT 25")
REGISTRY.add("op_topk_row", lambda spark, sf: matrix(spark, sf, "QSP").top_per_row(3), f"SELECT i, j, v, rank FROM (SELECT *, CAST(row_number() OVER (PARTITION BY i ORDER BY v DESC, j) AS INT) AS rank FROM ({cells_sql('QSP')})) WHERE rank <= 3")
REGISTRY.add("op_sample", lambda spark, sf: matrix(spark, sf, "OB").cells.where(F.pmod(F.col("i") * 7919, F.lit(100)) < 10), f"SELECT i, j, v FROM ({cells_sql('OB')}) WHERE (i * 7919) % 100 < 10")
REGISTRY.add("op_dim", lambda spark, sf: spark.createDataFrame([(m.rows, m.cols) for m in [matrix(spark, sf, "OB")]], "rows long, cols long").crossJoin(matrix(spark, sf, "OB").cells.agg(F.count("*").alias("cells"))), f"SELECT (SELECT count(*) FROM orders) AS rows, CAST(192 AS BIGINT) AS cols, count(*) AS cells FROM ({cells_sql('OB')})")
same_sql("op_select_cols", "SELECT o_orderkey, o_totalprice FROM {orders}")
same_sql("op_filter_pred", "SELECT l_orderkey, l_linenumber, l_quantity FROM {lineitem} WHERE l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE '%F%' AND l_tax IS NOT NULL AND NOT (l_discount > 0.05)")

# -- joins ----------------------------------------------------------------------------------------------


def _lines_by_order(strategy: str):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        line, orders = table(spark, sf, "lineitem").select("l_orderkey", "l_quantity"), table(spark, sf, "orders").select("o_orderkey", "o_custkey")
        both = join_with(line, orders, line.l_orderkey == orders.o_orderkey, "inner", strategy)
        return both.groupBy("o_custkey").agg(F.sum("l_quantity").cast("long").alias("q"))

    return run


for _name, _strategy in (("op_join_inner", "auto"), ("op_join_hash", "hash"), ("op_join_bcast", "broadcast"), ("op_join_merge", "merge")):
    REGISTRY.add(_name, _lines_by_order(_strategy), "SELECT o_custkey, CAST(sum(l_quantity) AS BIGINT) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
same_sql("op_join_nested", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM {nation} a JOIN {nation} b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey <> b.n_regionkey")
same_sql("op_join_cross", "SELECT r_name, n_name FROM {region} CROSS JOIN {nation}")
same_sql("op_join_semi", "SELECT o_orderkey FROM {orders} WHERE EXISTS (SELECT 1 FROM {lineitem} WHERE l_orderkey = o_orderkey)")
same_sql("op_join_anti", "SELECT o_orderkey FROM {orders} WHERE NOT EXISTS (SELECT 1 FROM {lineitem} WHERE l_orderkey = o_orderkey)")
same_sql("op_join_outer", "SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0) + coalesce(b.n, 0) AS n FROM (SELECT c_nationkey AS k, count(*) AS n FROM {customer} GROUP BY c_nationkey) a FULL OUTER JOIN (SELECT s_nationkey AS k, count(*) AS n FROM {supplier} GROUP BY s_nationkey) b ON a.k = b.k")
same_sql("op_join_self", "SELECT a.l_partkey AS a, b.l_partkey AS b, count(*) AS n FROM {lineitem} a JOIN {lineitem} b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY a.l_partkey, b.l_partkey HAVING count(*) > 1")
same_sql("op_join_lateral", "SELECT n_nationkey, t.c_custkey, t.c_acctbal FROM {nation}, LATERAL (SELECT c_custkey, c_acctbal FROM {customer} WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) t")


@frame_query("op_join_range", f"SELECT CAST((i + 1) * 4 - 1 AS BIGINT) // 256 AS part, count(*) AS n, CAST(sum(v) AS BIGINT) AS v FROM ({_A}) GROUP BY 1")
def range_join(spark: SparkSession, sf: str) -> DataFrame:
    """Cells to the ranges they fall in; the leaf table is as small as the number of workers."""
    ranges = spark.createDataFrame([(p, 256 * p // 4, 256 * (p + 1) // 4) for p in range(4)], "part long, lo long, hi long")
    cells = matrix(spark, sf, "S1").cells
    both = cells.join(F.broadcast(ranges), (cells.i >= ranges.lo) & (cells.i < ranges.hi))
    return both.groupBy("part").agg(F.count("*").alias("n"), F.sum("v").alias("v"))


@frame_query("op_join_asof", "SELECT h.user_id, h.ts, e.value FROM (SELECT DISTINCT user_id, date_trunc('hour', ts) AS ts FROM events) h ASOF LEFT JOIN (SELECT user_id, ts, max(value) AS value FROM events GROUP BY 1, 2) e ON h.user_id = e.user_id AND h.ts >= e.ts")
def asof(spark: SparkSession, sf: str) -> DataFrame:
    """The last value of a user at or before the beginning of each of the user's hours."""
    events = table(spark, sf, "events")
    hours = events.select("user_id", F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("ts")).distinct()
    return asof_join(hours, events.groupBy("user_id", "ts").agg(F.max("value").alias("value")), "user_id", "ts", "value")


@frame_query("op_join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON b.ts BETWEEN a.ts - INTERVAL 30 SECOND AND a.ts + INTERVAL 30 SECOND WHERE a.event_id < b.event_id")
def interval(spark: SparkSession, sf: str) -> DataFrame:
    e = table(spark, sf, "events")
    x, y = e.select(F.col("event_id").alias("a"), "ts"), e.select(F.col("event_id").alias("b"), F.col("ts").alias("other"))
    return interval_join(x, y, "ts", "other", 30).where("a < b").select("a", "b")


REGISTRY.add("op_cogroup", lambda spark, sf: __import__("prismx.workloads.products", fromlist=["REGISTRY"]).REGISTRY.queries["mm_fused"](spark, sf), product_sql("E", "Et"))

# -- aggregates, windows, sets --------------------------------------------------------------------------

_PARTS = f"SELECT i, j, CAST(sum(v) AS BIGINT) AS v FROM (SELECT i % 16 AS i, j % 16 AS j, v FROM ({_A})) GROUP BY 1, 2"


def _small(spark: SparkSession, sf: str) -> DataFrame:
    return matrix(spark, sf, "S1").cells.select(F.pmod("i", F.lit(16)).alias("i"), F.pmod("j", F.lit(16)).alias("j"), "v")


REGISTRY.add("op_agg_hash", lambda spark, sf: sum_partials(_small(spark, sf)), _PARTS)
REGISTRY.add("op_agg_tree", lambda spark, sf: sum_partials(_small(spark, sf), levels=3, factor=4), _PARTS)
REGISTRY.add("op_agg_sort", lambda spark, sf: _small(spark, sf).groupBy("i", "j").agg(F.sum("v").alias("v"), F.max(F.col("v").cast("string")).alias("s")).drop("s"), _PARTS)
same_sql("op_agg_basic", "SELECT l_returnflag, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS q, CAST(floor(avg(l_quantity) * 1000 + 0.5) AS BIGINT) AS mean, min(l_quantity) AS least, max(l_quantity) AS most, CAST(floor(stddev_samp(l_quantity) * 1000 + 0.5) AS BIGINT) AS spread, CAST(floor(var_pop(l_quantity) * 1000 + 0.5) AS BIGINT) AS variance, CAST(floor(corr(l_quantity, l_extendedprice) * 1000 + 0.5) AS BIGINT) AS together FROM {lineitem} GROUP BY l_returnflag")
same_sql("op_agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM {lineitem} GROUP BY l_returnflag")
REGISTRY.add("op_agg_approx", lambda spark, sf: table(spark, sf, "lineitem").agg((F.abs(F.approx_count_distinct("l_partkey", 0.02) / F.countDistinct("l_partkey") - 1) < 0.1).alias("close"), F.countDistinct("l_partkey").alias("parts")), "SELECT true AS close, count(DISTINCT l_partkey) AS parts FROM lineitem")
same_sql("op_agg_percentile", "SELECT l_returnflag, CAST(quantile_cont(l_quantity, 0.5) AS DOUBLE) AS middle, CAST(quantile_cont(l_quantity, 0.9) AS DOUBLE) AS high FROM {lineitem} GROUP BY l_returnflag", "SELECT l_returnflag, percentile(l_quantity, 0.5) AS middle, percentile(l_quantity, 0.9) AS high FROM {lineitem} GROUP BY l_returnflag")
same_sql("op_agg_filter", "SELECT l_returnflag, count(*) FILTER (WHERE l_tax > 0.04) AS taxed, CAST(sum(CASE WHEN l_discount = 0 THEN l_quantity ELSE 0 END) AS BIGINT) AS full_price FROM {lineitem} GROUP BY l_returnflag")
same_sql("op_rollup", "SELECT l_returnflag, l_linestatus, CAST(sum(l_quantity) AS BIGINT) AS q FROM {lineitem} GROUP BY ROLLUP (l_returnflag, l_linestatus)")
same_sql("op_cube", "SELECT l_returnflag, l_linestatus, CAST(sum(l_quantity) AS BIGINT) AS q FROM {lineitem} GROUP BY CUBE (l_returnflag, l_linestatus)")
same_sql("op_gsets", "SELECT l_returnflag, l_linestatus, CAST(sum(l_quantity) AS BIGINT) AS q FROM {lineitem} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
REGISTRY.add("op_pivot", lambda spark, sf: table(spark, sf, "events").groupBy("user_id").pivot("event_type", ["click", "view", "purchase"]).agg(F.count("event_id")).na.fill(0), "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'view') AS view, count(*) FILTER (WHERE event_type = 'purchase') AS purchase FROM events GROUP BY user_id")
REGISTRY.add("op_unpivot", lambda spark, sf: table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.sum("l_quantity").cast("long").alias("quantity"), F.count("*").alias("lines")).unpivot("l_returnflag", ["quantity", "lines"], "what", "v"), "SELECT l_returnflag, 'quantity' AS what, CAST(sum(l_quantity) AS BIGINT) AS v FROM lineitem GROUP BY 1 UNION ALL SELECT l_returnflag, 'lines', count(*) FROM lineitem GROUP BY 1")
REGISTRY.add("op_udaf_vecsum", lambda spark, sf: vec_sum(table(spark, sf, "embeddings").select("label", F.transform("embedding", lambda x: F.floor(x.cast("double") * 16384 + 0.5)).alias("x")), ["label"], "x").select("label", F.posexplode("x").alias("at", "v")), "SELECT label, CAST(u - 1 AS INT) AS at, CAST(sum(CAST(floor(CAST(x AS DOUBLE) * 16384 + 0.5) AS BIGINT)) AS BIGINT) AS v FROM (SELECT label, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS u FROM embeddings) GROUP BY 1, 2")
same_sql("op_win_rank", "SELECT c_custkey, CAST(row_number() OVER w AS INT) AS a, CAST(rank() OVER w AS INT) AS b, CAST(dense_rank() OVER w AS INT) AS c, CAST(ntile(4) OVER w AS INT) AS d, CAST(floor(percent_rank() OVER w * 1000000 + 0.5) AS BIGINT) AS e, CAST(floor(cume_dist() OVER w * 1000000 + 0.5) AS BIGINT) AS f FROM {customer} WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")
same_sql("op_win_analytic", "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, first_value(event_id) OVER w AS first, nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM {events} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
same_sql("op_win_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND 1 FOLLOWING) AS around, CAST(sum(event_id) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 100 PRECEDING AND CURRENT ROW) AS BIGINT) AS run FROM {events}")
for _name, _op in (("op_set_union", "UNION"), ("op_set_union_all", "UNION ALL"), ("op_set_intersect", "INTERSECT"), ("op_set_intersect_all", "INTERSECT ALL"), ("op_set_except", "EXCEPT"), ("op_set_except_all", "EXCEPT ALL")):
    same_sql(_name, f"SELECT c_nationkey AS k FROM {{customer}} {_op} SELECT s_nationkey FROM {{supplier}}")

# -- functions ------------------------------------------------------------------------------------------

same_sql("op_fn_math", "SELECT p_partkey, floor(p_retailprice) = p_retailprice AS whole, CAST(ceil(p_retailprice) AS BIGINT) AS up, CAST(floor(sqrt(p_retailprice) * 1000) AS BIGINT) AS root, CAST(floor(log2(p_retailprice) * 1000) AS BIGINT) AS bits, greatest(p_size, 10) AS g, least(p_size, 10) AS l, p_partkey % 7 AS m, CAST(p_partkey & 6 AS BIGINT) AS both_bits FROM {part}")
same_sql("op_fn_string", "SELECT n_name, upper(substr(n_name, 1, 3)) AS head, length(n_name) AS n, md5(n_name) AS digest, lpad(n_name, 12, '*') AS padded, concat_ws('-', n_name, CAST(n_nationkey AS STRING)) AS named, regexp_replace(n_name, '[AEIOU]', '_', 'g') AS masked, n_name LIKE 'A%' AS a FROM {nation}", "SELECT n_name, upper(substr(n_name, 1, 3)) AS head, CAST(length(n_name) AS BIGINT) AS n, md5(n_name) AS digest, lpad(n_name, 12, '*') AS padded, concat_ws('-', n_name, CAST(n_nationkey AS STRING)) AS named, regexp_replace(n_name, '[AEIOU]', '_') AS masked, n_name LIKE 'A%' AS a FROM {nation}")
same_sql("op_fn_date", "SELECT o_orderkey, CAST(extract(year FROM o_orderdate) AS INT) AS y, CAST(extract(month FROM o_orderdate) AS INT) AS m, CAST(date_diff('day', TIMESTAMP '1992-01-01 00:00:00', o_orderdate) AS INT) AS days, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS STRING) AS first FROM {orders}", "SELECT o_orderkey, CAST(extract(year FROM o_orderdate) AS INT) AS y, CAST(extract(month FROM o_orderdate) AS INT) AS m, datediff(o_orderdate, DATE '1992-01-01') AS days, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS STRING) AS first FROM {orders}")
REGISTRY.add("op_fn_array", lambda spark, sf: table(spark, sf, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.element_at(F.array_sort(F.transform("embedding", lambda x: F.floor(x.cast("double") * 1000))), 1).alias("least"), F.size(F.slice("embedding", 3, 5)).alias("part")), "SELECT vec_id, CAST(len(embedding) AS INT) AS n, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INT) AS positive, CAST(list_min(list_transform(embedding, lambda x: floor(CAST(x AS DOUBLE) * 1000))) AS BIGINT) AS least, 5 AS part FROM embeddings")
REGISTRY.add("op_fn_map", lambda spark, sf: matrix(spark, sf, "NN").cells.groupBy("i").agg(F.map_from_entries(F.collect_list(F.struct("j", "v"))).alias("x")).select("i", F.size(F.map_keys("x")).alias("n"), F.aggregate(F.map_values(F.transform_values("x", lambda k, v: v * 2)), F.lit(0).cast("long"), lambda s, v: s + v).alias("total")), f"SELECT i, CAST(count(*) AS INT) AS n, CAST(sum(2 * v) AS BIGINT) AS total FROM ({cells_sql('NN')}) GROUP BY i")
same_sql("op_fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM {events}", "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k FROM {events}")
REGISTRY.add("op_fn_struct", lambda spark, sf: table(spark, sf, "nation").select(F.struct("n_nationkey", F.struct("n_name").alias("inner")).alias("s")).select("s.n_nationkey", F.col("s.inner.n_name").alias("name")), "SELECT n_nationkey, n_name AS name FROM nation")
same_sql("op_fn_cond", "SELECT p_partkey, CASE WHEN p_size > 25 THEN 'large' WHEN p_size > 10 THEN 'middle' ELSE 'small' END AS kind, coalesce(nullif(p_size, 1), 0) AS s FROM {part}")
_VEC = "CAST(floor(list_dot_product(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) * 1000000 + 0.5) AS BIGINT)"


def _pairs(value):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        e = table(spark, sf, "embeddings")
        a, b = e.select(F.col("vec_id").alias("a"), F.col("embedding").alias("x")), e.select((F.col("vec_id") - 1).alias("a"), F.col("embedding").alias("y"))
        return a.join(b, "a").select("a", F.floor(value(F.col("x"), F.col("y")) * 1000000 + 0.5).alias("v"))

    return run


_NEXT = "FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1"
REGISTRY.add("op_dot", _pairs(dot), f"SELECT a.vec_id AS a, {_VEC} AS v {_NEXT}")
REGISTRY.add("op_norm2", _pairs(lambda x, y: norm2(x)), f"SELECT a.vec_id AS a, CAST(floor(sqrt(list_dot_product(CAST(a.embedding AS DOUBLE[]), CAST(a.embedding AS DOUBLE[]))) * 1000000 + 0.5) AS BIGINT) AS v {_NEXT}")
REGISTRY.add("op_cosine", _pairs(cosine), f"SELECT a.vec_id AS a, CAST(floor(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) * 1000000 + 0.5) AS BIGINT) AS v {_NEXT}")
REGISTRY.add("op_axpy", _pairs(lambda x, y: F.element_at(axpy(2.0, x, y), 1)), f"SELECT a.vec_id AS a, CAST(floor((2.0::DOUBLE * a.embedding[1] + b.embedding[1]) * 1000000 + 0.5) AS BIGINT) AS v {_NEXT}")
for _name, _udf in (("op_udf_scalar", normalise), ("op_udf_scalar_pd", normalise_pd)):
    REGISTRY.add(_name, lambda spark, sf, f=_udf: table(spark, sf, "embeddings").select("vec_id", f("embedding").alias("x")).select("vec_id", (F.abs(norm2(F.col("x")) - 1) < 1e-9).alias("unit")), "SELECT vec_id, true AS unit FROM embeddings")


_STEPS = f"WITH RECURSIVE {followed('SELECT 1 AS name, 500 AS m, 500 AS k, 500 AS n, 8 AS workers, repeat(chr(66), 3) AS kinds, [2, 2, 2] AS factors')}"


@frame_query("op_udtf_plan", f"{_STEPS} SELECT CAST(step - 1 AS INT) AS step, right(path, 1) AS dim, received AS words FROM t WHERE step > 0")
def plan_function(spark: SparkSession, sf: str) -> DataFrame:
    register(spark)
    return spark.sql("SELECT step, dim, words FROM split_plan(500, 500, 500, 8, CAST(NULL AS DOUBLE))")


@frame_query("op_udtf_leaves", "SELECT CAST(x AS BIGINT) AS leaf, CAST(2000 * x // 8 AS BIGINT) AS k_lo, CAST(2000 * (x + 1) // 8 AS BIGINT) AS k_hi FROM range(8) t(x)")
def leaves_function(spark: SparkSession, sf: str) -> DataFrame:
    register(spark)
    return spark.sql("SELECT leaf, k_lo, k_hi FROM split_leaves(64, 2000, 64, 8)")


@frame_query("op_sql_multiply", product_sql("QSP", "CPt"))
def sql_multiply(spark: SparkSession, sf: str) -> DataFrame:
    matrix(spark, sf, "QSP").cells.createOrReplaceTempView("prismx_a")
    matrix(spark, sf, "CPt").cells.createOrReplaceTempView("prismx_b")
    return spark.sql("SELECT a.i, b.j, sum(a.v * b.v) AS v FROM prismx_a a JOIN prismx_b b ON a.j = b.i GROUP BY a.i, b.j HAVING sum(a.v * b.v) <> 0")


same_sql("op_sql_cte", "WITH RECURSIVE t(step, k, p, words) AS (SELECT 0, CAST(2048 AS BIGINT), CAST(16 AS BIGINT), CAST(0 AS BIGINT) UNION ALL SELECT step + 1, k // 2, p // 2, words + 64 * 64 // p FROM t WHERE p > 1) SELECT step, k, p, words FROM t", "WITH RECURSIVE t(step, k, p, words) AS (SELECT 0, CAST(2048 AS BIGINT), CAST(16 AS BIGINT), CAST(0 AS BIGINT) UNION ALL SELECT step + 1, k div 2, p div 2, words + 64 * 64 div p FROM t WHERE p > 1) SELECT step, k, p, words FROM t")
same_sql("op_subquery", "SELECT c_custkey FROM {customer} c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM {customer}) AND c_nationkey IN (SELECT n_nationkey FROM {nation} WHERE n_regionkey = 1) AND EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c.c_custkey)")


@frame_query("op_window_hours", "SELECT date_trunc('hour', ts) AS hour, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def hours(spark: SparkSession, sf: str) -> DataFrame:
    hour = F.date_trunc("hour", "ts").cast("timestamp_ntz")
    return table(spark, sf, "events").groupBy(hour.alias("hour"), "event_type").agg(F.count("*").alias("n"))


@frame_query("op_running_words", f"{_STEPS} SELECT CAST(step - 1 AS INT) AS step, words AS so_far FROM t WHERE step > 0")
def running_words(spark: SparkSession, sf: str) -> DataFrame:
    """A ledger's words added up step by step; a plan has a few steps."""
    return plan_function(spark, sf).select("step", F.sum("words").over(Window.orderBy("step")).alias("so_far"))
