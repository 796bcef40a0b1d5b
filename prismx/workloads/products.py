"""Queries for the method, its variants, the comparators and the product workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import baselines
from ..operators import matrix as mx
from ..operators import multiply as mm
from ..operators.matrix import MatrixFrame
from ..operators.staging import staged
from ..plans.recursion import build_plan
from ..registry import Registry
from .catalogue import cells_sql, embedding_sql, fixed_rows, line_features, matrix, product_sql, table

REGISTRY = Registry()
ETE, EET = product_sql("Et", "E"), product_sql("E", "Et")
S12 = product_sql("S1", "S2")


def _cells(m: MatrixFrame) -> DataFrame:
    return m.cells.select("i", "j", F.col("v").cast("long").alias("v"))


def operands(spark: SparkSession, sf: str, a: str, b: str) -> tuple[MatrixFrame, MatrixFrame]:
    """Two matrices of the catalogue; a matrix and its transpose are made once."""
    if a == b + "t":
        right = matrix(spark, sf, b)
        return right.transpose(), right
    left = matrix(spark, sf, a)
    return left, left.transpose() if b == a + "t" else matrix(spark, sf, b)


def _product(name: str, a: str, b: str, **options) -> None:
    """Registers a product of two catalogue matrices by :func:`multiply` with the given options."""

    def run(spark: SparkSession, sf: str) -> DataFrame:
        return _cells(mm.multiply(*operands(spark, sf, a, b), **options))

    REGISTRY.add(name, run, product_sql(a, b))


# The method and its variants.
_product("mm_rsplit", "QSP", "CPt", workers=8)
_product("mm_split_n", "NN", "NN", workers=4, order=["n", "n"])
_product("mm_split_m", "NN", "NN", workers=4, order=["m", "m"])
_product("mm_split_k", "Et", "E", workers=4, order=["k", "k"])
_product("mm_base", "NN", "NN", workers=1)
_product("mm_bfs_only", "S1", "S2", workers=8)
_product("mm_factor_s", "S1", "S2", workers=24, factors=[4, 6])
_product("mm_any_p", "Et", "E", workers=6)
_product("mm_choose_dim", "S1", "S2", workers=8, order=["k", "m", "n"])
_product("mm_deeper", "S1", "S2", workers=8, extra_depth=2)
_product("mm_transpose", "Et", "E", workers=8)
_product("mm_uneven", "OBt", "OB", workers=7)
_product("mm_ties", "S1", "S2", workers=2)
_product("mm_fused", "E", "Et", workers=8, executor="fused")
_product("mm_staged", "S1", "S2", workers=8, executor="staged")
_product("mm_seq_oblivious", "S1", "S2", workers=1, kernel="oblivious")
_product("mm_seq_blocked", "S1", "S2", workers=1, kernel="blocked")


def _with_memory(share: float, a: str, b: str, workers: int, placement: str = "search"):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        x, y = matrix(spark, sf, a), matrix(spark, sf, b)
        peak = build_plan(x.rows, x.cols, y.cols, workers).peak
        return _cells(mm.multiply(x, y, workers, memory=share * peak, placement=placement))

    return run


REGISTRY.add("mm_dfs", _with_memory(0.9, "S1", "S2", 8, "first"), S12)
REGISTRY.add("mm_mem_limited", _with_memory(0.75, "S1", "S2", 8), S12)


@REGISTRY.query("mm_base_sql", S12)
def base_sql(spark: SparkSession, sf: str) -> DataFrame:
    """Leaf products by expressions only: rows of A meet packed rows of B by the inner index, and sums combine by row."""
    a, b = matrix(spark, sf, "S1"), matrix(spark, sf, "S2")
    right = b.cells.groupBy(F.col("i").alias("t")).agg(F.collect_list(F.struct("j", F.col("v").alias("w"))).alias("row"))
    made = a.cells.join(right, a.cells.j == right.t).select("i", "v", F.explode("row").alias("r"))
    return made.groupBy("i", F.col("r.j").alias("j")).agg(F.sum(F.col("v") * F.col("r.w")).alias("v")).where("v <> 0")


@REGISTRY.query("mm_accumulate", f"WITH p AS ({S12}) SELECT i, j, v FROM (SELECT i, j, CAST(sum(v) AS BIGINT) AS v FROM (SELECT i, j, 2 * v AS v FROM p UNION ALL SELECT i, j, -3 * v FROM ({cells_sql('S1')})) GROUP BY 1, 2) WHERE v <> 0")
def accumulate(spark: SparkSession, sf: str) -> DataFrame:
    a, b = matrix(spark, sf, "S1"), matrix(spark, sf, "S2")
    return _cells(mm.multiply(a, b, 8, c0=a, alpha=2, beta=-3))


@REGISTRY.query("mm_tall", ETE)
def tall(spark: SparkSession, sf: str) -> DataFrame:
    return mm.aligned(fixed_rows(spark, sf), 64).where("v <> 0")


@REGISTRY.query("mm_bcast", product_sql("E", "Et", "E"))
def bcast(spark: SparkSession, sf: str) -> DataFrame:
    """Rows of E times the small matrix EᵀE that every worker gets: no row moves."""
    rows = fixed_rows(spark, sf)
    small = MatrixFrame(mm.aligned(rows, 64), 64, 64).to_numpy()
    out = mm.broadcast_rows(rows, small)
    return out.select("i", F.posexplode("y").alias("j", "v")).select("i", F.col("j").cast("long").alias("j"), "v").where("v <> 0")


@REGISTRY.query("mm_gram", product_sql("OBt", "OB"))
def gram(spark: SparkSession, sf: str) -> DataFrame:
    return _cells(mm.gram(matrix(spark, sf, "OB"), 8).prune())


@REGISTRY.query("mm_chain", product_sql("QSP", "CPt", "CN"))
def chain(spark: SparkSession, sf: str) -> DataFrame:
    return _cells(mm.multiply_chain([matrix(spark, sf, "QSP"), matrix(spark, sf, "CPt"), matrix(spark, sf, "CN")]))


_HOPS = "WITH a AS (SELECT i, j, v FROM ({nn})) SELECT CAST(x.i AS BIGINT) AS i, CAST(y.j AS BIGINT) AS j, CAST({agg} AS BIGINT) AS v FROM a x JOIN a y ON x.j = y.i GROUP BY 1, 2"


@REGISTRY.query("mm_semiring", _HOPS.format(nn=cells_sql("NN"), agg="min(x.v + y.v)"))
def cheapest_two_hops(spark: SparkSession, sf: str) -> DataFrame:
    a = matrix(spark, sf, "NN")
    return _cells(mm.semiring(a, a, "min", "+"))


@REGISTRY.query("mm_semiring_max_times", _HOPS.format(nn=cells_sql("NN"), agg="max(x.v * y.v)"))
def best_two_hops(spark: SparkSession, sf: str) -> DataFrame:
    a = matrix(spark, sf, "NN")
    return _cells(mm.semiring(a, a, "max", "*"))


@REGISTRY.query("mm_semiring_boolean", _HOPS.format(nn=cells_sql("NN"), agg="max(CASE WHEN x.v * y.v <> 0 THEN 1 ELSE 0 END)"))
def reachable_in_two(spark: SparkSession, sf: str) -> DataFrame:
    a = matrix(spark, sf, "NN")
    return _cells(mm.semiring(a, a, "or", "and"))


# Comparators: the same cells by other routes.
def _baseline(name: str, a: str, b: str, run) -> None:
    REGISTRY.add(name, lambda spark, sf: _cells(run(matrix(spark, sf, a), matrix(spark, sf, b)).prune()), product_sql(a, b))


_baseline("bl_grid2d", "L1", "L2", lambda a, b: baselines.grid2d(a, b, 2, 4, "C"))
_baseline("bl_grid2d_A", "L1", "L2", lambda a, b: baselines.grid2d(a, b, 2, 4, "A"))
_baseline("bl_grid2d_B", "L1", "L2", lambda a, b: baselines.grid2d(a, b, 2, 4, "B"))
_baseline("bl_grid_best", "Et", "E", lambda a, b: baselines.best_grid(a, b, 16))
_baseline("bl_grid3d", "L1", "L2", lambda a, b: baselines.grid3d(a, b, 8))
_baseline("bl_grid25d", "L1", "L2", lambda a, b: baselines.layered(a, b, 8, 2))
_baseline("bl_grid3d_panel", "OBt", "OB", lambda a, b: baselines.grid3d_panel(a, b, 1, 4, 2))
_baseline("bl_square_rec", "L1", "L2", lambda a, b: baselines.square_recursive(a, b, 8))
_baseline("bl_split_square", "Et", "E", lambda a, b: baselines.split_to_squares(a, b))
_baseline("bl_vendor_local", "Et", "E", baselines.local)
_baseline("bl_vendor_dist", "Et", "E", lambda a, b: baselines.library_blocks(a, b, 64))
_baseline("bl_vendor_dist_T", "Et", "E", lambda a, b: baselines.library_blocks(a.transpose(), b, 64, transpose_a=True))
_baseline("bl_rel_join", "QSP", "CPt", baselines.relational)
_baseline("bl_outer", "Et", "E", lambda a, b: baselines.outer_products(a, b, 8))
_baseline("bl_1d_rows", "E", "Et", lambda a, b: baselines.by_rows(a, b, 8))

# The workloads.
REGISTRY.add("wl_one_shared", tall, ETE)
_product("wl_one_dist", "OBt", "OB", workers=64)
_product("wl_one_dist_T", "OBt", "OB", workers=8)
_product("wl_two_shared", "E", "Et", workers=8)
_product("wl_two_dist", "DH", "DHt", workers=8)
_product("wl_three_rect", "CP", "CPt", workers=8)
_product("wl_rect_sp", "QSP", "CPt", workers=4)
_product("wl_random", "S1", "S2", workers=8)
_product("wl_depth", "E", "Et", workers=8, extra_depth=3)
_product("wl_factors", "S1", "S2", workers=36, factors=[6, 6])
_product("wl_userhour", "HUt", "HU", workers=8)
_product("wl_classmean", "OHt", "E", workers=8)
REGISTRY.add("wl_memory", _with_memory(0.6, "S1", "S2", 8), S12)


@REGISTRY.query("wl_one_shared_sweep", " UNION ALL ".join(f"SELECT {k} AS k, i, j, CAST(sum(v) AS BIGINT) AS v FROM (SELECT a.j AS i, b.j AS j, a.v * b.v AS v FROM (SELECT * FROM ({embedding_sql()}) WHERE i < {k}) a JOIN ({embedding_sql()}) b ON a.i = b.i) GROUP BY i, j" for k in (64, 128, 256)))
def sweep(spark: SparkSession, sf: str) -> DataFrame:
    """The tall product over growing prefixes of the long dimension."""
    out = None
    for k in (64, 128, 256):
        part = mm.aligned(fixed_rows(spark, sf).where(F.col("i") < k), 64).select(F.lit(k).alias("k"), "i", "j", "v")
        out = part if out is None else out.unionByName(part)
    return out


_FLOAT = "SELECT i, j, sum(x * y) AS v, sum(CAST(CAST(x AS FLOAT) * CAST(y AS FLOAT) AS DOUBLE)) AS w FROM (SELECT vec_id, unnest(range(64)) AS i, unnest(CAST(embedding AS DOUBLE[])) AS x FROM embeddings) a JOIN (SELECT vec_id, unnest(range(64)) AS j, unnest(CAST(embedding AS DOUBLE[])) AS y FROM embeddings) b USING (vec_id) GROUP BY i, j"


@REGISTRY.query("wl_one_shared_float", f"SELECT i, j, CAST(floor(v * 1000000 + 0.5) AS BIGINT) AS v, abs(v - w) < 0.001 AS single_close FROM ({_FLOAT})")
def single_and_double(spark: SparkSession, sf: str) -> DataFrame:
    """The tall product in double precision, and whether the one run in single precision agrees to its precision."""
    to = lambda kind: F.transform("embedding", lambda x: x.cast(kind))
    rows = table(spark, sf, "embeddings").select(to("double").alias("x"), to("float").alias("y"))
    double, single = mm.aligned(rows, 64, a="x"), mm.aligned(rows, 64, a="y").withColumnRenamed("v", "w")
    return double.join(single, ["i", "j"]).select("i", "j", F.floor(F.col("v") * 1000000 + 0.5).alias("v"), (F.abs(F.col("v") - F.col("w")) < 0.001).alias("single_close"))


@REGISTRY.query("wl_cholqr", "SELECT true AS orthogonal, CAST(count(*) AS BIGINT) AS rows, 64 AS cols FROM embeddings")
def orthogonalise(spark: SparkSession, sf: str) -> DataFrame:
    """Orthonormal columns by the Gram matrix and its triangular factor, with no row moved."""
    import numpy as np

    rows = table(spark, sf, "embeddings").select(F.col("vec_id").alias("i"), F.transform("embedding", lambda x: x.cast("double")).alias("x"))
    g = MatrixFrame(mm.aligned(rows, 64), 64, 64).to_numpy()
    q = mm.broadcast_rows(rows, np.linalg.inv(np.linalg.cholesky(g).T))
    off = mm.aligned(q.select(F.col("y").alias("x")), 64).select(F.max(F.abs(F.col("v") - (F.col("i") == F.col("j")).cast("int"))).alias("off"))
    return off.crossJoin(q.agg(F.count("*").alias("rows"))).select((F.col("off") < 1e-6).alias("orthogonal"), "rows", F.lit(64).alias("cols"))


_LX = "SELECT row_number() OVER () AS i, unnest([1, CAST(l_quantity AS BIGINT), CAST(floor(l_extendedprice) AS BIGINT), CAST(round(l_discount * 100) AS BIGINT), CAST(round(l_tax * 100) AS BIGINT)]) AS v, generate_subscripts([1, 2, 3, 4, 5], 1) - 1 AS j FROM lineitem"


@REGISTRY.query("wl_normal_eq", f"WITH x AS MATERIALIZED ({_LX}) SELECT CAST(a.j AS BIGINT) AS i, CAST(b.j AS BIGINT) AS j, CAST(sum(CAST(a.v AS HUGEINT) * b.v) AS BIGINT) AS v FROM x a JOIN x b ON a.i = b.i GROUP BY 1, 2 HAVING sum(a.v * b.v) <> 0")
def normal_equations(spark: SparkSession, sf: str) -> DataFrame:
    return mm.aligned(line_features(spark, sf), 5).where("v <> 0")


@REGISTRY.query("wl_lu_update", f"WITH e AS ({embedding_sql()}), c AS (SELECT a.i, b.i AS j, CAST(sum(a.v * b.v) AS BIGINT) AS v FROM e a JOIN e b ON a.j = b.j WHERE a.i >= 64 GROUP BY 1, 2), l AS (SELECT i, j, CAST(floor(v / 1048576.0) AS BIGINT) AS v FROM c WHERE j < 64) SELECT CAST(i AS BIGINT) AS i, CAST(j AS BIGINT) AS j, CAST(sum(v) AS BIGINT) AS v FROM (SELECT i - 64 AS i, j - 64 AS j, v FROM c WHERE j >= 64 UNION ALL SELECT a.i - 64, b.i - 64, -(a.v * b.v) FROM l a JOIN l b ON a.j = b.j) GROUP BY 1, 2 HAVING sum(v) <> 0")
def trailing_update(spark: SparkSession, sf: str) -> DataFrame:
    """C - L U with a panel of 64: the update that a blocked factorisation makes of what is left.

    C is itself a product, so its terms and those of the update are added up in the same leaves:
    [E -L] times [E L] transposed. No cell of C travels.
    """
    e = matrix(spark, sf, "E")
    head, rest = e.sub_matrix((0, 64), (0, 64)), e.sub_matrix((64, e.rows), (0, 64))
    panel = mm.multiply(rest, head.transpose(), 8)
    low = MatrixFrame(staged(panel.cells.select("i", "j", F.floor(F.col("v") / 1048576).alias("v")), "panel"), panel.rows, 64)
    return _cells(mm.multiply(mx.hstack([rest, low.scale(-1)]), mx.hstack([rest, low]).transpose(), 8))


def _similar(spark: SparkSession, sf: str) -> MatrixFrame:
    """The similarities of all vectors as dense blocks."""
    e = matrix(spark, sf, "E7")
    return mm.product_in_blocks(e, e.transpose(), 8, "similar")


@REGISTRY.query("wl_three_shared", product_sql("E7", "E7t", "E7", "E7t"))
def square(spark: SparkSession, sf: str) -> DataFrame:
    """A large square product: the similarities of all vectors squared."""
    s = _similar(spark, sf)
    return _cells(mm.multiply(s, s, 8))


@REGISTRY.query("wl_three_dist", f"SELECT i, CAST(sum(v) AS BIGINT) AS v, count(*) AS cells FROM ({product_sql('E7', 'E7t', 'E7', 'E7t')}) GROUP BY i")
def square_row_sums(spark: SparkSession, sf: str) -> DataFrame:
    """Sum and number of the cells in each row of the square product, added up in its leaves first."""
    s = _similar(spark, sf)
    sums = mm.folded(s, s, build_plan(s.rows, s.rows, s.rows, 8).grid, mm.to_row_sums, mm.ROW_SUMS)
    return sums.groupBy("i").agg(F.sum("v").alias("v"), F.sum("cells").alias("cells")).where("cells > 0")


@REGISTRY.query("wl_transposed", " UNION ALL ".join(f"SELECT '{op}' AS op, i, j, v FROM ({product_sql(*names)})" for op, names in (("NN", ("S1", "S2")), ("NT", ("S1", "S2t")), ("TN", ("S1t", "S2")), ("TT", ("S1t", "S2t")))))
def transposed(spark: SparkSession, sf: str) -> DataFrame:
    a, b, out = matrix(spark, sf, "S1"), matrix(spark, sf, "S2"), None
    for op in ("NN", "NT", "TN", "TT"):
        part = _cells(mm.multiply(a, b, 4, op=op)).select(F.lit(op).alias("op"), "i", "j", "v")
        out = part if out is None else out.unionByName(part)
    return out


@REGISTRY.query("wl_chain", product_sql("NN", "NN", "NN"))
def nation_chain(spark: SparkSession, sf: str) -> DataFrame:
    a = matrix(spark, sf, "NN")
    return _cells(mm.multiply_chain([a, a, a], 4).prune())


@REGISTRY.query("wl_cooc", f"SELECT i, j, v FROM ({product_sql('OPt', 'OP')}) WHERE i < j ORDER BY v DESC, i, j LIMIT 20")
def bought_together(spark: SparkSession, sf: str) -> DataFrame:
    """The twenty pairs of parts that orders join most; sparse, hence by the inner index."""
    a = matrix(spark, sf, "OP")
    pairs = baselines.relational(a.transpose(), a)
    return MatrixFrame(_cells(pairs).where("i < j"), pairs.rows, pairs.cols).top(20)


@REGISTRY.query("wl_trade", product_sql("CNt", "CS", "SN"))
def trade(spark: SparkSession, sf: str) -> DataFrame:
    return _cells(mm.multiply_chain([matrix(spark, sf, "CNt"), matrix(spark, sf, "CS"), matrix(spark, sf, "SN")], 4).prune())


@REGISTRY.query("wl_doc_bench", f"SELECT i, j, v FROM (SELECT *, row_number() OVER (PARTITION BY i ORDER BY v DESC, j) AS r FROM ({product_sql('DH', 'BHt')})) WHERE r = 1")
def nearest_item(spark: SparkSession, sf: str) -> DataFrame:
    found = mm.multiply(matrix(spark, sf, "DH"), matrix(spark, sf, "BHt"), 8)
    return _cells(found.prune()).transform(lambda c: MatrixFrame(c, found.rows, found.cols).top_per_row(1)).select("i", "j", "v")


@REGISTRY.query("wl_breakdown_checksum", f"SELECT CAST(sum(v) AS BIGINT) AS total, count(*) AS cells FROM ({EET})")
def checksum(spark: SparkSession, sf: str) -> DataFrame:
    """Sum and number of the cells of the two-large product, added up in its leaves first."""
    e = matrix(spark, sf, "E")
    plan = build_plan(e.rows, e.cols, e.rows, 8)
    sums = mm.folded(e, e.transpose(), plan.grid, mm.to_sums, "total long, cells long")
    return sums.agg(F.sum("total").alias("total"), F.coalesce(F.sum("cells"), F.lit(0)).alias("cells"))


@REGISTRY.query("wl_two_shared_top", f"SELECT i, j, v, rank FROM (SELECT *, CAST(row_number() OVER (PARTITION BY i ORDER BY v DESC, j) AS INT) AS rank FROM ({EET})) WHERE rank <= 10")
def most_similar(spark: SparkSession, sf: str) -> DataFrame:
    """The ten largest cells of each row of the two-large product; each leaf gives ten of each of its rows."""
    e = matrix(spark, sf, "E")
    plan = build_plan(e.rows, e.cols, e.rows, 8)
    best = mm.folded(e, e.transpose(), plan.grid, mm.to_top(10), "i long, j long, v long")
    return MatrixFrame(best, e.rows, e.rows).top_per_row(10)


_S12 = f"SELECT a.i, b.j, CAST(sum(a.v * b.v) AS BIGINT) AS v, sum(CAST(a.v AS DOUBLE) * b.v) AS w FROM ({cells_sql('S1')}) a JOIN ({cells_sql('S2')}) b ON a.j = b.i GROUP BY 1, 2"


@REGISTRY.query("cm_checksum", f'SELECT i, CAST(sum(v) AS BIGINT) AS by_product, CAST(sum(v) AS BIGINT) AS by_vector FROM ({product_sql("L1", "L2", keep="true")}) GROUP BY i')
def row_sum_test(spark: SparkSession, sf: str) -> DataFrame:
    """The product times ones beside A times (B times ones), row by row."""
    a, b = matrix(spark, sf, "L1"), matrix(spark, sf, "L2")
    left = mm.multiply(a, b, 8).row_sums()
    right = a.matvec(b.row_sums().select(F.col("i").alias("j"), F.col("v").alias("x"))).withColumnRenamed("v", "w")
    return left.join(right, "i", "full_outer").select("i", F.col("v").cast("long").alias("by_product"), F.col("w").cast("long").alias("by_vector"))


@REGISTRY.query("cm_error", f"SELECT max(abs(v - w)) AS largest, count(*) AS cells, CAST(sum(v) AS BIGINT) AS total FROM ({_S12})")
def error(spark: SparkSession, sf: str) -> DataFrame:
    """Largest difference of the floating-point product of integers from the exact one, over all cells."""
    a, b = matrix(spark, sf, "S1"), matrix(spark, sf, "S2")
    double = lambda x: MatrixFrame(x.cells.withColumn("v", F.col("v").cast("double")), x.rows, x.cols)
    exact, near = mm.multiply(a, b, 8), mm.multiply(double(a), double(b), 8)
    both = exact.cells.join(near.cells.withColumnRenamed("v", "w"), ["i", "j"], "full_outer")
    far = F.max(F.abs(F.coalesce("v", F.lit(0)) - F.coalesce("w", F.lit(0.0))))
    return both.agg(far.alias("largest"), F.count("*").alias("cells"), F.sum("v").cast("long").alias("total"))


@REGISTRY.query("op_vstack", f"SELECT i, j, v FROM ({cells_sql('S1')})")
def stacked(spark: SparkSession, sf: str) -> DataFrame:
    """Halves taken apart and put together again."""
    a = matrix(spark, sf, "S1")
    top, bottom = a.sub_matrix((0, 100), (0, 256)), a.sub_matrix((100, 256), (0, 256))
    return mx.vstack([top, mx.hstack([bottom.sub_matrix((0, 156), (0, 9)), bottom.sub_matrix((0, 156), (9, 256))])]).cells
