"""Queries for plans, cost measures and bounds, over frames of shapes; their SQL states the formulas anew."""

from __future__ import annotations

from math import prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines.search import best_work_grid, candidates
from ..operators.cache import misses
from ..operators.layouts import LAYOUTS, convert_layout, place
from ..operators.measured import home_words, layout_rows, message_pairs, received
from ..plans import bounds
from ..plans.recursion import LEAF_SCHEMA, STEP_SCHEMA, Shape, build_plan, leaf_rows, step_rows
from ..plans.search import search_plans
from ..registry import Registry
from .catalogue import ORDER_SHAPES_SQL, cells_sql, matrix, order_shapes, table
from .plan_sql import cache_misses as misses_sql
from .plan_sql import followed, home, layout_words, searched, with_depth

REGISTRY = Registry()

# The experiments' shapes, and shapes of the given tables beside them.
SHAPES = [
    ("tall_small", 64, 500, 64), ("tall_given", 64, 2000, 64), ("tall_orders", 192, 15000, 192), ("tall_large", 192, 6291456, 192), ("two_given", 500, 64, 500), ("two_more", 2000, 64, 2000), ("two_texts", 1000, 192, 1000),
    ("two_large", 24576, 192, 24576), ("cube_given", 500, 500, 500), ("cube_large", 6144, 6144, 6144), ("near_square", 1500, 2000, 1500), ("lines", 5, 60000, 5),
]
WORKERS = [1, 2, 4, 8, 16, 32, 64, 128, 512, 1024, 4096, 16384]
_VALUES = ", ".join(f"('{name}', {m}, {k}, {n})" for name, m, k, n in SHAPES)
_FRAME = f"s AS (SELECT * FROM (VALUES {_VALUES}) t(name, m, k, n)), w AS (SELECT unnest({WORKERS}) AS p), f AS (SELECT name, m, k, n, p, CAST(list_sort([m, k, n])[1] AS DOUBLE) AS d1, CAST(list_sort([m, k, n])[2] AS DOUBLE) AS d2, CAST(list_sort([m, k, n])[3] AS DOUBLE) AS d3 FROM s, w)"
_REGIME = "CASE WHEN p <= d3 / d2 THEN 1 WHEN p <= d2 * d3 / (d1 * d1) THEN 2 ELSE 3 END"
_BOUND2 = "sqrt(d1 * d1 * d2 * d3 / p)"
_BOUND = f"CASE {_REGIME} WHEN 1 THEN d1 * d2 WHEN 2 THEN {_BOUND2} ELSE pow(d1 * d2 * d3 / p, 2.0::DOUBLE / 3) END"


def _each(name: str, values: list, kind: str):
    return F.explode(F.array(*[F.lit(x).cast(kind) for x in values])).alias(name)


def frame(spark: SparkSession) -> DataFrame:
    """All shapes with all numbers of workers; both lists are short and fixed."""
    shapes = spark.createDataFrame(SHAPES, "name string, m long, k long, n long").coalesce(1)
    return bounds.ordered(shapes.select("*", _each("p", WORKERS, "long"))).withColumn("mem", F.lit(None).cast("double"))


#: Memory of a worker, in shares of the matrices that it must hold; 0: without a bound.
SPARE = [0, 1, 2, 8]
_MEM = f"g AS (SELECT *, CASE WHEN spare > 0 THEN spare * (d1 * d2 + d1 * d3 + d2 * d3) / p END AS mem FROM f, (SELECT unnest({SPARE}) AS spare))"
_MEMORY_BOUND = "pow(d1 * d2 * d3 / p, 2.0::DOUBLE / 3) + coalesce(d1 * d2 * d3 / (p * sqrt(mem)), 0)"


def memory_frame(spark: SparkSession) -> DataFrame:
    """``frame`` with each of ``SPARE`` as memory."""
    faces = F.col("d1") * F.col("d2") + F.col("d1") * F.col("d3") + F.col("d2") * F.col("d3")
    return frame(spark).select("*", _each("spare", SPARE, "int")).withColumn("mem", F.when(F.col("spare") > 0, F.col("spare") * faces / F.col("p")))


def _rounded(value):
    return F.floor(value * 1000 + 0.5)


def _measure(name: str, column, sql: str, digits: int | None = 3, memory: bool = False) -> None:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        value = column()
        rows = memory_frame(spark) if memory else frame(spark)
        return rows.select("name", "p", *(["spare"] if memory else []), (value if digits is None else _rounded(value)).alias("value"))

    value = sql if digits is None else f"CAST(floor(({sql}) * 1000 + 0.5) AS BIGINT)"
    REGISTRY.add(name, run, f"WITH {_FRAME}, {_MEM} SELECT name, p, spare, {value} AS value FROM g" if memory else f"WITH {_FRAME} SELECT name, p, {value} AS value FROM f")


_measure("cm_regime", bounds.regime, _REGIME, None)
_measure("cm_regime_bound", lambda: bounds.regime("bound"), "CASE WHEN p < 2 * d3 / d2 THEN 1 WHEN p < 2 * d2 * d3 / (d1 * d1) THEN 2 ELSE 3 END", None)
_measure("cm_lb_one", bounds.bound_one, "d1 * d2")
_measure("cm_lb_one_explicit", bounds.explicit_one, "least(7.0::DOUBLE / 50 * d1 * d2, d2 * d3 / (4 * p), d1 * d3 / (4 * p))")
_measure("cm_lb_two", bounds.bound_two, _BOUND2)
_measure("cm_lb_two_explicit", bounds.explicit_two, f"least((sqrt(2.0::DOUBLE / 3) - sqrt(0.5::DOUBLE)) * {_BOUND2}, d2 * d3 / (2 * p))")
_measure("cm_lb_three", bounds.bound_three, _MEMORY_BOUND, memory=True)
_measure("cm_lb_three_explicit", bounds.explicit_three, "greatest(coalesce(d1 * d2 * d3 / (2 * sqrt(2.0::DOUBLE) * p * sqrt(mem)) - mem, 0), pow(d1 * d2 * d3 / p, 2.0::DOUBLE / 3) - d2 * d3 / p, 0.0::DOUBLE)", memory=True)
_measure("cm_lat_lb", bounds.latency_bound, f"CASE WHEN {_REGIME} = 3 THEN coalesce(d1 * d2 * d3 / (p * mem * sqrt(mem)), 0) + 1 ELSE 1.0::DOUBLE END", memory=True)
_measure("cm_flops", lambda: 2 * F.col("d1") * F.col("d2") * F.col("d3") / F.col("p"), "2 * d1 * d2 * d3 / p")


_TABLE = f"CASE {_REGIME} WHEN 1 THEN d1 * d2 WHEN 2 THEN {_BOUND2} ELSE {_MEMORY_BOUND} END"


@REGISTRY.query("cm_table1", f"WITH {_FRAME}, {_MEM} SELECT name, p, spare, {_REGIME} AS regime, CAST(floor(({_TABLE}) * 1000 + 0.5) AS BIGINT) AS bound, CAST(floor({_BOUND2} * 1000 + 0.5) AS BIGINT) AS grid2d, CAST(floor((CASE WHEN {_REGIME} = 3 THEN {_TABLE} ELSE {_BOUND2} END) * 1000 + 0.5) AS BIGINT) AS grid3d_panel, CAST(floor(({_TABLE}) * 1000 + 0.5) AS BIGINT) AS splitter, {_REGIME} = 2 AS grid2d_optimal, {_REGIME} >= 2 AS grid3d_panel_optimal FROM g")
def cost_table(spark: SparkSession, sf: str) -> DataFrame:
    """Asymptotic costs of the methods by regime and memory, and which of them meet the bound."""
    return memory_frame(spark).select("name", "p", "spare", bounds.regime().alias("regime"), _rounded(bounds.bound()).alias("bound"), _rounded(bounds.grid2d_table()).alias("grid2d"), _rounded(bounds.grid3d_panel_table()).alias("grid3d_panel"), _rounded(bounds.bound()).alias("splitter"), (bounds.regime() == 2).alias("grid2d_optimal"), (bounds.regime() >= 2).alias("grid3d_panel_optimal"))


# -- the ledger, against a recursive query --------------------------------------------------------------

def _tree(shapes: list[tuple], workers: list[int]) -> str:
    """The ledger's recursion for workers of factors two and three, the larger first."""
    values = ", ".join(f"('{name}', {m}, {k}, {n})" for name, m, k, n in shapes)
    return f"""WITH RECURSIVE s AS (SELECT * FROM (VALUES {values}) t(name, m, k, n)), w AS (SELECT unnest({workers}) AS workers),
t AS (
  SELECT name, workers, 0 AS step, CAST(m AS DOUBLE) AS m, CAST(k AS DOUBLE) AS k, CAST(n AS DOUBLE) AS n, CAST(workers AS BIGINT) AS p, 0.0::DOUBLE AS words, CAST(0 AS BIGINT) AS messages, '' AS path FROM s, w
  UNION ALL
  SELECT name, workers, step + 1,
    CASE WHEN NOT (n >= m AND n >= k) AND m >= k THEN m / f ELSE m END, CASE WHEN NOT (n >= m AND n >= k) AND m < k THEN k / f ELSE k END, CASE WHEN n >= m AND n >= k THEN n / f ELSE n END,
    p // f, words + (f - 1) * (CASE WHEN n >= m AND n >= k THEN m * k WHEN m >= k THEN k * n ELSE m * n END) / p, messages + f - 1,
    path || CASE WHEN n >= m AND n >= k THEN 'n' WHEN m >= k THEN 'm' ELSE 'k' END
  FROM (SELECT *, CASE WHEN p % 3 = 0 THEN 3 ELSE 2 END AS f FROM t WHERE p > 1)),
l AS (SELECT name, workers, words, messages, path FROM t WHERE p = 1)"""


_TREE = _tree(SHAPES, WORKERS)


def ledger(spark: SparkSession, shapes: list[tuple] = SHAPES, workers: list[int] = WORKERS) -> DataFrame:
    """``(name, p, words, messages, path, peak)`` of the plan for each shape and number of workers."""
    rows = []
    for name, m, k, n in shapes:
        for p in workers:
            plan = build_plan(m, k, n, p)
            rows.append((name, p, float(plan.words), plan.messages, plan.path, float(plan.peak)))
    return spark.createDataFrame(rows, "name string, p long, words double, messages long, path string, peak double")


@REGISTRY.query("cm_w_pred", f"{_TREE} SELECT name, workers AS p, CAST(floor(words * 1000 + 0.5) AS BIGINT) AS words, path FROM l")
def predicted_words(spark: SparkSession, sf: str) -> DataFrame:
    return ledger(spark).select("name", "p", F.floor(F.col("words") * 1000 + 0.5).alias("words"), "path")


@REGISTRY.query("cm_l_pred", f"{_TREE} SELECT name, workers AS p, messages FROM l")
def predicted_messages(spark: SparkSession, sf: str) -> DataFrame:
    return ledger(spark).select("name", "p", "messages")


@REGISTRY.query("cm_mem", f"{_TREE} SELECT name, workers AS p, CAST(floor(((CAST(m AS DOUBLE) * k + CAST(k AS DOUBLE) * n + CAST(m AS DOUBLE) * n) / workers + words) * 1000 + 0.5) AS BIGINT) AS peak FROM l JOIN s USING (name)")
def predicted_memory(spark: SparkSession, sf: str) -> DataFrame:
    return ledger(spark).select("name", "p", F.floor(F.col("peak") * 1000 + 0.5).alias("peak"))


_EXPLICIT = f"CASE WHEN p < 2 * d3 / d2 THEN least(7.0::DOUBLE / 50 * d1 * d2, d2 * d3 / (4 * p), d1 * d3 / (4 * p)) WHEN p < 2 * d2 * d3 / (d1 * d1) THEN least((sqrt(2.0::DOUBLE / 3) - sqrt(0.5::DOUBLE)) * {_BOUND2}, d2 * d3 / (2 * p)) ELSE greatest(pow(d1 * d2 * d3 / p, 2.0::DOUBLE / 3) - d2 * d3 / p, 0) END"


@REGISTRY.query("cm_ratio", f"{_TREE}, b AS (WITH {_FRAME} SELECT name, p, {_BOUND} AS bound, {_EXPLICIT} AS least FROM f) SELECT l.name, CAST(b.p AS BIGINT) AS p, CAST(floor(words / bound * 1000 + 0.5) AS BIGINT) AS ratio, words <= 3.1 * bound AS within, b.p = 1 OR words >= least AS above FROM l JOIN b ON l.name = b.name AND l.workers = b.p")
def optimality_ratio(spark: SparkSession, sf: str) -> DataFrame:
    """The plan's words over the bound: within a small constant, and not below the bound with its constants."""
    least = F.when(bounds.regime("bound") == 1, bounds.explicit_one()).when(bounds.regime("bound") == 2, bounds.explicit_two()).otherwise(bounds.explicit_three())
    both = frame(spark).withColumns({"bound": bounds.bound(), "least": least}).join(ledger(spark).select("name", "p", "words"), ["name", "p"])
    return both.select("name", "p", _rounded(F.col("words") / F.col("bound")).alias("ratio"), (F.col("words") <= 3.1 * F.col("bound")).alias("within"), ((F.col("p") == 1) | (F.col("words") >= F.col("least"))).alias("above"))


_SORTED = f"SELECT name, CAST(list_sort([m, k, n])[1] AS DOUBLE) AS d1, CAST(list_sort([m, k, n])[2] AS DOUBLE) AS d2, CAST(list_sort([m, k, n])[3] AS DOUBLE) AS d3 FROM ({ORDER_SHAPES_SQL})"


@REGISTRY.query("cm_continuity", f"SELECT name, CAST(floor(d1 * d2 * 1000 + 0.5) AS BIGINT) AS one_left, CAST(floor(sqrt(d1 * d1 * d2 * d3 / (d3 / d2)) * 1000 + 0.5) AS BIGINT) AS two_left, CAST(floor(sqrt(d1 * d1 * d2 * d3 / p) * 1000 + 0.5) AS BIGINT) AS two_right, CAST(floor(pow(d1 * d2 * d3 / p, 2.0::DOUBLE / 3) * 1000 + 0.5) AS BIGINT) AS three_right FROM (SELECT *, d2 * d3 / (d1 * d1) AS p FROM ({_SORTED}))")
def continuity(spark: SparkSession, sf: str) -> DataFrame:
    """Bounds of adjacent regimes where one passes into the other, for the shapes of the orders: pairs are equal."""
    rows = bounds.ordered(order_shapes(spark, sf)).withColumn("mem", F.lit(None).cast("double"))
    left = rows.withColumn("p", F.col("d3") / F.col("d2"))
    left = left.select("name", _rounded(bounds.bound_one()).alias("one_left"), _rounded(bounds.bound_two()).alias("two_left"))
    right = rows.withColumn("p", F.col("d2") * F.col("d3") / (F.col("d1") * F.col("d1")))
    right = right.select("name", _rounded(bounds.bound_two()).alias("two_right"), _rounded(bounds.bound_three()).alias("three_right"))
    return left.join(right, "name")


@REGISTRY.query("cm_scaling", f"SELECT name, mem, CAST(floor((CAST(m AS DOUBLE) * n + CAST(m AS DOUBLE) * k + CAST(n AS DOUBLE) * k) / mem * 1000 + 0.5) AS BIGINT) AS least, CAST(floor(CAST(m AS DOUBLE) * n * k / (mem * sqrt(mem)) * 1000 + 0.5) AS BIGINT) AS most FROM (VALUES {_VALUES}) s(name, m, k, n), (SELECT unnest([4096.0::DOUBLE, 1048576.0::DOUBLE]) AS mem)")
def strong_scaling(spark: SparkSession, sf: str) -> DataFrame:
    rows = spark.createDataFrame([(*s, mem) for s in SHAPES for mem in (4096.0, 1048576.0)], "name string, m long, k long, n long, mem double")
    least, most = bounds.scaling_range()
    return rows.select("name", "mem", F.floor(least * 1000 + 0.5).alias("least"), F.floor(most * 1000 + 0.5).alias("most"))


_FACTORS = ["2x2x2x2x2x2", "4x4x4", "8x8", "8x2x2x2", "4x4x2x2"]
_LISTS = ", ".join(f"('{f}', [{', '.join(f.split('x'))}])" for f in _FACTORS)


@REGISTRY.query("cm_factor_cost", f"WITH RECURSIVE {followed(f'SELECT name, 6144 AS m, 6144 AS k, 6144 AS n, 64 AS workers, repeat({chr(39)}B{chr(39)}, len(factors)) AS kinds, factors FROM (VALUES {_LISTS}) x(name, factors)')} SELECT name AS factors, path, CAST(words AS BIGINT) AS words, messages FROM l")
def factor_tradeoff(spark: SparkSession, sf: str) -> DataFrame:
    """Words and messages of 64 workers on a cube, by the factor of each step."""
    plans = [(f, build_plan(6144, 6144, 6144, 64, factors=[int(x) for x in f.split("x")])) for f in _FACTORS]
    return spark.createDataFrame([(f, plan.path, int(plan.words), plan.messages) for f, plan in plans], "factors string, path string, words long, messages long")


_LIMITED = [("cube8", 500, 500, 500, 8), ("near8", 1500, 2000, 1500, 8), ("cube64", 6144, 6144, 6144, 64)]
_SHARES = [100, 90, 75, 66]
_LIMITED_SQL = ", ".join(map(str, _LIMITED))


@REGISTRY.query("cm_memory_plans", f"""WITH RECURSIVE shapes AS (SELECT * FROM (VALUES {_LIMITED_SQL}) x(name, m, k, n, workers)),
{followed('SELECT name, m, k, n, workers, kinds, factors FROM (' + with_depth('SELECT * FROM shapes', 4) + ')')},
free AS (SELECT name, peak AS most FROM l WHERE turns = 1),
kept AS (SELECT l.name, percent, path, turns, words, row_number() OVER (PARTITION BY l.name, percent ORDER BY turns, words, kinds DESC) AS place FROM l JOIN free USING (name), (SELECT unnest({_SHARES}) AS percent) WHERE peak <= percent / 100.0::DOUBLE * most)
SELECT name, CAST(percent AS INT) AS percent, path, CAST(turns AS INT) AS rounds, CAST(words AS BIGINT) AS words FROM kept WHERE place = 1""")
def memory_plans(spark: SparkSession, sf: str) -> DataFrame:
    """Plans as memory shrinks: fewest depth steps, then fewest words, of all places for them."""
    rows = []
    for name, m, k, n, p in _LIMITED:
        peak = build_plan(m, k, n, p).peak
        for share in _SHARES:
            plan = build_plan(m, k, n, p, memory=share / 100 * peak)
            rows.append((name, share, plan.path, plan.rounds, int(plan.words)))
    return spark.createDataFrame(rows, "name string, percent int, path string, rounds int, words long")


_LEAVES = "SELECT CAST((am * {pk} + ak) * {pn} + an AS BIGINT) AS leaf, am, ak, an, {m} * am // {pm} AS m_lo, {m} * (am + 1) // {pm} AS m_hi, {k} * ak // {pk} AS k_lo, {k} * (ak + 1) // {pk} AS k_hi, {n} * an // {pn} AS n_lo, {n} * (an + 1) // {pn} AS n_hi FROM (SELECT CAST(unnest(range({pm})) AS INT) AS am), (SELECT CAST(unnest(range({pk})) AS INT) AS ak), (SELECT CAST(unnest(range({pn})) AS INT) AS an)"


def leaves(spark: SparkSession, m: int, k: int, n: int, p: int) -> DataFrame:
    return spark.createDataFrame(leaf_rows(build_plan(m, k, n, p)), LEAF_SCHEMA)


@REGISTRY.query("cm_leaves", _LEAVES.format(m=1500, k=2000, n=1500, pm=2, pk=2, pn=2))
def leaf_table(spark: SparkSession, sf: str) -> DataFrame:
    return leaves(spark, 1500, 2000, 1500, 8)


@REGISTRY.query("cm_proj", f"SELECT leaf, a * b * c >= floor(1500.0::DOUBLE * 2000 * 1500 / 8) * floor(1500.0::DOUBLE * 2000 * 1500 / 8) AS holds FROM (SELECT leaf, CAST(m_hi - m_lo AS DOUBLE) * (k_hi - k_lo) AS a, CAST(k_hi - k_lo AS DOUBLE) * (n_hi - n_lo) AS b, CAST(m_hi - m_lo AS DOUBLE) * (n_hi - n_lo) AS c FROM ({_LEAVES.format(m=1500, k=2000, n=1500, pm=2, pk=2, pn=2)}))")
def projections(spark: SparkSession, sf: str) -> DataFrame:
    """The product of a leaf's three faces is at least the square of its multiplications."""
    m, k, n = ((F.col(f"{d}_hi") - F.col(f"{d}_lo")).cast("double") for d in "mkn")
    least = float(1500 * 2000 * 1500 // 8) ** 2
    return leaf_table(spark, sf).select("leaf", ((m * k) * (k * n) * (m * n) >= least).alias("holds"))


# The workers of each cut, and which dimension takes which factor.
_UNEVEN = [("rows7", [7], "m", (7, 1, 1)), ("inner6", [3, 2], "kk", (1, 6, 1)), ("cube12", [2, 2, 3], "mkn", (2, 2, 3)), ("near8", [2, 2, 2], "mkn", (2, 2, 2))]
_UNEVEN_SQL = " UNION ALL ".join(f"SELECT name, '{cut}' AS cut, {', '.join(f'{d} * (a{d} + 1) // {p} - {d} * a{d} // {p} AS {x}' for d, p, x in zip('mkn', g, 'abc', strict=True))} FROM ({ORDER_SHAPES_SQL}), {', '.join(f'(SELECT unnest(range({p})) AS a{d})' for d, p in zip('mkn', g, strict=True))}" for cut, _, _, g in _UNEVEN)


@REGISTRY.query("cm_balance", f"SELECT name, cut, count(*) AS leaves, CAST(max(f) AS BIGINT) AS most, CAST(sum(f) AS BIGINT) AS total, CAST(max(w) AS BIGINT) AS most_words, CAST(sum(w) AS BIGINT) AS words, CAST(floor(max(f) * count(*) * 1000.0::DOUBLE / sum(f) + 0.5) AS BIGINT) AS skew FROM (SELECT name, cut, a * b * c AS f, a * b + b * c + a * c AS w FROM ({_UNEVEN_SQL})) GROUP BY name, cut")
def balance(spark: SparkSession, sf: str) -> DataFrame:
    """Multiplications and words of the busiest leaf beside all, for the orders' shapes, which don't divide evenly; skew is most over mean, in thousandths."""
    rows = []
    for s in order_shapes(spark, sf).collect():
        for cut, factors, order, _ in _UNEVEN:
            plan = build_plan(s.m, s.k, s.n, prod(factors), factors=factors, order=list(order))
            rows += [(s.name, cut, *r) for r in leaf_rows(plan)]
    m, k, n = ((F.col(f"{d}_hi") - F.col(f"{d}_lo")) for d in "mkn")
    per = spark.createDataFrame(rows, f"name string, cut string, {LEAF_SCHEMA}").select("name", "cut", (m * k * n).alias("f"), (m * k + k * n + m * n).alias("w"))
    return per.groupBy("name", "cut").agg(F.count("*").alias("leaves"), F.max("f").alias("most"), F.sum("f").alias("total"), F.max("w").alias("most_words"), F.sum("w").alias("words"), F.floor(F.max("f") * F.count("*") * 1000.0 / F.sum("f") + 0.5).alias("skew"))


@REGISTRY.query("cm_crit", f"{_TREE} SELECT name, CAST(floor(words * 1000 + 0.5) AS BIGINT) AS critical FROM l WHERE workers = 64")
def critical_path(spark: SparkSession, sf: str) -> DataFrame:
    """Largest words of a worker by step, summed over the steps of 64 workers."""
    rows = [(name, *r) for name, m, k, n in SHAPES for r in step_rows(build_plan(m, k, n, 64))]
    steps = spark.createDataFrame(rows, f"name string, {STEP_SCHEMA.replace('m double, k double, n double', 'dm double, dk double, dn double')}")
    most = steps.groupBy("name", "step").agg(F.max("words").alias("words"))
    return most.groupBy("name").agg(F.floor(F.sum("words") * 1000 + 0.5).alias("critical"))


_MEASURED = [("64x2048x64", 64, 2048, 64, 8, (1, 8, 1)), ("512x64x512", 512, 64, 512, 8, (2, 1, 4)), ("256x256x256", 256, 256, 256, 64, (4, 4, 4))]
_MEASURED_TREE = _tree([r[:4] for r in _MEASURED], [8, 64])
_MEASURED_AT = " OR ".join(f"(name = '{r[0]}' AND workers = {r[4]})" for r in _MEASURED)


@REGISTRY.query("cm_words_meas", f"{_MEASURED_TREE} SELECT name, words FROM l WHERE {_MEASURED_AT}")
def measured_words(spark: SparkSession, sf: str) -> DataFrame:
    """Words that really change workers between the layout and the leaves, per worker; equal to the ledger."""
    out = None
    for name, m, k, n, p, *_ in _MEASURED:
        part = home_words(spark, build_plan(m, k, n, p)).select(F.lit(name).alias("name"), "words")
        out = part if out is None else out.unionByName(part)
    return out


@REGISTRY.query("cm_msgs_meas", f"{_MEASURED_TREE} SELECT name, messages FROM l WHERE {_MEASURED_AT}")
def measured_messages(spark: SparkSession, sf: str) -> DataFrame:
    """Partners of a worker, one per breadth step of two halves."""
    out = None
    for name, m, k, n, p, *_ in _MEASURED:
        part = message_pairs(spark, build_plan(m, k, n, p)).select(F.lit(name).alias("name"), "messages")
        out = part if out is None else out.unionByName(part)
    return out


_LEAF = {"A": "(x * 2 + y) * 2 + (i + j) % 2", "B": "(((i + j) % 2) * 2 + x) * 2 + y", "C": "(x * 2 + (i + j) % 2) * 2 + y"}
_CUBE_HOMES = " UNION ALL ".join(f"SELECT '{role}' AS role, {leaf} AS home FROM (SELECT i, j, (i * 2 + 1) // 64 AS x, (j * 2 + 1) // 64 AS y FROM (SELECT unnest(range(64)) AS i), (SELECT unnest(range(64)) AS j))" for role, leaf in _LEAF.items())


@REGISTRY.query("mm_layout", f"SELECT role, CAST(home AS INT) AS home, count(*) AS cells FROM ({_CUBE_HOMES}) GROUP BY role, home")
def layout(spark: SparkSession, sf: str) -> DataFrame:
    """Cells of each home of a cube on 8 workers in the recursive layout: the same number everywhere."""
    return layout_rows(spark, build_plan(64, 64, 64, 8)).groupBy("role", "home").agg(F.count("*").alias("cells"))


_ROWS_OF_E = "(SELECT count(*) FROM embeddings)"
_E_RECURSIVE = f"(((i + 1) * 8 - 1) // {_ROWS_OF_E})"
_E_HOMES = f"SELECT i, j, v, {home('rows', _ROWS_OF_E, 8, '')} AS rows, {home('cyclic', _ROWS_OF_E, 8, '')} AS cyclic, {_E_RECURSIVE} AS recursive FROM ({cells_sql('E')})"
_E_PAIRS = [(x, y) for x in LAYOUTS for y in LAYOUTS if x != y]


@REGISTRY.query("mm_relayout", " UNION ALL ".join(f"SELECT '{x}' AS held, '{y}' AS wanted, CAST({y} AS INT) AS home, count(*) AS cells, count(*) FILTER (WHERE {x} <> {y}) AS moved, CAST(sum(v) AS BIGINT) AS total, true AS placed FROM ({_E_HOMES}) GROUP BY {y}" for x, y in _E_PAIRS))
def relayout(spark: SparkSession, sf: str) -> DataFrame:
    """The embeddings as B of a product cut along the inner dimension, taken from each layout to each other one.

    Per new home: its cells, how many of them came from elsewhere, their sum, and whether each lies
    in the partition of its home.
    """
    e = matrix(spark, sf, "E")
    plan = build_plan(64, e.rows, 64, 8, order=["k", "k", "k"])
    out = None
    for held, wanted in _E_PAIRS:
        now = convert_layout(place(e, plan, "B", held), plan, "B", wanted, kept=True)
        now = now.withColumn("there", F.spark_partition_id() == F.col("home"))
        part = now.groupBy("home").agg(F.count("*").alias("cells"), F.count_if(F.col("came_from") != F.col("home")).alias("moved"), F.sum("v").alias("total"), F.every("there").alias("placed"))
        part = part.select(F.lit(held).alias("held"), F.lit(wanted).alias("wanted"), "home", "cells", "moved", F.col("total").cast("long").alias("total"), "placed")
        out = part if out is None else out.unionByName(part)
    return out


@REGISTRY.query("mm_multi_out", f"{_TREE}, b AS (SELECT * FROM (WITH {_FRAME} SELECT name, p, {_REGIME} AS regime, {_BOUND} AS bound FROM f)) SELECT l.name, l.workers AS p, regime, path, CAST(floor(words * 1000 + 0.5) AS BIGINT) AS words, messages, CAST(floor(((CAST(m AS DOUBLE) * k + CAST(k AS DOUBLE) * n + CAST(m AS DOUBLE) * n) / workers + words) * 1000 + 0.5) AS BIGINT) AS memory, CAST(floor(bound * 1000 + 0.5) AS BIGINT) AS bound FROM l JOIN b ON l.name = b.name AND l.workers = b.p JOIN s ON l.name = s.name")
def explain_plans(spark: SparkSession, sf: str) -> DataFrame:
    """Each plan with its regime, words, messages, memory, and the bound of its words."""
    both = frame(spark).withColumns({"regime": bounds.regime(), "bound": bounds.bound()}).select("name", "p", "regime", "bound").join(ledger(spark), ["name", "p"])
    return both.select("name", "p", "regime", "path", _rounded(F.col("words")).alias("words"), "messages", _rounded(F.col("peak")).alias("memory"), _rounded(F.col("bound")).alias("bound"))


_SOUGHT = [("cube", 6144, 6144, 6144), ("two", 24576, 192, 24576), ("tall", 192, 6291456, 192)]


@REGISTRY.query("mm_search", f"WITH RECURSIVE {searched('SELECT * FROM (VALUES ' + ', '.join(map(str, _SOUGHT)) + ') x(name, m, k, n)', 64)} SELECT name, CAST(place AS INT) AS place, factors, path, CAST(words AS BIGINT) AS words, messages FROM (SELECT *, row_number() OVER (PARTITION BY name ORDER BY words, messages, factors, path) AS place FROM l) WHERE place <= 5")
def tune(spark: SparkSession, sf: str) -> DataFrame:
    """The five plans of the fewest words, then messages, among all factor lists and orders of 64 workers."""
    rows = [(name, at, "x".join(str(s.factor) for s in plan.steps), plan.path, int(plan.words), plan.messages) for name, m, k, n in _SOUGHT for at, plan in enumerate(search_plans(m, k, n, 64, 5), 1)]
    return spark.createDataFrame(rows, "name string, place int, factors string, path string, words long, messages long")


# The experiments' sweeps, on one machine of 32 workers and on 24 to 24,576 workers.
_ONE_MACHINE = [(f"tall{2**e}", 64, 2**e, 64) for e in range(6, 25)] + [(f"two{2**e}", 2**e, 64, 2**e) for e in range(6, 16)] + [(f"cube{2**e}", 2**e, 2**e, 2**e) for e in range(6, 16)]
_MANY = [("tall_large", 192, 6291456, 192), ("two_large", 24576, 192, 24576), ("cube_large", 6144, 6144, 6144)]
_CORES = [24 << e for e in range(11)]
_LEDGER_SQL = "SELECT name, workers AS p, path, CAST(floor(words * 1000 + 0.5) AS BIGINT) AS words, messages FROM l"


def _priced(spark: SparkSession, shapes: list[tuple], workers: list[int]) -> DataFrame:
    return ledger(spark, shapes, workers).select("name", "p", "path", _rounded(F.col("words")).alias("words"), "messages")


REGISTRY.add("wl_paper_shapes", lambda spark, sf: _priced(spark, _ONE_MACHINE, [32]), f"{_tree(_ONE_MACHINE, [32])} {_LEDGER_SQL}")
REGISTRY.add("wl_scaling", lambda spark, sf: _priced(spark, _MANY, _CORES), f"{_tree(_MANY, _CORES)} {_LEDGER_SQL}")


def _grid_sql(m: str = "m") -> str:
    return "CAST(m AS DOUBLE) * k / (pm * pk) * (1 - 1.0::DOUBLE / pn) + CAST(k AS DOUBLE) * n / (pk * pn) * (1 - 1.0::DOUBLE / pm) + CAST(m AS DOUBLE) * n / (pm * pn) * (1 - 1.0::DOUBLE / pk)"


@REGISTRY.query("wl_grid_sweep", f"SELECT name, pm, pk, pn, CAST(floor(({_grid_sql()}) * 1000 + 0.5) AS BIGINT) AS words FROM (VALUES {_VALUES}) s(name, m, k, n), (SELECT unnest(range(1, 17)) AS pm), (SELECT unnest(range(1, 17)) AS pk), (SELECT unnest(range(1, 17)) AS pn) WHERE pm * pk * pn = 16")
def grid_sweep(spark: SparkSession, sf: str) -> DataFrame:
    """Words of every three-dimensional grid of 16 workers."""
    sides = spark.range(1, 17).selectExpr("id AS pm").crossJoin(spark.range(1, 17).selectExpr("id AS pk")).crossJoin(spark.range(1, 17).selectExpr("id AS pn")).where("pm * pk * pn = 16")
    both = spark.createDataFrame(SHAPES, "name string, m long, k long, n long").crossJoin(sides)
    return both.select("name", "pm", "pk", "pn", F.floor(bounds.grid_words(F.col("pm"), F.col("pk"), F.col("pn")) * 1000 + 0.5).alias("words"))


@REGISTRY.query("wl_grid_vs_rec", f"{_TREE}, g AS (SELECT name, min({_grid_sql()}) AS best FROM s, (SELECT unnest(range(1, 17)) AS pm), (SELECT unnest(range(1, 17)) AS pk), (SELECT unnest(range(1, 17)) AS pn) WHERE pm * pk * pn = 16 GROUP BY name) SELECT name, CAST(floor(words * 1000 + 0.5) AS BIGINT) AS splitter, CAST(floor(best * 1000 + 0.5) AS BIGINT) AS grid FROM l JOIN g USING (name) WHERE workers = 16")
def grid_against_splitter(spark: SparkSession, sf: str) -> DataFrame:
    """The splitter's words beside those of the best of all grids."""
    rows = [(name, float(best_work_grid(Shape(m, k, n), 16)[0])) for name, m, k, n in SHAPES]
    grids = spark.createDataFrame(rows, "name string, grid double")
    return ledger(spark).where("p = 16").join(grids, "name").select("name", F.floor(F.col("words") * 1000 + 0.5).alias("splitter"), F.floor(F.col("grid") * 1000 + 0.5).alias("grid"))


_PANELS = "least(" + ", ".join(_grid_sql().replace("pm", a).replace("pk", b).replace("pn", c) for a, b, c in (("pr", "1", "pc"), ("pr", "pc", "1"), ("1", "pr", "pc"))) + ")"


@REGISTRY.query("bl_grid_search", f"SELECT name, CAST(floor(min({_PANELS}) * 1000 + 0.5) AS BIGINT) AS words FROM ({ORDER_SHAPES_SQL}), (SELECT unnest(range(1, 9)) AS pr), (SELECT unnest(range(1, 9)) AS pc) WHERE pr * pc = 8 GROUP BY name")
def panel_search(spark: SparkSession, sf: str) -> DataFrame:
    """Words of the best panel grid of 8 workers for each shape of the orders, any matrix in place."""
    rows = [(s.name, float(min(candidates(Shape(s.m, s.k, s.n), 8))[0])) for s in order_shapes(spark, sf).collect()]
    return spark.createDataFrame(rows, "name string, words double").select("name", F.floor(F.col("words") * 1000 + 0.5).alias("words"))


@REGISTRY.query("wl_layout", " UNION ALL ".join(layout_words(name, (m, k, n), p, grid, x) for name, m, k, n, p, grid in _MEASURED for x in LAYOUTS))
def layouts(spark: SparkSession, sf: str) -> DataFrame:
    """Words received by all workers, and by the busiest, where the matrices lie in each layout."""
    out = None
    for name, m, k, n, p, _ in _MEASURED:
        for x in LAYOUTS:
            part = received(spark, build_plan(m, k, n, p), x).agg(F.coalesce(F.sum("words"), F.lit(0)).alias("words"), F.coalesce(F.max("words"), F.lit(0)).alias("busiest"))
            part = part.select(F.lit(name).alias("name"), F.lit(x).alias("layout"), "words", "busiest")
            out = part if out is None else out.unionByName(part)
    return out


def _walks(name: str, m: int, k: int, n: int, caches: tuple[int, ...]) -> None:
    """Misses of an ideal cache on a tall product by the order of its tiles: recursion and blocks come near the least."""
    cases = [(walk, z) for walk in ("blocked", "naive", "recursive") for z in caches]
    REGISTRY.add(name, lambda spark, sf: spark.createDataFrame([(walk, z, misses(m, k, n, z, walk)) for walk, z in cases], "walk string, cache int, misses long"), " UNION ALL ".join(misses_sql(m, k, n, walk, z) for walk, z in cases))


_MONTHS = "(SELECT CAST(count(DISTINCT date_trunc('month', o_orderdate)) AS INTEGER) FROM orders)"
_CACHE_WALKS = ("blocked", "naive", "recursive")


@REGISTRY.query("cm_cache", " UNION ALL ".join(misses_sql(16, _MONTHS, 16, walk, 48) for walk in _CACHE_WALKS))
def cache_of_months(spark: SparkSession, sf: str) -> DataFrame:
    """Misses of an ideal cache on a tall product with a tile for each month of the orders."""
    months = table(spark, sf, "orders").agg(F.countDistinct(F.trunc("o_orderdate", "month")).alias("n")).first().n
    return spark.createDataFrame([(walk, 48, misses(16, months, 16, 48, walk)) for walk in _CACHE_WALKS], "walk string, cache int, misses long")


_walks("wl_cache", 8, 500 // 8, 8, (8, 16, 32, 64))
