"""Products by every executor against numpy, edge cases, laws of algebra, and plan shapes."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from prismx import baselines
from prismx.operators import multiply as mm
from prismx.operators.layouts import LAYOUTS, convert_layout, place
from prismx.operators.matrix import MatrixFrame, hstack, vstack
from prismx.operators.measured import received
from prismx.plans.recursion import build_plan


def frame(spark, x):
    i, j = np.nonzero(np.ones_like(x))
    kind = "long" if x.dtype.kind == "i" else "double"
    cells = spark.createDataFrame(list(zip(i.tolist(), j.tolist(), x.ravel().tolist(), strict=True)), f"i long, j long, v {kind}")
    return MatrixFrame(cells, *x.shape)


@pytest.fixture(scope="module")
def pair(spark):
    rng = np.random.default_rng(4)
    x, y = rng.integers(-9, 9, (23, 31)), rng.integers(-9, 9, (31, 17))
    return x, y, frame(spark, x), frame(spark, y)


@pytest.mark.parametrize(
    "options",
    [{"workers": 1}, {"workers": 6}, {"workers": 7}, {"workers": 8, "executor": "staged"}, {"workers": 12, "executor": "staged", "factors": [3, 4]}, {"workers": 8, "order": ["k", "k", "k"]}, {"workers": 4, "extra_depth": 2}, {"workers": 2, "kernel": "oblivious"}, {"workers": 2, "kernel": "blocked"}, {"workers": 36, "factors": [6, 6]}],
)
def test_every_way_gives_the_same(pair, options):
    x, y, a, b = pair
    assert (mm.multiply(a, b, **options).to_numpy() == x @ y).all()


@pytest.mark.parametrize("share", [0.9, 0.7])
def test_rounds_under_a_budget(pair, share):
    x, y, a, b = pair
    peak = build_plan(23, 31, 17, 8).peak
    assert (mm.multiply(a, b, 8, memory=share * peak).to_numpy() == x @ y).all()


def test_transposes_accumulation_and_chains(pair):
    x, y, a, b = pair
    assert (mm.multiply(a.transpose(), b.transpose(), 4, op="TT").to_numpy() == x @ y).all()
    c = mm.multiply(a, b, 4)
    assert (mm.multiply(a, b, 4, c0=c, alpha=3, beta=-2).to_numpy() == x @ y).all()
    assert (mm.multiply_chain([a, b, b.transpose()], 4).to_numpy() == x @ y @ y.T).all()
    assert (mm.gram(a, 4).to_numpy() == x.T @ x).all()


@pytest.mark.parametrize(
    "way",
    [lambda a, b: baselines.grid2d(a, b, 2, 3, "A"), lambda a, b: baselines.grid2d(a, b, 2, 3, "B"), lambda a, b: baselines.grid3d(a, b, 8), lambda a, b: baselines.layered(a, b, 8, 2), lambda a, b: baselines.square_recursive(a, b, 8), baselines.split_to_squares, baselines.local, baselines.relational, lambda a, b: baselines.library_blocks(a, b, 8), lambda a, b: baselines.by_rows(a, b, 3), lambda a, b: baselines.best_grid(a, b, 6)],
)
def test_comparators(pair, way):
    x, y, a, b = pair
    assert (way(a, b).to_numpy() == x @ y).all()


def test_edges(spark):
    one = frame(spark, np.array([[3]]))
    assert mm.multiply(one, one, 1).to_numpy().tolist() == [[9]]
    assert mm.multiply(one, one, 4).to_numpy().tolist() == [[9]]
    row, col = frame(spark, np.arange(5).reshape(1, 5)), frame(spark, np.arange(5).reshape(5, 1))
    assert mm.multiply(row, col, 3).to_numpy().tolist() == [[30]] and mm.multiply(col, row, 3).to_numpy().shape == (5, 5)
    none = MatrixFrame(one.cells.limit(0), 4, 4)
    assert mm.multiply(none, none, 8).cells.count() == 0
    with pytest.raises(ValueError):
        mm.multiply(row, row, 2)
    with pytest.raises(ValueError):
        row.add(col)
    with pytest.raises(ValueError):
        row.to_numpy(most=2)
    twice = MatrixFrame.from_cells(row.cells.unionByName(row.cells), 1, 5)
    assert twice.to_numpy().tolist() == [[0, 2, 4, 6, 8]]
    hand = mm.multiply(frame(spark, np.array([[1, 2, 3], [4, 5, 6]])), frame(spark, np.array([[1, 0], [0, 1], [2, 2]])), 6)
    assert hand.to_numpy().tolist() == [[7, 8], [16, 17]]


def test_floats_are_close(spark):
    rng = np.random.default_rng(9)
    x, y = rng.random((40, 60)), rng.random((60, 20))
    out = mm.multiply(frame(spark, x), frame(spark, y), 8).to_numpy()
    assert np.abs(out - x @ y).max() / np.abs(x @ y).max() < 1e-12


def test_laws(pair):
    x, y, a, b = pair
    t = mm.multiply(b.transpose(), a.transpose(), 4)
    assert (t.to_numpy() == (x @ y).T).all()
    assert (mm.multiply(a, b.add(b), 4).to_numpy() == 2 * (x @ y)).all()
    halves = vstack([a.sub_matrix((0, 10), (0, 31)), a.sub_matrix((10, 23), (0, 31))])
    assert (mm.multiply(halves, b, 4).to_numpy() == x @ y).all()
    assert (hstack([a.sub_matrix((0, 23), (0, 4)), a.sub_matrix((0, 23), (4, 31))]).to_numpy() == x).all()
    assert (MatrixFrame.from_tiles(a.to_tiles(7), 23, 31, 7).to_numpy() == x).all()


def test_tall_product_moves_no_rows(spark):
    rows = spark.range(1000).select(F.col("id").alias("i"), F.array(F.col("id"), F.col("id") % 7, F.lit(1).cast("long")).alias("x"))
    out = mm.aligned(rows, 3)
    x = np.array([[k, k % 7, 1] for k in range(1000)])
    assert (MatrixFrame(out, 3, 3).to_numpy() == x.T @ x).all()
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert "Repartition" not in plan and "Join" not in plan


def test_fused_plan_has_one_exchange_per_operand_and_no_nested_join(pair):
    _, _, a, b = pair
    plan = mm.fused(a, b, (2, 1, 4))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 2 and "Cartesian" not in plan and "NestedLoop" not in plan


def test_semirings(spark):
    x = np.array([[1, 5], [2, 1]])
    a = frame(spark, x)
    assert mm.semiring(a, a, "min", "+").to_numpy().tolist() == [[2, 6], [3, 2]]
    assert mm.semiring(a, a, "max", "*").to_numpy().tolist() == [[10, 5], [2, 10]]


def test_layouts_keep_every_cell_and_place_it(spark):
    a = MatrixFrame.from_cells(spark.range(7 * 12).selectExpr("id DIV 12 AS i", "id % 12 AS j", "id AS v"), 7, 12)
    plan = build_plan(7, 12, 5, 6)
    for held, wanted in itertools.permutations(LAYOUTS, 2):
        placed = place(a, plan, "A", held)
        now = convert_layout(placed, plan, "A", wanted, kept=True).withColumn("part", F.spark_partition_id()).collect()
        assert sorted(r.v for r in now) == list(range(84)) and all(r.part == r.home for r in now)
        assert {r.v: r.came_from for r in now} == {r.v: r.home for r in placed.collect()}
        assert {r.v: r.home for r in now} == {r.v: r.home for r in place(a, plan, "A", wanted).collect()}
    with pytest.raises(ValueError):
        place(a, plan, "B")
    with pytest.raises(ValueError):
        place(a, plan, "A", "diagonal")


def test_recursive_layout_receives_least_and_what_the_ledger_says(spark):
    for shape, workers in (((16, 256, 16), 8), ((64, 16, 64), 8), ((32, 32, 32), 8)):
        plan = build_plan(*shape, workers)
        words = {x: received(spark, plan, x).agg(F.sum("words")).first()[0] or 0 for x in LAYOUTS}
        assert words["recursive"] == plan.words * workers == min(words.values())
