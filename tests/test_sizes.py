"""What failed on larger tables: sides, leaves and results that one process can't hold at once."""

from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from prismx import baselines
from prismx import streaming as st
from prismx.operators import multiply as mm
from prismx.operators.matrix import MatrixFrame
from prismx.plans.recursion import SplitPlan, build_plan


@pytest.mark.parametrize("mode", ["append", "complete"])
def test_streams_tell_through_files_not_the_driver(spark, mode):
    rows = spark.range(300).selectExpr("id", "id % 7 AS k")
    stream = st.replay(spark, rows, 3)
    told = st.finish(stream if mode == "append" else stream.groupBy("k").agg(F.count("*").alias("n")), mode)
    plan = told._jdf.queryExecution().optimizedPlan().toString()
    assert "parquet" in plan and "Memory" not in plan
    assert told.count() == (300 if mode == "append" else 7)
    assert mode == "append" or told.agg(F.sum("n")).first()[0] == 300


def _frame(spark, x, stored=None):
    i, j = np.nonzero(x)
    cells = spark.createDataFrame(list(zip(i.tolist(), j.tolist(), x[i, j].tolist(), strict=True)), "i long, j long, v long")
    return MatrixFrame(cells, *x.shape, stored=stored)


def _operands(share=1.0):
    rng = np.random.default_rng(3)
    draw = lambda m, n: rng.integers(-9, 10, (m, n)) * (rng.random((m, n)) < share)
    return draw(40, 50), draw(50, 30)


@pytest.mark.parametrize("way", [lambda a, b: mm.fused(a, b, (2, 1, 2)), lambda a, b: mm.fused(a, b, (1, 2, 1)), lambda a, b: baselines.by_rows(a, b, 4).cells, lambda a, b: mm.multiply(a, b, 4, extra_depth=1).cells])
def test_leaves_beyond_a_task_are_cut_not_refused(spark, monkeypatch, way):
    monkeypatch.setattr(mm, "LEAF_WORDS", 600)
    monkeypatch.setattr(mm, "LEAF_CELLS", 200)
    x, y = _operands()
    assert (MatrixFrame(way(_frame(spark, x), _frame(spark, y)), 40, 30).to_numpy() == x @ y).all()


def test_coordinates_where_cells_are_few(spark, monkeypatch):
    monkeypatch.setattr(mm, "SPARSE_CELLS", 40)
    x, y = _operands(0.04)
    a, b = _frame(spark, x, int((x != 0).sum())), _frame(spark, y, int((y != 0).sum()))
    assert mm.is_sparse(a, b) and mm.fitted((1, 1, 1), a, b, True)[1] > 1
    assert (mm.multiply(a, b, 4).to_numpy() == x @ y).all()
    assert (mm.multiply(b.transpose(), a.transpose(), 4).to_numpy() == (x @ y).T).all()


def test_folds_equal_what_cells_give(spark, monkeypatch):
    monkeypatch.setattr(mm, "LEAF_WORDS", 2000)
    x, y = _operands(0.3)
    c = x @ y
    a, b = _frame(spark, x), _frame(spark, y)
    sums = mm.folded(a, b, (2, 1, 2), mm.to_sums, "total long, cells long").agg(F.sum("total"), F.sum("cells")).first()
    assert tuple(sums) == (c.sum(), np.count_nonzero(c))
    best = MatrixFrame(mm.folded(a, b, (2, 1, 2), mm.to_top(3), "i long, j long, v long"), 40, 30).top_per_row(3).collect()
    wanted = {(i, j, c[i, j]) for i in range(40) for j in sorted((j for j in range(30) if c[i, j]), key=lambda j: (-c[i, j], j))[:3]}
    assert {(r.i, r.j, r.v) for r in best} == wanted


def test_one_machine_takes_operands_of_any_size_in_a_task(spark):
    x, y = _operands()
    assert (baselines.local(_frame(spark, x), _frame(spark, y), most=1200).to_numpy() == x @ y).all()
    with pytest.raises(ValueError):
        baselines.local(_frame(spark, x), _frame(spark, y), most=1199)


def test_large_sides_are_broadcast_in_parts(spark, monkeypatch):
    from prismx.operators import joins

    monkeypatch.setattr(joins, "BROADCAST_ROWS", 30)
    left, right = spark.range(200).selectExpr("id", "id % 120 AS k"), spark.range(100).selectExpr("id AS t", "id * 2 AS w")
    both = joins.join_with(left, right, left.k == right.t, "inner", "broadcast")
    assert sorted(map(tuple, both.collect())) == sorted((i, i % 120, i % 120, i % 120 * 2) for i in range(200) if i % 120 < 100)
    with pytest.raises(ValueError):
        joins.join_with(left, right, left.k == right.t, "left", "broadcast")


def test_pipeline_drops_copies_by_fingerprints_first(spark, monkeypatch):
    import corpus_pipeline
    from prismx.llm import simhash

    rng = np.random.default_rng(5)
    base = [" ".join(f"w{x}" for x in rng.integers(0, 9999, 400)) for _ in range(6)]
    texts = base + [t + " end" for t in base[:3]] + ["", "\t"]
    prints = [simhash.fingerprint(t.encode(), 5) for t in texts]
    near = [(i, j) for i in range(9) for j in range(i) if (prints[i] ^ prints[j]).bit_count() <= 3]
    frame = spark.createDataFrame(list(enumerate(texts)), "node long, text string")
    found = {tuple(sorted(map(int, r), reverse=True)) for r in simhash.fingerprint_pairs(frame, 5, 3).collect()}
    assert near and set(near) <= found
    monkeypatch.setattr(simhash, "open_pairs", lambda met, bits, similarity: met.select(F.col("node").alias("a"), F.col("node").alias("b")).limit(0))
    monkeypatch.setattr(simhash, "may_be_similar", lambda x, y, similarity: False)  # nothing but fingerprints is left
    docs = frame.withColumnRenamed("node", "doc_id")
    kept = {r.doc_id for r in corpus_pipeline.drop_copies(spark, docs, "").collect()}
    assert kept == set(range(10)) - {i for i, _ in near}  # texts without words are one class


def test_long_inner_dimensions_pass_in_turns(spark, monkeypatch):
    monkeypatch.setattr(mm, "LEAF_WORDS", 300)
    monkeypatch.setattr(mm, "TURN_CELLS", 200)
    monkeypatch.setattr(mm, "sum_partials", None)  # no partial sum travels
    rng = np.random.default_rng(4)
    x, y = rng.integers(-40000, 40000, (31, 53)), rng.integers(-9, 10, (53, 29))
    x[:, 10:20] = 0
    assert mm.turned((2, 2, 2), _frame(spark, x), _frame(spark, y))[1] > 1
    assert (MatrixFrame(mm.fused(_frame(spark, x), _frame(spark, y), (2, 2, 2)), 31, 29).to_numpy() == x @ y).all()


def test_pieces_hold_values_of_any_width(spark):
    wide, narrow = np.array([[2**60, -1, 0], [0, 127, -129]]), np.array([[2, -1, 0], [0, 127, -129]])
    for x, y in ((wide, np.eye(3, dtype=np.int64)), (narrow, np.diag([1, 2**40, -(2**50)]))):
        assert (MatrixFrame(mm.fused(_frame(spark, x), _frame(spark, y), (1, 1, 1)), 2, 3).to_numpy() == x @ y).all()


@pytest.mark.parametrize("name", ["bl_grid2d", "bl_grid2d_A", "bl_grid2d_B"])
def test_grids_read_lineitem(spark, sf, name):
    from prismx.workloads import REGISTRY

    assert any("lineitem" in f for f in REGISTRY.queries[name](spark, sf).inputFiles())


def test_breakdown_takes_moving_once_from_the_whole(spark, monkeypatch):
    from prismx.workloads import timing

    times = iter([9.0, 2.0, 5.0])
    monkeypatch.setattr(timing, "seconds", lambda run: (run().count(), next(times))[1])
    x, y = _operands()
    assert timing.breakdown(_frame(spark, x), _frame(spark, y), (2, 1, 2)) == (2.0, 3.0)


def test_coordinates_give_whole_rows_where_copies_are_few(spark, monkeypatch):
    from prismx.operators.kernels import coordinate_products

    monkeypatch.setattr(mm, "SPARSE_CELLS", 400)
    rng = np.random.default_rng(6)
    x = rng.integers(1, 9, (60, 8)) * (rng.random((60, 8)) < 0.6)
    y = rng.integers(-9, 10, (8, 90)) * (rng.random((8, 90)) < 0.6)
    stored = [int((m != 0).sum()) for m in (x, y)]
    a, b = (_frame(spark, m, n) for m, n in zip((x, y), stored, strict=True))
    monkeypatch.setattr(mm, "is_sparse", lambda a, b: True)
    assert sum(stored) > 400 and mm.by_whole_rows((1, 4, 2), a, b)[1] == 1
    monkeypatch.setattr(mm, "sum_partials", None)  # no partial sum travels
    cells = mm.fused(a, b, (1, 4, 2))
    assert cells.count() == cells.select("i", "j").distinct().count()
    assert (MatrixFrame(cells, 60, 90).to_numpy() == x @ y).all()
    (i, t), (u, j) = np.nonzero(x), np.nonzero(y)
    for most in (1, 7, 50, 10**6):
        got = [np.concatenate(c) for c in zip(*coordinate_products([i, t, x[i, t]], [u, j, y[u, j]], 90, most, whole=True), strict=True)]
        assert len(set(zip(got[0].tolist(), got[1].tolist(), strict=True))) == len(got[0])
        z = np.zeros((60, 90), np.int64)
        z[got[0], got[1]] = got[2]
        assert (z == x @ y).all()


def test_products_stay_blocks_for_the_next_product(spark, monkeypatch):
    monkeypatch.setattr(mm, "SLICE_CELLS", 90)
    x, y = _operands(0.5)
    c = x @ y
    made = mm.product_in_blocks(_frame(spark, x), _frame(spark, y), 8, "test")
    assert made.blocks.agg(F.sum(F.col("rows") * F.col("cols"))).first()[0] == c.size
    assert (made.to_numpy() == c).all()
    pack = mm.pack
    monkeypatch.setattr(mm, "pack", lambda cells, *more: pytest.fail("blocks were taken apart") if cells is made.cells else pack(cells, *more))
    z = np.random.default_rng(8).integers(-9, 10, (30, 40))
    whole = MatrixFrame(mm.fused(made, _frame(spark, z), (3, 2, 1)), 40, 40)
    assert (whole.to_numpy() == c @ z).all()
    monkeypatch.setattr(mm, "LEAF_WORDS", 300)
    monkeypatch.setattr(mm, "TURN_CELLS", 200)
    b = _frame(spark, z)
    assert mm.turned((2, 2, 2), made, b)
    sums = mm.folded(made, b, (2, 2, 2), mm.to_row_sums, mm.ROW_SUMS).groupBy("i").agg(F.sum("v"), F.sum("cells")).collect()
    assert sorted(map(tuple, sums)) == [(i, r.sum(), np.count_nonzero(r)) for i, r in enumerate(c @ z)]


def test_dense_products_leave_tasks_as_arrays(spark, monkeypatch):
    monkeypatch.setattr(mm, "RUN_CELLS", 7)
    monkeypatch.setattr(mm, "SLICE_CELLS", 60)
    monkeypatch.setattr(mm, "_to_cells", None)  # no place of a cell is built in a task
    x, y = _operands()
    x[:20] *= np.random.default_rng(9).random((20, 50)) < 0.006  # slices of few entries and of many
    assert 0 < np.count_nonzero((x @ y)[:20]) < 300
    for grid in ((2, 1, 2), (3, 2, 1)):
        cells = mm.fused(_frame(spark, x), _frame(spark, y), grid)
        assert "posexplode" in cells._jdf.queryExecution().optimizedPlan().toString()
        assert cells.where("v = 0").count() == 0 or grid[1] > 1
        assert (MatrixFrame(cells, 40, 30).to_numpy() == x @ y).all()
    real = lambda z: (lambda f: MatrixFrame(f.cells.withColumn("v", F.col("v") / 4), f.rows, f.cols))(_frame(spark, z))
    assert np.allclose(MatrixFrame(mm.fused(real(x), real(y), (1, 1, 2)), 40, 30).to_numpy(), x @ y / 16)
    monkeypatch.setattr(mm, "LEAF_WORDS", 300)
    monkeypatch.setattr(mm, "TURN_CELLS", 200)
    assert mm.turned((2, 2, 2), _frame(spark, x), _frame(spark, y))
    assert (MatrixFrame(mm.fused(_frame(spark, x), _frame(spark, y), (2, 2, 2)), 40, 30).to_numpy() == x @ y).all()


def test_breakdown_times_all_cells_on_few_and_many_workers(spark, sf, monkeypatch):
    from prismx.workloads import timing

    made = []
    monkeypatch.setattr(timing, "seconds", lambda run: (made.append(run().count()), 1.0)[1])
    x, y = _operands()
    timing.breakdown(_frame(spark, x), _frame(spark, y), (2, 1, 2))
    assert made[-1] == np.count_nonzero(x @ y)
    monkeypatch.setattr(timing, "breakdown", lambda a, b, grid: (float(grid[0]), float(np.prod(grid))))
    rows = timing.REGISTRY.queries["wl_breakdown"](spark, sf).collect()
    assert {(r.shape, r.method, r.workers) for r in rows} == {(s, m, p) for s in ("one_large", "two_large", "three_large") for m in ("splitter", "panels") for p in (4, 64)}
    assert len(rows) == 12 and all(r.computing_s == r.workers for r in rows)


@pytest.mark.parametrize("order", [["m", "n"], ["m", "k"]])
def test_rounds_of_final_cells_are_not_written(spark, monkeypatch, order):
    written, real = [], mm.staged
    monkeypatch.setattr(mm, "staged", lambda df, name: (written.append(name), real(df, name))[1])
    x, y = _operands(0.5)
    plan = build_plan(40, 50, 30, 4, order=order)
    plan = SplitPlan(plan.shape, plan.workers, (*plan.steps, *(replace(s, kind="D", dim=d) for s, d in zip(plan.steps, "mn", strict=True))))
    assert plan.rounds > 1 and plan.parts("k", "D") == 1
    assert (mm.multiply(_frame(spark, x), _frame(spark, y), plan=plan).to_numpy() == x @ y).all()
    assert "dealt" in written and "round" not in written


def test_thin_products_are_made_again_where_they_are_taken(spark, monkeypatch):
    monkeypatch.setattr(mm, "LEAF_WORDS", 300)
    monkeypatch.setattr(mm, "TURN_CELLS", 200)
    monkeypatch.setattr(mm, "staged", lambda df, name: pytest.fail("similarities were written"))
    x = np.random.default_rng(2).integers(-128, 127, (43, 6))
    x[5], x[7] = 0, -128
    e = _frame(spark, x)
    s, c = mm.product_in_blocks(e, e.transpose(), 8, "test"), x @ x.T
    assert s.factors and (s.to_numpy() == c).all()
    assert mm.turned((2, 2, 2), s, s)
    monkeypatch.setattr(mm, "route", lambda *more: pytest.fail("similarities were dealt"))
    assert (mm.multiply(s, s, 8).to_numpy() == c @ c).all()
    sums = mm.folded(s, s, (2, 2, 2), mm.to_row_sums, mm.ROW_SUMS).groupBy("i").agg(F.sum("v"), F.sum("cells")).collect()
    assert sorted(map(tuple, sums)) == [(i, r.sum(), np.count_nonzero(r)) for i, r in enumerate(c @ c)]


@pytest.mark.parametrize("values", ["long", "double"])
def test_many_coordinates_pass_in_strips(spark, monkeypatch, values):
    monkeypatch.setattr(mm, "SPARSE_CELLS", 60)
    monkeypatch.setattr(mm, "HELD_CELLS", 90)
    monkeypatch.setattr(mm, "is_sparse", lambda a, b: True)
    monkeypatch.setattr(mm, "by_whole_rows", lambda *more: None)
    rng = np.random.default_rng(7)
    x = rng.integers(-300, 300, (61, 7)) * (rng.random((61, 7)) < 0.7)
    y = rng.integers(-9, 10, (7, 90)) * (rng.random((7, 90)) < 0.7)
    x[:16], y[:, 30:45] = 0, 0  # leaves without rows, strips without cells
    a, b = (MatrixFrame(f.cells.withColumn("v", F.col("v").cast(values)), f.rows, f.cols, stored=int((z != 0).sum())) for z in (x, y) for f in [_frame(spark, z)])
    pm, pn, strips = mm.by_strips((2, 2, 2), a, b)
    assert pm > 2 and strips > 1
    monkeypatch.setattr(mm, "sum_partials", None)  # no partial sum travels
    cells = mm.fused(a, b, (2, 2, 2))
    assert cells.schema["v"].dataType.typeName() == values and cells.count() == cells.select("i", "j").distinct().count()
    assert (MatrixFrame(cells, 61, 90).to_numpy() == x @ y).all()
