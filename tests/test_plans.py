"""Plans, ledgers and bounds: goldens, invariants and edge cases."""

import itertools
import random

import pytest

from prismx.baselines.search import best_work_grid
from prismx.operators.cache import misses
from prismx.plans.recursion import MemoryTooSmall, Shape, build_plan, factorize, leaf_rows
from prismx.plans.search import factor_lists, search_plans


@pytest.mark.parametrize(
    ("m", "k", "n", "p", "path", "words", "messages"),
    [(64, 2000, 64, 8, "kkk", 3584, 3), (192, 15000, 192, 64, "kkkkkk", 36288, 6), (2000, 64, 2000, 64, "nmnmnm", 28000, 6), (500, 500, 500, 8, "nmk", 93750, 3), (1500, 2000, 1500, 8, "knm", 1031250, 3), (6144, 6144, 6144, 64, "nmknmk", 5308416, 6)],
)
def test_ledger_goldens(m, k, n, p, path, words, messages):
    plan = build_plan(m, k, n, p)
    assert (plan.path, plan.words, plan.messages) == (path, words, messages)


@pytest.mark.parametrize(
    ("shape", "p", "share", "path", "rounds", "words"),
    [
        ((500, 500, 500), 8, 0.9, "Nmkn", 2, 125000), ((500, 500, 500), 8, 0.75, "NmkNm", 4, 125000), ((500, 500, 500), 8, 0.66, "NMkNmk", 8, 156250), ((500, 500, 500), 8, 0.6, "NMKNmkn", 16, 250000),
        ((1500, 2000, 1500), 8, 0.9, "kNmk", 2, 1218750), ((1500, 2000, 1500), 8, 0.75, "KNmkn", 4, 1687500), ((6144, 6144, 6144), 64, 0.9, "nmkNmkn", 2, 6488064), ((6144, 6144, 6144), 64, 0.66, "NmkNmknm", 4, 8257536),
    ],
)
def test_memory_goldens(shape, p, share, path, rounds, words):
    free = build_plan(*shape, p)
    plan = build_plan(*shape, p, memory=share * free.peak)
    assert (plan.path, plan.rounds, plan.words) == (path, rounds, words) and plan.peak <= share * free.peak


def test_eight_workers_by_aspect_ratio():
    assert build_plan(64, 4096, 64, 8).grid == (1, 8, 1)
    assert build_plan(512, 64, 512, 8).grid == (2, 1, 4)
    assert build_plan(256, 256, 256, 8).grid == (2, 2, 2)


def test_ratio_to_the_bound_and_to_the_best_grid():
    rng = random.Random(1)
    for _ in range(2000):
        m, k, n = (2 ** rng.uniform(5, 20) for _ in range(3))
        p = 2 ** rng.randint(1, 14)
        d1, d2, d3 = sorted((m, k, n))
        bound = d1 * d2 if p <= d3 / d2 else (d1 * d1 * d2 * d3 / p) ** 0.5 if p <= d2 * d3 / d1**2 else (d1 * d2 * d3 / p) ** (2 / 3)
        assert build_plan(m, k, n, p).words <= 3.1 * bound
    for _ in range(60):
        m, k, n = (2 ** rng.randint(5, 14) for _ in range(3))
        p = 2 ** rng.randint(1, 6)
        assert build_plan(m, k, n, p).words == pytest.approx(best_work_grid(Shape(m, k, n), p)[0])


def test_order_of_dimensions_does_not_matter():
    rng = random.Random(2)
    for _ in range(200):
        dims, p = [2 ** rng.randint(5, 16) for _ in range(3)], 2 ** rng.randint(1, 10)
        assert len({build_plan(*order, p).words for order in itertools.permutations(dims)}) == 1


def test_memory_lowers_the_peak_and_raises_words():
    free = build_plan(1000, 1000, 1000, 8)
    words = [build_plan(1000, 1000, 1000, 8, memory=share * free.peak).words for share in (1, 0.9, 0.8, 0.7, 0.6)]
    assert words == sorted(words)
    for placement in ("first", "greedy"):
        plan = build_plan(1000, 1000, 1000, 8, memory=0.8 * free.peak, placement=placement)
        assert plan.peak <= 0.8 * free.peak and plan.words >= words[2]
    with pytest.raises(MemoryTooSmall):
        build_plan(1000, 1000, 1000, 8, memory=1000)


def test_factors_and_orders():
    assert factorize(360) == [5, 3, 3, 2, 2, 2] and factorize(1) == [] and factorize(97) == [97]
    assert build_plan(6144, 6144, 6144, 64, factors=[8, 8]).messages == 14
    assert build_plan(100, 100, 100, 36, factors=6).grid != (1, 1, 1)
    assert build_plan(8, 8, 8, 8, order=["k", "k", "m"]).path == "kkm"
    assert build_plan(8, 8, 8, 4, order=lambda shape, step: "n").path == "nn"
    with pytest.raises(ValueError):
        build_plan(8, 8, 8, 8, factors=[3])


@pytest.mark.parametrize(("m", "k", "n", "p"), [(7, 5, 3, 4), (1, 1, 1, 1), (100, 1, 3, 6), (13, 17, 19, 7), (2, 2, 2, 8)])
def test_leaves_partition_the_prism(m, k, n, p):
    rows = leaf_rows(build_plan(m, k, n, p))
    assert sum((r[5] - r[4]) * (r[7] - r[6]) * (r[9] - r[8]) for r in rows) == m * k * n and len({r[0] for r in rows}) == p
    for lo, hi in ((4, 5), (6, 7), (8, 9)):
        sizes = {r[hi] - r[lo] for r in rows}
        assert max(sizes) - min(sizes) <= 1


def test_recursion_misses_less_than_rows():
    assert misses(16, 128, 16, 48, "recursive") * 2 < misses(16, 128, 16, 48, "naive")


def test_search_over_factors_and_orders():
    assert sorted(factor_lists(12)) == [[2, 2, 3], [2, 3, 2], [2, 6], [3, 2, 2], [3, 4], [4, 3], [6, 2], [12]] and list(factor_lists(1)) == [[]]
    for shape in ((6144, 6144, 6144), (64, 2000, 64), (2000, 64, 2000)):
        best = search_plans(*shape, 16)[0]
        assert best.words <= build_plan(*shape, 16).words and best.workers == 16
    with pytest.raises(ValueError):
        search_plans(8, 8, 8, 2**20)
