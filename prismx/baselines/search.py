"""Search over comparators' grids, by the words that a worker receives."""

from __future__ import annotations

from ..plans.recursion import Shape


def grid_words(shape: Shape, pm: int, pk: int, pn: int) -> float:
    m, k, n = shape.m, shape.k, shape.n
    return m * k / (pm * pk) * (1 - 1 / pn) + k * n / (pk * pn) * (1 - 1 / pm) + m * n / (pm * pn) * (1 - 1 / pk)


def candidates(shape: Shape, workers: int, least_side: int = 1) -> list[tuple[float, str, int, int]]:
    """``(words, matrix in place, rows, columns)`` of all panel grids with sides of ``least_side`` or more."""
    out = []
    for pr in range(1, workers + 1):
        pc = workers // pr
        if workers % pr or min(pr, pc) < least_side:
            continue
        for name, grid in (("C", (pr, 1, pc)), ("A", (pr, pc, 1)), ("B", (1, pr, pc))):
            out.append((grid_words(shape, *grid), name, pr, pc))
    return out


def best_work_grid(shape: Shape, workers: int) -> tuple[float, int, int, int]:
    """``(words, pm, pk, pn)`` of the best of all three-dimensional grids."""
    options = [(pm, pk, workers // pm // pk) for pm in range(1, workers + 1) if workers % pm == 0 for pk in range(1, workers // pm + 1) if workers // pm % pk == 0]
    return min((grid_words(shape, *g), *g) for g in options)
