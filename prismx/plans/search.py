"""Search over factors and orders: every list of factors of P, with every dimension cut at each step."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import product

from .recursion import SplitPlan, build_plan


def factor_lists(workers: int) -> Iterator[list[int]]:
    """All ordered lists of factors of at least two whose product is ``workers``."""
    if workers == 1:
        yield []
    for f in range(2, workers + 1):
        if workers % f == 0:
            for rest in factor_lists(workers // f):
                yield [f, *rest]


def search_plans(m: float, k: float, n: float, workers: int, top: int = 1, most: int = 1_000_000) -> list[SplitPlan]:
    """The plans of the fewest words, then messages, among all factor lists and orders.

    Costs are numbers, so this is quick; ``most`` bounds the plans that are priced.
    """
    lists = list(factor_lists(workers))
    if sum(3 ** len(f) for f in lists) > most:
        raise ValueError("too many plans; give the factors")
    plans = (build_plan(m, k, n, workers, factors=f, order=list(order)) for f in lists for order in product("kmn", repeat=len(f)))
    return sorted(plans, key=lambda p: (p.words, p.messages, "x".join(str(s.factor) for s in p.steps), p.path))[:top]
