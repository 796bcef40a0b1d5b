"""Split plans: which dimension is cut at each level, by what factor, and whether pieces run at once.

A plan works on a shape m x k x n and P workers. A breadth step gives each piece its own share of
the workers; a depth step lets all workers do the pieces one after the other. Only numbers are
handled here, on the driver; a plan has as many steps as P has prime factors, plus depth steps.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field
from itertools import combinations
from math import prod

#: Which matrix a breadth step along a dimension moves.
MOVES = {"n": "A", "m": "B", "k": "C"}
#: Equal dimensions are cut in this order.
PRECEDENCE = "nmk"


class MemoryTooSmall(ValueError):
    """The inputs and the output alone don't fit the workers' memory."""


@dataclass(frozen=True)
class Shape:
    """Rows of A, the inner dimension, and columns of B."""

    m: float
    k: float
    n: float

    def __post_init__(self) -> None:
        if min(self.m, self.k, self.n) <= 0:
            raise ValueError("dimensions must be positive")

    def ordered(self) -> tuple[float, float, float]:
        return tuple(sorted((self.m, self.k, self.n)))

    def faces(self) -> dict[str, float]:
        return {"A": self.m * self.k, "B": self.k * self.n, "C": self.m * self.n}

    def largest(self) -> str:
        return max(PRECEDENCE, key=lambda d: (getattr(self, d), -PRECEDENCE.index(d)))

    def cut(self, dim: str, factor: int) -> Shape:
        return Shape(**{d: getattr(self, d) / (factor if d == dim else 1) for d in "mkn"})


@dataclass(frozen=True)
class Step:
    kind: str  # B: pieces at once; D: pieces in turn
    dim: str
    factor: int


@dataclass(frozen=True)
class SplitPlan:
    """Steps in order, from the whole problem to the leaves."""

    shape: Shape
    workers: int
    steps: tuple[Step, ...] = field(default=())

    @property
    def path(self) -> str:
        """A letter per step: lower case for breadth, upper for depth."""
        return "".join(s.dim if s.kind == "B" else s.dim.upper() for s in self.steps)

    def parts(self, dim: str, kind: str = "B") -> int:
        return prod(s.factor for s in self.steps if s.dim == dim and s.kind == kind)

    @property
    def grid(self) -> tuple[int, int, int]:
        """Pieces along m, k and n that run at once."""
        return self.parts("m"), self.parts("k"), self.parts("n")

    @property
    def rounds(self) -> int:
        return prod(s.factor for s in self.steps if s.kind == "D")

    def ledger(self) -> list[dict]:
        """A row per step: shape and workers before it, and what a worker receives in it in total."""
        out, shape, p, turns = [], self.shape, self.workers, 1
        for number, s in enumerate(self.steps):
            row = {"step": number, "kind": s.kind, "dim": s.dim, "factor": s.factor, "m": shape.m, "k": shape.k, "n": shape.n, "p": p}
            if s.kind == "B":
                once = (s.factor - 1) * shape.faces()[MOVES[s.dim]] / p
                row |= {"words": once * turns, "messages": (s.factor - 1) * turns, "mem_words": once}
                p //= s.factor
            else:
                row |= {"words": 0.0, "messages": 0, "mem_words": 0.0}
                turns *= s.factor
            row["flops"] = 2.0 * self.shape.m * self.shape.k * self.shape.n / self.workers
            out.append(row)
            shape = shape.cut(s.dim, s.factor)
        return out

    @property
    def words(self) -> float:
        """Words that each worker receives over the whole run."""
        return sum(r["words"] for r in self.ledger())

    @property
    def messages(self) -> int:
        return sum(r["messages"] for r in self.ledger())

    @property
    def peak(self) -> float:
        """Words that a worker holds: its share of the matrices and what one way to a leaf brings."""
        return sum(self.shape.faces().values()) / self.workers + sum(r["mem_words"] for r in self.ledger())


def factorize(p: int) -> list[int]:
    """Prime factors, largest first."""
    out, d = [], 2
    while p > 1:
        while p % d == 0:
            out.append(d)
            p //= d
        d += 1 if d == 2 else 2
        if d * d > p > 1:
            d = p
    return sorted(out, reverse=True)


Chooser = Callable[[Shape, int], str]


def _follow(shape: Shape, workers: int, kinds: Sequence[tuple[str, int]], order: str | Sequence[str] | Chooser) -> SplitPlan:
    steps, now = [], shape
    for number, (kind, factor) in enumerate(kinds):
        if callable(order):
            dim = order(now, number)
        elif order == "largest":
            dim = now.largest()
        else:
            dim = order[number] if number < len(order) else now.largest()
        steps.append(Step(kind, dim, factor))
        now = now.cut(dim, factor)
    return SplitPlan(shape, workers, tuple(steps))


def build_plan(m: float, k: float, n: float, workers: int, memory: float | None = None, factors: int | Sequence[int] | None = None, order: str | Sequence[str] | Chooser = "largest", extra_depth: int = 0, placement: str = "search") -> SplitPlan:
    """The plan for a shape and a number of workers.

    ``factors`` lists the breadth factors (their product is P) or gives one to be used as often as
    it divides P, with prime factors for the rest. ``order`` is "largest", a list of dimensions or
    a function of shape and step. With ``memory`` (words per worker), the fewest depth steps are
    added that bring the peak below it, placed where the words are least ("search"), all in front
    ("first"), or each where it lowers the peak most ("greedy"). ``extra_depth`` halves leaves further.
    """
    shape = Shape(m, k, n)
    if factors is None or isinstance(factors, int):
        base, rest, left = factors or 2, [], workers
        while base > 1 and left % base == 0:
            rest.append(base)
            left //= base
        factors = factorize(left) + rest
    if prod(factors) != workers:
        raise ValueError("the factors' product must be the number of workers")
    breadth = [("B", f) for f in factors]
    plan = _follow(shape, workers, breadth, order)
    if memory is not None and plan.peak > memory:
        least = sum(shape.faces().values()) / workers
        if least > memory:
            raise MemoryTooSmall(f"the matrices take {least:g} words of a worker, {memory:g} are there")
        plan = _limited(shape, workers, breadth, order, memory, placement)
    if extra_depth:
        plan = SplitPlan(shape, workers, plan.steps + tail(plan, extra_depth))
    return plan


def tail(plan: SplitPlan, depth: int) -> tuple[Step, ...]:
    """Depth steps that halve the leaves of a plan where they are longest."""
    now = plan.shape
    for s in plan.steps:
        now = now.cut(s.dim, s.factor)
    steps = []
    for _ in range(depth):
        steps.append(Step("D", now.largest(), 2))
        now = now.cut(now.largest(), 2)
    return tuple(steps)


def _limited(shape: Shape, workers: int, breadth: list[tuple[str, int]], order, memory: float, placement: str) -> SplitPlan:
    for d in range(1, 64):
        if placement == "first":
            options = [[("D", 2)] * d + breadth]
        elif placement == "greedy" or _choices(len(breadth) + d, d) > 1_000_000:
            options = [_greedy(shape, workers, breadth, order, d)]
        else:
            options = []
            for spots in combinations(range(len(breadth) + d), d):
                kinds, rest = [], iter(breadth)
                for at in range(len(breadth) + d):
                    kinds.append(("D", 2) if at in spots else next(rest))
                options.append(kinds)
        plans = [p for p in (_follow(shape, workers, kinds, order) for kinds in options) if p.peak <= memory]
        if plans:
            return min(plans, key=lambda p: p.words)
    raise MemoryTooSmall("no number of depth steps is enough")


def _choices(n: int, d: int) -> int:
    return prod(range(n - d + 1, n + 1)) // prod(range(1, d + 1))


def _greedy(shape: Shape, workers: int, breadth: list[tuple[str, int]], order, depth: int) -> list[tuple[str, int]]:
    kinds = list(breadth)
    for _ in range(depth):
        options = [kinds[:at] + [("D", 2)] + kinds[at:] for at in range(len(kinds) + 1)]
        kinds = min(options, key=lambda o: ((p := _follow(shape, workers, o, order)).peak, p.words))
    return kinds


def leaf_rows(plan: SplitPlan) -> list[tuple]:
    """``(leaf, am, ak, an, m_lo, m_hi, k_lo, k_hi, n_lo, n_hi)`` of all leaves that run at once."""
    pm, pk, pn = plan.grid
    m, k, n = (int(d) for d in (plan.shape.m, plan.shape.k, plan.shape.n))
    return [
        ((am * pk + ak) * pn + an, am, ak, an, m * am // pm, m * (am + 1) // pm, k * ak // pk, k * (ak + 1) // pk, n * an // pn, n * (an + 1) // pn)
        for am in range(pm)
        for ak in range(pk)
        for an in range(pn)
    ]


LEAF_SCHEMA = "leaf long, am int, ak int, an int, m_lo long, m_hi long, k_lo long, k_hi long, n_lo long, n_hi long"
STEP_SCHEMA = "step int, kind string, dim string, factor int, m double, k double, n double, p long, words double, messages long, mem_words double, flops double"


def step_rows(plan: SplitPlan) -> list[tuple]:
    names = [c.split()[0] for c in STEP_SCHEMA.split(", ")]
    return [tuple(float(r[c]) if c in ("m", "k", "n", "words", "mem_words", "flops") else r[c] for c in names) for r in plan.ledger()]
