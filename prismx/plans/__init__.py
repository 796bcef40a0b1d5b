"""Planning: split plans, their cost ledgers, lower bounds and the leaves they end in."""

from .recursion import MemoryTooSmall, Shape, SplitPlan, Step, build_plan, factorize
