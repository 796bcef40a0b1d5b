"""The experiments' workloads on the given tables, and a query for every operator."""

from ..registry import Registry
from . import costs, products, streams, surroundings, timing

REGISTRY = Registry()
for _part in (products, costs, surroundings, streams, timing):
    for _name, _query in _part.REGISTRY.queries.items():
        REGISTRY.add(_name, _query, _part.REGISTRY.oracles.get(_name))
