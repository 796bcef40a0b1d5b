"""Connected components by contraction: hook on the smallest neighbour, jump, relabel, repeat.

Every step is a join or a map-side combined minimum on narrow rows; a node of huge degree is
one row of the parent table, so only its edges (which AQE can split) meet in one place.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import staged


def _jump(parents: DataFrame) -> DataFrame:
    """Parent of the parent, where it has one."""
    up = parents.select(F.col("node").alias("via"), F.col("root").alias("above"))
    return parents.join(up, parents.root == up.via, "left").select("node", F.coalesce("above", "root").alias("root"))


def connected_components(edges: DataFrame, a: str, b: str) -> DataFrame:
    """``(node, root)`` for every node that has an edge and isn't the smallest of its component.

    ``root`` is the smallest node of the component; nodes missing from the result are their own
    root. Null ends and loops are no edges. Rounds are logarithmic in the number of nodes,
    since each round removes every node that has a smaller neighbour.
    """
    kind = edges.schema[a].dataType
    left = edges.select(F.least(a, b).alias("lo"), F.greatest(a, b).alias("hi")).where(F.col(a).isNotNull() & F.col(b).isNotNull()).where("lo < hi").distinct()
    left = staged(left, "edges")
    rounds: list[DataFrame] = []
    while not left.isEmpty():
        parents = staged(left.groupBy("hi").agg(F.min("lo").alias("root")).withColumnRenamed("hi", "node"), "parents")
        while True:
            parents = staged(_jump(_jump(parents)), "jumped")
            if parents.join(parents.select(F.col("node").alias("root")), "root", "left_semi").isEmpty():
                break
        rounds.append(parents)
        for end in ("lo", "hi"):
            to = parents.select(F.col("node").alias(end), F.col("root").alias("to"))
            left = left.join(to, end, "left").withColumn(end, F.coalesce("to", end)).drop("to")
        left = staged(left.select(F.least("lo", "hi").alias("lo"), F.greatest("lo", "hi").alias("hi")).where("lo < hi").distinct(), "edges")
    if not rounds:
        return edges.sparkSession.createDataFrame([], f"node {kind.simpleString()}, root {kind.simpleString()}")
    found = rounds[-1]
    for parents in reversed(rounds[:-1]):
        found = _jump_by(parents, found).unionByName(found)
    return found


def _jump_by(parents: DataFrame, later: DataFrame) -> DataFrame:
    up = later.select(F.col("node").alias("via"), F.col("root").alias("above"))
    return parents.join(up, parents.root == up.via, "left").select("node", F.coalesce("above", "root").alias("root"))
