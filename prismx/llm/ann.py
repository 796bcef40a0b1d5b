"""Approximate nearest neighbours by inner product: NN-descent builds a graph, greedy search walks it.

Equal vectors are one node that knows its smallest ids. The graph starts from blocks of random
projections and of chance, which leave no node alone, and is refined by rounds in which the
neighbours of a node are compared with each other (a join of neighbours of neighbours, around the
node between them), until a round changes few edges. A query is a row of the index, so its search
starts at its own node; each round expands the best unexpanded nodes of its list, until none is
left in it. Lists grow with the logarithm of the nodes. Every row is indexed, tables of every size
take the same way, and scores are exact.

Cases: vectors that are null, zero, or hold null or non-finite components take no part, nor do
those whose length isn't the most common one; equal scores go to the smaller id; a repeated row
is another candidate with the same id; with fewer candidates than asked for, all that the graph
reaches are given; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import count as count_from
from math import ceil, log2

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import slices, staged, table

NEIGHBOURS = 24
#: Neighbours and backward neighbours of a node that are compared in a round.
JOINED = 20
#: Best backward neighbours that a search may walk to.
BACKWARD = 24
TABLES = 6
#: Nodes of a block that are compared with each other at first, and of a block of chance.
CHUNK_ROWS = 1024
CHANCE_ROWS = 32
#: Rounds end when less than this share of edges is new.
STILL = 0.05
#: Nodes that a search remembers and must have expanded at its end, per doubling of the nodes; it expands a quarter a round.
LIST_PER_BIT = 18
SEED = 7


def usable(vectors: DataFrame, ident: str, vector: str) -> DataFrame:
    """``(vec_id, vec)`` of the rows that take part."""
    vec = F.col(vector)
    ok = vec.isNotNull() & (F.size(vec) > 0) & F.forall(vec, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(vec, lambda x: x != 0)
    rows = vectors.where(ok & F.col(ident).isNotNull()).select(F.col(ident).cast("long").alias("vec_id"), vec.alias("vec"))
    common = rows.groupBy(F.size("vec").alias("n")).agg(F.count("*").alias("rows")).orderBy(F.desc("rows"), "n").first()
    return rows.where(F.size("vec") == (common.n if common else 0))


def _kind(vec_type: str) -> str:
    """How vectors are packed: single precision stays so, and is widened where products are made."""
    return "<f8" if "double" in vec_type else "<f4"


def _matrix(column: pa.Array, kind: str) -> np.ndarray:
    """Packed vectors as rows."""
    return np.frombuffer(b"".join(column.to_pylist()), kind).reshape(len(column), -1)


def nodes_of(rows: DataFrame, most: int) -> tuple[DataFrame, DataFrame]:
    """``(node, vec)`` of each distinct vector, packed, and ``(node, vec_id)`` of its ``most`` smallest ids.

    More ids of a node can't be among the best ``most``, since they tie with those.
    """
    keyed = rows.select("vec_id", F.xxhash64("vec").alias("node"), "vec")
    kind = _kind(rows.schema["vec"].simpleString())

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 1024):
            flat = batch.column(1).flatten().to_numpy(zero_copy_only=False).astype(kind).reshape(batch.num_rows, -1)
            yield pa.record_batch({"node": batch.column(0), "vec": pa.array([v.tobytes() for v in flat], pa.binary())})

    nodes = staged(keyed.dropDuplicates(["node"]).select("node", "vec").mapInArrow(pack, "node long, vec binary"), "nodes")
    rank = F.row_number().over(Window.partitionBy("node").orderBy("vec_id"))
    members = staged(keyed.select("node", "vec_id", rank.alias("r")).where(F.col("r") <= most).select("node", "vec_id"), "members")
    return nodes, members


def best(edges: DataFrame, source: str, target: str, most: int) -> DataFrame:
    """The ``most`` best targets of each source; Spark cuts before the exchange as well."""
    rank = F.row_number().over(Window.partitionBy(source).orderBy(F.desc("score"), target))
    return edges.withColumn("r", rank).where(F.col("r") <= most).drop("r")


def _groups(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[pa.Table]:
    """Runs of rows with equal first ``keys`` columns, from sorted rows; runs are short."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in slices(batches, 4096):
        columns = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(keys)]
        change = np.zeros(batch.num_rows, bool)
        for c in columns:
            change[1:] |= c[1:] != c[:-1]
        starts = [0, *np.flatnonzero(change).tolist(), batch.num_rows]
        for a, b in zip(starts, starts[1:], strict=False):
            now = tuple(c[a] for c in columns)
            if held and now != last:
                yield pa.Table.from_batches(held)
                held = []
            held.append(batch.slice(a, b - a))
            last = now
    if held:
        yield pa.Table.from_batches(held)


def first_graph(nodes: DataFrame, count: int, width: int, kind: str, k: int) -> DataFrame:
    """``(a, b, score)`` of the best ``k`` of each node inside its blocks of TABLES random projections.

    A block holds nodes on the same sides of random hyperplanes; large ones are cut by hash. One
    more table deals nodes by hash alone, so that none is left without neighbours.
    """
    bits = max(0, ceil(log2(max(1, count / CHUNK_ROWS))))
    planes = np.random.default_rng(SEED).standard_normal((TABLES, bits, width))

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 1024):
            v = _matrix(batch.column(1), kind).astype("<f8")
            small = [x.tobytes() for x in v.astype("<f2")]
            for t in range(TABLES):
                side = ((v @ planes[t].T > 0) @ (1 << np.arange(bits, dtype=np.int64))).astype(np.int64)
                yield pa.record_batch({"spot": pa.array(side * (TABLES + 1) + t), "node": batch.column(0), "small": pa.array(small, pa.binary())})
            dealt = (batch.column(0).to_numpy().view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(20)) % np.uint64(chance)
            yield pa.record_batch({"spot": pa.array(dealt.astype(np.int64) * (TABLES + 1) + TABLES), "node": batch.column(0), "small": pa.array(small, pa.binary())})

    chance = max(1, count // CHANCE_ROWS)
    signed = nodes.mapInArrow(sign, "spot long, node long, small binary")
    sizes = signed.groupBy("spot").agg(F.ceil(F.count("*") / CHUNK_ROWS).alias("parts"))  # a few rows per CHUNK_ROWS nodes
    cut = signed.join(sizes, "spot").select("spot", F.pmod(F.xxhash64("node", "spot"), F.col("parts")).alias("part"), "node", "small")
    cut = cut.repartition("spot", "part").sortWithinPartitions("spot", "part")

    def near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in _groups(batches, 2):
            v, ids = _matrix(group.column(3), "<f2").astype(np.float32), group.column(2).to_numpy()
            if len(ids) < 2:
                continue
            s = v @ v.T
            np.fill_diagonal(s, -np.inf)
            m = min(k, len(ids) - 1)
            top = np.argpartition(-s, m - 1, axis=1)[:, :m]
            yield pa.record_batch({"a": pa.array(np.repeat(ids, m)), "b": pa.array(ids[top].ravel()), "score": pa.array(np.take_along_axis(s, top, 1).ravel())})

    return best(cut.mapInArrow(near, "a long, b long, score float").dropDuplicates(["a", "b"]), "a", "b", k)


def descend(nodes: DataFrame, graph: DataFrame, kind: str, k: int, joined: int = JOINED) -> DataFrame:
    """One round: around each node, its neighbours (both ways) are compared, and lists improve."""
    ahead = best(graph, "a", "b", joined).select(F.col("a").alias("hub"), F.col("b").alias("node"))
    back = best(graph, "b", "a", joined).select(F.col("b").alias("hub"), F.col("a").alias("node"))
    bars = graph.groupBy("a").agg(F.min("score").alias("bar")).withColumnRenamed("a", "node")

    def shrink(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 1024):
            yield pa.record_batch({"node": batch.column(0), "small": pa.array([x.tobytes() for x in _matrix(batch.column(1), kind).astype("<f2")], pa.binary()), "bar": batch.column(2)})

    small = nodes.join(bars, "node").mapInArrow(shrink, "node long, small binary, bar float")
    around = ahead.unionByName(back).distinct().join(small, "node").select("hub", "node", "small", "bar")
    around = around.repartition("hub").sortWithinPartitions("hub")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b, score, rows = [], [], [], 0
        for group in _groups(batches, 1):
            if group.num_rows < 2:
                continue
            v, ids, bar = _matrix(group.column(2), "<f2").astype(np.float32), group.column(1).to_numpy(), group.column(3).to_numpy()
            s = v @ v.T
            np.fill_diagonal(s, -np.inf)
            x, y = np.nonzero(s > bar[:, None])
            a.append(ids[x])
            b.append(ids[y])
            score.append(s[x, y])
            rows += len(x)
            if rows > 1 << 16:
                yield pa.record_batch({"a": pa.array(np.concatenate(a)), "b": pa.array(np.concatenate(b)), "score": pa.array(np.concatenate(score))})
                a, b, score, rows = [], [], [], 0
        if rows:
            yield pa.record_batch({"a": pa.array(np.concatenate(a)), "b": pa.array(np.concatenate(b)), "score": pa.array(np.concatenate(score))})

    found = around.mapInArrow(compare, "a long, b long, score float")
    return best(graph.unionByName(found).groupBy("a", "b").agg(F.max("score").alias("score")), "a", "b", k)


def build_graph(nodes: DataFrame, count: int, width: int, kind: str) -> DataFrame:
    """``(a, b)`` edges: the best of each node, and the best of those that have it among theirs."""
    k = max(1, min(NEIGHBOURS, count - 1))
    graph, edges = staged(first_graph(nodes, count, width, kind, k), "graph"), count * k
    while True:
        later = staged(descend(nodes, graph, kind, k), "graph")
        new = later.join(graph, ["a", "b"], "left_anti").count()
        graph = later
        if new <= STILL * edges:
            break
    back = best(graph, "b", "a", BACKWARD).select(F.col("b").alias("a"), F.col("a").alias("b"))
    return staged(graph.select("a", "b").unionByName(back).distinct(), "walk")


def search(nodes: DataFrame, graph: DataFrame, queries: DataFrame, kind: str, size: int) -> DataFrame:
    """``(query, node, score)``: for each query node the best ``size`` nodes found, itself among them.

    A round joins the nodes to expand with the graph, and what is met with the vectors; scores are
    inner products in double precision. Only the lists of queries are carried from round to round.
    """
    expand = max(1, size // 4)
    state = nodes.join(queries, nodes.node == queries.query).select("query", "vec", F.array("query").alias("ids"), F.array(F.lit(float("inf"))).alias("scores"), F.array(F.lit(False)).alias("done"))
    state = staged(state, "state")
    schema = state.schema

    def step(lists: pa.Table, met: pa.Table) -> pa.Table:
        if not lists.num_rows:
            return lists
        own, q = lists.column("query")[0].as_py(), np.frombuffer(lists.column("vec")[0].as_buffer(), kind).astype("<f8")
        ids, scores, done = (lists.column(c).combine_chunks().flatten().to_numpy(zero_copy_only=False) for c in ("ids", "scores", "done"))
        if scores[0] == np.inf:
            scores, done = np.array([float(q @ q)]), np.array([True])
        else:
            open_ = np.flatnonzero(~done)
            done = done.copy()
            done[open_[np.lexsort((ids[open_], -scores[open_]))[:expand]]] = True
        if met.num_rows:
            found = met.column("node").to_numpy()
            near = _matrix(met.column("vec"), kind).astype("<f8") @ q
            ids, scores, done = np.concatenate([ids, found]), np.concatenate([scores, near]), np.concatenate([done, np.zeros(len(found), bool)])
        top = np.lexsort((ids, -scores))[:size]
        if own not in ids[top]:
            top = np.append(top, np.flatnonzero(ids == own))
        one = pa.array([0, len(top)], pa.int32())
        kept = [pa.ListArray.from_arrays(one, pa.array(x[top])) for x in (ids, scores, done)]
        return pa.table([lists.column("query"), lists.column("vec"), *kept], schema=lists.schema)

    edges = graph.select(F.col("a").alias("front"), F.col("b").alias("node"))
    for turn in count_from(0):  # each turn expands nodes for good, and lists only improve, so it ends
        listed = F.arrays_zip("ids", "scores", "done")
        if turn == 0:
            front = state.select("query", F.col("query").alias("front"))
        else:
            open_ = F.array_sort(F.transform(F.filter(listed, lambda x: ~x["done"]), lambda x: F.struct((-x["scores"]).alias("far"), x["ids"].alias("id"))))
            front = state.select("query", F.explode(F.slice(open_, 1, expand)).alias("o")).select("query", F.col("o.id").alias("front"))
            if front.isEmpty():
                break
        pairs = front.join(edges, "front").select("query", "node").distinct()
        seen = state.select("query", F.explode("ids").alias("node"))
        met = pairs.join(seen, ["query", "node"], "left_anti").join(nodes, "node").select(F.col("query").alias("asker"), "node", "vec")
        state = staged(state.groupBy("query").cogroup(met.groupBy("asker")).applyInArrow(step, schema), "state")
    return state.select("query", F.explode(F.arrays_zip("ids", "scores")).alias("x")).select("query", F.col("x.ids").alias("node"), F.col("x.scores").alias("score"))


def nearest(vectors: DataFrame, most: int, is_query: F.Column, ident: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """``(query_id, rank, vec_id, score)``: the ``most`` nearest found of each row that is a query."""
    rows = staged(usable(vectors, ident, vector), "vectors")
    nodes, members = nodes_of(rows, most + 1)
    count = nodes.count()
    empty = "query_id long, rank int, vec_id long, score double"
    if not count:
        return vectors.sparkSession.createDataFrame([], empty)
    kind = _kind(rows.schema["vec"].simpleString())
    graph = build_graph(nodes, count, len(nodes.first().vec) // int(kind[2]), kind)
    asked = rows.where(is_query).select(F.col("vec_id").alias("query_id"), F.xxhash64("vec").alias("query"))
    asked = staged(asked, "asked")
    found = search(nodes, graph, asked.select("query").distinct(), kind, most + 1 + ceil(LIST_PER_BIT * log2(count + 1)))
    rank = lambda by: F.row_number().over(Window.partitionBy(by).orderBy(F.desc("score"), "vec_id"))
    wide = found.join(members, "node").select("query", "vec_id", "score").withColumn("r", rank("query")).where(F.col("r") <= most + 1).drop("r")
    wide = wide.groupBy("query").agg(F.array_sort(F.collect_list(F.struct((-F.col("score")).alias("far"), "vec_id"))).alias("best"))
    told = asked.join(wide, "query").select("query_id", F.expr(f"slice(filter(best, x -> x.vec_id <> query_id), 1, {int(most)})").alias("best"))
    return told.select("query_id", F.posexplode("best").alias("at", "x")).select("query_id", (F.col("at") + 1).alias("rank"), F.col("x.vec_id").alias("vec_id"), (-F.col("x.far")).alias("score"))


# -- registered query ---------------------------------------------------------------------------------


def op6_nearest_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 nearest of every vector whose id is divisible by 20, among all vectors."""
    return nearest(table(spark, sf_dir, "embeddings"), 20, F.col("vec_id") % 20 == 0)


QUERIES = {"op6_nearest_vectors": op6_nearest_vectors}
