"""Products of two matrices by a split plan, and the ways to run one.

``fused`` routes packed pieces of A and B to the leaves in one exchange each, multiplies every leaf
slice by slice and adds partial sums in one aggregation. Leaves that a task can't hold are cut
further, those along the inner dimension taken in turn where enough blocks of C run at once;
operands of few cells stay coordinates in their leaves, and give finished rows where the inner
dimension is cheaper to copy than its partial sums are to add, strip by strip where they are many. ``staged`` makes an exchange of one
matrix per breadth step, as the ledger counts them. ``aligned`` (inner dimension largest) and
``broadcast`` (rows largest) never move a large matrix whose rows are whole. ``rounds`` walks a plan
with depth steps: what is routed before a depth step is written once and read by each of its rounds.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.recursion import SplitPlan, build_plan, tail
from .kernels import coordinate_products, prepared, product
from .matrix import FILL_WORDS, MatrixFrame, _kind, whole_runs
from .staging import staged

#: Cells of a packed piece at most.
PACK_CELLS = 1 << 18
#: Words of the two blocks of A and B in a leaf at most; larger leaves are cut further. Their product leaves the task in slices.
LEAF_WORDS = 1 << 22
#: Cells of the product of a leaf at most, so that a failed task repeats little.
LEAF_CELLS = 1 << 27
#: Cells of a block of the product that a task holds while the inner dimension passes in turns.
TURN_CELLS = 1 << 23
#: Cells of the product that a task makes at once.
SLICE_CELLS = 1 << 18
#: Entries of a row of the product that leave a task as one array at most.
RUN_CELLS = 1 << 12
#: Stored cells of A and B in a leaf of coordinates at most.
SPARSE_CELLS = 1 << 20
#: Stored cells of A that a leaf holds at most while strips of B's columns pass.
HELD_CELLS = 1 << 23
#: Coordinates pay where at most one in so many multiplications has both factors.
SPARSE_SHARE = 256
#: Words of a matrix that may be broadcast.
BROADCAST_WORDS = 1 << 24
#: A product is made again in leaves where its inner dimension is shorter than its sides by this factor at least.
THIN_SHARE = 4


_SPARK = {"<i8": "long", "<f4": "float", "<f8": "double"}


def _digit(index: str, size: int, parts: int):
    """The part that an index falls in, for cuts at ``size * a // parts``."""
    return F.floor(((F.col(index) + 1) * parts - 1) / F.lit(size)).cast("int") if parts > 1 else F.lit(0)


def _common(a: MatrixFrame, b: MatrixFrame) -> tuple[str, str]:
    """One kind for both: integers with integers, single with single precision, double for all else."""
    kinds = {_kind(a.cells), _kind(b.cells)}
    return kinds.pop() if len(kinds) == 1 else ("double", "<f8")


def _index_kind(*sizes: int) -> str:
    return "<i4" if max(sizes) < 2**31 else "<i8"


def _narrowed(v: np.ndarray) -> np.ndarray:
    """Integers in the fewest bytes that hold them; their number and length tell which."""
    if v.dtype.kind != "i" or not len(v):
        return v
    lo, hi = v.min(), v.max()
    return v.astype(next(t for t in ("<i1", "<i2", "<i4", "<i8") if np.iinfo(t).min <= lo and hi <= np.iinfo(t).max))


def _values(v: bytes, count: int, kind: str) -> np.ndarray:
    return np.frombuffer(v, f"<i{len(v) // count}" if kind == "<i8" else kind)


def _unpacked(i: bytes, j: bytes, v: bytes, index: str, kind: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Coordinates of a packed piece; a dense one has its first row and size in ``i`` and its first column in ``j``."""
    i, j = np.frombuffer(i, index), np.frombuffer(j, index)
    if len(i) != len(j):
        (top, rows, cols), left = i, j[0]
        x = _values(v, int(rows) * int(cols), kind).reshape(rows, cols)
        p, q = np.nonzero(x)
        return p + top, q + left, x[p, q]
    return i, j, _values(v, len(i), kind)


def pack(cells: DataFrame, kind: str, digits: tuple, index: str = "<i8") -> DataFrame:
    """``(d1, d2, i, j, v)`` with cells of a task that share digits packed into binary columns."""
    rows = cells.select(digits[0].alias("d1"), digits[1].alias("d2"), F.col("i").cast("long"), F.col("j").cast("long"), F.col("v").cast(_SPARK[kind]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            held.append([batch.column(c).to_numpy(zero_copy_only=False) for c in range(5)])
            size += batch.num_rows
            if size >= PACK_CELLS:
                yield from _packed(held, kind, index)
                held, size = [], 0
        if size:
            yield from _packed(held, kind, index)

    return rows.mapInArrow(run, "d1 int, d2 int, i binary, j binary, v binary")


def _packed(held: list, kind: str, index: str) -> Iterator[pa.RecordBatch]:
    d1, d2, i, j, v = (np.concatenate(c) for c in zip(*held, strict=True))
    order = np.lexsort((d2, d1))
    d1, d2 = d1[order], d2[order]
    starts = np.flatnonzero(np.concatenate([[True], (d1[1:] != d1[:-1]) | (d2[1:] != d2[:-1])]))
    ends = [*starts[1:].tolist(), len(d1)]
    cut = lambda x, t: pa.array([_narrowed(x[order[a:b]].astype(t)).tobytes() if x is v else x[order[a:b]].astype(t).tobytes() for a, b in zip(starts, ends, strict=True)], pa.binary())
    yield pa.record_batch({"d1": pa.array(d1[starts]), "d2": pa.array(d2[starts]), "i": cut(i, index), "j": cut(j, index), "v": cut(v, kind)})


#: Dense blocks of a matrix: first row and column, size, and values in the fewest bytes.
BLOCKS = "i long, j long, rows int, cols int, v binary"


def to_block(block: np.ndarray, lo: tuple[int, int]) -> pa.RecordBatch:
    """A fold: a block of the product as it is."""
    m, n = block.shape
    return pa.record_batch({"i": pa.array([lo[0]], pa.int64()), "j": pa.array([lo[1]], pa.int64()), "rows": pa.array([m], pa.int32()), "cols": pa.array([n], pa.int32()), "v": pa.array([_narrowed(block).tobytes()], pa.binary())})


def product_in_blocks(a: MatrixFrame, b: MatrixFrame, workers: int, name: str) -> MatrixFrame:
    """The product as dense blocks; a product with it takes the blocks, with no row per cell.

    They are written once. Where the inner dimension is short, making a block again takes less than
    writing it and copying it to leaves, so nothing is written and the factors are kept beside.
    """
    spark_kind, kind = _common(a, b)
    thin = a.cols * THIN_SHARE <= min(a.rows, b.cols) and a.rows * a.cols + b.rows * b.cols <= BROADCAST_WORDS
    blocks = folded(a, b, build_plan(a.rows, a.cols, b.cols, workers).grid, to_block, BLOCKS)
    blocks = blocks if thin else staged(blocks, name)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for i, j, x in _read_blocks(batches, kind):
            yield _to_runs(0, x.astype(kind), (i, j))

    return MatrixFrame(_from_runs(blocks.mapInArrow(run, f"i long, j long, x array<{spark_kind}>")), a.rows, b.cols, blocks=blocks, factors=(a, b) if thin else None)


def _gathered_whole(x: MatrixFrame, kind: str) -> np.ndarray:
    """A matrix of at most ``BROADCAST_WORDS`` on the driver, from packed pieces and in the fewest bytes."""
    index, out = _index_kind(x.rows, x.cols), np.zeros((x.rows, x.cols), kind)
    for piece in _pieces(x, kind, 1, 1, index).select("i", "j", "v").toLocalIterator():
        _fill(out, tuple(map(bytes, piece)), index, kind, (0, 0))
    return _narrowed(out.ravel()).reshape(out.shape)


def _read_blocks(batches: Iterator[pa.RecordBatch], kind: str) -> Iterator[tuple[int, int, np.ndarray]]:
    for batch in batches:
        for at in range(batch.num_rows):
            i, j, rows, cols, v = (c[at].as_py() for c in batch.columns)
            if rows and cols:
                yield i, j, _values(v, rows * cols, kind).reshape(rows, cols)


def _pieces(x: MatrixFrame, kind: str, p1: int, p2: int, index: str) -> DataFrame:
    """``(d1, d2, i, j, v)`` of a matrix cut into p1 x p2 parts: packed cells, or what the cuts leave of its dense blocks."""
    if x.blocks is None or _kind(x.cells)[1] != kind:
        return pack(x.cells, kind, (_digit("i", x.rows, p1), _digit("j", x.cols, p2)), index)
    m, n = x.rows, x.cols

    def spans(lo: int, size: int, whole: int, parts: int) -> list[tuple[int, int, int]]:
        first, last = (((at + 1) * parts - 1) // whole for at in (lo, lo + size - 1))
        return [(d, max(lo, whole * d // parts), min(lo + size, whole * (d + 1) // parts)) for d in range(first, last + 1)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for i, j, block in _read_blocks(batches, kind):
            for d1, top, bottom in spans(i, block.shape[0], m, p1):
                for d2, left, right in spans(j, block.shape[1], n, p2):
                    if top < bottom and left < right:
                        size = np.array([top, bottom - top, right - left], index), np.array([left], index)
                        v = _narrowed(block[top - i : bottom - i, left - j : right - j].astype(kind))
                        yield pa.record_batch({"d1": pa.array([d1], pa.int32()), "d2": pa.array([d2], pa.int32())} | {c: pa.array([y.tobytes()], pa.binary()) for c, y in zip("ijv", (*size, v), strict=True)})

    return x.blocks.mapInArrow(run, "d1 int, d2 int, i binary, j binary, v binary")


def route(a: MatrixFrame, b: MatrixFrame, grid: tuple[int, int, int], kind: str) -> tuple[DataFrame, DataFrame]:
    """Packed pieces of A and B with the leaf each copy goes to; copies are made of packed pieces."""
    pm, pk, pn = grid
    index = _index_kind(a.rows, a.cols, b.cols)
    pa_, pb = _pieces(a, kind, pm, pk, index), _pieces(b, kind, pk, pn, index)
    leaf = lambda am, ak, an: ((am * pk + ak) * pn + an).cast("int")
    x = F.explode(F.sequence(F.lit(0), F.lit(pn - 1)))
    y = F.explode(F.sequence(F.lit(0), F.lit(pm - 1)))
    to_a = pa_.select("*", x.alias("x")).select(leaf(F.col("d1"), F.col("d2"), F.col("x")).alias("leaf"), "d1", "d2", "i", "j", "v")
    to_b = pb.select("*", y.alias("y")).select(leaf(F.col("y"), F.col("d1"), F.col("d2")).alias("leaf"), "d1", "d2", "i", "j", "v")
    return to_a, to_b


def is_sparse(a: MatrixFrame, b: MatrixFrame) -> bool:
    """Whether so few multiplications have both factors, by the bounds of stored cells, that coordinates pay."""
    if a.stored is None and b.stored is None:
        return False
    share = lambda x: min(1.0, _bound(x) / (x.rows * x.cols))
    return share(a) * share(b) * SPARSE_SHARE < 1


def _bound(x: MatrixFrame) -> int:
    """The cells that a matrix has at most, by its metadata."""
    return x.rows * x.cols if x.stored is None else x.stored


def by_whole_rows(grid: tuple[int, int, int], a: MatrixFrame, b: MatrixFrame) -> tuple[int, int, int] | None:
    """For coordinates: a grid that leaves the inner dimension whole, where it makes fewer extra copies than expected multiplications; else nothing.

    Its leaves give each cell once, so nothing is left to add up. They are at least as many as the
    given grid's, and each holds what a task may.
    """
    parts, sides = [grid[0], grid[2]], (a, b)
    while True:
        held = [_bound(x) / p for x, p in zip(sides, parts, strict=True)]
        if sum(held) <= SPARSE_CELLS and parts[0] * parts[1] >= np.prod(grid):
            break
        more = [k for k, size in enumerate((a.rows, b.cols)) if parts[k] * 2 <= size]
        if not more:
            return None
        parts[max(more, key=lambda k: held[k])] *= 2
    copies = (parts[1] - 1) * _bound(a) + (parts[0] - 1) * _bound(b)
    return (parts[0], 1, parts[1]) if copies <= _bound(a) * _bound(b) / a.cols else None


def by_strips(grid: tuple[int, int, int], a: MatrixFrame, b: MatrixFrame) -> tuple[int, int, int] | None:
    """For coordinates too many for :func:`by_whole_rows`: parts of m and n, and the strips of columns that each part of n is cut into; else nothing.

    A leaf holds its rows of A while strips of B pass, so it holds more rows, and fewer copies are made.
    """
    (pm, _, pn), (in_a, in_b) = grid, (_bound(a), _bound(b))
    while in_a / pm > HELD_CELLS or pm * pn < np.prod(grid):
        if pm * 2 > a.rows:
            return None
        pm *= 2
    strips = max(1, -(-in_b // (pn * SPARSE_CELLS)))
    copies = (pn - 1) * in_a + (pm - 1) * in_b
    if pn * strips > b.cols or copies > in_a * in_b / a.cols or max(a.rows, b.cols) * a.cols >= 2**62:
        return None
    return pm, pn, strips


def _keyed(x: MatrixFrame, kind: str, parts: int, side: int) -> DataFrame:
    """``(d, base, n, k, v)``: cells of A by parts of its rows, of B by parts of its columns, sorted by row; places as differences, by planes of their bytes."""
    size, cols = (x.rows, x.cols)[side], x.cols
    rows = x.cells.select(_digit("ij"[side], size, parts).cast("int").alias("d"), F.col("i").cast("long"), F.col("j").cast("long"), F.col("v").cast(_SPARK[kind]))

    def packed(held: list) -> pa.RecordBatch:
        d, i, j, v = (np.concatenate(c) for c in zip(*held, strict=True))
        key = i * cols + j
        order = np.lexsort((key, d))
        d, key, v = d[order], key[order], v[order]
        starts = np.flatnonzero(np.concatenate([[True], d[1:] != d[:-1]]))
        out = []
        for lo, hi in zip(starts, [*starts[1:].tolist(), len(d)], strict=True):
            steps = np.diff(key[lo:hi], prepend=key[lo])
            wide = max(1, (int(steps.max()).bit_length() + 7) // 8)
            planes = steps.astype("<i8").view(np.uint8).reshape(-1, 8)[:, :wide].T.tobytes()
            out.append((int(d[lo]), int(key[lo]), hi - lo, planes, _narrowed(v[lo:hi].astype(kind)).tobytes()))
        kinds = (pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names=["d", "base", "n", "k", "v"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            held.append([batch.column(c).to_numpy(zero_copy_only=False) for c in range(4)])
            size += batch.num_rows
            if size >= PACK_CELLS:
                yield packed(held)
                held, size = [], 0
        if size:
            yield packed(held)

    return rows.mapInArrow(run, "d int, base long, n int, k binary, v binary")


def _unkeyed(base: int, n: int, k: bytes, v: bytes, kind: str, cols: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    steps = np.zeros((n, 8), np.uint8)
    steps[:, : len(k) // n] = np.frombuffer(k, np.uint8).reshape(-1, n).T
    i, j = np.divmod(np.cumsum(steps.view("<i8").ravel()) + base, cols)
    return i, j, _values(v, n, kind)


def in_strips(a: MatrixFrame, b: MatrixFrame, parts: tuple[int, int, int]) -> DataFrame:
    """Cells of the product of coordinates: a task holds some rows of A, and strips of B's columns pass one after the other.

    The inner dimension is whole, so each cell is given once and no partial sum travels.
    """
    spark_kind, kind = _common(a, b)
    pm, pn, strips = parts
    (m, inner, n), small = (a.rows, a.cols, b.cols), _index_kind(a.rows, a.cols, b.cols)
    copies = lambda p, name: F.explode(F.sequence(F.lit(0), F.lit(p - 1))).alias(name)
    packs = ["base", "n", "k", "v"]
    left = _keyed(a, kind, pm, 0).select("*", copies(pn, "y")).select((F.col("d") * pn + F.col("y")).cast("int").alias("block"), F.lit(0).alias("turn"), *packs)
    right = _keyed(b, kind, pn * strips, 1).select("*", copies(pm, "x")).select((F.col("x") * pn + F.floor(F.col("d") / strips)).cast("int").alias("block"), (F.col("d") % strips + 1).cast("int").alias("turn"), *packs)
    dealt = left.unionByName(right).repartitionById(pm * pn, "block").sortWithinPartitions("block", "turn")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, pieces, rows = None, [], None
        for batch in batches:
            for at in range(batch.num_rows):
                block, turn, base, size, k, v = (c[at].as_py() for c in batch.columns)
                if (block, turn) != now:
                    if now is not None:
                        if now[1]:
                            yield from finish(rows, pieces)
                        else:
                            rows = joined(pieces)
                        rows = rows if block == now[0] else None
                    now, pieces = (block, turn), []
                if rows is not None or not turn:
                    i, j, v = _unkeyed(base, size, k, v, kind, n if turn else inner)
                    pieces.append((i.astype(small), j.astype(small), v))
        if now is not None and now[1]:
            yield from finish(rows, pieces)

    def joined(pieces: list) -> list[np.ndarray]:
        i, j, v = (np.concatenate(c) for c in zip(*pieces, strict=True))
        order = np.argsort(i, kind="stable")
        return [i[order], j[order], v[order].astype(kind)]

    def finish(rows: list | None, pieces: list) -> Iterator[pa.RecordBatch]:
        if rows is not None and pieces:
            for found in coordinate_products(rows, joined(pieces), n, whole=True):
                yield _to_cells(0, found, None)

    return dealt.mapInArrow(run, f"i long, j long, v {spark_kind}")


def fitted(grid: tuple[int, int, int], a: MatrixFrame, b: MatrixFrame, sparse: bool = False, square: bool = False, whole: bool = False) -> tuple[int, int, int]:
    """The grid with leaves halved until a task can hold one; ``square`` keeps as many rows as columns, ``whole`` the inner dimension.

    Dense leaves are cut where they are longest. Coordinates are cut along the inner dimension,
    which copies nothing.
    """
    parts, dims = list(grid), (a.rows, a.cols, b.cols)
    if whole and (sparse or parts[1] > 1):
        raise ValueError("only dense leaves take the inner dimension whole")
    while True:
        m, k, n = (d / p for d, p in zip(dims, parts, strict=True))
        if sparse:
            held, most = sum(_bound(x) / (p * q) for x, p, q in ((a, *parts[:2]), (b, *parts[1:]))), SPARSE_CELLS
        else:
            held, most = m * k + k * n, LEAF_WORDS
        if held > most:
            sides = [1] if sparse and k > 1 else [d for d in (0, 1, 2) if (m, k, n)[d] > 1 and not (whole and d == 1)]
        elif not sparse and m * n > LEAF_CELLS:
            sides = [d for d in (0, 2) if (m, k, n)[d] > 1]
        else:
            return tuple(parts)
        if not sides:
            raise ValueError("the inner dimension is too long to be taken whole")
        side = max(sides, key=lambda d: (m, k, n)[d])
        for d in (0, 2) if square and side != 1 else (side,):
            parts[d] *= 2


def _gathered(left: DataFrame, right: DataFrame) -> DataFrame:
    """The pieces of each leaf, A's before B's; leaves without either are left out."""

    def gather(x: pa.Table, y: pa.Table) -> pa.Table:
        if not x.num_rows or not y.num_rows:
            x, y = x.slice(0, 0), y.slice(0, 0)
        sides = pa.concat_tables([x, y.rename_columns(x.column_names)])
        return sides.append_column("side", pa.array(np.repeat([0, 1], [x.num_rows, y.num_rows]).astype(np.int32)))

    columns = ["leaf", "d1", "d2", "i", "j", "v"]
    right = right.select(*columns).withColumnRenamed("leaf", "spot")
    return left.select(*columns).groupBy("leaf").cogroup(right.groupBy("spot")).applyInArrow(gather, "leaf int, d1 int, d2 int, i binary, j binary, v binary, side int")


def _fill(block: np.ndarray, piece: tuple[bytes, bytes, bytes], index: str, kind: str, lo: tuple[int, int]) -> None:
    """Adds a packed piece to a block that begins at ``lo``."""
    i, j, v = piece
    if len(i) != len(j):
        (top, rows, cols), left = (int(c) for c in np.frombuffer(i, index)), int(np.frombuffer(j, index)[0])
        block[top - lo[0] :, left - lo[1] :][:rows, :cols] += _values(v, rows * cols, kind).reshape(rows, cols)
        return
    i, j, v = _unpacked(i, j, v, index, kind)
    np.add.at(block.reshape(-1), (i.astype(np.int64) - lo[0]) * block.shape[1] + (j - lo[1]), v.astype(block.dtype))


def _multiplied(pieces: DataFrame, dims: tuple[int, int, int], parts: tuple[int, int, int], kind: str, give, schema: str, kernel: str = "blas", sparse: bool = False) -> DataFrame:
    """What ``give(leaf, block or coordinates, place)`` makes of the products of gathered leaves, slice by slice."""
    m, k, n = dims
    pm, pk, pn = parts
    cuts, index = ((m, pm, k, pk), (k, pk, n, pn)), _index_kind(*dims)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, sides = None, [None, None]
        for batch in batches:
            for at in range(batch.num_rows):
                leaf, d1, d2, i, j, v, side = (c[at].as_py() for c in batch.columns)
                if leaf != now:
                    if now is not None:
                        yield from finish(now, *sides)
                    now, sides = leaf, [None, None]
                size1, p1, size2, p2 = cuts[side]
                lo = size1 * d1 // p1, size2 * d2 // p2
                if sides[side] is None:
                    shape = size1 * (d1 + 1) // p1 - lo[0], size2 * (d2 + 1) // p2 - lo[1]
                    sides[side] = lo, [] if sparse else np.zeros(shape, kind), shape
                if sparse:
                    i, j, v = _unpacked(i, j, v, index, kind)
                    sides[side][1].append((i.astype(np.int64) - lo[0], j.astype(np.int64) - lo[1], v.astype(kind)))
                else:
                    _fill(sides[side][1], (i, j, v), index, kind, lo)
        if now is not None:
            yield from finish(now, *sides)

    def finish(leaf: int, left: tuple, right: tuple) -> Iterator[pa.RecordBatch]:
        (m0, _), x, _ = left
        (_, n0), y, (_, width) = right
        if sparse:
            for i, j, v in coordinate_products([np.concatenate(c) for c in zip(*x, strict=True)], [np.concatenate(c) for c in zip(*y, strict=True)], width, whole=pk == 1):
                yield give(leaf, (i + m0, j + n0, v), None)
            return
        times = prepared(x, y, kernel)
        step = max(1, SLICE_CELLS // max(1, width))
        for at in range(0, len(x), step):
            yield give(leaf, times(at, at + step), (m0 + at, n0))

    return pieces.mapInArrow(run, schema)


def _to_cells(leaf: int, found, lo: tuple[int, int] | None) -> pa.RecordBatch:
    if lo is None:
        i, j, v = found
    elif found.all():
        m, n = found.shape
        i, j, v = np.repeat(np.arange(lo[0], lo[0] + m), n), np.tile(np.arange(lo[1], lo[1] + n), m), found.ravel()
    else:
        i, j = np.nonzero(found)
        i, j, v = i + lo[0], j + lo[1], found[i, j]
    return pa.record_batch({"i": pa.array(i, pa.int64()), "j": pa.array(j, pa.int64()), "v": pa.array(v)})


def _to_runs(leaf: int, found: np.ndarray, lo: tuple[int, int]) -> pa.RecordBatch:
    """A block's rows as arrays with the place of the first entry, zeros included; where most entries are zero, each other one alone."""
    m, n = found.shape
    if 2 * np.count_nonzero(found) < found.size:
        i, j = np.nonzero(found)
        ends, v = np.arange(len(i) + 1), found[i, j]
    else:
        starts = np.arange(0, n, RUN_CELLS)
        i, j = np.repeat(np.arange(m), len(starts)), np.tile(starts, m)
        ends, v = np.append(i * n + j, m * n), found.ravel()
    return pa.record_batch({"i": pa.array(i + lo[0], pa.int64()), "j": pa.array(j + lo[1], pa.int64()), "x": pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(v))})


def _from_runs(runs: DataFrame) -> DataFrame:
    """Cells of :func:`_to_runs`: Spark's generated code lists them, so a task passes a third of the bytes on and builds no places."""
    return runs.select("i", "j", F.posexplode("x").alias("at", "v")).where("v <> 0").select("i", (F.col("j") + F.col("at")).alias("j"), "v")


def _to_leaf_cells(leaf: int, found, lo: tuple[int, int] | None) -> pa.RecordBatch:
    cells = _to_cells(leaf, found, lo)
    return pa.record_batch({"leaf": pa.array(np.full(cells.num_rows, leaf, np.int32))} | {c: cells.column(c) for c in "ijv"})


def fused(a: MatrixFrame, b: MatrixFrame, grid: tuple[int, int, int], kernel: str = "blas", upper: bool = False) -> DataFrame:
    """Cells of the product: one exchange of A, one of B, leaves in slices, one sum if k is cut.

    Coordinates take k whole where that copies little. Leaves that a task can't hold are cut further. With ``upper``, only leaves on and above the
    diagonal of C's blocks are made.
    """
    spark_kind, kind = _common(a, b)
    sparse = kernel == "blas" and is_sparse(a, b)
    turns = None if sparse or upper or kernel != "blas" else turned(grid, a, b)
    if turns:
        return in_turns(a, b, turns)
    rows = by_whole_rows(grid, a, b) if sparse and not upper else None
    strips = by_strips(grid, a, b) if sparse and not upper and not rows else None
    if strips:
        return in_strips(a, b, strips)
    grid = pm, pk, pn = rows or fitted(grid, a, b, sparse, square=upper)
    leaves = pm * pk * pn
    kept = F.floor(F.col("leaf") / (pk * pn)) <= F.pmod("leaf", F.lit(pn)) if upper else F.lit(True)
    to_a, to_b = (side.where(kept).repartitionById(leaves, "leaf") for side in route(a, b, grid, kind))
    give, last = (_to_cells, f"v {spark_kind}") if sparse else (_to_runs, f"x array<{spark_kind}>")
    parts = _multiplied(_gathered(to_a, to_b), (a.rows, a.cols, b.cols), grid, kind, give, f"i long, j long, {last}", kernel, sparse)
    parts = parts if sparse else _from_runs(parts)
    return _typed(sum_partials(parts), spark_kind) if pk > 1 else parts


def turned(grid: tuple[int, int, int], a: MatrixFrame, b: MatrixFrame) -> tuple[int, int, int] | None:
    """Parts of m, turns along k and parts of n, where leaves don't fit a task and enough blocks of C run at once; else nothing."""
    whole = fitted(grid, a, b)
    if whole[1] == 1 or whole == tuple(grid):
        return None
    (pm, pk, pn), (m, k, n) = grid, (a.rows, a.cols, b.cols)
    while m / pm * n / pn > TURN_CELLS:
        pm, pn = (pm * 2, pn) if m / pm >= n / pn else (pm, pn * 2)
    if pm * pn < np.prod(grid):
        return None
    turns = min(k, -(-int(k * (m / pm + n / pn)) // LEAF_WORDS))
    return pm, max(1, turns), pn


def in_turns(a: MatrixFrame, b: MatrixFrame, parts: tuple[int, int, int], fold=None, schema: str = "") -> DataFrame:
    """Cells of the product, or what ``fold`` makes of its finished blocks: a task holds a block of C and adds what the inner dimension gives, one piece after the other.

    No partial sum travels, and a task holds one piece of A and of B at once. Where both are products
    of short inner dimensions, each task makes its pieces from the factors, and nothing is dealt.
    """
    spark_kind, kind = _common(a, b)
    pm, turns, pn = parts
    m, k, n = a.rows, a.cols, b.cols
    index, cuts = _index_kind(m, k, n), ((m, pm, k, turns), (k, turns, n, pn))

    def spot(side: int, block: int, turn: int) -> tuple[int, int, int, int]:
        """First row, first column and the ends of a piece."""
        size1, p1, size2, p2 = cuts[side]
        d1, d2 = ((block // pn, turn), (turn, block % pn))[side]
        return size1 * d1 // p1, size2 * d2 // p2, size1 * (d1 + 1) // p1, size2 * (d2 + 1) // p2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, sides, total = None, [None, None], None
        for batch in batches:
            for at in range(batch.num_rows):
                block, turn, side, i, j, v = (c[at].as_py() for c in batch.columns)
                if (block, turn) != now:
                    if now is not None:
                        total = add(total, sides)
                        if now[0] != block:
                            yield from give(now[0], total)
                            total = None
                    now, sides = (block, turn), [None, None]
                top, left, bottom, right = spot(side, block, turn)
                if sides[side] is None:
                    sides[side] = np.zeros((bottom - top, right - left), kind)
                _fill(sides[side], (i, j, v), index, kind, (top, left))
        if now is not None:
            yield from give(now[0], add(total, sides))

    def add(total, sides: list):
        x, y = sides
        if x is None or y is None:
            return total
        made, most = total or (np.zeros((len(x), y.shape[1]), kind), 0.0)
        if made.dtype.kind in "iu":
            most += float(np.abs(x).max(initial=0)) * float(np.abs(y).max(initial=0)) * y.shape[0]
            if most >= 2**63:
                raise OverflowError("the product's entries may exceed 64 bits")
        times, step = prepared(x, y), max(1, SLICE_CELLS // max(1, y.shape[1]))
        for at in range(0, len(x), step):
            made[at : at + step] += times(at, at + step)
        return made, most

    def give(block: int, total) -> Iterator[pa.RecordBatch]:
        made = total[0] if total else np.zeros((0, 1), kind)
        step = max(1, SLICE_CELLS // made.shape[1])
        for at in range(0, len(made), step):
            rows, lo = made[at : at + step], (m * (block // pn) // pm + at, n * (block % pn) // pn)
            yield fold(rows, lo) if fold else _to_runs(block, rows, lo)

    if a.factors and b.factors:
        dealt, run = _made_again(a, b, kind, pm * pn, turns, spot, add, give)
    else:
        place = [(F.floor(F.col("leaf") / (turns * pn)) * pn + F.col("leaf") % pn).cast("int").alias("block"), (F.floor(F.col("leaf") / pn) % turns).cast("int").alias("turn")]
        left, right = (x.select(*place, F.lit(side).alias("side"), "i", "j", "v") for side, x in enumerate(route(a, b, parts, kind)))
        dealt = left.unionByName(right).repartitionById(pm * pn, "block").sortWithinPartitions("block", "turn", "side")
    return dealt.mapInArrow(run, schema) if fold else _from_runs(dealt.mapInArrow(run, f"i long, j long, x array<{spark_kind}>"))


def _made_again(a: MatrixFrame, b: MatrixFrame, kind: str, blocks: int, turns: int, spot, add, give) -> tuple[DataFrame, Callable]:
    """A row for each block of C, and what a task does with it: every piece of A and B is made from their factors, which all workers get once."""
    own = [[(x.twin or x, x.twin is not None) for x in side.factors] for side in (a, b)]
    spark = a.cells.sparkSession
    shared = spark.sparkContext.broadcast({at: _gathered_whole(x, kind) for at, x in {id(x): x for side in own for x, _ in side}.items()})
    named = [[(id(x), turned_over) for x, turned_over in side] for side in own]

    def piece(side: int, block: int, turn: int) -> np.ndarray:
        top, left, bottom, right = spot(side, block, turn)
        x, y = (shared.value[at].T if turned_over else shared.value[at] for at, turned_over in named[side])
        return product(x[top:bottom].astype(kind), y[:, left:right].astype(kind))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block in batch.column(0).to_pylist():
                total = None
                for turn in range(turns):
                    total = add(total, [piece(side, block, turn) for side in (0, 1)])
                yield from give(block, total)

    return spark.range(blocks).select(F.col("id").cast("int").alias("block")).repartitionById(blocks, "block"), run


def arrived(a: MatrixFrame, b: MatrixFrame, grid: tuple[int, int, int], kind: str) -> DataFrame:
    """Both operands' pieces where their leaves are, and nothing multiplied yet."""
    leaves = int(np.prod(grid))
    return _gathered(*(side.repartitionById(leaves, "leaf") for side in route(a, b, grid, kind)))


def folded(a: MatrixFrame, b: MatrixFrame, grid: tuple[int, int, int], fold, schema: str) -> DataFrame:
    """What ``fold(block, (first row, first column))`` makes of each finished block of the product, in place of its cells.

    The inner dimension is taken whole, or in turns where leaves don't fit a task and enough blocks
    run at once, so every entry of a block is final.
    """
    _, kind = _common(a, b)
    turns = turned(grid, a, b)
    if turns:
        return in_turns(a, b, turns, fold, schema)
    grid = fitted((grid[0] * grid[1], 1, grid[2]), a, b, whole=True)
    return _multiplied(arrived(a, b, grid, kind), (a.rows, a.cols, b.cols), grid, kind, lambda leaf, block, lo: fold(block, lo), schema)


def to_sums(block: np.ndarray, lo: tuple[int, int]) -> pa.RecordBatch:
    """A fold: the sum of a block's entries, and how many aren't zero."""
    if block.dtype.kind in "iu" and block.size * float(np.abs(block).max(initial=0)) >= 2**63:
        raise OverflowError("the sum of a block may exceed 64 bits")
    return pa.record_batch({"total": pa.array([block.sum()]), "cells": pa.array([np.count_nonzero(block)], pa.int64())})


SUMS = "total long, cells long"


def to_row_sums(block: np.ndarray, lo: tuple[int, int]) -> pa.RecordBatch:
    """A fold: the sum of each row's entries, and how many aren't zero."""
    if block.dtype.kind in "iu" and block.shape[1] * float(np.abs(block).max(initial=0)) >= 2**63:
        raise OverflowError("the sum of a row may exceed 64 bits")
    return pa.record_batch({"i": pa.array(np.arange(lo[0], lo[0] + len(block)), pa.int64()), "v": pa.array(block.sum(axis=1)), "cells": pa.array(np.count_nonzero(block, axis=1), pa.int64())})


ROW_SUMS = "i long, v long, cells long"


def to_top(count: int):
    """A fold: the ``count`` largest entries of each row that aren't zero, of equal ones those of the smaller columns."""

    def fold(block: np.ndarray, lo: tuple[int, int]) -> pa.RecordBatch:
        none = np.iinfo(block.dtype).min if block.dtype.kind in "iu" else -np.inf
        found = np.where(block == 0, none, block)
        if found.shape[1] > count:
            least = np.partition(found, found.shape[1] - count, axis=1)[:, [-count]]
            over, same = found > least, found == least
            over |= same & (np.cumsum(same, axis=1) <= count - over.sum(axis=1, keepdims=True))
            i, j = np.nonzero(over & (found != none))
        else:
            i, j = np.nonzero(found != none)
        return pa.record_batch({"i": pa.array(i + lo[0], pa.int64()), "j": pa.array(j + lo[1], pa.int64()), "v": pa.array(found[i, j])})

    return fold


def _typed(cells: DataFrame, spark_kind: str) -> DataFrame:
    return cells.select("i", "j", F.col("v").cast(spark_kind).alias("v"))


def sum_partials(parts: DataFrame, levels: int = 1, factor: int = 8) -> DataFrame:
    """Partial cells of C added up: combined inside tasks first, in ``levels`` exchanges for wide fan-in."""
    for _ in range(levels - 1):
        parts = parts.groupBy("i", "j", F.pmod(F.spark_partition_id(), F.lit(factor)).alias("way")).agg(F.sum("v").alias("v")).select("i", "j", "v")
    return parts.groupBy("i", "j").agg(F.sum("v").alias("v"))


def deepened(plan: SplitPlan, a: MatrixFrame, b: MatrixFrame) -> SplitPlan:
    """The plan with as many depth steps after it as a task needs to hold the two blocks of a leaf."""
    while True:
        m, k, n = (size / plan.parts(d) / plan.parts(d, "D") for d, size in zip("mkn", (a.rows, a.cols, b.cols), strict=True))
        if m * k + k * n <= LEAF_WORDS:
            return plan
        plan = SplitPlan(plan.shape, plan.workers, plan.steps + tail(plan, 1))


def staged_steps(a: MatrixFrame, b: MatrixFrame, plan: SplitPlan, kernel: str = "blas", fuse: bool = False) -> DataFrame:
    """The product by walking the plan's steps, as the ledger counts them.

    A breadth step extends the id of the worker group by its digit and deals the one matrix that it
    moves: A for n, B for m, none for k, whose sums run back in reverse order, one aggregation
    each. With ``fuse``, neighbouring breadth steps share an exchange. At a depth step both operands
    are written as they are dealt by then; each part is walked on its own from there, so a failed
    round runs again alone. Partial sums of a round are written; where no depth step cuts the inner
    dimension, its cells are final and go straight on.
    """
    spark_kind, kind = _common(a, b)
    dims = {"m": a.rows, "k": a.cols, "n": b.cols}
    plan = deepened(plan, a, b)
    total = {d: plan.parts(d) * plan.parts(d, "D") for d in "mkn"}
    digit = {"m": _digit("i", a.rows, total["m"]), "ka": _digit("j", a.cols, total["k"]), "kb": _digit("i", b.rows, total["k"]), "n": _digit("j", b.cols, total["n"])}
    index = _index_kind(*dims.values())
    left = pack(a.cells, kind, (digit["m"], digit["ka"]), index).withColumn("leaf", F.lit(0))
    right = pack(b.cells, kind, (digit["kb"], digit["n"]), index).withColumn("leaf", F.lit(0))
    at = {"m": ("d1", None), "k": ("d2", "d1"), "n": (None, "d2")}

    def walk(left: DataFrame, right: DataFrame, number: int, leaves: int, done: dict[str, int], moved: tuple[bool, bool], parted: bool) -> list[DataFrame]:
        steps = plan.steps[number:]
        if steps and steps[0].kind == "D":
            s, out = steps[0], []
            done = done | {s.dim: done[s.dim] * s.factor}
            left, right = (staged(x.repartitionById(leaves, "leaf") if m else x, "dealt") for x, m in ((left, moved[0]), (right, moved[1])))
            for c in range(s.factor):
                sides = [x if at[s.dim][k] is None else x.where(own(at[s.dim][k], s.dim, done, s.factor) == c) for k, x in enumerate((left, right))]
                out += walk(*sides, number + 1, leaves, done, (False, False), True)
            return out
        if steps:
            s = steps[0]
            done = done | {s.dim: done[s.dim] * s.factor}
            copies = F.explode(F.sequence(F.lit(0), F.lit(s.factor - 1)))
            sides = []
            for k, x in enumerate((left, right)):
                column = at[s.dim][k]
                way = copies if column is None else own(column, s.dim, done, s.factor)
                x = x.select("d1", "d2", "i", "j", "v", "leaf", way.alias("way"))
                x = x.withColumn("leaf", (F.col("leaf") * s.factor + F.col("way")).cast("int")).drop("way")
                sides.append(x.repartitionById(leaves * s.factor, "leaf") if column is None and not fuse else x)
            moved = tuple(m or (fuse and at[s.dim][k] is None) for k, m in enumerate(moved))
            return walk(*sides, number + 1, leaves * s.factor, done, moved, parted)
        left, right = (x.repartitionById(leaves, "leaf") for x in (left, right))
        made = lambda give, schema: _multiplied(_gathered(left, right), (a.rows, a.cols, b.cols), tuple(total[d] for d in "mkn"), kind, give, schema, kernel)
        if total["k"] == 1:
            return [_from_runs(made(_to_runs, f"i long, j long, x array<{spark_kind}>"))]
        parts = made(_to_leaf_cells, f"leaf int, i long, j long, v {spark_kind}")
        for s in reversed([s for s in plan.steps if s.kind == "B"]):
            parts = parts.withColumn("leaf", F.floor(F.col("leaf") / s.factor).cast("int"))
            if s.dim == "k":
                parts = parts.groupBy("leaf", "i", "j").agg(F.sum("v").cast(spark_kind).alias("v"))
        parts = parts.select("i", "j", "v")
        return [staged(parts, "round") if parted and plan.parts("k", "D") > 1 else parts]

    def own(column: str, dim: str, done: dict[str, int], factor: int):
        return F.pmod(F.floor(F.col(column) / (total[dim] // done[dim])), F.lit(factor)).cast("int")

    rounds = walk(left, right, 0, 1, {"m": 1, "k": 1, "n": 1}, (False, False), False)
    out = rounds[0]
    for part in rounds[1:]:
        out = out.unionByName(part)
    return _typed(sum_partials(out), spark_kind) if plan.parts("k", "D") > 1 else out


def _rows_of(column: pa.Array, width: int, kind) -> np.ndarray:
    """A list column as a dense block; refuses rows of another width, and null rows or entries."""
    if column.null_count or (len(column) and (pc.min(pc.list_value_length(column)).as_py() != width or pc.max(pc.list_value_length(column)).as_py() != width)):
        raise ValueError(f"rows must have {width} entries each")
    flat = column.flatten()
    if flat.null_count:
        raise ValueError("rows must not hold nulls")
    return flat.to_numpy(zero_copy_only=False).astype(kind, copy=False).reshape(-1, width)


def _array_kind(rows: DataFrame, column: str):
    name = rows.schema[column].dataType.elementType.typeName()
    return np.int64 if name in ("byte", "short", "integer", "long") else np.float32 if name == "float" else np.float64


def _block(total: np.ndarray) -> pa.RecordBatch:
    m, n = total.shape
    return pa.record_batch({"i": pa.array(np.repeat(np.arange(m, dtype=np.int64), n)), "j": pa.array(np.tile(np.arange(n, dtype=np.int64), m)), "v": pa.array(total.ravel())})


def aligned(rows: DataFrame, width_a: int, width_b: int | None = None, a: str = "x", b: str | None = None, levels: int = 2, parts: int = 32) -> DataFrame:
    """Cells of sum over rows of the outer product of two array columns: AᵀB, or AᵀA for one column.

    The rows stay where they are; each task adds up one small matrix, and only those are
    exchanged, in two levels so that no task reads all of them. Single precision stays single.
    """
    b = b or a
    width_b = width_b or width_a
    same, kinds = a == b, {_array_kind(rows, a), _array_kind(rows, b)}
    kind = kinds.pop() if len(kinds) == 1 else np.float64
    spark_kind = _SPARK[np.dtype(kind).str]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for batch in batches:
            x = _rows_of(batch.column(0), width_a, kind)
            part = product(x.T, x if same else _rows_of(batch.column(1), width_b, kind))
            total = part if total is None else total + part
        if total is not None:
            yield _block(total)

    out = rows.select(*([a] if same else [a, b])).mapInArrow(run, f"i long, j long, v {spark_kind}")
    return _typed(sum_partials(out, levels=levels, factor=parts), spark_kind)


def aligned_cells(a: MatrixFrame, b: MatrixFrame, levels: int = 2, tasks: int | None = None) -> DataFrame:
    """The product where the inner dimension is largest: cells of one inner index meet, and only C is summed.

    ``tasks`` fixes how many share the inner dimension; one alone has nothing left to sum. No input is copied. For a matrix and its own transpose there is one exchange of its cells at
    most, none where they lie by that index.
    """
    spark_kind, kind = _common(a, b)
    m, n, same = a.rows, b.cols, a.twin is b or b.twin is a
    cells = b.cells.select(F.col("i").alias("t"), "j", F.col("v").cast(spark_kind).alias("v"))
    if not same:
        left = a.cells.select(F.col("j").alias("t"), F.col("i").alias("j"), F.col("v").cast(spark_kind).alias("v"), F.lit(0).alias("side"))
        cells = left.unionByName(cells.withColumn("side", F.lit(1)))
    dealt = (cells.repartition(tasks, "t") if tasks and tasks > 1 else cells.coalesce(1) if tasks else cells.repartition("t")).sortWithinPartitions("t")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for columns in whole_runs(batches, 1, 1 << 16):
            names, at = np.unique(columns[0], return_inverse=True)
            step = max(1, FILL_WORDS // (m + n))
            for lo in range(0, len(names), step):
                mine = (at >= lo) & (at < lo + step)
                spot, j, v = at[mine] - lo, columns[1][mine], columns[2][mine]
                blocks = []
                for width, own in [(n, slice(None))] if same else [(m, columns[3][mine] == 0), (n, columns[3][mine] == 1)]:
                    x = np.zeros((min(step, len(names) - lo), width), kind)
                    np.add.at(x, (spot[own], j[own]), v[own])
                    blocks.append(x)
                part = product(blocks[0].T, blocks[-1])
                total = part if total is None else total + part
        if total is not None:
            yield _block(total)

    made = dealt.mapInArrow(run, f"i long, j long, v {spark_kind}")
    return made if tasks == 1 else _typed(sum_partials(made, levels), spark_kind)


def broadcast_rows(rows: DataFrame, small: np.ndarray, a: str = "x", ident: str = "i") -> DataFrame:
    """``(ident, y array)``: each row array times a small matrix that every worker gets once."""
    if small.size > BROADCAST_WORDS:
        raise ValueError("the small matrix is too large to broadcast; use the fused executor")
    shared = rows.sparkSession.sparkContext.broadcast(small)
    whole = small.dtype.kind in "iu"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        b = shared.value
        for batch in batches:
            y = product(_rows_of(batch.column(1), b.shape[0], b.dtype), b)
            ends = pa.array(np.arange(0, y.size + 1, b.shape[1], dtype=np.int32))
            yield pa.record_batch({ident: batch.column(0), "y": pa.ListArray.from_arrays(ends, pa.array(y.ravel()))})

    return rows.select(ident, a).mapInArrow(run, f"{ident} long, y array<{'long' if whole else 'double'}>")


def gram(a: MatrixFrame, workers: int = 8) -> MatrixFrame:
    """AᵀA. Where the rows are most, they stay; else only blocks on and above the diagonal are made and mirrored."""
    plan = build_plan(a.cols, a.rows, a.cols, workers)
    pm, pk, pn = plan.grid
    if choose_executor(plan, a.transpose(), a) == "aligned":
        return multiply(a.transpose(), a, plan=plan)
    side = max(1, round((pm * pn) ** 0.5))
    upper = fused(a.transpose(), a, (side, pk, side), upper=True).where("i <= j")
    both = F.array(F.struct("i", "j", "v"), F.struct(F.col("j").alias("i"), F.col("i").alias("j"), "v"))
    cells = upper.select(F.explode(F.when(F.col("i") < F.col("j"), both).otherwise(F.slice(both, 1, 1))).alias("c")).select("c.*")
    return MatrixFrame(cells, a.cols, a.cols)


def by_rounds(a: MatrixFrame, b: MatrixFrame, plan: SplitPlan, kernel: str = "blas") -> DataFrame:
    """A plan with depth steps, each in its place; neighbouring breadth steps share an exchange."""
    return staged_steps(a, b, plan, kernel, fuse=True)


def choose_executor(plan: SplitPlan, a: MatrixFrame, b: MatrixFrame) -> str:
    """By what the plan moves: only C (``aligned``), only a small B (``broadcast``), or more (``fused``); ``rounds`` with depth steps."""
    if plan.rounds > 1:
        return "rounds"
    pm, pk, pn = plan.grid
    if pk > 1 and pm == pn == 1 and a.rows * b.cols <= BROADCAST_WORDS:
        return "aligned"
    if pm > 1 and pk == pn == 1 and a.by_row is not None and b.rows * b.cols <= BROADCAST_WORDS:
        return "broadcast"
    return "fused"


def multiply(a: MatrixFrame, b: MatrixFrame, workers: int = 8, memory: float | None = None, factors=None, order="largest", executor: str = "auto", extra_depth: int = 0, kernel: str = "blas", op: str = "NN", c0: MatrixFrame | None = None, alpha=1, beta=1, plan: SplitPlan | None = None, placement: str = "search") -> MatrixFrame:
    """alpha * op(A) op(B) + beta * C0; cells that are zero are left out."""
    a = a.transpose() if op[0] == "T" else a
    b = b.transpose() if op[1] == "T" else b
    if a.cols != b.rows:
        raise ValueError(f"inner dimensions {a.cols} and {b.rows} differ")
    plan = plan or build_plan(a.rows, a.cols, b.cols, workers, memory, factors, order, extra_depth, placement)
    executor = choose_executor(plan, a, b) if executor == "auto" else executor
    if executor == "aligned":
        rows = b.by_row if a.twin is b else None
        cells = aligned_cells(a, b) if rows is None else aligned(rows, b.cols)
    elif executor == "broadcast":
        if a.by_row is None:
            raise ValueError("only whole rows take a broadcast matrix")
        made = broadcast_rows(a.by_row, b.to_numpy(BROADCAST_WORDS))
        cells = made.select("i", F.posexplode("y").alias("j", "v")).select("i", F.col("j").cast("long").alias("j"), "v")
    elif executor == "rounds":
        cells = by_rounds(a, b, plan, kernel)
    elif executor == "fused":
        cells = fused(a, b, plan.grid, kernel)
    elif executor == "staged":
        cells = staged_steps(a, b, plan, kernel)
    else:
        raise ValueError(f"no executor {executor}")
    out = MatrixFrame(cells, a.rows, b.cols)
    if alpha != 1:
        out = out.scale(alpha)
    if c0 is not None:
        out = out.add(c0, 1, beta)
    return out.prune()


def semiring(a: MatrixFrame, b: MatrixFrame, plus: str, times: str, workers: int = 8) -> MatrixFrame:
    """The product over (min, +), (max, *), (or, and): the plan's cuts, with another sum; absent cells take no part."""
    one = {"+": F.col("v") + F.col("w"), "*": F.col("v") * F.col("w"), "and": (F.col("v") * F.col("w") != 0).cast("long")}[times]
    agg = {"min": F.min, "max": F.max, "or": F.max}[plus]
    pk = build_plan(a.rows, a.cols, b.cols, workers).grid[1]
    x = a.cells.select("i", F.col("j").alias("t"), "v")
    y = b.cells.select(F.col("i").alias("t"), "j", F.col("v").alias("w"))
    part = x.join(y, "t").select("i", "j", F.floor(((F.col("t") + 1) * pk - 1) / F.lit(a.cols)).alias("ak"), one.alias("v"))
    part = part.groupBy("i", "j", "ak").agg(agg("v").alias("v")).groupBy("i", "j").agg(agg("v").alias("v"))
    return MatrixFrame(part, a.rows, b.cols)


def multiply_chain(parts: list[MatrixFrame], workers: int = 8) -> MatrixFrame:
    """A product of several matrices, in the order whose plans move the fewest words."""
    order = chain_order([p.rows for p in parts] + [parts[-1].cols], workers)

    def build(lo: int, hi: int) -> MatrixFrame:
        if lo == hi:
            return parts[lo]
        cut = order[lo, hi][1]
        return multiply(build(lo, cut), build(cut + 1, hi), workers)

    return build(0, len(parts) - 1)


def chain_order(dims: list[int], workers: int) -> dict[tuple[int, int], tuple[float, int]]:
    """For each run of factors, the least flops-and-words cost per worker and where to cut it."""
    n = len(dims) - 1
    best: dict[tuple[int, int], tuple[float, int]] = {(k, k): (0.0, k) for k in range(n)}
    for size in range(2, n + 1):
        for lo in range(n - size + 1):
            hi = lo + size - 1
            options = []
            for cut in range(lo, hi):
                plan = build_plan(dims[lo], dims[cut + 1], dims[hi + 1], workers)
                own = plan.words + dims[lo] * dims[cut + 1] * dims[hi + 1] / workers / 100
                options.append((best[lo, cut][0] + best[cut + 1, hi][0] + own, cut))
            best[lo, hi] = min(options)
    return best
