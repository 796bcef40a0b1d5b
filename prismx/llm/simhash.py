"""SimHash near-dedup with a generalised pigeonhole join.

Fingerprint bits that move together are grouped into one partition; each partition gets its own
error allowance, and a dynamic program picks allowances (they sum to ``distance - parts + 1``) by
the candidate pairs estimated from bit statistics of all fingerprints. Fingerprints that agree on
a partition up to its allowance meet in a bucket, where they are verified; a bucket gives a
spanning forest of its links, never all pairs.

Cases: null or empty texts (and texts of white space) have fingerprint zero and are linked like
any other; repeated rows and equal ids keep one row each; a null id keeps its row and is never a
class name unless its class has no other id; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import free_name, raw_bytes, slices, staged, table
from .components import connected_components

BITS = 64
SEED = 42
#: Rows of a bucket that are compared in one piece; larger buckets are compared block against block.
BLOCK_ROWS = 4096
#: Shingles hashed at once, so that a very long text needs little memory.
CHUNK = 1 << 15
#: Bits that tell which texts are asked for, as a power of two (8 MB).
NODE_BITS = 26


# -- fingerprints ---------------------------------------------------------------------------------


def words_of(text: bytes | None) -> list[bytes]:
    """ASCII-lower-cased words between ASCII white space (bytes' own rules are exactly these)."""
    return (text or b"").lower().split()


def shingle_hashes(words: list[bytes], size: int) -> np.ndarray:
    """XXH64 of each run of ``size`` words, big-endian bytes, one row of 8 per shingle."""
    if not words:
        return np.zeros((0, 8), np.uint8)
    digest, seed = xxhash.xxh64_digest, SEED
    if len(words) < size:
        parts = [b" ".join(words)]
    else:
        parts = map(b" ".join, zip(*(words[k:] for k in range(size)), strict=False))
    return np.frombuffer(b"".join([digest(p, seed) for p in parts]), np.uint8).reshape(-1, 8)


def majority(hashes: np.ndarray) -> bytes:
    """The fingerprint of rows of hash bytes: a bit is set where over half of the rows set it."""
    if not len(hashes):
        return bytes(hashes.shape[1])
    votes = np.zeros(hashes.shape[1] * 8, np.int64)
    for at in range(0, len(hashes), CHUNK):
        votes += np.add.reduce(np.unpackbits(hashes[at : at + CHUNK], axis=1), axis=0, dtype=np.uint16)
    return np.packbits(votes * 2 > len(hashes)).tobytes()


def fingerprint(text: bytes | None, shingle: int) -> int:
    """Signed 64-bit form of a text's fingerprint."""
    return int.from_bytes(majority(shingle_hashes(words_of(text), shingle)), "big", signed=True)


# -- the generalised pigeonhole plan ----------------------------------------------------------------


class PigeonholePlan:
    """Bit groups and the allowance of each; -1 leaves a group unprobed."""

    def __init__(self, groups: list[list[int]], allow: list[int], cost: float):
        self.groups, self.allow, self.cost = groups, allow, cost

    def masks(self) -> list[int]:
        """Bits to compare, one mask per probe: a group without each choice of allowed positions."""
        out = []
        for bits, e in zip(self.groups, self.allow, strict=True):
            out += [sum(1 << b for b in bits if b not in skip) for skip in combinations(bits, e)] if e >= 0 else []
        return out


def group_bits(correlation: np.ndarray, parts: int) -> list[list[int]]:
    """Bits in ``parts`` groups of near equal width; each bit joins the group it correlates with most."""
    n = len(correlation)
    strength = np.abs(correlation - np.diag(np.diag(correlation)))
    first = int(np.argmax(strength.sum(0)))
    seeds = [first]
    while len(seeds) < parts:
        rest = [b for b in range(n) if b not in seeds]
        seeds.append(min(rest, key=lambda b: (strength[b, seeds].max(), b)))
    groups = [[s] for s in seeds]
    room = [n // parts + (k < n % parts) for k in range(parts)]
    for b in sorted((b for b in range(n) if b not in seeds), key=lambda b: -strength[b].max()):
        fit = [(strength[b, g].mean(), -k) for k, g in enumerate(groups) if len(g) < room[k]]
        groups[-max(fit)[1]].append(b)
    return [sorted(g) for g in groups]


def close_share(differ: np.ndarray, most: int) -> np.ndarray:
    """Share of pairs at 0, 1, .. ``most`` or fewer differences, if bits differ independently."""
    p = np.zeros(most + 2)
    p[0] = 1.0
    for d in differ:
        p[1:] = p[1:] * (1 - d) + p[:-1] * d
        p[0] *= 1 - d
    return np.cumsum(p[: most + 1])


def allocate(costs: list[list[float]], total: int) -> tuple[list[int], float]:
    """Allowances (from -1 up) that sum to ``total`` at the least summed cost; costs[i][e+1] is for e."""
    best: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
    for row in costs:
        nxt: dict[int, tuple[float, list[int]]] = {}
        for done, (cost, chosen) in best.items():
            for e, more in enumerate(row, -1):
                if (s := done + e) not in nxt or cost + more < nxt[s][0]:
                    nxt[s] = (cost + more, [*chosen, e])
        best = nxt
    cost, chosen = best[total]
    return chosen, cost


def plan_pigeonhole(counts: np.ndarray, distance: int, collisions: Callable[[list[list[int]]], list[float]], most_parts: int = 6) -> PigeonholePlan:
    """The cheapest plan: ``counts`` holds how many fingerprints set both of two bits.

    ``collisions`` gives, for bit groups, the pairs of fingerprints that agree on the whole group;
    it anchors the independent-bits estimate of how pairs spread over small differences.
    """
    n = max(1.0, float(counts[-1, -1]))
    p = np.diag(counts)[:BITS] / n
    cov = counts[:BITS, :BITS] / n - np.outer(p, p)
    sd = np.sqrt(np.maximum(p * (1 - p), 1e-12))
    options = [group_bits(cov / np.outer(sd, sd), m) for m in range(1, most_parts + 1)]
    flat = [g for groups in options for g in groups]
    seen = iter(collisions(flat))
    best = None
    for groups in options:
        costs = []
        for g in groups:
            share = close_share(2 * p[g] * (1 - p[g]), distance)
            scale = next(seen) / max(share[0], 1e-300)
            pairs = [min(n * n / 2, scale * s) for s in share]
            costs.append([0.0] + [comb(len(g), e) * n * 4 + pairs[e] for e in range(distance + 1)])
        total = distance - len(groups) + 1
        if -len(groups) <= total:
            chosen, cost = allocate(costs, total)
            if best is None or cost < best.cost:
                best = PigeonholePlan(groups, chosen, cost)
    return best


def bit_counts(prints: DataFrame, column: str) -> np.ndarray:
    """Over all rows, how many set both of two bits; the last row and column count all rows."""

    def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((BITS + 1, BITS + 1), np.int64)
        for batch in slices(batches, 4096):
            fp = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)
            x = np.ones((len(fp), BITS + 1), np.float32)
            x[:, :BITS] = (fp[:, None] >> np.arange(BITS, dtype=np.uint64)) & np.uint64(1)
            total += (x.T @ x).astype(np.int64)
        if total[-1, -1]:
            yield pa.record_batch({"cell": pa.array(np.arange(total.size, dtype=np.int32)), "n": pa.array(total.ravel())})

    cells = prints.select(column).mapInArrow(part, "cell int, n long").groupBy("cell").agg(F.sum("n").alias("n"))
    out = np.zeros((BITS + 1) ** 2, np.int64)
    for cell, n in cells.collect():  # at most 65 * 65 rows, whatever the input
        out[cell] = n
    return out.reshape(BITS + 1, BITS + 1)


def _signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def probe_keys(prints: DataFrame, column: str, masks: list[int]) -> DataFrame:
    """One row per fingerprint and mask, with ``part`` and ``key`` (the masked fingerprint)."""
    keys = F.array(*[F.col(column).bitwiseAND(F.lit(_signed(m))) for m in masks])
    return prints.select("*", F.posexplode(keys).alias("part", "key"))


def group_collisions(prints: DataFrame, column: str, groups: list[list[int]]) -> list[float]:
    keys = probe_keys(prints.select(column), column, [sum(1 << b for b in g) for g in groups])
    pairs = keys.groupBy("part", "key").agg(F.count("*").cast("double").alias("n")).groupBy("part").agg(F.sum(F.expr("n * (n - 1) / 2")).alias("pairs"))
    found = {part: n for part, n in pairs.collect()}  # a row per group
    return [found.get(k, 0.0) for k in range(len(groups))]


# -- buckets ----------------------------------------------------------------------------------------


def forest(codes: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Links of a spanning forest over rows whose codes differ in ``most`` bits or fewer.

    Each row is expanded once against the rows not reached yet.
    """
    rest = np.arange(len(codes))
    while len(rest):
        front, rest = [int(rest[0])], rest[1:]
        while front and len(rest):
            at = front.pop()
            near = np.bitwise_count(codes[rest] ^ codes[at]) <= most
            for b in rest[near]:
                yield at, int(b)
                front.append(int(b))
            rest = rest[~near]


def bucket_links(items: DataFrame, masks: list[int], code: str, ident: str, most: int) -> DataFrame:
    """``(a, b)`` links between ``ident`` values of items that meet in a bucket and pass the check.

    Buckets of one item are dropped by their counts. A bucket of over BLOCK_ROWS items is cut into
    blocks by hash and each two blocks meet in a task of their own, so no task holds a hot bucket.
    """
    keys = probe_keys(items, code, masks)
    sizes = keys.groupBy("part", "key").agg(F.count("*").alias("size")).where("size > 1")
    blocks = F.ceil(F.col("size") / BLOCK_ROWS).cast("int")
    own = F.pmod(F.xxhash64(ident), F.col("blocks")).cast("int")
    met = keys.join(sizes, ["part", "key"]).withColumn("blocks", blocks).withColumn("own", own)
    met = met.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    met = met.select("part", "key", F.least("own", "other").alias("b1"), F.greatest("own", "other").alias("b2"), code, ident)
    spot = ["part", "key", "b1", "b2"]
    met = met.repartition(*spot).sortWithinPartitions(*spot)

    def links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in _whole_groups(batches, held, spot):
            n = batch.num_rows
            where = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(4)]
            codes = batch.column(4).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)
            ids = batch.column(5).to_numpy(zero_copy_only=False)
            change = np.zeros(n, bool)
            for w in where:
                change[1:] |= w[1:] != w[:-1]
            starts = [0, *np.flatnonzero(change), n]
            a, b = [], []
            for lo, hi in zip(starts, starts[1:], strict=False):
                if hi - lo > 1:
                    for x, y in forest(codes[lo:hi], most):
                        a.append(ids[lo + x])
                        b.append(ids[lo + y])
            if a:
                yield pa.record_batch({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return met.mapInArrow(links, "a long, b long").distinct()


def _whole_groups(batches: Iterator[pa.RecordBatch], held: list[pa.RecordBatch], spot: list[str]) -> Iterator[pa.RecordBatch]:
    """Sorted batches regrouped so that no group is cut; a group has 2 * BLOCK_ROWS rows or so."""

    def joined() -> pa.RecordBatch:
        return pa.Table.from_batches(held).combine_chunks().to_batches()[0]

    for batch in batches:
        if not batch.num_rows:
            continue
        last = [batch.column(k)[-1].as_py() for k in range(len(spot))]
        same = np.ones(batch.num_rows, bool)
        for k, v in enumerate(last):
            same &= batch.column(k).to_numpy(zero_copy_only=False) == v
        tail = int(np.argmax(same))  # sorted: the last group is one run at the end
        if tail:
            held.append(batch.slice(0, tail))
            yield joined()
            held.clear()
        elif held and [held[-1].column(k)[-1].as_py() for k in range(len(spot))] != last:
            yield joined()
            held.clear()
        held.append(batch.slice(tail))
    if held:
        yield joined()


# -- the operator -----------------------------------------------------------------------------------


def fingerprints(docs: DataFrame, ident: str, text: str, shingle: int) -> DataFrame:
    """``(ident, fp)`` of every row; fp is the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            fp = [fingerprint(t, shingle) for t in raw_bytes(batch.column(1))]
            yield pa.record_batch({ident: batch.column(0), "fp": pa.array(fp, pa.int64())})

    kind = docs.schema[ident].dataType.simpleString()
    return docs.select(ident, text).mapInArrow(run, f"`{ident}` {kind}, fp long")


def linked_prints(prints: DataFrame, distance: int) -> DataFrame:
    """Links between distinct fingerprints (column ``fp``) at ``distance`` or fewer differing bits."""
    plan = plan_pigeonhole(bit_counts(prints, "fp"), distance, lambda groups: group_collisions(prints, "fp", groups))
    return bucket_links(prints.select("fp", F.col("fp").alias("node")), plan.masks(), "fp", "node", distance)


def simhash_classes(docs: DataFrame, ident: str = "doc_id", text: str = "text", shingle: int = 5, distance: int = 3) -> DataFrame:
    """``(ident, fingerprint, component_id)``: one row per row of ``docs``.

    ``fingerprint`` is 16 hex digits, ``component_id`` the smallest id among rows whose
    fingerprints are reachable over links of ``distance`` or fewer differing bits.
    """
    prints = staged(fingerprints(docs, ident, text, shingle), "prints")
    distinct = staged(prints.groupBy("fp").agg(F.min(ident).alias("least_id")), "distinct")
    roots = connected_components(linked_prints(distinct.select("fp"), distance), "a", "b")
    named = distinct.join(roots.select(F.col("node").alias("fp"), "root"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = named.groupBy("root").agg(F.min("least_id").alias("component_id"))
    classes = named.join(least, "root").select("fp", "component_id")
    return prints.join(classes, "fp").select(ident, F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def shingle_set(text: bytes | None, shingle: int) -> np.ndarray:
    """Sorted distinct shingle hashes; a text without words has one, zero."""
    hashes = shingle_hashes(words_of(text), shingle)
    return np.unique(hashes.view(">u8").ravel().astype(np.uint64)) if len(hashes) else np.zeros(1, np.uint64)


def bitmap(hashes: np.ndarray) -> bytes:
    """How many hashes there are, then whether an odd number of them has each value of their lowest bits: two to four bits a hash."""
    width = 1 << max(6, (2 * len(hashes) - 1).bit_length())
    odd = np.bincount((hashes & np.uint64(width - 1)).astype(np.int64), minlength=width).astype(np.uint8) & 1
    return len(hashes).to_bytes(4, "little") + np.packbits(odd, bitorder="little").tobytes()


def _words(bits: bytes, width: int) -> np.ndarray:
    """The bitmap as 64-bit words, folded to ``width`` words: the bitmap that fewer low bits would give."""
    return np.bitwise_xor.reduce(np.frombuffer(bits, "<u8", offset=4).reshape(-1, width), axis=0)


def may_be_similar(x: bytes, y: bytes, similarity: float) -> bool:
    """False only where two texts' :func:`bitmap` differ in more bits than hashes of similar texts can."""
    both = int.from_bytes(x[:4], "little") + int.from_bytes(y[:4], "little")
    width = (min(len(x), len(y)) - 4) // 8
    differ = int(np.bitwise_count(_words(x, width) ^ _words(y, width)).sum())
    return differ <= (1 - similarity) / (1 + similarity) * both + 1e-9


#: One row of a packed run: the text, a shingle hash, how many stand before it, and how many the text has.
_ROW = np.dtype([("node", "<i8"), ("h", "<i8"), ("at", "<i4"), ("size", "<i4")])
#: Rows that a task packs at once.
PACK_ROWS = 1 << 18
#: Texts a bucket of packed rows is meant for; buckets grow with the texts.
BUCKET_TEXTS = 2048
#: A hash met so often in one pack is dealt by pack, not by hash.
HOT = 32
#: Texts (by hash of their key) that tell which hashes are common, about; common ones come last in every prefix.
SAMPLE_TEXTS = 4096
SAMPLE_TIMES = 8


def common_hashes(texts: DataFrame, count: int, shingle: int) -> np.ndarray:
    """Sorted hashes that many texts of a sample hold. They only order the hashes: results are the same with any."""
    sample = texts.where(F.pmod(F.xxhash64("node"), F.lit(max(1, count // SAMPLE_TEXTS))) == 0) if count > SAMPLE_TEXTS else texts

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            sets = [shingle_set(t, shingle) for t in raw_bytes(batch.column(1))]
            yield pa.record_batch({"h": pa.array(np.concatenate(sets).view(np.int64))})

    found = sample.mapInArrow(run, "h long").groupBy("h").agg(F.count("*").alias("n")).where(F.col("n") >= SAMPLE_TIMES).collect()  # from the sample's texts only
    return np.sort(np.array([r.h for r in found], np.int64).view(np.uint64))


def prefix_rows(texts: DataFrame, shingle: int, similarity: float) -> DataFrame:
    """``(node, h, at, size)``: of the first shingle hashes of each text those that another text has too, how many stand before each, and how many the text has.

    Hashes stand in one order for all texts: rare ones by value, then common ones by value. Two
    texts of ``similarity`` or more (Jaccard) share one of these first ones, whatever the order:
    the rest of either is too small to hold the whole overlap. Rows travel packed, by bucket of
    their hash; a hash that is hot in a pack stays with its pack and sends one row of its own, so
    no bucket holds a hot hash. Rows may repeat.
    """
    count = texts.count()
    buckets = 1 << max(6, int(count // BUCKET_TEXTS).bit_length())
    common = texts.sparkSession.sparkContext.broadcast(common_hashes(texts, count, shingle))

    def chosen(t: bytes | None) -> np.ndarray:
        hashes = shingle_set(t, shingle)
        take = len(hashes) - int(np.ceil(similarity * len(hashes) - 1e-9)) + 1
        if len(common.value):
            spot = np.minimum(np.searchsorted(common.value, hashes), len(common.value) - 1)
            late = common.value[spot] == hashes
            hashes = np.concatenate([hashes[~late], hashes[late]])
        out = np.empty(take, _ROW)
        out["h"], out["at"], out["size"] = hashes[:take].view(np.int64), np.arange(take), len(hashes)
        return out

    def bucket_of(h: np.ndarray) -> np.ndarray:
        return (h.view(np.uint64) % np.uint64(buckets)).astype(np.int64)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, number = [], 0, TaskContext.get().partitionId()
        for batch in slices(batches):
            for node, t in zip(batch.column(0).to_pylist(), raw_bytes(batch.column(1)), strict=True):
                rows = chosen(t)
                rows["node"] = node
                held.append(rows)
                size += len(rows)
            if size >= PACK_ROWS:
                yield from dealt(np.concatenate(held), number)
                held, size, number = [], 0, number + 7919
        if held:
            yield from dealt(np.concatenate(held), number)

    def dealt(rows: np.ndarray, number: int) -> Iterator[pa.RecordBatch]:
        rows = rows[np.lexsort((rows["node"], rows["h"]))]
        first = np.flatnonzero(np.concatenate([[True], rows["h"][1:] != rows["h"][:-1]]))
        times = np.diff([*first, len(rows)])
        hot = np.repeat(times >= HOT, times)
        spot = bucket_of(rows["h"])
        own = buckets + number % buckets
        where = np.concatenate([spot[~hot], spot[first[times >= HOT]], np.full(int(hot.sum()), own, np.int64)])
        rows = np.concatenate([rows[~hot], rows[first[times >= HOT]], rows[hot]])
        order = np.argsort(where, kind="stable")
        where, rows = where[order], rows[order]
        starts = np.flatnonzero(np.concatenate([[True], where[1:] != where[:-1]]))
        parts = [rows[a:b].tobytes() for a, b in zip(starts, [*starts[1:], len(rows)], strict=True)]
        for at in range(0, len(parts), 64):
            yield pa.record_batch({"bucket": pa.array(where[starts[at : at + 64]]), "rows": pa.array(parts[at : at + 64], pa.binary())})

    def shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bucket, held = None, []
        for batch in slices(batches, 64):
            for b, data in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if b != bucket or b >= buckets:
                    yield from told(bucket, held)
                    bucket, held = b, []
                held.append(np.frombuffer(data.as_buffer(), _ROW))
        yield from told(bucket, held)

    def told(bucket: int | None, held: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        if not held:
            return
        rows = np.concatenate(held)
        if bucket < buckets:
            rows = rows[np.lexsort((rows["node"], rows["h"]))]
            fresh = np.concatenate([[True], (rows["h"][1:] != rows["h"][:-1]) | (rows["node"][1:] != rows["node"][:-1])])
            rows = rows[fresh]
            first = np.flatnonzero(np.concatenate([[True], rows["h"][1:] != rows["h"][:-1]]))
            times = np.diff([*first, len(rows)])
            rows = rows[np.repeat(times > 1, times)]
        for at in range(0, len(rows), 1 << 16):
            part = rows[at : at + (1 << 16)]
            yield pa.record_batch({name: pa.array(np.ascontiguousarray(part[name])) for name in _ROW.names})

    packs = texts.mapInArrow(pack, "bucket long, rows binary").repartition("bucket").sortWithinPartitions("bucket")
    return packs.mapInArrow(shared, "node long, h long, at int, size int")


def _texts_of(texts: DataFrame, asked: DataFrame, of: Callable[[bytes | None], bytes]) -> DataFrame:
    """``(node, of)`` of the texts whose node is among ``asked``; texts don't move.

    A bitmap of fixed size, whatever the input, spares most other texts the hashing; what it lets
    through beyond ``asked`` is joined away.
    """
    bit = F.pmod(F.xxhash64("node"), F.lit(1 << NODE_BITS))
    pages = asked.groupBy(F.shiftright(bit, 15).alias("page")).agg(F.bitmap_construct_agg(bit.bitwiseAND(F.lit(32767))).alias("bits"))
    bits = np.zeros((1 << NODE_BITS >> 15, 4096), np.uint8)
    for page, found in pages.collect():  # NODE_BITS bits, whatever the input
        bits[page] = np.frombuffer(found, np.uint8)
    shared = texts.sparkSession.sparkContext.broadcast(bits.ravel())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        told = shared.value
        for batch in slices(batches):
            spot = batch.column(2).to_numpy()
            part = batch.filter(pa.array((told[spot >> 3] >> (spot & 7) & 1).astype(bool)))
            if part.num_rows:
                yield pa.record_batch({"node": part.column(0), "of": pa.array([of(t) for t in raw_bytes(part.column(1))], pa.binary())})

    rows = texts.select("node", "text", bit.alias("spot")).mapInArrow(run, "node long, of binary")
    return rows.join(asked, "node", "left_semi").dropDuplicates(["node"])


def _both(pairs: DataFrame, of: DataFrame, passes: Callable[[bytes, bytes], bool]) -> DataFrame:
    """The ``(a, b)`` of ``pairs`` whose columns ``of`` pass."""

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 1024):
            keep = [passes(x, y) for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True)]
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    left, right = (of.select(F.col("node").alias(c), F.col("of").alias(f"of_{c}")) for c in "ab")
    return pairs.join(left, "a").join(right, "b").select("a", "b", "of_a", "of_b").mapInArrow(compare, "a long, b long")


def verified(pairs: DataFrame, texts: DataFrame, shingle: int, similarity: float) -> DataFrame:
    """The ``(a, b)`` whose texts have a Jaccard similarity of ``similarity`` or more over all their shingles."""

    def alike(x: bytes, y: bytes) -> bool:
        every = np.concatenate([np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)])
        common = len(every) - len(np.unique(every))
        return common >= similarity * (len(every) - common) - 1e-9

    asked = staged(pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct(), "asked")
    sets = staged(_texts_of(texts, asked, lambda t: shingle_set(t, shingle).tobytes()), "sets")
    return staged(_both(pairs, sets, alike), "pairs")


def open_pairs(met: DataFrame, bits: DataFrame, similarity: float) -> DataFrame:
    """``(a, b)`` of all texts that share a prefix hash, may be similar enough, and have different roots.

    Where ``h`` is the first hash two texts share, their overlap is at most one and what either
    has after it; their bitmaps tell most of the rest. A bucket of over BLOCK_ROWS texts is
    compared block against block.
    """
    sizes = met.groupBy("h").agg(F.ceil(F.count("*") / BLOCK_ROWS).cast("int").alias("blocks"), (F.min("root") != F.max("root")).alias("open")).where("open").drop("open")
    dealt = met.join(sizes, "h").withColumn("own", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select("h", F.least("own", "other").alias("b1"), F.greatest("own", "other").alias("b2"), "node", "root", "at", "size").join(bits, "node")
    spot = ["h", "b1", "b2"]
    dealt = dealt.select(*spot, "node", "root", "at", "size", "of").repartition(*spot).sortWithinPartitions(*spot)
    share = similarity / (1 + similarity)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _whole_groups(batches, [], spot):
            *where, node, root, at, size = [batch.column(k).to_numpy() for k in range(7)]
            maps, rest = batch.column(7), size - at
            change = np.zeros(len(node), bool)
            for w in where:
                change[1:] |= w[1:] != w[:-1]
            starts = [0, *np.flatnonzero(change), len(node)]
            a, b = [], []
            for lo, hi in zip(starts, starts[1:], strict=False):
                of: dict[tuple[int, int], np.ndarray] = {}

                def words(k: int, width: int, of=of) -> np.ndarray:
                    if (k, width) not in of:
                        of[k, width] = _words(maps[k].as_py(), width)
                    return of[k, width]

                wide = np.array([len(maps[k].as_buffer()) - 4 >> 3 for k in range(lo, hi)])
                for k in range(lo, hi - 1):
                    other = slice(k + 1, hi)
                    least = share * (size[k] + size[other]) - 1e-9
                    far = np.flatnonzero((root[other] != root[k]) & (np.minimum(rest[k], rest[other]) >= least)) + k + 1
                    for width in np.unique(np.minimum(wide[far - lo], wide[k - lo])).tolist():
                        part = far[np.minimum(wide[far - lo], wide[k - lo]) == width]
                        differ = np.bitwise_count(np.array([words(j, width) for j in part.tolist()]) ^ words(k, width)).sum(1)
                        part = part[differ <= (1 - 2 * share) * (size[k] + size[part]) + 1e-9]
                        a.append(np.minimum(node[part], node[k]))
                        b.append(np.maximum(node[part], node[k]))
            if a:
                yield pa.record_batch({"a": pa.array(np.concatenate(a)), "b": pa.array(np.concatenate(b))})

    return dealt.mapInArrow(run, "a long, b long").distinct()


def fingerprint_pairs(texts: DataFrame, shingle: int, distance: int) -> DataFrame:
    """``(a, b)`` of texts (column ``node``) whose fingerprints are the same or linked; each with one text of a fingerprint.

    They connect what links between fingerprints connect, with no more pairs than texts and links.
    """
    prints = staged(fingerprints(texts, "node", "text", shingle).distinct(), "prints")
    distinct = staged(prints.groupBy("fp").agg(F.min("node").alias("first")), "distinct")
    same = prints.join(distinct, "fp").where("node != first").select(F.col("first").alias("a"), F.col("node").alias("b"))
    of_a, of_b = (distinct.select(F.col("fp").alias(c), F.col("first").alias(f"of_{c}")) for c in "ab")
    links = linked_prints(distinct.select("fp"), distance).select("a", "b").join(of_a, "a").join(of_b, "b")
    return same.unionByName(links.select(F.col("of_a").alias("a"), F.col("of_b").alias("b")).where("a != b"))


def near_copies(docs: DataFrame, text: str = "text", shingle: int = 5, similarity: float = 0.8, distance: int = 3) -> DataFrame:
    """``(text_key, class_key)`` of every distinct text that is a near copy of another one.

    Near copies have a Jaccard similarity of ``similarity`` or more over their sets of word
    shingles; classes are what links between them connect. The first candidates are texts whose
    SimHash fingerprints differ in ``distance`` or fewer bits. For the pairs that fingerprints miss,
    candidates share a hash of the prefix of their sets (:func:`prefix_rows`), which no such pair can miss, are pruned by bitmaps, which
    no such pair fails, and verified on the whole sets. Texts are first compared with one text of
    each bucket; after that only pairs that are in different classes yet are compared, so a large
    class costs no pair of its own. Texts that differ in ASCII case and white space at the ends
    only share a key. Keys are longs; class_key is the smallest of a class.
    """
    texts = docs.select(near_key(text).alias("node"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    rows = staged(prefix_rows(texts, shingle, similarity).dropDuplicates(["node", "h"]), "prefixes")
    bits = staged(_texts_of(texts, rows.select("node").distinct(), lambda t: bitmap(shingle_set(t, shingle))), "bitmaps")
    first = rows.groupBy("h").agg(F.min(F.struct("node", "size", "at")).alias("first"), F.max("node").alias("last")).where("first.node != last").drop("last")
    met = staged(rows.join(first, "h"), "met")
    # What both have from the hash on must do, if it is the first they share; the others are met below.
    least = (F.col("size") + F.col("first.size")) * F.lit(similarity / (1 + similarity)) - 1e-9
    near = F.least(F.col("size") - F.col("at"), F.col("first.size") - F.col("first.at")) >= least
    star = staged(met.where((F.col("node") != F.col("first.node")) & near).select(F.col("first.node").alias("a"), F.col("node").alias("b")).distinct(), "stars")
    close = staged(_both(star, bits, lambda x, y: may_be_similar(x, y, similarity)), "close")
    printed = fingerprint_pairs(texts, shingle, distance).unionByName(close)
    asked = staged(printed.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "asked_pairs")
    linked = verified(asked, texts, shingle, similarity)
    known = staged(connected_components(linked, "a", "b"), "roots")
    rooted = met.drop("first").join(known, "node", "left").withColumn("root", F.coalesce("root", "node"))
    more = staged(open_pairs(rooted, bits, similarity).join(star, ["a", "b"], "left_anti"), "open")
    more = more if more.isEmpty() else verified(more, texts, shingle, similarity)
    found = known if more.isEmpty() else connected_components(more.unionByName(known.select(F.col("root").alias("a"), F.col("node").alias("b"))), "a", "b")
    return found.select(F.col("node").alias("text_key"), F.col("root").alias("class_key"))


_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _plain(text: str) -> F.Column:
    return F.translate(F.trim(F.coalesce(F.col(text), F.lit(""))), _UPPER, _LOWER)


def near_key(text: str) -> F.Column:
    """A long for a text, to compare texts by: spaces at the ends and ASCII case don't matter, null counts as empty.

    Two texts that share it by chance (a few in 10**10) are compared as one of them.
    """
    return F.xxhash64(_plain(text))


def drop_near_copies(docs: DataFrame, ident: str = "doc_id", text: str = "text", shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """``docs`` with one row of each class of near copies: that of the smallest id (nulls last).

    Classes are those of :func:`near_copies`; rows of texts that :func:`near_key` takes as equal
    are one class by a 128-bit key, so of repeated rows one stays and chance drops none. All
    columns are kept, whatever their names.
    """
    key, root = free_name(docs.columns, "near_key"), free_name(docs.columns, "near_root")
    classes = staged(near_copies(docs, text, shingle, similarity), "classes")
    classes = classes.unionByName(classes.select(F.col("class_key").alias("text_key"), "class_key").distinct()).select(F.col("text_key").alias(key), F.col("class_key").alias(root))
    whole = free_name([*docs.columns, key, root], "whole_key")
    order = F.struct(F.col(ident).isNull().alias("none"), F.col(ident).alias("ident"), F.md5(_plain(text)).alias("whole"))
    keyed = docs.select(F.md5(_plain(text)).alias(whole), near_key(text).alias(key), order.alias("order"))
    # Equal texts combine before they travel, so a group of any size sends a row per task.
    texts = keyed.groupBy(whole, key).agg(F.min("order").alias("order")).join(classes, key, "left")
    best = texts.groupBy(F.coalesce(F.col(root).cast("string"), F.col(whole)).alias("class")).agg(F.min("order").alias("best"))
    best = staged(best.select(F.col("best.ident").alias("keep_id"), F.col("best.whole").alias("keep_key")), "kept")
    held = docs.withColumn(whole, F.md5(_plain(text)))
    held = held.join(best, held[whole].eqNullSafe(best.keep_key) & held[ident].eqNullSafe(best.keep_id), "left_semi")
    return held.dropDuplicates([ident, whole]).select(*docs.columns)


# -- registered query ---------------------------------------------------------------------------------


def op1_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Classes of all documents by fingerprints of 3-word shingles at 2 or fewer differing bits."""
    return simhash_classes(table(spark, sf_dir, "documents"), "doc_id", "text", shingle=3, distance=2)


QUERIES = {"op1_simhash_near_dedup": op1_simhash_near_dedup}
