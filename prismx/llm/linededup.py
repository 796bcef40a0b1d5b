"""Line dedup by a log-template tree.

A line's tokens are masked where they carry digits, and the line goes to a leaf of a tree of fixed
depth: its token count, then its leading tokens. Inside a leaf, lines that agree on enough token
positions share a template, whose differing positions are variable fields. Templates that recur
across documents that otherwise differ are dropped wherever they stand.

"Otherwise differ" keeps copies apart from boilerplate. A text's sketch is the SKETCH smallest
hashes of its byte windows. Texts whose sketches agree on a share of COPIES are copies, and so are
those that agree on MOST of them and on over LINES of their templates: scattered edits leave a
line its template, while pages of one site have lines of their own beside those they share. What
links between copies connect is a group. Each group that carries a template has one vote for it,
however its members divide into recurring and other lines, and a template with ``least_votes``
votes goes wherever it stands.

Cases: null and empty texts have no lines and are kept as they are; lines with fewer tokens than
``least_tokens`` and fewer than LEAST_BYTES bytes outside of variable fields are never dropped;
ties inside a leaf go to the
more frequent line, then the smaller hash; repeated rows are copies; other columns are kept,
whatever their names; an empty table gives an empty result.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import free_name, raw_bytes, slices, staged, table, text_key
from .components import connected_components

#: Leading tokens that lead to a leaf.
DEPTH = 3
#: Distinct lines of a leaf that one task compares; a larger leaf is compared block against block, to the same templates.
LEAF_LINES = 4096
#: Blocks that a round of a large leaf may take its templates from, at most.
MOST_BLOCKS = 16
#: Bits that tell which leaves have several lines, as a power of two (8 MB).
LEAF_BITS = 26
#: Lines that a task remembers to have sent.
MET_LINES = 500_000
#: Share of token positions on which a line agrees with its template.
SIMILARITY = 0.7
LEAST_TOKENS = 4
LEAST_BYTES = 32
LEAST_VOTES = 3
#: Hashes of a sketch, bytes of a window, and the smallest hashes by which copies meet.
SKETCH = 64
WINDOW_BYTES = 24
MEETING = 6
#: Share of a sketch on which copies agree; or a smaller share of it, and of their lines' templates.
COPIES = 5 / 6
MOST = 0.6
LINES = 0.75


_FIELD = re.compile(rb"\S*[0-9]\S*")
_DIGIT = re.compile(rb"[0-9]")


def _signed(digest: int) -> int:
    return digest - (1 << 64) if digest >> 63 else digest


def parsed(line: bytes) -> tuple[list[bytes], int, int]:
    """Masked tokens of a line, their hash, and the leaf (token count and leading tokens)."""
    tokens = (_FIELD.sub(b"<*>", line) if _DIGIT.search(line) else line).split()
    lead = b"%d " % len(tokens) + b" ".join(tokens[:DEPTH])
    return tokens, _signed(xxhash.xxh64_intdigest(b" ".join(tokens))), _signed(xxhash.xxh64_intdigest(lead))


def sketch(text: bytes) -> np.ndarray:
    """The SKETCH smallest distinct hashes of a text's windows of WINDOW_BYTES bytes; a shorter text is one window."""
    data = np.frombuffer(text.ljust(WINDOW_BYTES, b"\0"), np.uint8)
    words = np.lib.stride_tricks.sliding_window_view(data, 8)[: len(data) - WINDOW_BYTES + 17]
    words = np.ascontiguousarray(words).view("<u8").ravel()
    n = len(data) - WINDOW_BYTES + 1
    h = np.zeros(n, np.uint64)
    with np.errstate(over="ignore"):
        for k in range(0, WINDOW_BYTES, 8):
            h = (h ^ words[k : k + n]) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
    if n > 8 * SKETCH:
        low = np.unique(np.partition(h, 4 * SKETCH)[: 4 * SKETCH])
        if len(low) >= SKETCH:
            return low[:SKETCH]
    return np.unique(h)[:SKETCH]


_LINES = "array<struct<told: int, n_tokens: int, line_hash: long, leaf: long>>"


def text_rows(docs: DataFrame, text: str = "text") -> DataFrame:
    """``(key, lines, sketch)`` of each distinct text; ``told`` of a line is its bytes in tokens that are no field.

    Texts are parsed where they are read; only hashes move. Equal texts share a key and come once.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            rows, sketches = [], []
            for t in raw_bytes(batch.column(1)):
                found = [parsed(line) for line in t.split(b"\n")]
                rows.append([{"told": sum(len(w) for w in f[0] if w != b"<*>"), "n_tokens": len(f[0]), "line_hash": f[1], "leaf": f[2]} for f in found])
                sketches.append(sketch(t).view(np.int64))
            yield pa.record_batch({"key": batch.column(0), "lines": pa.array(rows, kind), "sketch": pa.array(sketches, pa.list_(pa.int64()))})

    kind = pa.list_(pa.struct([("told", pa.int32()), ("n_tokens", pa.int32()), ("line_hash", pa.int64()), ("leaf", pa.int64())]))
    texts = docs.where(F.col(text).isNotNull() & (F.col(text) != "")).select(text_key(text).alias("key"), F.col(text).alias("text"))
    return texts.mapInArrow(run, f"key binary, lines {_LINES}, sketch array<long>").dropDuplicates(["key"])


def line_rows(texts: DataFrame) -> DataFrame:
    """``(key, pos, told, n_tokens, line_hash, leaf)``: a row per line of :func:`text_rows`."""
    return texts.select("key", F.posexplode("lines").alias("pos", "x")).select("key", "pos", "x.*")


def copy_groups(carriers: DataFrame) -> DataFrame:
    """``(key, copies)`` of texts ``(key, sketch, held)`` that are copies of others; ``copies`` names their group, ``held`` their templates.

    Texts meet by each of their MEETING smallest hashes, which copies share some of, and are
    compared with one text of those that meet: never with all of them.
    """
    small = carriers.select("key", F.explode(F.slice("sketch", 1, MEETING)).alias("h"))
    first = small.groupBy("h").agg(F.min("key").alias("first"), F.max("key").alias("last")).where(F.col("first") != F.col("last")).select("h", "first")
    pairs = small.join(first, "h").where(F.col("key") != F.col("first")).select("first", "key").distinct()
    a, b = (carriers.select(F.col("key").alias(k), F.struct("sketch", "held").alias(f"of_{k}")) for k in ("first", "key"))

    def agree(name: str) -> F.Column:
        x, y = F.col(f"of_first.{name}"), F.col(f"of_key.{name}")
        return F.size(F.array_intersect(x, y)) / F.greatest(F.size(x), F.size(y), F.lit(1))

    met = pairs.join(a, "first").join(b, "key").withColumn("alike", agree("sketch")).where(F.col("alike") >= MOST - 1e-9)
    links = staged(met.where((F.col("alike") >= COPIES - 1e-9) | (agree("held") > LINES)).select("first", "key"), "links")
    return connected_components(links, "first", "key").select(F.col("node").alias("key"), F.col("root").alias("copies"))


def _shared_leaves(lines: DataFrame, least_tokens: int) -> np.ndarray:
    """A bit per leaf (hashed to LEAF_BITS bits) that tells whether it has two or more distinct lines.

    The bits are as many whatever the input; leaves that share a bit only let lines through that
    the grouping then leaves alone.
    """
    spans = lines.where(F.col("n_tokens") >= least_tokens).groupBy("leaf").agg((F.min("line_hash") != F.max("line_hash")).alias("shared")).where("shared")
    bit = F.pmod("leaf", F.lit(1 << LEAF_BITS))
    pages = spans.groupBy(F.shiftright(bit, 15).alias("page")).agg(F.bitmap_construct_agg(bit.bitwiseAND(F.lit(32767))).alias("bits"))
    out = np.zeros((1 << LEAF_BITS >> 15, 4096), np.uint8)
    for page, bits in pages.collect():
        out[page] = np.frombuffer(bits, np.uint8)
    return out.ravel()


def templates(docs: DataFrame, lines: DataFrame, text: str = "text", least_tokens: int = LEAST_TOKENS) -> DataFrame:
    """``(line_hash, template)`` of the distinct lines that share a template with another one.

    Only lines of leaves with several distinct lines are compared. Leaves that are too large for
    one task go to :func:`_large_templates`, which gives the templates that one task would.
    """
    shared = docs.sparkSession.sparkContext.broadcast(_shared_leaves(lines, least_tokens))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits, met = shared.value, set()
        for batch in slices(batches):
            out = []
            for t in raw_bytes(batch.column(0)):
                for line in (t or b"").split(b"\n"):
                    tokens, line_hash, leaf = parsed(line)
                    bit = leaf & ((1 << LEAF_BITS) - 1)
                    if len(tokens) >= least_tokens and bits[bit >> 3] >> (bit & 7) & 1 and line_hash not in met:
                        met.add(line_hash)
                        out.append((leaf, line_hash, b"".join([xxhash.xxh32_digest(w) for w in tokens])))
            if len(met) > MET_LINES:
                met.clear()
            if out:
                yield pa.record_batch({"leaf": pa.array([o[0] for o in out], pa.int64()), "line_hash": pa.array([o[1] for o in out], pa.int64()), "codes": pa.array([o[2] for o in out], pa.binary())})

    counts = lines.groupBy("line_hash").agg(F.count("*").alias("n"))
    held = docs.select(text).mapInArrow(run, "leaf long, line_hash long, codes binary").dropDuplicates(["line_hash"]).join(counts, "line_hash")
    held = staged(held, "leaf-lines")
    sizes = held.groupBy("leaf").agg(F.count("*").alias("size")).where("size > 1")
    sized = held.join(sizes, "leaf").select("leaf", "n", "line_hash", "codes", "size")
    every = _in_order(sized.where(F.col("size") <= LEAF_LINES).drop("size"))

    def group(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        leaf, rows, names, members, homes = None, None, [], [], []

        def told() -> Iterator[pa.RecordBatch]:
            counts: dict[int, int] = {}
            for h in homes:
                counts[h] = counts.get(h, 0) + 1
            pairs = [(m, h) for m, h in zip(members, homes, strict=True) if counts[h] > 1]
            if pairs:
                yield pa.record_batch({"line_hash": pa.array([m for m, _ in pairs], pa.int64()), "template": pa.array([h for _, h in pairs], pa.int64())})

        for batch in slices(batches, 1024):
            for at, line, data in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                codes = np.frombuffer(data, np.uint32)
                if at != leaf or len(codes) != rows.shape[1]:
                    yield from told()
                    leaf, members, homes, names = at, [], [], []
                    rows = np.empty((16, len(codes)), np.uint32)
                members.append(line)
                if names:
                    agree = (rows[: len(names)] == codes).mean(1)
                    best = int(np.argmax(agree))
                    if agree[best] >= SIMILARITY:
                        homes.append(names[best])
                        continue
                if len(names) == len(rows):
                    rows = np.concatenate([rows, np.empty_like(rows)])
                rows[len(names)] = codes
                names.append(line)
                homes.append(line)
        yield from told()

    small = every.mapInArrow(group, "line_hash long, template long")
    large = staged(sized.where(F.col("size") > LEAF_LINES), "large-leaves")
    return small if large.isEmpty() else small.unionByName(_large_templates(large))


def _in_order(lines: DataFrame) -> DataFrame:
    """Leaf by leaf, the more frequent line first, then the smaller hash: the order that templates are found in."""
    return lines.repartition("leaf").sortWithinPartitions("leaf", F.desc("n"), "line_hash")


def _large_templates(large: DataFrame) -> DataFrame:
    """``(line_hash, template)`` as in :func:`templates`, for leaves of any size.

    A round takes the first undecided lines of each leaf; those that agree with no earlier line of
    a template's own are new templates, and all lines of the leaf, dealt to blocks, are compared
    with them. What then agrees with no template is undecided still. Each line goes to the template
    before it that it agrees with best, whichever round found that, so blocks change no result.
    """
    rest, most, found = large, LEAF_LINES, []
    while not rest.isEmpty():
        rank = F.row_number().over(Window.partitionBy("leaf").orderBy(F.desc("n"), "line_hash"))
        first = staged(rest.withColumn("rank", rank).where(F.col("rank") <= most).drop("rank", "size"), "first-lines")
        lead = staged(_in_order(first).mapInArrow(_leaders, first.schema), "leaders")
        near = staged(_nearest(large, lead), "nearest")
        found.append(near)
        rest = staged(rest.join(first.select("line_hash"), "line_hash", "left_anti").join(near.select("line_hash"), "line_hash", "left_anti").select(*large.columns), "undecided")
        most = min(2 * most, MOST_BLOCKS * LEAF_LINES)
    every = found[0]
    for more in found[1:]:
        every = every.unionByName(more)
    homes = every.groupBy("line_hash").agg(F.min_by("template", F.struct(-F.col("agree"), -F.col("n"), F.col("template"))).alias("template"))
    homes = staged(homes, "homes")
    return homes.unionByName(homes.select(F.col("template").alias("line_hash"), "template").distinct())


def _leaders(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The lines, sorted by leaf and order, that agree with no line before them that is returned."""
    leaf, rows, count = None, None, 0
    for batch in slices(batches, 1024):
        keep = []
        for k, (at, data) in enumerate(zip(batch.column(0).to_pylist(), batch.column(3).to_pylist(), strict=True)):
            codes = np.frombuffer(data, np.uint32)
            if at != leaf or len(codes) != rows.shape[1]:
                leaf, rows, count = at, np.empty((16, len(codes)), np.uint32), 0
            if count and ((rows[:count] == codes).mean(1) >= SIMILARITY).any():
                continue
            if count == len(rows):
                rows = np.concatenate([rows, np.empty_like(rows)])
            rows[count] = codes
            count += 1
            keep.append(k)
        if keep:
            yield batch.take(pa.array(keep, pa.int32()))


def _nearest(lines: DataFrame, lead: DataFrame) -> DataFrame:
    """``(line_hash, template, n, agree)``: of the leaders before a line, the one with most equal tokens (then the first), if it is a template of the line."""
    blocks = lines.select("leaf", F.ceil(F.col("size") / LEAF_LINES).cast("int").alias("blocks")).distinct()
    met = lead.join(blocks, "leaf").withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    met = met.select("leaf", "block", F.lit(0).alias("kind"), "n", "line_hash", "codes")
    block = F.pmod(F.xxhash64("line_hash"), F.ceil(F.col("size") / LEAF_LINES)).cast("int")
    own = lines.join(lead.select("leaf").distinct(), "leaf", "left_semi").select("leaf", block.alias("block"), F.lit(1).alias("kind"), "n", "line_hash", "codes")
    spot = ["leaf", "block"]
    dealt = met.unionByName(own).repartition(*spot).sortWithinPartitions(*spot, "kind", F.desc("n"), "line_hash")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        where, order, codes, rows = None, [], [], None
        for batch in slices(batches, 1024):
            out = []
            for leaf, spot, kind, n, line, data in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                if (leaf, spot) != where:
                    where, order, codes, rows = (leaf, spot), [], [], None
                if not kind:
                    order.append((-n, line))
                    codes.append(np.frombuffer(data, np.uint32))
                    continue
                if rows is None:
                    rows = np.array(codes)
                mine, before = np.frombuffer(data, np.uint32), bisect_left(order, (-n, line))
                if not before or len(mine) != rows.shape[1]:
                    continue
                agree = (rows[:before] == mine).sum(1)
                best = int(np.argmax(agree))
                if agree[best] / len(mine) >= SIMILARITY:
                    out.append((line, order[best][1], -order[best][0], int(agree[best])))
            if out:
                yield pa.record_batch({name: pa.array([o[k] for o in out], pa.int64()) for k, name in enumerate(("line_hash", "template", "n", "agree"))})

    return dealt.mapInArrow(run, "line_hash long, template long, n long, agree long")


def recurring_lines(docs: DataFrame, text: str = "text", least_votes: int = LEAST_VOTES, least_tokens: int = LEAST_TOKENS) -> DataFrame:
    """``(key, pos)`` of the lines to drop, by text key: equal texts lose equal lines."""
    texts = staged(text_rows(docs, text), "texts")
    plain = line_rows(texts)
    shared = templates(docs, plain, text, least_tokens)
    long = (F.col("n_tokens") >= least_tokens) | (F.col("told") >= LEAST_BYTES)
    named = plain.where(long).join(shared, "line_hash", "left").select("key", "pos", F.coalesce("template", "line_hash").alias("template"))
    named = staged(named, "named-lines")
    every = named
    if least_votes > 1:
        common = named.groupBy("template").agg(F.min("key").alias("first"), F.max("key").alias("last")).where(F.col("first") != F.col("last")).select("template")
        named = named.join(common, "template", "left_semi")
    carried = named.select("key", "template").distinct()
    often = carried.groupBy("template").agg(F.count("*").alias("texts")).where(F.col("texts") >= least_votes).select("template")
    again = staged(named.join(often, "template", "left_semi"), "recurring")
    # Only texts that carry a template of enough texts are grouped.
    carrying = again.select("key").distinct()
    held = every.join(carrying, "key", "left_semi").groupBy("key").agg(F.collect_set("template").alias("held"))
    carriers = staged(texts.select("key", "sketch").join(held, "key"), "carriers")
    votes = again.join(copy_groups(carriers), "key", "left").select("template", F.coalesce("copies", "key").alias("copies")).distinct().groupBy("template").agg(F.count("*").alias("votes"))
    return again.join(votes.where(F.col("votes") >= least_votes), "template", "left_semi").select("key", "pos")


def drop_recurring_lines(docs: DataFrame, text: str = "text", least_votes: int = LEAST_VOTES, least_tokens: int = LEAST_TOKENS) -> tuple[DataFrame, str, str]:
    """``docs`` with recurring lines taken out of ``text``, and the names of two added columns:
    the lines before, and how many were dropped (null texts stay null and have no lines)."""
    key, gone, dropped, lines = (free_name(docs.columns, n) for n in ("line_key", "gone", "n_dropped", "n_lines"))
    drops = recurring_lines(docs, text, least_votes, least_tokens).groupBy("key").agg(F.collect_set("pos").alias(gone)).withColumnRenamed("key", key)
    joined = docs.withColumn(key, text_key(text)).join(staged(drops, "drops"), key, "left")
    parts = F.split(F.col(text), "\n")
    kept = F.array_join(F.filter(parts, lambda line, i: ~F.array_contains(F.col(gone), i)), "\n")
    out = joined.withColumn(lines, F.when(F.coalesce(F.col(text), F.lit("")) == "", 0).otherwise(F.size(parts)).cast("long"))
    out = out.withColumn(dropped, F.coalesce(F.size(gone), F.lit(0)).cast("long")).withColumn(text, F.when(F.col(gone).isNull(), F.col(text)).otherwise(kept))
    return out.select(*docs.columns, lines, dropped), lines, dropped


# -- registered query ---------------------------------------------------------------------------------


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents with their recurring lines dropped: what is left, and how much went."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out, lines, dropped = drop_recurring_lines(docs)
    return out.select("doc_id", F.col(lines).alias("n_lines"), F.col(dropped).alias("n_dropped"), "text")


QUERIES = {"op4_line_dedup": op4_line_dedup}
