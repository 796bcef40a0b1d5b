"""Token files: static range asymmetric numeral coding of id streams in ascending id order.

One frequency table, counted over all ids and shared by all frames, drives the coder. A frame
holds whole documents (until it has FRAME_IDS ids) and is decoded alone: LANES interleaved coder
states advance together in vector operations, every CHECKPOINT steps the states and the word
position are kept so that parts of a frame can be decoded side by side, and checksums guard the
words and the ids of each part. Files are Parquet tables with a row per frame whose ``frame``
column is the binary layout of :func:`pack_frame`, so any store that Spark reads holds them.

Cases: null texts count as empty and hold the end id only; null document ids come first, as in
Spark's ascending order; repeated rows are repeated documents; a very long document makes its
frame longer; an empty table gives files without frames and no rows.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .bpe import default_tokenizer, ragged, splitter
from .common import slices, stage_path, staged, table

SCALE_BITS = 20
LANES = 2048
FRAME_IDS = 1 << 18
CHECKPOINT = 64
LOW = np.uint64(1 << 31)
MAGIC = b"RNSF"
#: Runs, and words, that a worker remembers the ids of.
MEMO_RUNS = 1_000_000
#: Texts that are tokenized together.
TOGETHER = 2048
_HEAD = struct.Struct("<4sHHIIIIII")


# -- frequency tables ---------------------------------------------------------------------------------


class FrequencyTable:
    """Counts scaled to a power of two; every symbol that occurs keeps one slot at least."""

    def __init__(self, counts: np.ndarray):
        self.freq = scaled(counts.astype(np.int64))
        self.start = np.concatenate([[0], np.cumsum(self.freq)[:-1]]).astype(np.uint64)
        self.slot = np.repeat(np.arange(len(counts), dtype=np.uint32), self.freq)
        self.freq = self.freq.astype(np.uint64)
        self.mark = zlib.crc32(self.freq.tobytes())


def scaled(counts: np.ndarray) -> np.ndarray:
    total, room = int(counts.sum()), 1 << SCALE_BITS
    if not total:
        return counts
    if np.count_nonzero(counts) > room:
        raise ValueError("more symbols than slots")
    out = np.maximum(counts * room // total, counts > 0)
    order = np.argsort(-counts, kind="stable")
    off = room - int(out.sum())
    if off > 0:
        out[order[0]] += off
    for k in order:  # a few of the largest give back what the smallest were lifted by
        if off >= 0:
            break
        give = min(-off, int(out[k]) - 1, max(1, int(out[k]) // 4))
        out[k] -= give
        off += give
    while off < 0:
        k = int(np.argmax(out))
        give = min(-off, max(1, int(out[k]) // 2))
        out[k] -= give
        off += give
    return out


# -- frames -------------------------------------------------------------------------------------------


def encode_ids(ids: np.ndarray, freq: FrequencyTable) -> tuple[np.ndarray, np.ndarray, list[tuple[np.ndarray, int]]]:
    """Final states, words in decoding order, and checkpoints ``(states, word position)``."""
    steps = -(-len(ids) // LANES)
    f_all, s_all = freq.freq[ids], freq.start[ids]
    limit = f_all << np.uint64(63 - SCALE_BITS)
    x = np.full(LANES, LOW, np.uint64)
    words: list[np.ndarray] = []
    marks: list[tuple[int, np.ndarray, int]] = []
    done = 0
    shift, half = np.uint64(SCALE_BITS), np.uint64(32)
    for step in range(steps - 1, -1, -1):
        a, b = step * LANES, min((step + 1) * LANES, len(ids))
        f, lane = f_all[a:b], x[: b - a]
        full = lane >= limit[a:b]
        if full.any():
            out = lane[full]
            words.append(out.astype(np.uint32))
            done += len(out)
            lane[full] = out >> half
        q = lane // f
        lane[:] = (q << shift) + (lane - q * f) + s_all[a:b]
        if step and step % CHECKPOINT == 0:
            marks.append((step, x.copy(), done))
    flat = np.concatenate(words[::-1]) if words else np.zeros(0, np.uint32)
    return x, flat, [(state, len(flat) - at) for _, state, at in reversed(marks)]


def decode_ids(count: int, states: np.ndarray, words: np.ndarray, freq: FrequencyTable) -> np.ndarray:
    """``count`` ids from the states and words at a frame's start or at a checkpoint."""
    out = np.empty(count, np.uint32)
    x, at = states.copy(), 0
    shift, half, mask = np.uint64(SCALE_BITS), np.uint64(32), np.uint64((1 << SCALE_BITS) - 1)
    for a in range(0, count, LANES):
        b = min(a + LANES, count)
        lane = x[: b - a]
        low = lane & mask
        symbol = freq.slot[low]
        out[a:b] = symbol
        lane[:] = freq.freq[symbol] * (lane >> shift) + low - freq.start[symbol]
        short = lane < LOW
        n = int(np.count_nonzero(short))
        if n:
            lane[short] = (lane[short] << half) | words[at : at + n]
            at += n
    return out


def pack_frame(lengths: np.ndarray, ids: np.ndarray, freq: FrequencyTable) -> bytes:
    """A frame: head, document lengths, states, checkpoints, checksums of ids by part, words.

    Head: magic, version, lanes, table mark, documents, ids, words, checkpoints, checksum of all
    that follows. All numbers are little-endian.
    """
    states, words, marks = encode_ids(ids, freq)
    part = CHECKPOINT * LANES
    sums = [zlib.crc32(ids[a : a + part].astype("<u4").tobytes()) for a in range(0, len(ids), part)]
    body = b"".join([lengths.astype("<u4").tobytes(), states.astype("<u8").tobytes(), *(s.astype("<u8").tobytes() + struct.pack("<I", at) for s, at in marks), np.array(sums, "<u4").tobytes(), words.astype("<u4").tobytes()])
    return _HEAD.pack(MAGIC, 1, LANES, freq.mark, len(lengths), len(ids), len(words), len(marks), zlib.crc32(body)) + body


class Frame:
    """A frame opened for decoding; its parts can be decoded in any order."""

    def __init__(self, data: bytes, freq: FrequencyTable):
        magic, version, lanes, mark, docs, self.count, n_words, n_marks, check = _HEAD.unpack_from(data)
        body = memoryview(data)[_HEAD.size :]
        if (magic, version, lanes) != (MAGIC, 1, LANES):
            raise ValueError("not a frame of this format")
        if mark != freq.mark:
            raise ValueError("the frame was written with another frequency table")
        if zlib.crc32(body) != check:
            raise ValueError("a frame's checksum doesn't hold")
        self.freq, at = freq, 0

        def take(kind: str, n: int) -> np.ndarray:
            nonlocal at
            out = np.frombuffer(body, kind, n, at)
            at += out.nbytes
            return out

        self.lengths = take("<u4", docs)
        self.starts = [(take("<u8", LANES), 0)]
        for _ in range(n_marks):
            state = take("<u8", LANES)
            self.starts.append((state, int(take("<u4", 1)[0])))
        part = CHECKPOINT * LANES
        self.sums = take("<u4", -(-self.count // part))
        self.words = take("<u4", n_words)

    def part(self, k: int) -> np.ndarray:
        """Ids of part ``k``, checked."""
        size = CHECKPOINT * LANES
        state, at = self.starts[k]
        ids = decode_ids(min(size, self.count - k * size), state, self.words[at:], self.freq)
        if zlib.crc32(ids.astype("<u4").tobytes()) != self.sums[k]:
            raise ValueError("the checksum of a frame's ids doesn't hold")
        return ids

    def ids(self) -> np.ndarray:
        return np.concatenate([self.part(k) for k in range(len(self.sums))]) if len(self.sums) else np.zeros(0, np.uint32)


# -- tokenizing ---------------------------------------------------------------------------------------


class Memory:
    """Ids of runs in columns: a batch's runs are found by one hash join, only new ones become Python's.

    Beyond MEMO_RUNS the runs that weren't met since the last turn are forgotten.
    """

    def __init__(self, split) -> None:
        self.split = split
        self.runs = pa.array([], pa.string())
        self.flat = np.zeros(0, np.uint32)
        self.starts = self.lengths = np.zeros(0, np.int64)
        self.met = np.zeros(0, bool)
        self.words: dict[str, bytes] = {}

    def runs_of(self, runs: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        found = pc.index_in(runs, value_set=self.runs)
        fresh = runs.filter(pc.is_null(found))
        at = found.fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64)
        if len(fresh):
            parts = list(self.joined(list(map(self.split.run_words, fresh.to_pylist()))))
            lengths = np.fromiter(map(len, parts), np.int64, len(parts)) // 4
            at[at < 0] = np.arange(len(self.lengths), len(self.lengths) + len(fresh))
            self.starts = np.concatenate([self.starts, len(self.flat) + np.cumsum(lengths) - lengths])
            self.flat = np.concatenate([self.flat, np.frombuffer(b"".join(parts), "<u4")])
            self.lengths = np.concatenate([self.lengths, lengths])
            self.runs = pa.concat_arrays([self.runs, fresh])
            self.met = np.concatenate([self.met, np.zeros(len(fresh), bool)])
        self.met[at] = True
        out = self.flat, self.starts[at], self.lengths[at]
        if len(self.lengths) > MEMO_RUNS:
            kept = np.flatnonzero(self.met)
            self.flat, ends = ragged(self.flat, self.starts, self.lengths, kept)
            self.runs, self.lengths = self.runs.take(pa.array(kept)), self.lengths[kept]
            self.starts, self.met = ends - self.lengths, np.zeros(len(kept), bool)
        return out

    def joined(self, words: list[list[str]]) -> Iterator[bytes]:
        """Ids of each list of words."""
        if len(self.words) > MEMO_RUNS:
            self.words.clear()
        known = self.words
        fresh = list(dict.fromkeys(w for ws in words for w in ws if w not in known))
        known.update(zip(fresh, self.split.encode(fresh), strict=True))
        return (known[ws[0]] if len(ws) == 1 else b"".join([known[w] for w in ws]) for ws in words)

    def words_of(self, words: list[str]) -> np.ndarray:
        return np.frombuffer(b"".join(self.joined([words])), "<u4")


_memories: dict[str, Memory] = {}


def ids_with_end(path: str, texts: pa.Array, end: int) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all texts in a row, each text's with the end id after them, and how many these are."""
    split = splitter(path)
    memory = _memories.setdefault(path, Memory(split))
    ids, lengths = split.encode_texts(texts, memory.runs_of, memory.words_of)
    return np.insert(ids, np.cumsum(lengths), end), lengths + 1


PLAIN = "range_no int, piece_no long, before long, idents array<{}>, lengths binary, ids binary, seen binary"


def tokenized(ranged: DataFrame, ident: str, path: str, end: int) -> DataFrame:
    """Rows of PLAIN: pieces of whole documents, in order, of rows that are dealt to ranges and sorted.

    A piece becomes a frame. ``before`` counts the ids in a range up to the piece; the last row of
    a range has no piece, but ``seen``: how often each id was met.
    """
    kind = ranged.schema[ident].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        range_no, piece, before, id_type = TaskContext.get().partitionId(), 0, 0, None
        seen = np.zeros(0, np.int64)
        for batch in slices(batches, TOGETHER):
            idents, id_type = batch.column(0), batch.column(0).type
            ids, lengths = ids_with_end(path, batch.column(1), end)
            more = np.bincount(ids)
            seen = np.pad(seen, (0, max(0, len(more) - len(seen))))
            seen[: len(more)] += more
            ends = np.cumsum(lengths)
            starts = ends - lengths
            cuts = [*np.flatnonzero(np.diff(starts // FRAME_IDS, prepend=-1)).tolist(), len(lengths)]
            for lo, hi in zip(cuts, cuts[1:], strict=False):
                a, b = int(starts[lo]), int(ends[hi - 1])
                yield _plain_row(range_no, piece, before + a, idents.slice(lo, hi - lo), lengths[lo:hi].astype("<u4").tobytes(), planes(ids[a:b]), None)
                piece += 1
            before += int(ends[-1])
        if piece:
            yield _plain_row(range_no, -1, 0, pa.nulls(0, id_type), None, None, seen.tobytes())

    return ranged.mapInArrow(run, PLAIN.format(kind))


def _plain_row(range_no: int, piece: int, before: int, idents: pa.Array, lengths: bytes | None, ids: bytes | None, seen: bytes | None) -> pa.RecordBatch:
    named = pa.ListArray.from_arrays(pa.array([0, len(idents)], pa.int32()), idents)
    columns = [pa.array([range_no], pa.int32()), pa.array([piece], pa.int64()), pa.array([before], pa.int64()), named, *(pa.array([x], pa.binary()) for x in (lengths, ids, seen))]
    return pa.RecordBatch.from_arrays(columns, names=["range_no", "piece_no", "before", "idents", "lengths", "ids", "seen"])


def planes(ids: np.ndarray) -> bytes:
    """Bytes of ids sorted by place value: these compress better and high places are mostly zero."""
    top = 2 if ids.max() < 1 << 16 else 4
    return bytes([top]) + ids.astype(f"<u{top}").view(np.uint8).reshape(-1, top).T.tobytes()


def unplaned(data: bytes) -> np.ndarray:
    top = data[0]
    return np.frombuffer(data, np.uint8, offset=1).reshape(top, -1).T.copy().view(f"<u{top}").ravel().astype(np.uint32)


# -- files --------------------------------------------------------------------------------------------


def write_token_files(docs: DataFrame, path: str, ident: str = "doc_id", text: str = "text", tokenizer: str | None = None, end: int = 0) -> None:
    """Encodes ``docs`` in ascending ``ident`` order to ``path``/frames and its table to ``path``/table.

    Texts are dealt to ranges of ids and sorted once; the pieces that become frames are written
    while they are tokenized and counted, and read back by the coder, without a further exchange.
    Frame rows carry their range and the ids before them in it: readers know offsets undecoded.
    """
    spark = docs.sparkSession
    kind = docs.schema[ident].dataType.simpleString()
    ranged = docs.select(ident, text).repartitionByRange(ident).sortWithinPartitions(ident)
    plain = staged(tokenized(ranged, ident, tokenizer or default_tokenizer(), end), "ids", compression="snappy")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 16):
            for data in batch.column(0).to_pylist():
                seen = np.frombuffer(data, np.int64)
                at = np.flatnonzero(seen)
                yield pa.record_batch({"id": pa.array(at, pa.int64()), "n": pa.array(seen[at])})

    counted = plain.where(F.col("seen").isNotNull()).select("seen").mapInArrow(count, "id long, n long").groupBy("id").agg(F.sum("n").alias("n"))
    counted.write.parquet(f"{path}/table")
    freq = spark.sparkContext.broadcast(_counts(spark, path))

    def frames(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _memories.clear()  # a worker that tokenized before is done with it
        shared = FrequencyTable(freq.value)
        for batch in slices(batches, 1):
            ids, lengths = unplaned(batch.column(5)[0].as_py()), np.frombuffer(batch.column(4)[0].as_py(), "<u4")
            added = [pa.array([len(ids)], pa.int64()), pa.array([pack_frame(lengths, ids, shared)], pa.binary())]
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(4)), *added], names=["range_no", "piece_no", "before", "idents", "n_ids", "frame"])

    pieces = plain.where(F.col("seen").isNull()).select("range_no", "piece_no", "before", "idents", "lengths", "ids")
    out = pieces.mapInArrow(frames, f"range_no int, piece_no long, before long, idents array<{kind}>, n_ids long, frame binary")
    out.write.option("compression", "uncompressed").parquet(f"{path}/frames")


def _counts(spark: SparkSession, path: str) -> np.ndarray:
    rows = spark.read.schema("id long, n long").parquet(f"{path}/table").collect()  # a row per vocabulary entry at most
    counts = np.zeros(max((r.id for r in rows), default=0) + 1, np.int64)
    for r in rows:
        counts[r.id] = r.n
    return counts


def read_token_files(spark: SparkSession, path: str, ident: str = "doc_id", then: Callable[[np.ndarray, np.ndarray], dict[str, pa.Array]] | None = None, schema: str = "ids array<int>") -> DataFrame:
    """``(ident, start, n_tokens, ids array<int>)`` of each document, decoded from the files.

    ``start`` is the number of ids of all documents before it: ids before its range, then those
    before its frame. Ranges are as many as an exchange has partitions, so their starts are small
    enough to broadcast whatever the input; frames aren't moved. ``then`` makes other columns (of
    ``schema``) out of a frame's ids and the documents' bounds in it, where it is decoded.
    """
    frames = spark.read.parquet(f"{path}/frames")
    kind = frames.schema["idents"].dataType.elementType.simpleString()
    freq = spark.sparkContext.broadcast(_counts(spark, path))
    ranges = frames.groupBy("range_no").agg(F.sum("n_ids").alias("range_ids"))
    ranges = ranges.select("range_no", (F.sum("range_ids").over(Window.orderBy("range_no")) - F.col("range_ids")).alias("range_start"))
    placed = frames.join(F.broadcast(ranges), "range_no").select("idents", "frame", (F.col("range_start") + F.col("before")).alias("frame_start"))
    then = then or (lambda ids, ends: {"ids": pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(ids.view(np.int32)))})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _memories.clear()
        shared = FrequencyTable(freq.value)
        for batch in slices(batches, 1):
            frame = Frame(batch.column(1)[0].as_py(), shared)
            n = frame.lengths.astype(np.int64)
            ends = np.concatenate([[0], np.cumsum(n)])
            yield pa.record_batch({ident: batch.column(0).flatten(), "start": pa.array(ends[:-1] + batch.column(2)[0].as_py(), pa.int64()), "n_tokens": pa.array(n)} | then(frame.ids(), ends))

    return placed.mapInArrow(run, f"`{ident}` {kind}, start long, n_tokens long, {schema}")


# -- registered query ---------------------------------------------------------------------------------


def checksums(ids: np.ndarray, ends: np.ndarray) -> dict[str, pa.Array]:
    """The checksum of each document's ids as little-endian 32-bit numbers."""
    data = memoryview(np.ascontiguousarray(ids.astype("<u4", copy=False)).view(np.uint8))
    at = (ends * 4).tolist()
    return {"ids_crc32": pa.array([zlib.crc32(data[a:b]) for a, b in zip(at, at[1:], strict=False)], pa.int64())}


def op5_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Writes all documents' ids to token files in the shared folder and describes what reads back."""
    path = stage_path(spark, "token-files")
    write_token_files(table(spark, sf_dir, "documents"), path)
    return read_token_files(spark, path, then=checksums, schema="ids_crc32 long")


QUERIES = {"op5_token_files": op5_token_files}
