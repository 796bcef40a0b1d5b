"""Byte-level BPE by a distinct-word table.

Texts are split into the tokenizer's own pre-tokens ("words"). Documents travel in packed blocks;
each block sends its distinct words, dealt by hash, to be encoded once per word in the corpus, and
the ids come back to the block as a dictionary, joined to the words by their positions. Decoding
joins ids to the pieces of the vocabulary. No table of all words is ever collected or broadcast.

Cases: null texts count as empty and have no ids; an empty table gives an empty result; repeated
rows and null or equal ids keep one row each; texts of any length are split whole, and blocks are
cut by bytes, so a long text only makes its block longer.
"""

from __future__ import annotations

import functools
import json
import os
import re
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import slices, table

#: Text bytes of a block of documents, whose distinct words make one dictionary.
BLOCK_BYTES = 12 << 20
#: Most shares that the words of a block are dealt to.
MOST_SHARES = 2000
#: Distinct words that a worker holds the ids of; beyond it a word may be encoded again.
MEMO_WORDS = 200_000
#: Words sent to the tokenizer in one call.
ENCODE_ROWS = 4096
#: Texts whose runs are looked up together.
TEXT_ROWS = 1024
#: Mark before the first run of a text, a noncharacter that no text split by runs holds.
FIRST = "\ufdd0"


def default_tokenizer() -> str:
    """Path of the public 50k byte-level vocabulary."""
    from prismx import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


# -- splitting ----------------------------------------------------------------------------------------

# The letters, numbers and white space up to U+024F, and punctuation that is neither.
_LETTERS = "A-Za-zªµºÀ-ÖØ-öø-ɏ"
_NUMBERS = "0-9²³¹¼-¾"
_SPACES = "\\t-\\r \u0085 "
_KNOWN = re.compile("[\u0000-ɏ‐-‧‰-⁞₠-₿℀-℁™]*")
_WORD = re.compile(f"'(?:[stmd]|re|ve|ll)| ?[{_LETTERS}]+| ?[{_NUMBERS}]+| ?[^{_SPACES}{_LETTERS}{_NUMBERS}]+|[{_SPACES}]+(?![^{_SPACES}])|[{_SPACES}]+")

_LATIN = bytes([*range(0x80), *range(0x80, 0xC0), *range(0xC2, 0xC9)])  # all bytes of characters up to U+023F
_BLANKS = " \n\t\x0b\x0c\r\u0085\u00a0"


def known_characters(text: str) -> bool:
    """Whether the regular expression splits as the tokenizer does; most texts are told by their bytes."""
    return text.isascii() or not text.encode("utf-8", "surrogatepass").translate(None, _LATIN) or _KNOWN.fullmatch(text) is not None


@functools.cache
def byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in a byte-level vocabulary: itself if it prints, else one from U+0100 on."""
    printable = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    return {b: chr(b) for b in printable} | {b: chr(0x100 + k) for k, b in enumerate(b for b in range(256) if b not in printable)}


class Splitter:
    """Cuts texts into the words that the tokenizer encodes one by one.

    Characters whose class is the same in every Unicode version take a regular expression; a text
    with any other goes through the tokenizer's own pre-tokenizer. Strings of special tokens are
    words of their own.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        special = sorted((t.content for t in self.tokenizer.get_added_tokens_decoder().values()), key=len, reverse=True)
        self.special = set(special)
        stated = json.loads(self.tokenizer.to_str())
        first = stated["pre_tokenizer"] or {}
        #: Whether a word's ids are those of its bytes' letters by the model alone.
        self.direct = stated["model"]["type"] == "BPE" and not stated["model"]["dropout"] and stated["normalizer"] is None and first.get("type") == "ByteLevel" and not first["add_prefix_space"]
        self.ids = [i.to_bytes(4, "little") for i in range(self.tokenizer.get_vocab_size() + 1)] if self.direct else []
        self.cut = re.compile("(" + "|".join(map(re.escape, special)) + ")") if special else None

    def words(self, text: str) -> list[str]:
        if self.cut and self.cut.search(text):
            out: list[str] = []
            for part in self.cut.split(text):
                if part in self.special:
                    out.append(part)
                elif part:
                    out += self.plain(part)
            return out
        return self.plain(text)

    def parted(self, texts: pa.Array) -> tuple[pa.Array, np.ndarray, np.ndarray, dict[int, list[str]]]:
        """Runs of many texts: the distinct ones, an index into them for each run, the runs of each text, and texts to split apart.

        A space after no white space always begins a word, so texts are cut before such spaces
        and a run is split alike wherever it stands; a text's first run bears the mark FIRST.
        Texts where spaces follow white space, with special tokens, or with characters that need
        the pre-tokenizer have one empty run here, and their words in the last result.
        """
        apart: dict[int, list[str]] = {}
        for k, text in enumerate(texts.to_pylist()):
            if text is None or any(c in text and c + " " in text for c in _BLANKS) or any(s in text for s in self.special) or not known_characters(text):
                apart[k] = self.words(text or "")
        if apart:
            texts = pa.array([("" if k in apart else t) for k, t in enumerate(texts.to_pylist())], pa.string())
        cut = pc.split_pattern(pc.binary_join_element_wise(FIRST, texts, ""), " ")
        coded = cut.flatten().dictionary_encode()
        return coded.dictionary, coded.indices.to_numpy(), pc.list_value_length(cut).to_numpy(), apart

    def run_words(self, run: str) -> list[str]:
        """Words of a run as :meth:`parted` gives them; letters only are one word."""
        if run.isalpha():
            return [" " + run]
        return _WORD.findall(run[1:] if run[:1] == FIRST else " " + run)

    def distinct_words(self, texts: pa.Array) -> set[str]:
        runs, _, _, apart = self.parted(texts)
        return {w for r in runs.to_pylist() for w in self.run_words(r)}.union(*apart.values())

    def encode_texts(self, texts: pa.Array, runs_of: Callable[[pa.Array], tuple[np.ndarray, np.ndarray, np.ndarray]], words_of: Callable[[list[str]], np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in a row, and how many each has.

        ``runs_of`` gives, for distinct runs, an array of ids and where each run's stretch of it
        begins and how long it is; ``words_of`` gives all ids of a list of words.
        """
        runs, index, counts, apart = self.parted(texts)
        flat, starts, lengths = runs_of(runs)
        ids, ends = ragged(flat, starts, lengths, index)
        totals = np.diff(np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum(counts)])])
        if apart:
            pieces = np.split(ids, np.cumsum(totals)[:-1])
            for k, ws in apart.items():
                pieces[k] = words_of(ws)
            ids, totals = np.concatenate(pieces), np.array([len(x) for x in pieces], np.int64)
        return ids, totals

    def plain(self, text: str) -> list[str]:
        if known_characters(text):
            return _WORD.findall(text)
        return [text[a:b] for _, (a, b) in self._spans(text)]

    def _spans(self, text: str):
        """Pre-tokens with spans; pieces of one character that share a span are one word."""
        return self.tokenizer.pre_tokenizer.pre_tokenize_str(text)

    def encode(self, words: list[str]) -> list[bytes]:
        """Little-endian 4-byte ids of each word, by the tokenizer's model, or by all of the tokenizer where that does more.

        Then many words go in one call, parted by a special token, which never joins its neighbours.
        """
        if self.direct:
            ids, cut, letters = self.ids, self.tokenizer.model.tokenize, byte_letters()
            special = {s: ids[self.tokenizer.token_to_id(s)] for s in self.special}
            return [special[w] if w in special else b"".join([ids[t.id] for t in cut(w.encode().decode("latin-1").translate(letters))]) for w in words]
        mark = next(iter(self.special), None)
        if mark is None:
            return [np.array(e.ids, "<u4").tobytes() for e in self.tokenizer.encode_batch(words, add_special_tokens=False)]
        named = {s: self.tokenizer.token_to_id(s) for s in self.special}
        out: list[bytes] = []
        for at in range(0, len(words), ENCODE_ROWS):
            part = words[at : at + ENCODE_ROWS]
            joined = mark.join(["" if w in named else w for w in part])
            ids = np.array(self.tokenizer.encode_batch_fast([joined], add_special_tokens=False)[0].ids, "<u4")
            cuts = np.flatnonzero(ids == named[mark]) * 4
            data = ids.tobytes()
            out += [data[a:b] for a, b in zip([0, *(cuts + 4).tolist()], [*cuts.tolist(), len(data)], strict=True)]
            for k, w in enumerate(part):
                if w in named:
                    out[at + k] = np.array([named[w]], "<u4").tobytes()
        return out


def ragged(flat: np.ndarray, starts: np.ndarray, lengths: np.ndarray, index: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Stretches of ``flat`` one after the other, as ``index`` names them, and where each ends."""
    size = lengths[index]
    ends = np.cumsum(size)
    at = np.arange(ends[-1] if len(ends) else 0, dtype=np.int32)
    at -= np.repeat((ends - size - starts[index]).astype(np.int32), size)
    return flat[at], ends


class Dictionary:
    """Ids of the words of a block, in arrays: words are found by a hash join of columns."""

    def __init__(self, tables: list[pa.Table]):
        self.words = pa.chunked_array([c for t in tables for c in t.column("word").chunks], pa.string()).combine_chunks()
        ids = pa.chunked_array([c for t in tables for c in t.column("ids").chunks], pa.binary()).combine_chunks()
        lengths = pc.binary_length(ids).to_numpy(zero_copy_only=False).astype(np.int64) // 4 if len(ids) else np.zeros(0, np.int64)
        self.flat = np.frombuffer(b"".join(ids.to_pylist()), "<u4")
        self.lengths, self.starts = lengths, np.cumsum(lengths) - lengths

    def ids_of(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """How many ids each word has, and all of them in a row."""
        found = pc.index_in(pa.array(words, pa.string()), value_set=self.words)
        if found.null_count:
            raise KeyError("a word of the block has no ids")
        index = found.to_numpy(zero_copy_only=False)
        return self.lengths[index], ragged(self.flat, self.starts, self.lengths, index)[0]

    def runs_of(self, split: Splitter, runs: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        words = list(map(split.run_words, runs.to_pylist()))
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        per_word, flat = self.ids_of([w for ws in words for w in ws])
        upto = np.concatenate([[0], np.cumsum(per_word)])
        bounds = upto[np.concatenate([[0], np.cumsum(sizes)])]
        return flat, bounds[:-1], np.diff(bounds)


_splitters: dict[str, Splitter] = {}


def splitter(path: str) -> Splitter:
    """One splitter per Python worker and vocabulary."""
    if path not in _splitters:
        _splitters[path] = Splitter(path)
    return _splitters[path]


# -- encoding -----------------------------------------------------------------------------------------


def packed(batches: list[pa.RecordBatch]) -> bytes:
    """Arrow batches as one compressed stream."""
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batches[0].schema, options=pa.ipc.IpcWriteOptions(compression=pa.Codec("zstd", 6))) as out:
        for batch in batches:
            out.write_batch(batch)
    return sink.getvalue().to_pybytes()


def unpacked(data: bytes) -> pa.Table:
    return pa.ipc.open_stream(data).read_all()


def encode(docs: DataFrame, ident: str = "doc_id", text: str = "text", tokenizer: str | None = None, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """``(ident, ids array<int>)``: one row per row of ``docs``, as the tokenizers library encodes its text."""
    path = tokenizer or default_tokenizer()
    kind = docs.schema[ident].dataType.simpleString()
    shares = min(MOST_SHARES, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, number, held, size = TaskContext.get().partitionId(), 0, [], 0

        def block() -> pa.RecordBatch:
            out = {"block": pa.array([(task << 32) + number], pa.int64()), "texts": pa.array([packed(held)], pa.binary())}
            held.clear()
            return pa.record_batch(out)

        for batch in slices(batches, TEXT_ROWS):
            held.append(pa.record_batch({"ident": batch.column(0), "text": batch.column(1)}))
            size += batch.column(1).nbytes
            if size >= block_bytes:
                yield block()
                number, size = number + 1, 0
        if held:
            yield block()

    def distinct(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        split = splitter(path)
        for batch in slices(batches, 1):
            words: set[str] = set()
            for part in slices(unpacked(batch.column(1)[0].as_py()).to_batches(), TEXT_ROWS):
                words |= split.distinct_words(part.column("text"))
            dealt: list[list[str]] = [[] for _ in range(shares)]
            for w in words:
                dealt[zlib.crc32(w.encode()) % shares].append(w)
            words.clear()
            for share, part in enumerate(dealt):
                if part:
                    part.sort()
                    rows = packed([pa.record_batch({"word": pa.array(part, pa.string())})])
                    yield pa.record_batch({"block": batch.column(0), "share": pa.array([share], pa.int32()), "words": pa.array([rows], pa.binary())})

    def once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        split, memo, now = splitter(path), {}, None
        for batch in slices(batches, 1):
            if batch.column(1)[0].as_py() != now or len(memo) > MEMO_WORDS:
                memo.clear()
                now = batch.column(1)[0].as_py()
            words = unpacked(batch.column(2)[0].as_py()).column("word").combine_chunks()
            listed = words.to_pylist()
            fresh = [w for w in listed if w not in memo]
            memo.update(zip(fresh, split.encode(fresh), strict=True))
            rows = packed([pa.record_batch({"word": words, "ids": pa.array([memo[w] for w in listed], pa.binary())})])
            yield pa.record_batch({"block": batch.column(0), "dictionary": pa.array([rows], pa.binary())})

    def joined(blocks: pa.Table, shares: pa.Table) -> pa.Table:
        split = splitter(path)
        dictionary = Dictionary([unpacked(data.as_py()) for data in shares.column("dictionary")])
        idents, lists = [], []
        for data in blocks.column("texts"):
            for batch in slices(unpacked(data.as_py()).to_batches(), TEXT_ROWS):
                flat, lengths = split.encode_texts(batch.column("text"), lambda runs: dictionary.runs_of(split, runs), lambda words: dictionary.ids_of(words)[1])
                offsets = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
                lists.append(pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat.view(np.int32))))
                idents.append(batch.column("ident"))
        return pa.table({ident: pa.chunked_array(idents), "ids": pa.chunked_array(lists)})

    blocks = docs.select(ident, text).mapInArrow(pack, "block long, texts binary").repartition("block")
    words = blocks.mapInArrow(distinct, "block long, share int, words binary")
    coded = words.repartition("share").sortWithinPartitions("share").mapInArrow(once, "block long, dictionary binary")
    return blocks.groupBy("block").cogroup(coded.groupBy("block")).applyInArrow(joined, f"`{ident}` {kind}, ids array<int>")


# -- decoding -----------------------------------------------------------------------------------------


def pieces(path: str) -> list[bytes]:
    """Bytes of each id: the byte-level alphabet undone; special tokens stand for their own text."""
    with open(path, encoding="utf-8") as f:
        stated = json.load(f)
    letter = {c: b for b, c in byte_letters().items()}
    special = {t["id"]: t["content"] for t in stated["added_tokens"]}
    names = {i: w for w, i in stated["model"]["vocab"].items()} | special
    out = [b""] * (max(names) + 1)
    for i, w in names.items():
        out[i] = w.encode() if i in special or any(c not in letter for c in w) else bytes(letter[c] for c in w)
    return out


def piece_table(spark: SparkSession, tokenizer: str | None = None) -> DataFrame:
    """``(id int, piece binary)``, a row per entry of the vocabulary."""
    return spark.createDataFrame(list(enumerate(map(bytearray, pieces(tokenizer or default_tokenizer())))), "id int, piece binary")


def decode(encoded: DataFrame, ident: str = "doc_id", ids: str = "ids", tokenizer: str | None = None) -> DataFrame:
    """``(ident, ids, text)``: ids joined to pieces, in place, invalid UTF-8 replaced.

    The piece table has a row per entry of the vocabulary (50 thousand), whatever the input. Its
    pieces, in order of their ids, go to every task as one array; each id takes the piece at its
    place, so the join moves none of the ids. Ids outside the table decode to nothing, as do nulls.
    Bytes go as characters of the same number until a text is whole, since a piece may end inside one.
    """
    listed = "\uffff".join(p.decode("latin-1") for p in pieces(tokenizer or default_tokenizer()))
    table = F.split(F.lit(listed), "\uffff", -1)  # a constant, split once by the optimizer
    piece = F.transform(F.coalesce(F.col(ids), F.array().cast("array<int>")), lambda i: F.get(table, i))
    whole = F.make_valid_utf8(F.encode(F.array_join(piece, ""), "ISO-8859-1").cast("string"))
    return encoded.select(ident, ids, whole.alias("text"))


# -- registered query ---------------------------------------------------------------------------------


def op9_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digests of all documents' ids and of what they decode to."""
    decoded = decode(encode(table(spark, sf_dir, "documents")))
    listed = F.array_join(F.col("ids").cast("array<string>"), ",")
    return decoded.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), F.sha2(listed, 256).alias("ids_sha256"), F.sha2("text", 256).alias("decoded_sha256"))


QUERIES = {"op9_bpe_round_trip": op9_bpe_round_trip}
