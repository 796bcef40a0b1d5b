"""Benchmark decontamination by a Wu-Manber search over words.

Test strings are windows of consecutive benchmark words. A table of two-word blocks tells how far
the search may jump; where it says zero, the test strings whose last words have the same hash are
compared directly. Strings of one length make one search, so short items don't shorten the jumps
of long ones. Texts are searched whole, where they are; only the test strings travel.

Cases: null texts have no words; an item without words has no window; windows that occur several
times, in one item or in many, count for each of their items; equal ids and repeated rows keep
one row each; null item ids are no item names but their windows still hit; empty tables give no
hits or no rows.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from math import ceil

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import free_name, raw_bytes, slices, table

WINDOW = 10
#: Words of the shortest item whose occurrence rejects a document; shorter ones stand in clean texts by chance.
LEAST_WORDS = 5
#: Text bytes of test items that travel to the workers at once; more items make more passes.
PATTERN_BYTES = 8 << 20
# Fixed value: the words of lower-cased UTF-8 text (all bytes but ASCII ones that are no letter or digit).
_WORD = re.compile(rb"[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")
_UPPER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")


def words_of(text: bytes | None) -> list[bytes]:
    return _WORD.findall((text or b"").translate(_UPPER))


class WuManber:
    """All windows of one length: block shifts, suffix buckets and the strings themselves."""

    def __init__(self, length: int):
        self.length = length
        self.block = min(2, length)
        self.most = length - self.block + 1
        self.shift: dict[tuple, int] = {}
        self.bucket: dict[int, list[tuple[tuple, set]]] = {}

    def add(self, window: tuple, item) -> None:
        found = self.bucket.setdefault(self.suffix(window[-self.block :]), [])
        for known, items in found:
            if known == window:
                items.add(item)
                return
        found.append((window, {item}))
        for end in range(self.block, self.length + 1):
            block = window[end - self.block : end]
            self.shift[block] = min(self.shift.get(block, self.most), self.length - end)

    @staticmethod
    def suffix(block: tuple) -> int:
        return hash(block) & 0xFFFF

    def search(self, words: list[bytes]) -> Iterator[tuple[int, set]]:
        """``(first word, items)`` of each occurrence."""
        shift, most, m, last = self.shift, self.most, self.length, len(words)
        two, at = self.block == 2, self.length
        while at <= last:
            block = (words[at - 2], words[at - 1]) if two else (words[at - 1],)
            jump = shift.get(block, most)
            if jump:
                at += jump
                continue
            for window, items in self.bucket.get(self.suffix(block), ()):
                if all(a == b for a, b in zip(window, words[at - m : at], strict=True)):
                    yield at - m, items
            at += 1


def searches(items: list[tuple], window: int, least: int = 1) -> list[WuManber]:
    """A search per window length of ``least`` or more that occurs among ``(item id, text bytes)``."""
    made: dict[int, WuManber] = {}
    for item, text in items:
        words = words_of(text)
        m = min(window, len(words))
        if m >= least:
            search = made.setdefault(m, WuManber(m))
            for k in range(len(words) - m + 1):
                search.add(tuple(words[k : k + m]), item)
    return list(made.values())


def find(docs: DataFrame, items: DataFrame, text: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = WINDOW, least: int = 1) -> tuple[DataFrame, dict[str, str]]:
    """``docs`` with what was found in each text, and the names of the added columns.

    Items of less than ``least`` words are left out. Added: ``n_words`` long, ``spans`` array of first words and ends of hit runs (merged, in order),
    ``items`` array of the ids (as strings) of items with an occurring window. Items are taken in
    passes of PATTERN_BYTES of text, so what travels is bounded whatever the benchmark's size; each
    pass adds to the spans of the one before. Names step aside where ``docs`` has them already.
    """
    names = {wish: free_name(docs.columns, wish) for wish in ("n_words", "spans", "items")}
    size = items.agg(F.sum(F.octet_length(item_text))).first()[0] or 0
    passes = max(1, ceil(size / PATTERN_BYTES))
    spot = docs.columns.index(text)
    out = docs.select("*", F.lit(0).cast("long").alias(names["n_words"]), F.expr("cast(array() as array<int>)").alias(names["spans"]), F.expr("cast(array() as array<string>)").alias(names["items"]))
    schema, spark = out.schema, docs.sparkSession
    for k in range(passes):
        mine = items if passes == 1 else items.where(F.pmod(F.xxhash64(item_id, item_text), F.lit(passes)) == k)
        rows = [(None if r[0] is None else r[0], (r[1] or "").encode()) for r in mine.select(F.col(item_id).cast("string"), item_text).collect()]
        shared = spark.sparkContext.broadcast(rows)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            made = searches(shared.value, window, least)
            for batch in slices(batches):
                counts, spans, found = [], [], []
                texts = raw_bytes(batch.column(spot))
                for t, before, known in zip(texts, batch.column(batch.num_columns - 2).to_pylist(), batch.column(batch.num_columns - 1).to_pylist(), strict=True):
                    words = words_of(t)
                    runs = list(zip(before[::2], before[1::2], strict=True))
                    names_found = set(known)
                    for search in made:
                        for at, ids in search.search(words):
                            runs.append((at, at + search.length))
                            names_found |= ids
                    counts.append(len(words))
                    spans.append(merged(runs))
                    found.append(sorted(x for x in names_found if x is not None))
                columns = [batch.column(c) for c in range(batch.num_columns - 3)]
                added = [pa.array(counts, pa.int64()), pa.array(spans, pa.list_(pa.int32())), pa.array(found, pa.list_(pa.string()))]
                yield pa.RecordBatch.from_arrays([*columns, *added], names=batch.schema.names)

        out = out.mapInArrow(run, schema)
    return out, names


def merged(runs: list[tuple[int, int]]) -> list[int]:
    """Sorted runs without overlaps, as first, end, first, end, .."""
    out: list[int] = []
    for a, b in sorted(runs):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], b)
        else:
            out += [a, b]
    return out


def hit_words(spans: str) -> F.Column:
    """Number of words in merged runs."""
    return F.aggregate(F.transform(F.col(spans), lambda x, i: F.when(i % 2 == 1, x).otherwise(-x)), F.lit(0).cast("long"), lambda a, x: a + x)


def drop_contaminated(docs: DataFrame, items: DataFrame, text: str = "text", window: int = WINDOW) -> DataFrame:
    """``docs`` without those that hold a window of an item of LEAST_WORDS words or more.

    The window of an item shorter than ``window`` is the whole item.
    """
    out, names = find(docs, items, text, window=window, least=min(window, LEAST_WORDS))
    return out.where(F.size(names["spans"]) == 0).select(*docs.columns)


# -- registered query ---------------------------------------------------------------------------------


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What every document shares with the benchmark, in windows of ten words."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out, names = find(docs, table(spark, sf_dir, "benchmark"))
    hits = hit_words(names["spans"])
    items = F.col(names["items"])
    return out.select(
        "doc_id",
        F.col(names["n_words"]).alias("n_words"),
        hits.alias("n_hit"),
        F.size(items).cast("long").alias("n_items"),
        F.sha2(F.array_join(items, ","), 256).alias("items_sha256"),
        (hits > 0).alias("contaminated"),
    )


OP7_SQL = r"""
WITH d AS (
  SELECT row_number() OVER () AS r, doc_id,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM documents),
b AS (
  SELECT item_id,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM benchmark),
p AS (
  SELECT DISTINCT item_id, least(10, len(w)) AS m, array_to_string(w[k : k + least(10, len(w)) - 1], ' ') AS s
  FROM (SELECT item_id, w, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS k FROM b WHERE len(w) > 0)),
lengths AS (SELECT DISTINCT m FROM p),
q AS (
  SELECT r, m, k, array_to_string(w[k : k + m - 1], ' ') AS s
  FROM (SELECT r, w, m, unnest(range(1, len(w) - m + 2)) AS k FROM d, lengths WHERE len(w) >= m)),
h AS (SELECT q.r, q.k, q.m, p.item_id FROM q JOIN p ON q.m = p.m AND q.s = p.s),
words AS (SELECT r, count(DISTINCT word) AS n_hit FROM (SELECT r, unnest(range(k, k + m)) AS word FROM (SELECT DISTINCT r, k, m FROM h)) GROUP BY r),
named AS (SELECT r, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS names FROM (SELECT DISTINCT r, CAST(item_id AS VARCHAR) AS i FROM h) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN words USING (r) LEFT JOIN named USING (r)
"""

QUERIES = {"op7_decontaminate": op7_decontaminate}
SQL = {"op7_decontaminate": OP7_SQL}
