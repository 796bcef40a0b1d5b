"""A training-data pipeline over ``documents``: toxicity, line dedup, near-dedup, decontamination, BPE.

Each stage takes what its predecessor kept, written as Parquet and read again. All but the last
return the columns of ``documents``; the last returns, for each document left, its id, the number
and digest of its ids, and its text as decoded from them.

Cases: those of the operators that the stages call. Nulls in any column, repeated rows, empty
tables and further columns pass through the first four stages as those operators state.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prismx.llm import bpe, decontaminate, linededup, simhash, toxicity
from prismx.llm.common import staged, table
from prismx.session import ship


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the pattern grammar, learned from the labels, doesn't reject."""
    ship(spark)
    return toxicity.drop_toxic(docs, toxicity.learn(docs, table(spark, sf_dir, "labels")))


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without lines whose template recurs across otherwise different documents."""
    ship(spark)
    kept, _, dropped = linededup.drop_recurring_lines(docs)
    if "n_chars" in docs.columns:
        changed = F.when(F.col(dropped) > 0, F.length("text").cast(docs.schema["n_chars"].dataType))
        kept = kept.withColumn("n_chars", F.coalesce(changed, "n_chars"))
    return kept.select(*docs.columns)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near copies: by SimHash fingerprints of five-word shingles, verified at a
    similarity of 0.8 on the whole sets of shingles, and an exact search for the pairs that fingerprints miss."""
    ship(spark)
    return simhash.drop_near_copies(docs, shingle=5, similarity=0.8)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no ten-word window of the benchmark, nor a whole item of five to nine words."""
    ship(spark)
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """``doc_id, n_tokens, ids_sha256, text``: the documents through byte-level BPE and back."""
    ship(spark)
    decoded = bpe.decode(bpe.encode(docs))
    listed = F.sha2(F.array_join("ids", ","), 256)
    return decoded.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), listed.alias("ids_sha256"), "text")


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_lines),
    ("simhash_near_dedup", drop_copies),
    ("decontaminate", drop_leaks),
    ("bpe", encode),
]

#: Transducers, template trees, fingerprints and BPE have no SQL; tests hold the rows against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
