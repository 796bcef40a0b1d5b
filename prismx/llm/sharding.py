"""Sharding by vector bin packing: bytes, tokens and rows are balanced jointly.

Rows of equal texts form a group. Small groups are dealt whole, by hash, to units; a group that is
larger than a unit should be is a unit of its own, and only one that is larger than a whole shard
may be is cut, into as few pieces as fit. Units, a bounded number whatever the input, are packed on the driver: largest first, each where the dot product of its size vector with the
shard's residual capacity is highest. Only keys and sizes move; texts stay where they are.

Cases: null texts are a group with no bytes of text, as empty ones; repeated rows and equal ids
take a slot each; null ids are placed like others; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import free_name, staged, table, text_key

#: Units that are packed, at least; each further million of rows adds one.
UNITS = 4096
ROWS_PER_UNIT = 1_000_000


def pack_units(sizes: np.ndarray, shards: int) -> np.ndarray:
    """The shard of each unit (a row of ``sizes``: one column per dimension).

    Dimensions are scaled to shares of the whole. A unit goes where the dot product with what the
    shard has left is highest, among shards with room in every dimension; without one, to the
    shard that its fullest dimension leaves emptiest. Ties go to the smaller shard.
    """
    whole = np.maximum(sizes.sum(0), 1)
    share = sizes / whole
    left = np.full((shards, sizes.shape[1]), 1.0 / shards)
    out = np.zeros(len(sizes), np.int64)
    for u in np.argsort(-share.max(1), kind="stable"):
        after = left - share[u]
        fits = (after >= -1e-12).all(1)
        value = np.where(fits, left @ share[u], -np.inf) if fits.any() else after.min(1)
        s = int(np.argmax(value))
        out[u] = s
        left[s] = after[s]
    return out


def shard(docs: DataFrame, shards: int, ident: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs``' ids with their sizes and places: ``(ident, size, tokens, text_crc32, unit, shard, slot)``.

    ``size`` is the UTF-8 bytes of the text plus 1, ``tokens`` its words, ``slot`` runs without
    gaps from 0 in each shard: the rows of the units before it, then its rank by id in its unit.
    """
    body = F.coalesce(F.col(text), F.lit(""))
    words = F.size(F.filter(F.split(body, r"\s+"), lambda w: w != "")).cast("long")
    rows = docs.select(F.col(ident).alias("ident"), (F.octet_length(body) + 1).cast("long").alias("size"), words.alias("tokens"), F.crc32(body.cast("binary")).alias("crc"), text_key(text).alias("key"))
    rows = staged(rows, "sizes")
    groups = rows.groupBy("key").agg(F.sum("size").alias("size"), F.sum("tokens").alias("tokens"), F.count("*").alias("rows"))
    whole = rows.agg(F.sum("size").alias("size"), F.sum("tokens").alias("tokens"), F.count("*").alias("rows")).first()
    units = max(UNITS, 8 * shards, whole.rows // ROWS_PER_UNIT)
    # At most 3 * units groups are over 1/units of the whole in some dimension.
    share = F.greatest(*[F.col(d) / F.lit(max(1, whole[d] or 0)) for d in ("size", "tokens", "rows")])
    large = F.broadcast(groups.withColumn("share", share).where(F.col("share") > 1 / units).select("key", F.ceil(F.round(F.col("share") * shards, 9)).alias("pieces")))
    unit = F.when(F.col("pieces").isNull(), F.concat(F.lit("h"), F.pmod(F.xxhash64("key"), F.lit(units)))).otherwise(F.concat(F.hex("key"), F.lit("-"), F.pmod(F.xxhash64("ident", "size"), F.col("pieces"))))
    placed = rows.join(large, "key", "left").withColumn("unit", unit)
    sums = placed.groupBy("unit").agg(F.sum("size").alias("size"), F.sum("tokens").alias("tokens"), F.count("*").alias("rows")).orderBy("unit").toPandas()  # a few times ``units`` rows
    spot = pack_units(sums[["size", "tokens", "rows"]].to_numpy(np.float64).reshape(-1, 3), shards)
    sums["shard"] = spot.astype(np.int32)
    sums["first_slot"] = sums.groupby("shard")["rows"].cumsum() - sums["rows"]
    places = docs.sparkSession.createDataFrame(sums[["unit", "shard", "first_slot"]].values.tolist(), "unit string, shard int, first_slot long")
    rank = F.row_number().over(Window.partitionBy("unit").orderBy("ident", "size", "crc")) - 1
    out = placed.withColumn("rank", rank).join(F.broadcast(places), "unit")
    return out.select(F.col("ident").alias(ident), "size", "tokens", F.col("crc").alias("text_crc32"), "unit", "shard", (F.col("first_slot") + F.col("rank")).cast("long").alias("slot"))


def write_shards(docs: DataFrame, path: str, shards: int, ident: str = "doc_id", text: str = "text") -> DataFrame:
    """Writes ``docs`` to one folder per shard below ``path`` and returns :func:`shard`'s rows.

    Ids must differ, since they carry the place back to the rows.
    """
    places = staged(shard(docs, shards, ident, text), "places")
    home = free_name(docs.columns, "shard")
    to = places.select(F.col(ident), F.col("shard").alias(home))
    docs.join(to, ident).repartition(home, F.pmod(F.xxhash64(ident), F.lit(64))).write.partitionBy(home).parquet(path)
    return places


# -- registered query ---------------------------------------------------------------------------------


def op8_vector_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in 8 shards of near equal bytes, tokens and rows."""
    out = shard(table(spark, sf_dir, "documents"), 8)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "tokens")


QUERIES = {"op8_vector_sharding": op8_vector_sharding}
