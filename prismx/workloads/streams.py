"""Queries over streams: each replays a table in several files and must end like the batch query."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import streaming as st
from ..registry import Registry
from .catalogue import cells_sql, fixed_rows, matrix, product_sql, table

REGISTRY = Registry()
FAR = "365 days"


def _events(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "events").select("event_id", "ts", "user_id", "event_type", "value")


@REGISTRY.query("st_gram", product_sql("Et", "E", keep="true"))
def gram(spark: SparkSession, sf: str) -> DataFrame:
    return st.finish(st.streaming_gram(st.replay(spark, fixed_rows(spark, sf)), "x"), "complete")


@REGISTRY.query("st_tumble", "SELECT date_trunc('hour', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def tumble(spark: SparkSession, sf: str) -> DataFrame:
    return st.finish(st.windowed_counts(st.replay(spark, _events(spark, sf), 3), "1 hour", lateness=FAR), "complete")


@REGISTRY.query("st_slide", "SELECT date_trunc('hour', ts) - h * INTERVAL 1 HOUR AS start, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS h) GROUP BY 1, 2")
def slide(spark: SparkSession, sf: str) -> DataFrame:
    return st.finish(st.windowed_counts(st.replay(spark, _events(spark, sf), 3, "ts", True), "2 hours", "1 hour", FAR), "complete")


@REGISTRY.query("st_session", "WITH e AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS opens FROM events), g AS (SELECT *, sum(opens) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM e) SELECT user_id, min(ts) AS start, count(*) AS n FROM g GROUP BY user_id, s")
def session(spark: SparkSession, sf: str) -> DataFrame:
    return st.finish(st.sessions(st.replay(spark, _events(spark, sf), 3), "30 minutes", FAR), "complete")


REGISTRY.add("st_watermark", lambda spark, sf: st.finish(st.windowed_counts(st.replay(spark, _events(spark, sf), 4, "ts"), "1 day", lateness="1 hour"), "append"), "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2 HAVING date_trunc('day', min(ts)) + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR")


@REGISTRY.query("st_static_join", f"SELECT i, j, CAST(sum(v * w) AS BIGINT) AS v FROM (SELECT a.i, b.j, a.v, b.v AS w FROM ({cells_sql('HU')}) a JOIN (SELECT user_id AS i, CASE event_type WHEN 'click' THEN 0 ELSE 1 END AS j, count(*) AS v FROM events GROUP BY 1, 2) b ON a.j = b.i) GROUP BY 1, 2")
def static_join(spark: SparkSession, sf: str) -> DataFrame:
    """Hours by users, arriving, times users by kind of event."""
    hu = matrix(spark, sf, "HU").cells.select("i", F.col("j").alias("t"), "v")
    kind = F.when(F.col("event_type") == "click", 0).otherwise(1)
    static = table(spark, sf, "events").groupBy(F.col("user_id").alias("t"), kind.alias("j")).agg(F.count("*").alias("w"))
    return st.finish(st.rows_times(st.replay(spark, hu), static).groupBy("i", "j").agg(F.sum("v").alias("v")), "complete")


@REGISTRY.query("st_dedup", "SELECT event_id FROM events")
def dedup(spark: SparkSession, sf: str) -> DataFrame:
    events = _events(spark, sf)
    return st.finish(st.deduplicated(st.replay(spark, events.unionByName(events)), "event_id", FAR), "append").select("event_id")


@REGISTRY.query("st_stream_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'click' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 600 SECOND")
def stream_join(spark: SparkSession, sf: str) -> DataFrame:
    events = _events(spark, sf)
    views, clicks = (st.replay(spark, events.where(F.col("event_type") == kind), 2) for kind in ("view", "click"))
    return st.finish(st.pair_within(views, clicks, "user_id", 600, FAR), "append")


@REGISTRY.query("st_sink", "SELECT event_id, user_id FROM events WHERE value > 0")
def sink(spark: SparkSession, sf: str) -> DataFrame:
    return st.finish_to_files(st.replay(spark, _events(spark, sf)).where("value > 0"), ["event_id", "user_id"])


REGISTRY.add("st_source", lambda spark, sf: st.finish(st.replay(spark, _events(spark, sf), 5).groupBy("event_type").agg(F.count("*").alias("n")), "complete"), "SELECT event_type, count(*) AS n FROM events GROUP BY 1")


@REGISTRY.query("st_state", "SELECT user_id, count(*) AS n, CAST(floor(sum(value) * 100 + 0.5) AS BIGINT) AS total FROM events GROUP BY 1")
def state(spark: SparkSession, sf: str) -> DataFrame:
    """Per-user totals by a state processor."""
    told = st.finish(st.track_users(st.replay(spark, _events(spark, sf), 3)), "update")
    last = told.groupBy("user_id").agg(F.max(F.struct("n", "total")).alias("x"))
    return last.select("user_id", F.col("x.n").alias("n"), F.floor(F.col("x.total") * 100 + 0.5).alias("total"))
