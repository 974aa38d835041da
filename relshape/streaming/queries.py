"""Queries over streams, with the batch SQL that they must equal."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import streams as S

QUERIES, ORACLES = {}, {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


def _events(s: SparkSession, d: str, parts: int = 3) -> DataFrame:
    e = s.read.parquet(f"{d}/events.parquet")
    return S.replay(s, S.chunks(e, parts, "event_id"), e.schema, 1)


def _plain(df: DataFrame) -> DataFrame:
    """Times without zone, as the tables have them."""
    return df.withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("SELECT date_trunc('day', ts) AS start, event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1, 2")
def st_tumbling(s, d):
    return _plain(S.drain(S.tumbling(_events(s, d)), "complete"))


@query("SELECT start, CAST(count(*) AS BIGINT) AS n FROM (SELECT date_trunc('day', ts) AS start FROM events UNION ALL SELECT date_trunc('day', ts) - INTERVAL 1 DAY FROM events) GROUP BY 1")
def st_sliding(s, d):
    return _plain(S.drain(S.sliding(_events(s, d)), "complete"))


@query(
    "SELECT user_id, min(ts) AS start, CAST(count(*) AS BIGINT) AS n FROM (SELECT user_id, ts, sum(CASE WHEN before IS NULL OR ts >= before + INTERVAL 6 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g "
    "FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events)) GROUP BY user_id, g"
)
def st_session(s, d):
    return _plain(S.drain(S.sessions(_events(s, d)), "complete"))


@query()
def st_watermark_late(s, d):
    return S.drain(S.late_counts(_events(s, d)), "append")


@query("SELECT DISTINCT user_id, event_type FROM events")
def st_dedup(s, d):
    return S.drain(S.dedup(_events(s, d), ["user_id", "event_type"]))


@query("SELECT event_id, c_name, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def st_static_join(s, d):
    return S.drain(S.static_join(_events(s, d), s.read.parquet(f"{d}/customer.parquet")))


@query("SELECT a.event_id, b.event_id AS original FROM events a JOIN events b ON b.event_id = CASE WHEN a.event_id % 10 = 0 AND a.event_id >= 100 THEN (a.event_id // 50) * 3 END AND b.ts BETWEEN a.ts - INTERVAL 30 DAY AND a.ts + INTERVAL 30 DAY")
def st_stream_join(s, d):
    e = s.read.parquet(f"{d}/events.parquet")
    return S.drain(S.repost_join(S.replay(s, S.chunks(e, 1, "event_id"), e.schema), S.replay(s, S.chunks(e, 1, "event_id"), e.schema)))


@query("SELECT CAST(count(DISTINCT user_id) AS BIGINT) AS uniq, CAST(count(DISTINCT (user_id, event_type)) AS BIGINT) AS pairs, round(count(DISTINCT user_id) / count(DISTINCT (user_id, event_type)), 6) AS strength FROM events")
def st_fd_monitor(s, d):
    return S.running_strength(S.drain(S.fd_monitor(_events(s, d), "user_id", "event_type"), "update"))


@query("SELECT 'event' AS relation, CAST(count(DISTINCT event_id) AS BIGINT) AS n FROM events UNION ALL SELECT 'user', CAST(count(DISTINCT user_id) AS BIGINT) FROM events")
def st_load_frozen(s, d):
    """Micro-batches of flat events into a two-relation schema."""
    from ..plans.depgraph import ROOT
    from ..plans.schema import Relation, Role, Schema

    attributes = ["event_id", "ts", "event_type"]
    relations = {"root": Relation("root", ROOT, attributes, {"user_ref": "user"}), "user": Relation("user", ("user_id",), ["user_id"], {}, "cardinality")}
    role = Role("root", {a: a for a in attributes}, {"user_ref": Role("user", {"user_id": "user_id"})})
    rows = S.load_frozen(_events(s, d), Schema(relations, role, [], [], []))
    return rows["root"].select(F.lit("event").alias("relation")).unionAll(rows["user"].select(F.lit("user").alias("relation"))).groupBy("relation").agg(F.count("*").cast("long").alias("n"))
