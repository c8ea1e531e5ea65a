"""Streaming queries: each replays the events as files to the end and returns the sink, which equals the batch result."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from ..sources.tables import load
from ..streaming import events as S
from .registry import query


def _stream(spark, sf_dir):
    return S.source(spark, f"{sf_dir.rstrip('/')}/events.parquet")


@query("SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    return S.replay(S.tumbling(_stream(spark, sf_dir)), "complete").withColumn("total", F.round("total", 4))


@query("SELECT s AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM (SELECT event_type, value, unnest([time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 18 HOUR, time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 12 HOUR, time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR, time_bucket(INTERVAL 6 HOUR, ts)]) AS s FROM events) GROUP BY 1, 2")
def stream_sliding(spark, sf_dir):
    return S.replay(S.sliding(_stream(spark, sf_dir)), "complete").withColumn("total", F.round("total", 4))


@query("WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 1 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 1 HOUR AS end, count(*) AS n FROM s GROUP BY user_id, k")
def stream_sessions(spark, sf_dir):
    return S.replay(S.sessions(_stream(spark, sf_dir)), "complete")


@query("SELECT event_id, any_value(user_id) AS user_id, any_value(event_type) AS event_type FROM events GROUP BY 1")
def stream_dedup(spark, sf_dir):
    return S.replay(S.deduplicated(_stream(spark, sf_dir)).select("event_id", "user_id", "event_type"))


@query("SELECT event_id, c_mktsegment FROM events JOIN customer ON c_custkey = user_id")
def stream_static_join(spark, sf_dir):
    return S.replay(S.enriched(_stream(spark, sf_dir), load(spark, sf_dir, "customer")).select("event_id", "c_mktsegment"))


@query("SELECT a.user_id, a.event_id AS e0, b.event_id AS e1 FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def stream_interval_join(spark, sf_dir):
    e = _stream(spark, sf_dir)
    return S.replay(S.followed(e.where("event_type = 'view'"), _stream(spark, sf_dir).where("event_type = 'purchase'")))


@query("WITH x AS (SELECT event_type, event_id, value, count(*) OVER w AS n, avg(value) OVER w AS m, stddev_samp(value) OVER w AS s FROM events WINDOW w AS (PARTITION BY event_type ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)) SELECT event_type, event_id FROM x WHERE n >= 10 AND s > 0 AND abs(value - m) > 3 * s")
def stream_outliers(spark, sf_dir):
    return S.replay(S.running_outliers(_stream(spark, sf_dir))).select("event_type", "event_id")


@query("WITH a AS (SELECT CASE WHEN abs(value - 10) <= abs(value - 100) THEN 0 ELSE 1 END AS c, value FROM events) SELECT CAST(c AS INT) AS c, round(avg(value), 6) AS mu FROM a GROUP BY 1")
def stream_online_kmeans(spark, sf_dir):
    """Two centres over event values; one file is one micro-batch, so the centres are its means."""
    s = _stream(spark, sf_dir).select(F.col("event_id").alias("id"), F.array("value").alias("x"))
    mu = S.online_kmeans(s, np.array([[10.0], [100.0]]))()
    return spark.createDataFrame([(c, round(float(v[0]), 6)) for c, v in enumerate(mu)], "c int, mu double")


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_batch_parity(spark, sf_dir):
    """The replayed count per type next to the batch count: equal."""
    s = S.replay(_stream(spark, sf_dir).groupBy("event_type").agg(F.count(F.lit(1)).alias("n")), "complete")
    b = load(spark, sf_dir, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    return s.intersectAll(b)


@query("WITH m AS (SELECT event_id, ts, CAST(user_id % 4 AS INT) AS receiver, CASE WHEN event_type = 'view' THEN 'send' ELSE 'get' END AS kind FROM events), k AS (SELECT receiver, kind, event_id, row_number() OVER (PARTITION BY receiver, kind ORDER BY ts, event_id) AS n FROM m) SELECT g.receiver, g.event_id AS getter, s.event_id AS message FROM k g JOIN k s ON g.receiver = s.receiver AND g.n = s.n WHERE g.kind = 'get' AND s.kind = 'send'")
def stream_mailbox(spark, sf_dir):
    """Views are sent, all other events get: the n-th get of a receiver meets its n-th message."""
    kind = F.when(F.col("event_type") == "view", "send").otherwise("get")
    return S.replay(S.mailboxes(_stream(spark, sf_dir).select("event_id", "ts", F.pmod("user_id", F.lit(4)).cast("int").alias("receiver"), kind.alias("kind"))))


@query("SELECT CAST(unnest([0, 1]) AS INT) AS j, round(unnest([0.001::DOUBLE * avg(value), 0.001::DOUBLE * avg(value * (user_id % 10))]), 8) AS w FROM events")
def stream_online_gradient(spark, sf_dir):
    """Least squares of the value on a user digit; one file is one micro-batch, so the weights are one step from zero."""
    s = _stream(spark, sf_dir).select(F.array(F.lit(1.0), F.pmod("user_id", F.lit(10)).cast("double")).alias("x"), F.col("value").alias("y"))
    w = S.online_gradient(s, np.zeros(2), 0.001)()
    return spark.createDataFrame([(j, round(float(v), 8)) for j, v in enumerate(w)], "j int, w double")
