"""Streaming queries over the events table, drained and read back."""

from __future__ import annotations

from pyspark.sql import functions as F

from mergewise.queries import query
from mergewise.sources import workloads as wl
from mergewise.streaming import streams as st

T = wl.table


def _events(spark, d, delay="10 minutes"):
    return st.events(spark, f"{d}/events.parquet", T(spark, d, "events").schema, delay)


def _shown(df):
    fmt = lambda c: F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c)
    return df.select(fmt("start"), fmt("end"), *(c for c in df.columns if c not in ("start", "end")))


_DONE = "(SELECT max(ts) - INTERVAL 10 MINUTE FROM events)"


@query(f"""WITH w AS (SELECT date_trunc('hour', ts) AS s, event_type, count(*) AS n FROM events GROUP BY ALL)
SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, strftime(s + INTERVAL 1 HOUR, '%Y-%m-%d %H:%M:%S') AS "end", event_type, n FROM w WHERE s + INTERVAL 1 HOUR <= {_DONE}""")
def stream_tumbling(spark, d):
    """Counts by closed hour; windows that the watermark has not passed are withheld."""
    return _shown(st.drain(st.windowed_counts(_events(spark, d), "1 hour"), "tumbling"))


@query(f"""WITH w AS (SELECT time_bucket(INTERVAL 15 MINUTE, ts) - to_minutes(15 * k) AS s, event_type, count(*) AS n FROM events, range(4) t(k) GROUP BY ALL)
SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, strftime(s + INTERVAL 1 HOUR, '%Y-%m-%d %H:%M:%S') AS "end", event_type, n FROM w WHERE s + INTERVAL 1 HOUR <= {_DONE}""")
def stream_sliding(spark, d):
    """Hour-long windows every quarter of an hour."""
    return _shown(st.drain(st.windowed_counts(_events(spark, d), "1 hour", "15 minutes"), "sliding"))


@query(f"""WITH a AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events), b AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM a),
s AS (SELECT user_id, g, min(ts) AS s, max(ts) + INTERVAL 6 HOUR AS e, count(*) AS n FROM b GROUP BY user_id, g) SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, strftime(e, '%Y-%m-%d %H:%M:%S') AS "end", user_id, n FROM s WHERE e <= {_DONE}""")
def stream_session(spark, d):
    """Sessions by user with a gap of six hours."""
    return _shown(st.drain(st.sessions(_events(spark, d), "6 hours"), "sessions"))


@query("SELECT event_id, user_id, c_mktsegment AS segment FROM events JOIN customer ON user_id = c_custkey WHERE event_type = 'purchase'")
def stream_ej(spark, d):
    """Arriving purchases against stored customers on a compatible key."""
    c = T(spark, d, "customer").select("c_custkey", F.col("c_mktsegment").alias("segment"))
    return st.drain(st.stream_entity_join(_events(spark, d).where("event_type = 'purchase'"), c, "user_id", "c_custkey").select("event_id", "user_id", "segment"), "stream-ej")


@query("""SELECT a.event_id AS click, b.event_id AS purchase FROM events a, events b WHERE a.event_type = 'click' AND b.event_type = 'purchase' AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 60000000""")
def stream_nj(spark, d):
    """Two streams within a minute of each other."""
    e = _events(spark, d)
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("ts").alias("t1"))
    b = _events(spark, d).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("ts").alias("t2"))
    return st.drain(st.stream_neighborhood_join(a, b, "t1", "t2", 60).select("click", "purchase"), "stream-nj")


@query("SELECT event_id, event_type FROM events")
def stream_dedup(spark, d):
    """Every record arrives twice; each is kept once."""
    e = _events(spark, d)
    twice = e.withColumn("_copy", F.explode(F.array(F.lit(0), F.lit(1))))
    return st.drain(st.deduplicated(twice, ["event_id"]).select("event_id", "event_type"), "dedup")


@query("SELECT user_id AS id, event_type AS value, round(count(*) / sum(count(*)) OVER (PARTITION BY user_id), 6)::DOUBLE AS prob FROM events GROUP BY user_id, event_type")
def stream_integrated(spark, d):
    """Partial values kept as stream state."""
    out = st.drain(st.latest_integrated(_events(spark, d).select("user_id", "event_type"), "user_id", "event_type"), "integrated")
    return out.select("id", "value", F.round("prob", 6).alias("prob"))


@query("""SELECT a.event_id AS click, b.event_id AS purchase, a.user_id AS id FROM events a, events b WHERE a.event_type = 'click' AND b.event_type = 'purchase' AND a.user_id = b.user_id
AND epoch_us(b.ts) - epoch_us(a.ts) BETWEEN 0 AND 21600000000""")
def stream_ej_stream(spark, d):
    """Two streams of one user's records on a compatible key: purchases within six hours of a click."""
    a = _events(spark, d).where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("id"), F.col("ts").alias("t1"))
    b = _events(spark, d).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("buyer"), F.col("ts").alias("t2"))
    return st.drain(st.stream_stream_entity_join(a, b, "id", "buyer", "t1", "t2", "6 HOURS").select("click", "purchase", "id"), "stream-pairs")


@query("""WITH k AS (SELECT max(ts) FILTER (WHERE event_id % 50 NOT IN (0, 1)) - INTERVAL 10 MINUTE AS w0, max(ts) - INTERVAL 10 MINUTE AS w1 FROM events),
w AS (SELECT date_trunc('hour', ts) AS s, event_type, count(*) AS n FROM events, k WHERE NOT (event_id % 50 = 0 AND date_trunc('hour', ts) + INTERVAL 1 HOUR <= w0) GROUP BY ALL)
SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, strftime(s + INTERVAL 1 HOUR, '%Y-%m-%d %H:%M:%S') AS "end", event_type, n FROM w, k WHERE s + INTERVAL 1 HOUR <= w1""")
def stream_late(spark, d):
    """Every fiftieth event arrives two batches after the others: behind the watermark (of the batch before last) it is dropped."""
    return _shown(st.late(T(spark, d, "events"), spark, "10 minutes", ["event_id % 50 > 1", "event_id % 50 = 1", "event_id % 50 = 0"]))
