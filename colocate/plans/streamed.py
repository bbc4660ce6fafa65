"""Streaming queries; each equals a batch query over the same rows."""

from __future__ import annotations

from pyspark.sql import functions as F

from colocate.functions.hashing import affine_seeds, affine_sql
from colocate.plans.registry import query
from colocate.plans.relational import scratch
from colocate.session import table
from colocate.streaming import streams

query("st_tumbling", "SELECT CAST(ts AS DATE) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")(streams.tumbling)
query("st_sliding", "SELECT day, count(*) AS n FROM (SELECT CAST(ts AS DATE) AS day FROM events UNION ALL SELECT CAST(ts AS DATE) - 1 FROM events) GROUP BY 1")(lambda spark, d: streams.sliding(spark, d).select("day", "n"))
query(
    "st_session",
    "SELECT user_id, count(*) AS n FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 DAY THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s",
)(streams.sessions)
query("st_watermark_late", "SELECT day, n FROM (SELECT CAST(ts AS DATE) AS day, count(*) AS n FROM events GROUP BY 1) WHERE CAST(day + 1 AS TIMESTAMP) <= (SELECT max(ts) FROM events) - INTERVAL 1 DAY")(streams.watermark_late)
query("st_dedup", "SELECT DISTINCT user_id, event_type FROM events")(streams.deduplicated)
query("st_stream_static_join", "SELECT CAST(user_id % 8 AS INTEGER) AS machine_id, count(*) AS n FROM events GROUP BY 1")(
    lambda spark, d: streams.stream_static(spark, d, table(spark, d, "events").select(F.col("user_id").alias("record_id")).distinct().withColumn("machine_id", (F.col("record_id") % 8).cast("int")))
)


@query(
    "st_stream_stream_join",
    "WITH k AS (SELECT min(event_type) AS f, max(event_type) AS t FROM events) SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b USING (user_id), k WHERE a.event_type = f AND b.event_type = t AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 12 HOUR",
)
def _(spark, d):
    first, then = table(spark, d, "events").agg(F.min("event_type"), F.max("event_type")).first()
    return streams.stream_stream(spark, d, first, then, "12 hours")


_A, _B = affine_seeds(1, 99)[0]
query(
    "st_thinning_state",
    f"""WITH z AS (SELECT CAST(user_id % 4 AS INTEGER) AS machine_id, CASE WHEN h = 0 THEN 31 ELSE length(regexp_extract(bin(h), '(0*)$', 1)) END AS zeros FROM (SELECT user_id, {affine_sql("event_id", _A, _B)} AS h FROM events)),
    k AS (SELECT machine_id, l, count(*) FILTER (zeros >= l) AS kept FROM z, range(32) t(l) GROUP BY machine_id, l)
    SELECT machine_id, CAST(min(l) AS INTEGER) AS level, arg_min(kept, l) AS size FROM k WHERE kept <= 500 GROUP BY machine_id""",
)(lambda spark, d: streams.thinning_state(spark, d, 4, 500))
query("st_ingest", "SELECT count(DISTINCT user_id * 100000 + datediff('day', DATE '1970-01-01', CAST(ts AS DATE))) AS records, true AS placed FROM events")(
    lambda spark, d: streams.ingest(spark, d, 8, scratch(spark, "ingested")).agg(F.countDistinct("record_id").alias("records"), (F.min("machine_id") >= 0).alias("placed"))
)
