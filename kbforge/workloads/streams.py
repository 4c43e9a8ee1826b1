"""Batch twins of the streams over the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from kbforge.plans.cut import shared_path
from kbforge.registry import table
from kbforge.streaming import streams
from kbforge.workloads import REGISTRY
from kbforge.workloads.curation import _update
from kbforge.workloads.knowledge import AS_OF, HEARD, MESSAGES, _events, as_of, heard, messages
from kbforge.workloads.relational import micros

Q = REGISTRY.query


def changes(spark, d):
    """Pages replayed in the order of events; every twentieth is a deletion."""
    e = table(spark, d, "events")
    return e.select(F.get_json_object("props", "$.k").cast("long").alias("page_id"), F.col("event_id").alias("version"), F.when(F.col("event_id") % 20 == 0, "delete").otherwise("upsert").alias("op"), F.col("event_type").alias("payload"), "ts")


Q("st_mirror", "SELECT page_id, version, payload FROM (SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS page_id, event_id AS version, event_type AS payload, row_number() OVER (PARTITION BY CAST(json_extract_string(props, '$.k') AS BIGINT) ORDER BY event_id DESC) AS k FROM events) WHERE k = 1 AND version % 20 <> 0")(lambda spark, d: streams.latest(changes(spark, d)).where("op <> 'delete'").select("page_id", "version", "payload"))
Q("st_tumbling", f"WITH {HEARD} SELECT node, epoch_us(time_bucket(INTERVAL 1 HOUR, ts)) AS start, count(*) AS n FROM heard GROUP BY 1, 2")(lambda spark, d: streams.tumbling(heard(spark, d)).select("node", micros("start").alias("start"), "n"))
Q("st_session", f"WITH {MESSAGES}, g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM message), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM s GROUP BY user_id, k")(lambda spark, d: streams.sessions(messages(spark, d)).select("user_id", micros("start").alias("start"), "n"))
Q("st_dedupe", f"WITH {MESSAGES} SELECT count(DISTINCT msg_id) AS n FROM message")(lambda spark, d: streams.once(messages(spark, d).unionByName(messages(spark, d).where("msg_id % 101 = 0"))).agg(F.count(F.lit(1)).alias("n")))
Q("st_stream_join", f"WITH {HEARD}, views AS (SELECT user_id, event_id AS view_id, ts AS seen FROM events WHERE event_type = 'view') SELECT CAST(h.user_id AS VARCHAR) AS node, msg_id, view_id FROM (SELECT DISTINCT user_id, msg_id, ts FROM message) h JOIN views v ON v.user_id = h.user_id AND seen >= ts AND seen <= ts + INTERVAL 1 HOUR")(
    lambda spark, d: streams.attributed(messages(spark, d).select(F.col("user_id").cast("string").alias("node"), "msg_id", "ts"), table(spark, d, "events").where("event_type = 'view'").select(F.col("user_id").cast("string").alias("node"), F.col("event_id").alias("view_id"), F.col("ts").alias("seen")))
)


_SLIDES = "slid AS (SELECT node, CAST(nation AS VARCHAR) AS term, time_bucket(INTERVAL 5 MINUTE, ts) - k * INTERVAL 5 MINUTE AS start FROM heard, range(12) r(k))"
Q("st_sliding", f"WITH {HEARD}, {_SLIDES} SELECT node, term, epoch_us(start) AS start, count(*) AS n FROM slid GROUP BY 1, 2, 3")(
    lambda spark, d: streams.sliding(heard(spark, d).select("node", F.col("nation").cast("string").alias("term"), "ts")).select("node", "term", micros("start").alias("start"), "n")
)
Q("st_static_join", f"WITH {HEARD}, def AS (SELECT surface, 'event' || (length(surface) % 5) AS event FROM dictionary) SELECT msg_id, epoch_us(ts) AS ts, event FROM heard JOIN def ON surface = node")(
    lambda spark, d: streams.watched(heard(spark, d).select("msg_id", "ts", F.col("node").alias("surface")), _events(spark, d)).select("msg_id", micros("ts").alias("ts"), "event")
)
_AGES = "a AS (SELECT node, CAST(nation AS VARCHAR) AS term, ts, max(ts) OVER (PARTITION BY node, nation) AS last_ FROM heard)"
Q("st_state", f"WITH {HEARD}, {_AGES} SELECT node, term, CAST(floor(1000 * sum(power(0.5, (epoch_us(last_) - epoch_us(ts)) / 1e6 / 3600)) + 0.0005) AS BIGINT) AS weight FROM a GROUP BY 1, 2")(
    lambda spark, d: streams.decayed(heard(spark, d).select("node", F.col("nation").cast("string").alias("term"), "ts")).select("node", "term", F.floor(1000 * F.col("weight") + 0.0005).alias("weight"))
)
Q("st_emerging", f"WITH {HEARD}, t AS (SELECT {AS_OF} AS t), c AS (SELECT node, count(*) FILTER (ts >= t - INTERVAL 1 HOUR) AS recent, count(*) FILTER (ts < t - INTERVAL 1 HOUR) AS before FROM heard, t WHERE ts >= t - INTERVAL 24 HOUR AND ts < t GROUP BY 1) SELECT *, 1000000 * (recent + 1) * 23 // (before + 1) AS score FROM c ORDER BY score DESC, node LIMIT 10")(
    lambda spark, d: streams.emerging(streams.tumbling(heard(spark, d)), as_of(spark, d))
)


@Q("st_updates", "SELECT kind, safe, n FROM (SELECT 'instance' AS kind, true AS safe, count(*) AS n FROM part WHERE CAST(p_partkey AS VARCHAR) LIKE '%00' UNION ALL SELECT 'instance', false, 2 UNION ALL SELECT 'synonym', true, 1 UNION ALL SELECT 'concept', false, 1) WHERE n > 0")
def st_updates(spark, d):
    """Updates that arrive as a stream of files: what was applied and what is queued."""
    _, new, nodes = _update(spark, d)
    source, applied, queued, ck = (shared_path(spark, x) for x in ("updates", "applied", "queued", "updates-checkpoint"))
    new.coalesce(1).write.parquet(source)
    streams.updates(streams.files(spark, source, new.schema), lambda: nodes, applied, queued, ck).awaitTermination()
    both = spark.read.parquet(applied).unionByName(spark.read.parquet(queued))
    return both.groupBy("kind", "safe").agg(F.count(F.lit(1)).alias("n"))


@Q("st_late")
def st_late(spark, d, parts: int = 4):
    """Events in files by time, every 97th delivered two files late: how many rows came, and how many the watermark left out."""
    e = table(spark, d, "events").select("event_id", F.col("event_type").alias("node"), "ts")
    span = e.agg(F.min("ts").alias("a"), F.max("ts").alias("b")).first()
    share = F.timestamp_diff("SECOND", F.lit(span["a"]).cast("timestamp_ntz"), F.col("ts")) / (1 + (span["b"] - span["a"]).total_seconds())
    part = F.floor(parts * share) + F.when(F.col("event_id") % 97 == 0, 2).otherwise(0)
    dealt = e.withColumn("part", F.least(part, F.lit(parts + 1)))
    path = shared_path(spark, "late")
    for k in range(parts + 2):
        dealt.where(F.col("part") == k).drop("part").coalesce(1).write.mode("append").parquet(path)
    arriving = streams.files(spark, path, e.drop("part").schema)
    counts = streams.tumbling(arriving.withColumn("ts", F.col("ts").cast("timestamp")))
    q = counts.writeStream.format("noop").outputMode("append").option("checkpointLocation", shared_path(spark, "late-checkpoint")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.createDataFrame([(e.count(), streams.dropped(q))], "delivered long, dropped long")
