"""Structured Streaming: change logs, windowed mentions, sessions, joins, duplicates and safe updates.

Every function takes a stream (or a batch, for which it gives the same rows) and returns one; watermarks
bound the state. Sinks run under foreachBatch where a step needs a ranking or two outputs.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

LATENESS = "10 minutes"


def files(spark: SparkSession, path: str, schema, per_trigger: int = 1) -> DataFrame:
    """A stream of Parquet files, so many at a time."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def latest(changes: DataFrame) -> DataFrame:
    """The last version of each page (page_id, version, op, payload), without the deleted."""
    w = Window.partitionBy("page_id").orderBy(F.desc("version"))
    return changes.withColumn("k", F.row_number().over(w)).where("k = 1").drop("k")


def mirror(changes: DataFrame, target: str, checkpoint: str):
    """Keeps a versioned Parquet mirror of pages current from a change log.

    Each batch is reduced to the last change of each page and appended under its batch id; writing a batch
    again overwrites its own folder, so a restart changes nothing. Readers take the last version of each page."""

    def write(batch: DataFrame, batch_id: int) -> None:
        latest(batch).write.mode("overwrite").parquet(f"{target}/batch={batch_id}")

    return changes.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def mirrored(spark: SparkSession, target: str) -> DataFrame:
    """The pages of a mirror as of now."""
    return latest(spark.read.parquet(target)).where("op <> 'delete'").select("page_id", "version", "payload")


def compact(spark: SparkSession, target: str, into: str) -> None:
    """Folds the batches of a mirror into one in a new folder: readers rank what is left, not all that was ever written.

    Deletions stay as rows, so that an older version that arrives later doesn't come back."""
    latest(spark.read.parquet(target)).drop("batch").write.mode("overwrite").parquet(f"{into}/batch=-1")


def tumbling(mentions: DataFrame, width: str = "1 hour") -> DataFrame:
    """node, start, n: mentions (node, ts) by window."""
    return mentions.withWatermark("ts", LATENESS).groupBy("node", F.window("ts", width).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("node", F.col("w.start").alias("start"), "n")


def sliding(words: DataFrame, width: str = "1 hour", step: str = "5 minutes") -> DataFrame:
    """node, term, start, n: terms around nodes (node, term, ts) by sliding window; ranks are taken by the sink."""
    return words.withWatermark("ts", LATENESS).groupBy("node", "term", F.window("ts", width, step).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("node", "term", F.col("w.start").alias("start"), "n")


def sessions(messages: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """user_id, start, stop, n: bursts of a user's messages."""
    return messages.withWatermark("ts", LATENESS).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n")


def once(messages: DataFrame, key: str = "msg_id") -> DataFrame:
    """Each message once: repeats within the watermark are dropped."""
    return messages.withWatermark("ts", LATENESS).dropDuplicatesWithinWatermark([key]) if messages.isStreaming else messages.dropDuplicates([key])


def attributed(messages: DataFrame, views: DataFrame, within: str = "1 hour") -> DataFrame:
    """node, msg_id, view_id: views (node, view_id, seen) within an interval after a message (node, msg_id, ts) that names the node."""
    m, v = messages.withWatermark("ts", LATENESS), views.withWatermark("seen", LATENESS)
    return m.join(v, "node").where((F.col("seen") >= F.col("ts")) & (F.col("seen") <= F.col("ts") + F.expr(f"interval {within}"))).select("node", "msg_id", "view_id")


def watched(mentions: DataFrame, definitions: DataFrame) -> DataFrame:
    """msg_id, ts, event: messages (msg_id, ts, surface) of events, by a small broadcast table of definitions."""
    return mentions.join(F.broadcast(definitions), "surface").select("msg_id", "ts", "event")


def decayed(words: DataFrame, half_life_s: float = 3600.0, keep: float = 20.0) -> DataFrame:
    """node, term, weight: counts that halve with time, as of the last mention (node, term, ts).

    A stream gives each touched term after each batch; a term that no message names for `keep` half-lives is forgotten when
    the watermark has passed that time, so the state holds only what was heard lately. A batch gives every term once."""
    if not words.isStreaming:
        last = words.groupBy("node", "term").agg(F.max("ts").alias("at"), F.collect_list("ts").alias("all"))
        age = lambda x: F.timestamp_diff("MICROSECOND", x, F.col("at")) / 1e6
        weight = F.aggregate(F.array_sort("all"), F.lit(0.0), lambda s, x: s + F.pow(F.lit(0.5), age(x) / half_life_s))
        return last.select("node", "term", weight.alias("weight"))

    def fold(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        weight, at = state.get if state.exists else (0.0, 0.0)
        times = [x.timestamp() for rows in batches for x in rows["ts"].astype("datetime64[us]")]
        for ts in sorted(times):
            weight = weight * 0.5 ** ((ts - at) / half_life_s) + 1 if ts >= at else weight + 0.5 ** ((at - ts) / half_life_s)
            at = max(at, ts)
        state.update((weight, at))
        state.setTimeoutTimestamp(int(max(1000 * (at + keep * half_life_s), state.getCurrentWatermarkMs() + 1)))
        yield pd.DataFrame({"node": [key[0]], "term": [key[1]], "weight": [weight]})

    near = words.withWatermark("ts", LATENESS)
    return near.groupBy("node", "term").applyInPandasWithState(fold, "node string, term string, weight double", "weight double, at double", "update", GroupStateTimeout.EventTimeTimeout)


def emerging(hourly: DataFrame, as_of, k: int = 10) -> DataFrame:
    """node, recent, before, score: the last full hour against the 23 before, from counts by hour (node, start, n) that a stream keeps."""
    age = lambda h: as_of - F.expr(f"interval {h} hour")
    near = hourly.where((F.col("start") >= age(24)) & (F.col("start") < as_of))
    n = near.groupBy("node").agg(F.sum(F.when(F.col("start") >= age(1), F.col("n")).otherwise(0)).alias("recent"), F.sum(F.when(F.col("start") < age(1), F.col("n")).otherwise(0)).alias("before"))
    return n.withColumn("score", F.floor(F.lit(1_000_000).cast("long") * (F.col("recent") + 1) * 23 / (F.col("before") + 1))).orderBy(F.desc("score"), "node").limit(k)


def dropped(query) -> int:
    """Rows that the stateful operators of a finished stream dropped as too late."""
    return sum(int(s["numRowsDroppedByWatermark"]) for p in query.recentProgress for s in p["stateOperators"])


def updates(delta: DataFrame, nodes: Callable[[], DataFrame], applied: str, queued: str, checkpoint: str):
    """Safe updates go to one table, the others to a queue, batch by batch; a batch that runs again overwrites its own."""
    from kbforge.plans.rebuild import classify_updates

    def write(batch: DataFrame, batch_id: int) -> None:
        judged = classify_updates(batch, nodes()).persist()
        judged.where("safe").write.mode("overwrite").parquet(f"{applied}/batch={batch_id}")
        judged.where("not safe").write.mode("overwrite").parquet(f"{queued}/batch={batch_id}")
        judged.unpersist()

    return delta.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def collected(stream: DataFrame, name: str, mode: str, checkpoint: str) -> DataFrame:
    """Runs a stream over what there is and gives its rows (for tests and small reports)."""
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)
