"""Streams against their batch twins, over files that arrive one at a time."""

import datetime as dt

from pyspark.sql import functions as F

from kbforge.streaming import streams

START = dt.datetime(2024, 1, 1)


def arriving(spark, tmp_path, rows, schema, parts=3):
    path = str(tmp_path / "in")
    df = spark.createDataFrame(rows, schema)
    for k in range(parts):
        spark.createDataFrame(rows[k * len(rows) // parts : (k + 1) * len(rows) // parts], schema).coalesce(1).write.mode("append").parquet(path)
    return df, streams.files(spark, path, df.schema)


def test_tumbling_counts(spark, tmp_path):
    rows = [("n", START + dt.timedelta(minutes=7 * i)) for i in range(60)]
    batch, stream = arriving(spark, tmp_path, rows, "node string, ts timestamp_ntz")
    got = streams.collected(streams.tumbling(stream.withColumn("ts", F.col("ts").cast("timestamp"))), "tumbling", "append", str(tmp_path / "cp"))
    want = {(r["node"], r["start"].replace(tzinfo=None)): r["n"] for r in streams.tumbling(batch.withColumn("ts", F.col("ts").cast("timestamp"))).collect()}
    have = {(r["node"], r["start"].replace(tzinfo=None)): r["n"] for r in got.collect()}
    assert have and all(want[k] == n for k, n in have.items())


def test_mirror_is_idempotent(spark, tmp_path):
    rows = [(1, 1, "upsert", "a"), (1, 2, "upsert", "b"), (2, 3, "upsert", "c"), (2, 4, "delete", None), (3, 5, "upsert", "d"), (1, 6, "upsert", "e")]
    _, stream = arriving(spark, tmp_path, rows, "page_id long, version long, op string, payload string")
    for _ in range(2):
        streams.mirror(stream, str(tmp_path / "out"), str(tmp_path / "cp")).awaitTermination()
    assert {tuple(r) for r in streams.mirrored(spark, str(tmp_path / "out")).collect()} == {(1, 6, "e"), (3, 5, "d")}


def test_duplicates_are_dropped(spark, tmp_path):
    rows = [(i // 2, START + dt.timedelta(seconds=i)) for i in range(30)]
    _, stream = arriving(spark, tmp_path, rows, "msg_id long, ts timestamp")
    assert streams.collected(streams.once(stream), "once", "append", str(tmp_path / "cp")).count() == 15


def test_decay_without_fading_counts(spark, tmp_path):
    rows = [("n", "t", START)] * 6
    _, stream = arriving(spark, tmp_path, rows, "node string, term string, ts timestamp")
    got = streams.collected(streams.decayed(stream), "decayed", "update", str(tmp_path / "cp"))
    assert got.agg(F.max("weight")).first()[0] == 6.0


def test_updates_split(spark, tmp_path):
    rows = [("i1", "c", "instance"), ("s", "c", "concept"), ("i2", "c", "instance")]
    _, stream = arriving(spark, tmp_path, rows, "node string, parent string, kind string")
    nodes = lambda: spark.createDataFrame([("c",)], "node string")
    streams.updates(stream, nodes, str(tmp_path / "ok"), str(tmp_path / "queue"), str(tmp_path / "cp")).awaitTermination()
    assert {r["node"] for r in spark.read.parquet(str(tmp_path / "ok")).collect()} == {"i1", "i2"}
    assert {r["node"] for r in spark.read.parquet(str(tmp_path / "queue")).collect()} == {"s"}


def test_session_windows(spark):
    rows = [(1, START), (1, START + dt.timedelta(minutes=20)), (1, START + dt.timedelta(hours=2))]
    got = streams.sessions(spark.createDataFrame(rows, "user_id long, ts timestamp_ntz")).collect()
    assert sorted(r["n"] for r in got) == [1, 2]
