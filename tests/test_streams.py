"""Streams over two triggers against the batch result, on the given events; joins in time against plain loops."""

import os

import pytest
from pyspark.sql import functions as F

from profilefold.streaming import streams

DATA = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(DATA), reason="tables are not here")


@pytest.fixture(scope="module")
def events(spark):
    return spark.read.parquet(f"{DATA}/events.parquet").cache()


def two_files(spark, events, folder):
    """The events as two files, the earlier half first; their middle."""
    middle = events.selectExpr("percentile_approx(unix_micros(cast(ts AS timestamp)), 0.5)").first()[0]
    early = F.unix_micros(F.col("ts").cast("timestamp")) <= middle
    for part in (events.filter(early), events.filter(~early)):
        part.coalesce(1).write.mode("append").parquet(folder)
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(folder)


def run(stream, name, tmp_path):
    query = stream.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / name)).start()
    query.awaitTermination(300)
    assert query.exception() is None
    return stream.sparkSession.table(name)


@pytest.mark.parametrize("slide", [None, "30 minutes"])
def test_windows(spark, events, tmp_path, slide):
    stream = streams.windowed_baskets(two_files(spark, events, str(tmp_path / "in")), slide=slide, lateness="0 seconds")
    seen = {(r["user_id"], r["start"], tuple(r["items"])) for r in run(stream, f"windows_{bool(slide)}", tmp_path).collect()}
    last = events.agg(F.max(F.col("ts").cast("timestamp"))).first()[0]
    batch = streams.windowed_baskets(events, slide=slide).filter(F.col("start") + F.expr("INTERVAL 1 HOUR") <= F.lit(last))
    assert seen and seen == {(r["user_id"], r["start"], tuple(r["items"])) for r in batch.collect()}


def test_sessions(spark, events, tmp_path):
    stream = streams.sessions(two_files(spark, events, str(tmp_path / "in")), lateness="0 seconds")
    seen = {tuple(r) for r in run(stream, "sessions_seen", tmp_path).collect()}
    gap = F.expr("INTERVAL 30 MINUTES")
    last = events.agg(F.max(F.col("ts").cast("timestamp"))).first()[0]
    rows = streams.timed(events, None).groupBy("user_id", F.session_window("ts", "30 minutes").alias("s")).agg(F.max("ts").alias("end"))
    over = rows.filter(F.col("end") + gap <= F.lit(last)).select("user_id", F.col("s.start").alias("start"))
    assert seen and seen == {tuple(r) for r in streams.sessions(events).join(over, ["user_id", "start"]).select("user_id", "start", "items", "events").collect()}


def test_deduplicated(spark, events, tmp_path):
    twice = events.unionByName(events.filter("event_id % 3 = 0"))
    got = run(streams.deduplicated(two_files(spark, twice, str(tmp_path / "in")), "0 seconds"), "once", tmp_path)
    assert sorted(r["event_id"] for r in got.select("event_id").collect()) == sorted(r["event_id"] for r in events.select("event_id").collect())


def test_counts_add_up(spark, tmp_path):
    baskets = spark.createDataFrame([([1, 2, 3],), ([2, 3],), ([1],), ([4],), ([],), ([1, 2, 3, 4],)], "items array<int>")
    heads = spark.createDataFrame([(7, [1, 2, 3], [[1, 2], [2, 3]]), (8, [4], [[4]])], "gid int, chi array<int>, patterns array<array<int>>")
    for part in (baskets.limit(3), baskets.exceptAll(baskets.limit(3))):
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(baskets.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    saved = {}
    query = streams.maintain(stream, heads, lambda counts, k: saved.update({k: {(r["gid"], r["i"], r["j"]): r["n"] for r in counts.collect()}}), str(tmp_path / "ck"))
    query.processAllAvailable()
    query.stop()
    total = {}
    for part in saved.values():
        for k, n in part.items():
            total[k] = total.get(k, 0) + n
    want = {(r["gid"], r["i"], r["j"]): r["n"] for r in streams.profile_counts(baskets, heads).collect()}
    assert len(saved) == 2 and total == want
    assert want == {(7, 0, 0): 3, (7, 1, 1): 2, (7, 2, 2): 3, (7, 3, 3): 3, (7, 1, 2): 2, (7, 1, 3): 2, (7, 2, 3): 3, (8, 0, 0): 2, (8, 4, 4): 2}


def test_joins_in_time(spark):
    at = lambda k: f"2024-01-01 00:{k:02d}:00"
    rows = spark.createDataFrame([(1, at(5)), (1, at(0)), (1, at(10)), (2, at(7)), (3, at(9)), (1, None)], "key int, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    versions = spark.createDataFrame([(1, at(1), "a"), (1, at(5), "b"), (2, at(8), "c"), (1, at(30), "d")], "key int, version string, model string").withColumn("version", F.col("version").cast("timestamp"))
    got = {(r["key"], r["ts"].minute if r["ts"] else None): r["model"] for r in streams.as_of(rows, versions, "key").collect()}
    assert got == {(1, 5): "b", (1, 0): None, (1, 10): "b", (2, 7): None, (3, 9): None, (1, None): None}
    spans = spark.createDataFrame([(1, at(0), at(6)), (1, at(5), at(50)), (2, at(7), at(7)), (2, at(1), at(7))], "key int, start string, end string").withColumns({c: F.col(c).cast("timestamp") for c in ("start", "end")})
    for width in (60, 3600):
        found = streams.within(rows, spans, "key", width=width)
        assert sorted((r["key"], r["ts"].minute, r["start"].minute) for r in found.collect()) == [(1, 0, 0), (1, 5, 0), (1, 5, 5), (1, 10, 5)]
