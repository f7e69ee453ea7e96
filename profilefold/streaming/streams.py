"""Transactions and profile counts from event streams."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from profilefold.plans.sizes import small


def timed(events: DataFrame, lateness: str | None) -> DataFrame:
    """Events with ``ts`` as a TIMESTAMP (of the session's zone; a watermark takes no other type) and a watermark if asked."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return rows if lateness is None else rows.withWatermark("ts", lateness)


def sessions(events: DataFrame, gap: str = "30 minutes", lateness: str | None = None) -> DataFrame:
    """user_id, start, items (text), events: each session of a user as a set of event types. Works on batch and stream."""
    grouped = timed(events, lateness).groupBy("user_id", F.session_window("ts", gap).alias("session")).agg(F.array_join(F.array_sort(F.collect_set("event_type")), " ").alias("items"), F.count("*").alias("events"))
    return grouped.select("user_id", F.col("session.start").alias("start"), "items", "events")


def windowed_baskets(events: DataFrame, width: str = "1 hour", slide: str | None = None, lateness: str = "30 minutes") -> DataFrame:
    """user_id, start, items: tumbling or sliding windows; rows later than ``lateness`` are dropped by the watermark."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    grouped = timed(events, lateness).groupBy("user_id", w.alias("w")).agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    return grouped.select("user_id", F.col("w.start").alias("start"), "items")


def deduplicated(events: DataFrame, lateness: str = "30 minutes") -> DataFrame:
    """Each event_id once within the watermark."""
    return timed(events, lateness).dropDuplicatesWithinWatermark(["event_id"])


def profile_counts(baskets: DataFrame, heads: DataFrame) -> DataFrame:
    """gid, i, j, n of one batch of baskets (items ARRAY<INT>) for fixed master patterns: sums that add up over batches.

    A basket counts for a profile if it holds any of the profile's patterns (heads: gid, chi, patterns ARRAY<ARRAY<INT>>).
    """
    by_item = heads.select("gid", "chi", F.explode("patterns").alias("p")).select("gid", "chi", "p", F.element_at("p", -1).alias("anchor"))
    met = baskets.withColumn("_row", F.monotonically_increasing_id()).select("_row", "items", F.explode("items").alias("anchor")).join(small(by_item), "anchor")
    hit = met.filter(F.size(F.array_except("p", "items")) == 0).groupBy("_row", "gid").agg(F.first("items").alias("items"), F.first("chi").alias("chi"))
    cut = hit.select("gid", F.array_sort(F.array_intersect("items", "chi")).alias("own"))
    pairs = F.flatten(F.transform("own", lambda x: F.transform(F.filter("own", lambda y: y >= x), lambda y: F.struct(x.alias("i"), y.alias("j")))))
    both = cut.select("gid", F.explode(pairs).alias("c")).select("gid", F.col("c.i").alias("i"), F.col("c.j").alias("j"))
    size = cut.select("gid", F.lit(0).alias("i"), F.lit(0).alias("j"))  # (0, 0) counts the profile's transactions
    return both.unionByName(size).groupBy("gid", "i", "j").agg(F.count("*").alias("n"))


def as_of(rows: DataFrame, versions: DataFrame, on: str, at: str = "ts", version: str = "version") -> DataFrame:
    """Each row of rows with the latest version of its key that is not later than the row; none gives nulls.

    One shuffle by key: rows and versions are laid in one order of time, and the last version seen is carried along
    in a running window. versions: on, version (of the type of ``at``) and columns of its own.
    """
    own = [c for c in versions.columns if c not in (on, version)]
    left = rows.select(on, F.col(at).alias("_at"), F.lit(1).alias("_row"), F.struct(*rows.columns).alias("_left"), F.lit(None).cast(versions.select(F.struct(version, *own).alias("v")).schema["v"].dataType).alias("_v"))
    right = versions.select(on, F.col(version).alias("_at"), F.lit(0).alias("_row"), F.lit(None).cast(left.schema["_left"].dataType).alias("_left"), F.struct(version, *own).alias("_v"))
    w = Window.partitionBy(on).orderBy("_at", "_row").rowsBetween(Window.unboundedPreceding, 0)
    seen = left.unionByName(right).withColumn("_v", F.last("_v", ignorenulls=True).over(w)).filter("_row = 1")
    return seen.select("_left.*", F.col(f"_v.{version}").alias(version), *[F.col(f"_v.{c}").alias(c) for c in own])


def within(points: DataFrame, spans: DataFrame, on: str, at: str = "ts", start: str = "start", end: str = "end", width: int = 3600) -> DataFrame:
    """Points joined with the spans [start, end) of their key that hold them.

    Spans are listed under every ``width`` seconds they touch and points meet them there, so the join is an equality
    on key and bucket, and a long span is split over buckets.
    """
    bucket = lambda c: F.floor(F.unix_seconds(c.cast("timestamp")) / width)
    last = F.col(end).cast("timestamp") - F.expr("INTERVAL 1 MICROSECOND")
    listed = spans.filter(F.col(start) < F.col(end)).withColumn("_b", F.explode(F.sequence(bucket(F.col(start)), bucket(last))))
    placed = points.withColumn("_b", bucket(F.col(at)))
    return placed.join(listed, [on, "_b"]).filter((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_b")


def maintain(stream: DataFrame, heads: DataFrame, save: Callable[[DataFrame, int], None], checkpoint: str):
    """Starts a query that hands each trigger's counts to ``save``; adding them to stored ones keeps profiles current."""
    return stream.writeStream.foreachBatch(lambda batch, k: save(profile_counts(batch, heads), k)).option("checkpointLocation", checkpoint).start()
