"""Edges that arrive as events. Each function takes a streaming or a batch frame (event_id, ts, user_id, event_type, k), so batch twins check the streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EVENT = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def edge_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """(event_id, ts, user_id, event_type, value, k) from a folder of Parquet files."""
    raw = spark.readStream.schema(EVENT).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return with_key(raw)


def with_key(events: DataFrame) -> DataFrame:
    return events.withColumn("k", F.get_json_object("props", "$.k").cast("long")).drop("props")


def _late(df: DataFrame, late: str) -> DataFrame:
    return df.withWatermark("ts", late) if df.isStreaming else df


def tumbling_edges(events: DataFrame, length: str = "1 day", late: str = "1 hour") -> DataFrame:
    """(start, user_id, k, w): edge weights of each window."""
    g = _late(events, late).groupBy(F.window("ts", length), "user_id", "k").agg(F.count("*").alias("w"))
    return g.select(F.col("window.start").alias("start"), "user_id", "k", "w")


def sliding_degree(events: DataFrame, length: str = "1 day", slide: str = "6 hours", late: str = "1 hour") -> DataFrame:
    """(start, user_id, n): events of each user in overlapping windows."""
    g = _late(events, late).groupBy(F.window("ts", length, slide), "user_id").agg(F.count("*").alias("n"))
    return g.select(F.col("window.start").alias("start"), "user_id", "n")


def session_edges(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """(user_id, start, finish, n): sessions of each user."""
    g = _late(events, late).groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n"))
    return g.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("finish"), "n")


def view_purchase(events: DataFrame, within: str = "10 minutes", first: str = "view", then: str = "purchase", late: str = "1 hour") -> DataFrame:
    """(user_id, view_id, purchase_id): a user's purchases within some time after a view; both sides are buffered no longer than that plus the lateness."""
    a = _late(events, late).where(F.col("event_type") == first).select(F.col("user_id"), F.col("event_id").alias("view_id"), F.col("ts").alias("viewed"))
    b = _late(events, late).where(F.col("event_type") == then).select(F.col("user_id").alias("buyer"), F.col("event_id").alias("purchase_id"), F.col("ts").alias("bought"))
    return a.join(b, F.expr(f"user_id = buyer AND bought >= viewed AND bought <= viewed + INTERVAL {within}")).select("user_id", "view_id", "purchase_id")


def dedup(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event once, as long as copies come within the lateness."""
    if events.isStreaming:
        return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])
    return events.dropDuplicates(["event_id"])


def stream_cut(events: DataFrame, assignment: DataFrame) -> DataFrame:
    """One row (edges, crossing): user-key edges that cross the parts of a static assignment of encoded ids (2 * user, 2 * k + 1)."""
    u = assignment.select(F.col("id").alias("uid"), F.col("part").alias("pu"))
    k = assignment.select(F.col("id").alias("kid"), F.col("part").alias("pk"))
    e = events.where("k IS NOT NULL").withColumns({"uid": 2 * F.col("user_id"), "kid": 2 * F.col("k") + 1}).join(u, "uid").join(k, "kid")
    return e.agg(F.count("*").alias("edges"), F.sum(F.when(F.col("pu") != F.col("pk"), 1).otherwise(0)).alias("crossing"))
