"""Another sequence task: sessions of users' events as segments."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .tags import word_tags


def sessions(events: DataFrame, gap_hours: int = 8) -> DataFrame:
    """events with session (from 1 within each user): a new one starts after a gap of more than gap_hours."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    seconds = F.unix_micros(F.col("ts").cast("timestamp"))
    fresh = F.coalesce((seconds - F.lag(seconds).over(order) > gap_hours * 3_600_000_000).cast("int"), F.lit(1))
    return events.withColumn("fresh", fresh).withColumn("session", F.sum("fresh").over(order)).drop("fresh")


def labeled(events: DataFrame, gap_hours: int = 8) -> DataFrame:
    """One sequence a user: doc_id (the user), sent_no 0, chars (event types in order), tags B/M/E/S of the sessions."""
    rows = sessions(events, gap_hours).groupBy("user_id", "session").agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", "event_type")))["event_type"].alias("types"))
    rows = rows.withColumn("tags", word_tags(F.size("types")))
    out = rows.groupBy("user_id").agg(F.sort_array(F.collect_list(F.struct("session", "types", "tags"))).alias("x"))
    return out.select(F.col("user_id").alias("doc_id"), F.lit(0).alias("sent_no"), F.flatten("x.types").alias("chars"), F.flatten("x.tags").alias("tags"))


def as_of(events: DataFrame, generations: DataFrame) -> DataFrame:
    """events with gen: the latest generation (user_id, ts, gen) of the user not after the event; null if there is none."""
    both = events.select("user_id", "ts", "event_id", F.lit(None).cast("long").alias("gen"), F.lit(1).alias("side"))
    both = both.unionByName(generations.select("user_id", "ts", F.lit(None).cast("long").alias("event_id"), "gen", F.lit(0).alias("side")))
    order = Window.partitionBy("user_id").orderBy("ts", "side", "gen").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("gen", F.last("gen", ignorenulls=True).over(order)).where("side = 1").select("user_id", "ts", "event_id", "gen")
