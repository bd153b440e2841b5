"""Standing fuzzy range queries over arriving points, and upkeep of signatures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fuzzyplace.functions import minwise, text
from fuzzyplace.operators.planar import in_box

EVENT_SCHEMA = "event_id LONG, ts TIMESTAMP_NTZ, user_id LONG, event_type STRING, value DOUBLE, props STRING"


def sightings(events: DataFrame) -> DataFrame:
    """Events as placed strings: (event_id, ts timestamp, x, y, txt); places from hashes of the user."""
    place = lambda salt: (minwise.md5_number(F.concat(F.lit(salt), F.col("user_id").cast("string"))) % 10_000).cast("double")
    return events.select("event_id", F.col("ts").cast("timestamp").alias("ts"), place("sx").alias("x"), place("sy").alias("y"), F.col("event_type").alias("txt"))


def standing_matches(points: DataFrame, queries: DataFrame) -> DataFrame:
    """Matches of a stream (or table) of points with a static batch of box queries."""
    met = points.join(F.broadcast(queries), in_box(["x", "y"]))
    return met.where(text.within_edits(F.col("txt"), F.col("pattern"), F.col("tau"))).select("qid", "event_id", "ts", "txt")


def match_counts(matches: DataFrame, window: str = "1 hour", slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """(qid, start, matches) per tumbling or sliding window; rows later than the watermark are dropped."""
    held = matches.withWatermark("ts", watermark).groupBy("qid", F.window("ts", window, slide).alias("w")).agg(F.count(F.lit(1)).alias("matches"))
    return held.select("qid", F.col("w.start").alias("start"), "matches")


def session_counts(matches: DataFrame, gap: str = "10 minutes", watermark: str = "1 hour") -> DataFrame:
    """(qid, start, matches) per session of matches with no pause longer than the gap."""
    held = matches.withWatermark("ts", watermark).groupBy("qid", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("matches"))
    return held.select("qid", F.col("w.start").alias("start"), "matches")


def deduplicated(points: DataFrame, keys: list[str], watermark: str = "1 hour") -> DataFrame:
    """Repeated sightings within the watermark only once."""
    return points.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(keys)


def join_streams(points: DataFrame, queries: DataFrame, span: str = "30 minutes", watermark: str = "1 hour") -> DataFrame:
    """A stream of queries (qid, qts, box, pattern, tau) against sightings up to ``span`` later."""
    left, right = points.withWatermark("ts", watermark), queries.withWatermark("qts", watermark)
    near = in_box(["x", "y"]) & (F.col("ts") >= F.col("qts")) & (F.col("ts") <= F.col("qts") + F.expr(f"INTERVAL {span}"))
    return left.join(right, near).where(text.within_edits(F.col("txt"), F.col("pattern"), F.col("tau"))).select("qid", "event_id", "ts", "txt")


def merge_signatures(known: DataFrame, arrived: DataFrame, family: minwise.HashFamily, q: int = 2) -> DataFrame:
    """(leaf_id, sig) after the arrival of (leaf_id, txt): slot-wise minima, for use in ``foreachBatch``."""
    x = arrived.select("leaf_id", F.explode(text.qgrams(F.col("txt"), q)).alias("g")).select("leaf_id", minwise.gram_hash(F.col("g")).alias("x"))
    fresh = x.groupBy("leaf_id").agg(*minwise.slot_minima(F.col("x"), family)).select("leaf_id", minwise.as_signature(family.ell))
    both = known.select("leaf_id", "sig").unionByName(fresh)
    return both.groupBy("leaf_id").agg(*minwise.merged_minima(F.col("sig"), family.ell)).select("leaf_id", minwise.as_signature(family.ell))
