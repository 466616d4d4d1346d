"""Evidence over time: claims as a stream, counted, fused, and cut again where they change."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from taxalign.evidence.fuse import noisy_or
from taxalign.evidence.positive import count_weight
from taxalign.graph.components import components
from taxalign.session import stage

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def as_claims(events: DataFrame) -> DataFrame:
    """``event_id, ts, source, x, y``: a user's claim about the key in the event's properties."""
    return events.select(
        "event_id",
        F.col("ts").cast("timestamp").alias("ts"),
        F.col("event_type").alias("source"),
        F.concat(F.lit("u"), F.col("user_id").cast("string")).alias("x"),
        F.concat(F.lit("k"), F.get_json_object("props", "$.k")).alias("y"),
    )


def claim_source(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream of claims over event files, in the order they arrive."""
    return as_claims(spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder))


def watermarked(claims: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Claims later than the delay are dropped by the aggregations behind."""
    return claims.withWatermark("ts", delay)


def _counted(claims: DataFrame, window) -> DataFrame:
    out = claims.groupBy(window.alias("win"), "source").agg(F.count(F.lit(1)).alias("t"), F.approx_count_distinct("x").alias("users"))
    return out.select(F.col("win.start").alias("start"), F.col("win.end").alias("end"), "source", "t")


def tumbling(claims: DataFrame, size: str = "1 day") -> DataFrame:
    return _counted(claims, F.window("ts", size))


def sliding(claims: DataFrame, size: str = "1 day", step: str = "6 hours") -> DataFrame:
    return _counted(claims, F.window("ts", size, step))


def sessions(claims: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Per user, runs of claims with gaps below ``gap``."""
    out = claims.groupBy(F.session_window("ts", gap).alias("win"), "x").agg(F.count(F.lit(1)).alias("t"))
    return out.select(F.col("win.start").alias("start"), F.col("win.end").alias("end"), "x", "t")


def running_counts(claims: DataFrame) -> DataFrame:
    """``source, x, y, t``; as a stream in update or complete mode."""
    return claims.groupBy("source", "x", "y").agg(F.count(F.lit(1)).alias("t"))


def fused(counts: DataFrame) -> DataFrame:
    """``x, y, sources, w`` of running counts; in a stream, inside ``foreachBatch``."""
    scored = counts.select("source", "x", "y", count_weight("t").alias("score"))
    sources = scored.groupBy(F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v")).agg(F.countDistinct("source").alias("sources"))
    return noisy_or(scored).join(sources, ["u", "v"]).select(F.col("u").alias("x"), F.col("v").alias("y"), "sources", "w")


def deduplicated(claims: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Claims seen once per event id within the watermark."""
    return watermarked(claims, delay).dropDuplicatesWithinWatermark(["event_id"])


def with_categories(claims: DataFrame, category: DataFrame) -> DataFrame:
    """Stream-static join: ``category(x, cat)`` is read anew per batch."""
    return claims.join(category, "x", "left")


def near_in_time(claims: DataFrame, bags: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream join: claims and bag rows ``(bag_ts, x, bag_id)`` of one name within an interval."""
    left = watermarked(claims).alias("c")
    right = bags.withWatermark("bag_ts", within).alias("b")
    return left.join(right, F.expr(f"c.x = b.x and b.bag_ts between c.ts - interval {within} and c.ts + interval {within}"))


def counted_with_expiry(claims: DataFrame, minutes: int = 60) -> DataFrame:
    """``x, y, t``: counts kept as state per pair that expire when a pair is silent for ``minutes`` of event time."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        t = state.get[0] if state.exists else 0
        latest = 0
        for f in frames:
            t += len(f)
            latest = max(latest, int(f["ts"].max().timestamp() * 1000))
        state.update((t,))
        state.setTimeoutTimestamp(max(latest, state.getCurrentWatermarkMs()) + minutes * 60_000)
        yield pd.DataFrame({"x": [key[0]], "y": [key[1]], "t": [t]})

    return watermarked(claims).groupBy("x", "y").applyInPandasWithState(
        step, "x string, y string, t long", "t long", "update", GroupStateTimeout.EventTimeTimeout
    )


def recut(edges: DataFrame, changed: DataFrame, bags: DataFrame, label: DataFrame, solve: Callable[[DataFrame, DataFrame], DataFrame]) -> DataFrame:
    """``node, comp`` after new evidence: only components touched by ``changed(u, v, w)`` are solved again.

    Meant for ``foreachBatch``; untouched labels are carried over as they are.
    """
    from taxalign.graph.solve import label_of

    now = stage(edges.unionByName(changed.select("u", "v", "w")).groupBy("u", "v").agg(F.max("w").alias("w")), "recut")
    whole = stage(components(now), "recut")
    ends = changed.select(F.col("u").alias("node")).union(changed.select("v")).distinct()
    touched = stage(whole.join(ends, "node", "left_semi").select("comp").distinct(), "recut")
    nodes = whole.join(touched, "comp", "left_semi").select("node")
    fresh = label_of(solve(now.join(nodes.withColumnRenamed("node", "u"), "u", "left_semi"), bags))
    return label.join(nodes, "node", "left_anti").unionByName(fresh.select(*label.columns))


def as_of(left: DataFrame, right: DataFrame, key: str, ts: str, id_col: str) -> DataFrame:
    """``id, match_id``: for every left row the latest right row of its key at or before its time.

    One union and one ordered window per key; a right row at the same time counts as before.
    """
    both = left.select(key, ts, F.col(id_col).alias("id"), F.lit(1).alias("side")).unionByName(
        right.select(key, ts, F.col(id_col).alias("id"), F.lit(0).alias("side"))
    )
    order = Window.partitionBy(key).orderBy(ts, "side", "id").rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("side") == 0, F.col("id")), ignorenulls=True).over(order)
    return both.withColumn("match_id", last).where("side = 1").select("id", "match_id")
