"""Batch twins of the streaming operators, so that SQL can check them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from taxalign.queries.evidence import six
from taxalign.session import load
from taxalign.stream import claims as S

QUERIES: list = []


def query(f):
    QUERIES.append(f)
    return f


def _events(spark: SparkSession, d: str) -> DataFrame:
    return S.as_claims(load(spark, d, "events"))


def _edges(df: DataFrame) -> DataFrame:
    return df.select(F.col("start").cast("timestamp_ntz").alias("start"), F.col("end").cast("timestamp_ntz").alias("end"), *[c for c in df.columns if c not in ("start", "end")])


@query
def stream_tumbling_batch(spark: SparkSession, d: str) -> DataFrame:
    return _edges(S.tumbling(_events(spark, d), "1 hour"))


@query
def stream_sliding_batch(spark: SparkSession, d: str) -> DataFrame:
    return _edges(S.sliding(_events(spark, d), "2 hours", "1 hour"))


@query
def stream_session_batch(spark: SparkSession, d: str) -> DataFrame:
    return _edges(S.sessions(_events(spark, d), "30 minutes"))


@query
def stream_running_weights(spark: SparkSession, d: str) -> DataFrame:
    """Running counts turned to weights and fused, over the whole stream."""
    return S.fused(S.running_counts(_events(spark, d))).select("x", "y", "sources", six("w"))


@query
def claim_as_of(spark: SparkSession, d: str) -> DataFrame:
    """Every purchase with the latest earlier view of the same user."""
    events = load(spark, d, "events").select("event_id", "ts", "user_id", "event_type")
    kinds = sorted(("click", "view"))
    left = events.where(F.col("event_type") == kinds[0])
    right = events.where(F.col("event_type") == kinds[1])
    return S.as_of(left, right, "user_id", "ts", "event_id")
