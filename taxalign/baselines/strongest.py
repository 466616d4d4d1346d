"""Baseline: the strongest positive evidence alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def strongest_evidence(claims: DataFrame) -> DataFrame:
    """``mention, entity, score``: for each x the y seen most often; equal counts by the lesser name."""
    total = claims.groupBy("x", "y").agg(F.sum("t").alias("t"))
    best = total.groupBy("x").agg(F.min_by("y", F.struct(-F.col("t"), "y")).alias("entity"), F.max("t").cast("double").alias("score"))
    return best.select(F.col("x").alias("mention"), "entity", "score")
