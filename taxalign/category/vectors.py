"""Attribute vectors of categories."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def attribute_vectors(tables: DataFrame, binary: bool = False) -> DataFrame:
    """``cat_id, attr, f`` from ``tables(cat_id, instance, attr)``.

    ``f`` is the share of the category's table instances that use the attribute; with
    ``binary`` (curated categories have one schema) it is 1.
    """
    rows = tables.select("cat_id", "instance", "attr").distinct()
    used = rows.groupBy("cat_id", "attr").agg(F.count(F.lit(1)).alias("n"))
    if binary:
        return used.select("cat_id", "attr", F.lit(1.0).alias("f"))
    size = rows.select("cat_id", "instance").distinct().groupBy("cat_id").agg(F.count(F.lit(1)).alias("instances"))
    return used.join(size, "cat_id").select("cat_id", "attr", (F.col("n") / F.col("instances")).alias("f"))


def packed(vectors: DataFrame) -> DataFrame:
    """``cat_id, vector``: one map per category, for display."""
    return vectors.groupBy("cat_id").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("attr", "f")))).alias("vector"))
