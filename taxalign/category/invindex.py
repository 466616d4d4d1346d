"""Inverted index over attributes, and lookups that stop early."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def build_index(vectors: DataFrame) -> DataFrame:
    """``attr, cat_id, f, share, pos, top``: postings by falling share.

    ``share`` is f over the category's norm, so a cosine is a sum of products of shares;
    ``top`` is the largest share in the list.
    """
    norm = vectors.groupBy("cat_id").agg(F.sqrt(F.sum(F.col("f") * F.col("f"))).alias("norm"))
    shares = vectors.join(norm, "cat_id").select("attr", "cat_id", "f", (F.col("f") / F.col("norm")).alias("share"))
    fall = Window.partitionBy("attr").orderBy(F.desc("share"), "cat_id")
    return shares.select(
        "attr", "cat_id", "f", "share", F.row_number().over(fall).alias("pos"), F.max("share").over(Window.partitionBy("attr")).alias("top")
    )


def _asked(vectors: DataFrame, index: DataFrame, t: float) -> DataFrame:
    """Attributes of the asking classes with the bounds that let a lookup skip lists and end them early.

    Attributes are taken by rising upper bound; while the sum of bounds stays below t, no class
    seen in these lists alone can reach t. Only lists past that point are ``needed``. A class
    that reaches t gets what the skipped lists cannot give from the needed ones, so in one of
    them it has its fair part of that or more: a list is read down to the share ``least``.
    """
    norm = vectors.groupBy("cat_id").agg(F.sqrt(F.sum(F.col("f") * F.col("f"))).alias("norm"))
    tops = index.select("attr", "top").distinct()
    asked = vectors.join(norm, "cat_id").join(tops, "attr").select(
        F.col("cat_id").alias("c1"), "attr", (F.col("f") / F.col("norm")).alias("s1"), "top"
    )
    asked = asked.withColumn("bound", F.col("s1") * F.col("top"))
    rise = Window.partitionBy("c1").orderBy("bound", "attr").rowsBetween(Window.unboundedPreceding, 0)
    asked = asked.withColumn("upto", F.sum("bound").over(rise)).withColumn("needed", F.col("upto") >= t - 1e-12)
    whole = Window.partitionBy("c1")
    slack = F.sum(F.when(F.col("needed"), 0.0).otherwise(F.col("bound"))).over(whole)
    total = F.sum(F.when(F.col("needed"), F.col("bound")).otherwise(0.0)).over(whole)
    return asked.withColumn("least", F.coalesce(F.try_divide(t - slack, total), F.lit(0.0)) * F.col("top") - 1e-9)


def postings_read(vectors: DataFrame, index: DataFrame, t: float) -> DataFrame:
    """``c1, read, all``: postings a lookup reads against those of all its lists."""
    met = _asked(vectors, index, t).join(index.select("attr", "share"), "attr")
    read = F.when(F.col("needed") & (F.col("share") >= F.col("least")), 1).otherwise(0)
    return met.groupBy("c1").agg(F.sum(read).alias("read"), F.count(F.lit(1)).alias("all"))


def lookup(vectors: DataFrame, index: DataFrame, t: float, k: int | None = None) -> DataFrame:
    """``c1, c2, fa``: classes whose cosine with c1 is at least t, the k best of them if k is given.

    Candidates come from the heads of the needed lists; each is then scored over all shared attributes.
    """
    asked = _asked(vectors, index, t)
    postings = index.select("attr", F.col("cat_id").alias("c2"), F.col("share").alias("s2"))
    heads = asked.where("needed").select("c1", "attr", "least").join(postings, "attr").where("s2 >= least")
    candidates = heads.select("c1", "c2").distinct()
    scored = (
        candidates.join(asked.select("c1", "attr", "s1"), "c1")
        .join(postings, ["attr", "c2"])
        .groupBy("c1", "c2")
        .agg(F.sum(F.col("s1") * F.col("s2")).alias("fa"))
        .where(F.round("fa", 9) >= t)
    )
    if k is None:
        return scored
    best = Window.partitionBy("c1").orderBy(F.round("fa", 9).desc(), "c2")
    return scored.withColumn("r", F.row_number().over(best)).where(F.col("r") <= k).drop("r")
