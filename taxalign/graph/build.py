"""The graph of matched categories, and its measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxalign.evidence.fuse import drop_weak, noisy_or, score_claims
from taxalign.evidence.negative import reject_by_category


def build_graph(claims: DataFrame, member: DataFrame | None = None, catpair: DataFrame | None = None, min_w: float = 0.005) -> DataFrame:
    """``u, v, w``: fused evidence inside matched categories, weak edges left out."""
    if catpair is not None:
        claims = reject_by_category(claims, member, catpair)
    return drop_weak(noisy_or(score_claims(claims)), min_w)


def cut_cost(edges: DataFrame, label: DataFrame) -> DataFrame:
    """``cost, cut_edges``: weight and number of edges whose ends lie in different components."""
    u = label.select(F.col("node").alias("u"), F.col("comp").alias("cu"))
    v = label.select(F.col("node").alias("v"), F.col("comp").alias("cv"))
    across = edges.join(u, "u").join(v, "v").where("cu <> cv")
    return across.agg(F.coalesce(F.sum("w"), F.lit(0.0)).alias("cost"), F.count(F.lit(1)).alias("cut_edges"))


def violations(label: DataFrame, bags: DataFrame) -> DataFrame:
    """``comp, bag_id, keys``: bags with different keys in one component; none after a valid cut."""
    rows = bags.select("bag_id", "node", "key").join(label, "node")
    return rows.groupBy("comp", "bag_id").agg(F.countDistinct("key").alias("keys")).where("keys > 1")


def graph_stats(edges: DataFrame, label: DataFrame) -> DataFrame:
    """``nodes, edges, components, largest``."""
    sizes = label.groupBy("comp").agg(F.count(F.lit(1)).alias("n"))
    one = sizes.agg(F.sum("n").alias("nodes"), F.count(F.lit(1)).alias("components"), F.max("n").alias("largest"))
    return one.crossJoin(edges.agg(F.count(F.lit(1)).alias("edges"))).select("nodes", "edges", "components", "largest")  # one row each
