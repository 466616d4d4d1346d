"""Baseline: Markov clustering, and clusters as mappings."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxalign.graph.solve import markov_cluster
from taxalign.mapping import CURATED, MENTION
from taxalign.session import stage


def clusters_to_mapping(label: DataFrame, seed: int = 0) -> DataFrame:
    """``mention, entity, score``: every mention of a cluster to its curated entity.

    Of several curated entities one is drawn: the least by a hash of its name and the seed.
    """
    entity = label.where(F.col("node").startswith(CURATED))
    drawn = F.struct(F.md5(F.concat_ws("|", F.lit(str(seed)), "node")), "node")
    one = entity.groupBy("comp").agg(F.min_by("node", drawn).alias("e"))
    rows = label.where(F.col("node").startswith(MENTION)).join(one, "comp")
    return rows.select(F.substr("node", F.lit(3)).alias("mention"), F.substr("e", F.lit(3)).alias("entity"), F.lit(1.0).alias("score"))


def markov_mapping(edges: DataFrame, inflation: float = 2.0, seed: int = 0) -> DataFrame:
    return clusters_to_mapping(markov_cluster(edges, inflation), seed)


def markov_by_category(edges: DataFrame, category: DataFrame, inflation: float = 2.0, seed: int = 0) -> DataFrame:
    """``category, mention, entity, score``: clusters of each category's own graph, all categories at once.

    ``category(u, category)`` names the category of each curated end; a mention is a node of
    its own in every category it has an edge in.
    """
    mark = lambda c: F.concat(c, F.lit("\u0001"), "category")
    own = stage(edges.join(category, "u").select(mark("u").alias("u"), mark("v").alias("v"), "w"), "own")  # read once a step
    rows = clusters_to_mapping(markov_cluster(own, inflation), seed)
    part = lambda c, k: F.split_part(c, F.lit("\u0001"), F.lit(k))
    return rows.select(part(F.col("mention"), 2).alias("category"), part(F.col("mention"), 1).alias("mention"), part(F.col("entity"), 1).alias("entity"), "score")
