"""From components and scores to mappings of mentions to curated entities."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxalign.graph.solve import label_of, prune_scores, walk_scores

#: Node names say their side, so equal names on both sides are two nodes.
CURATED, MENTION = "c|", "m|"


def to_mapping(scores: DataFrame, theta: float = 0.0) -> DataFrame:
    """``mention, entity, score`` from ``node, seed, score``; mentions under theta are dropped."""
    kept = prune_scores(scores, theta).where(F.col("node").startswith(MENTION))
    strip = lambda c, side: F.substr(c, F.lit(len(side) + 1))
    return kept.select(strip(F.col("node"), MENTION).alias("mention"), strip(F.col("seed"), CURATED).alias("entity"), "score")


def solved_mapping(solved: DataFrame, restart: float = 0.15, theta: float = 0.0) -> DataFrame:
    """Walks over the kept edges of a solved graph, from its curated nodes, as a mapping.

    A component without a curated node gives nothing; after a valid cut none has two.
    """
    kept = solved.where("kept").select("u", "v", "w")
    seeds = (
        kept.select(F.col("u").alias("node")).union(kept.select("v")).where(F.col("node").startswith(CURATED)).distinct()
    )
    label = label_of(solved.where("kept"))  # clusters are the components of the kept edges
    return to_mapping(walk_scores(kept, seeds, restart, label=label), theta)


def two_curated(label: DataFrame) -> DataFrame:
    """Components with more than one curated entity; none after a valid cut with curated bags."""
    return label.where(F.col("node").startswith(CURATED)).groupBy("comp").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
