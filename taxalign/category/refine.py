"""Refinement: resolved names sharpen category similarity, and categories that fall drop their mappings."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxalign.category.similarity import LAMBDA, category_sim, element_sim
from taxalign.session import stage


def resolved(members: DataFrame, mapping: DataFrame) -> DataFrame:
    """Members with mapped mentions replaced by their entities."""
    best = mapping.groupBy(F.col("mention").alias("ent_id")).agg(F.min("entity").alias("entity"))
    return members.join(best, "ent_id", "left").select("cat_id", F.coalesce("entity", "ent_id").alias("ent_id")).distinct()


def refine_round(curated: DataFrame, harvested: DataFrame, mapping: DataFrame, catpair: DataFrame, t: float, lam: float = LAMBDA):
    """(catpair, mapping) after one round: similarity from resolved elements, pairs at or under t gone.

    A mapping stays while some category pair of its two ends stays.
    """
    fe = element_sim(curated, resolved(harvested, mapping))
    fresh = category_sim(fe.join(catpair.select("c1", "c2"), ["c1", "c2"], "left_semi"), catpair.select("c1", "c2", "fa"), lam)
    kept = stage(fresh.where(F.round("sim", 9) > t), "refined")
    e = curated.select(F.col("ent_id").alias("entity"), F.col("cat_id").alias("c1")).distinct()
    m = harvested.select(F.col("ent_id").alias("mention"), F.col("cat_id").alias("c2")).distinct()
    good = mapping.join(e, "entity").join(m, "mention").join(kept.select("c1", "c2"), ["c1", "c2"], "left_semi").select("mention", "entity").distinct()
    return kept, stage(mapping.join(good, ["mention", "entity"], "left_semi"), "mapping")


def floor(catpair: DataFrame) -> float:
    """Half the least similarity of matched pairs: what a pair must keep once its elements are resolved."""
    return float(catpair.agg(F.coalesce(F.min("sim"), F.lit(0.0)).alias("s")).first()["s"]) / 2


def refine(curated: DataFrame, harvested: DataFrame, mapping: DataFrame, catpair: DataFrame, t: float, lam: float = LAMBDA):
    """Rounds until no category pair and no mapping falls; (catpair, mapping, rounds). Both only shrink, so rounds end."""
    size = (catpair.count(), mapping.count())
    for n in itertools.count(1):
        catpair, mapping = refine_round(curated, harvested, mapping, catpair, t, lam)
        now = (catpair.count(), mapping.count())
        if now == size:
            return catpair, mapping, n
        size = now


def refine_report(before: DataFrame, after: DataFrame) -> DataFrame:
    """``c1, c2, ovl_before, ovl_after, fe_before, fe_after``: exact matches undercount what is shared, but a union can shrink too."""
    b = before.select("c1", "c2", F.col("ovl").alias("ovl_before"), F.col("fe").alias("fe_before"))
    a = after.select("c1", "c2", F.col("ovl").alias("ovl_after"), F.col("fe").alias("fe_after"))
    return b.join(a, ["c1", "c2"])
