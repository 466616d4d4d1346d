"""Category pairs worth comparing: mix, threshold, best matches and hand rules."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from taxalign.category.invindex import build_index, lookup
from taxalign.category.similarity import LAMBDA, category_sim, dot, element_sim
from taxalign.category.threshold import dot_moments, fit_ig, pick_threshold
from taxalign.session import stage


def candidate_pairs(catpair: DataFrame, t: float) -> DataFrame:
    """Pairs above the threshold; equal to it is rejected."""
    return catpair.where(F.round("sim", 9) > t)


def best_match(catpair: DataFrame, k: int = 1, score: str = "sim") -> DataFrame:
    """The k best partners of every c1; equal scores by name."""
    order = Window.partitionBy("c1").orderBy(F.round(score, 9).desc(), "c2")
    return catpair.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def match_categories(
    members_a: DataFrame, members_b: DataFrame, va: DataFrame, vb: DataFrame, t: float, lam: float = LAMBDA, alpha: float = 0.5
) -> DataFrame:
    """``c1, c2, ovl, fe, fa, sim`` of the pairs with sim > t, without scoring all pairs on both halves.

    If neither half passes its share of t, the sum cannot: so candidates are the pairs whose
    element half exceeds ``alpha * t / lam`` or whose attribute half reaches
    ``(1 - alpha) * t / (1 - lam)``, the latter from the index. Only they are scored in full.
    """
    fe = stage(element_sim(members_a, members_b), "fe")
    by_elements = fe.where(F.col("fe") > alpha * t / lam).select("c1", "c2")
    by_attributes = lookup(va, build_index(vb), (1 - alpha) * t / (1 - lam)).select("c1", "c2")
    both = stage(by_elements.union(by_attributes).distinct(), "cand")
    # the attribute half of the candidates only
    na = va.groupBy(F.col("cat_id").alias("c1")).agg(F.sqrt(F.sum(F.col("f") * F.col("f"))).alias("n1"))
    nb = vb.groupBy(F.col("cat_id").alias("c2")).agg(F.sqrt(F.sum(F.col("f") * F.col("f"))).alias("n2"))
    fa = (
        both.join(va.select(F.col("cat_id").alias("c1"), "attr", F.col("f").alias("f1")), "c1")
        .join(vb.select(F.col("cat_id").alias("c2"), "attr", F.col("f").alias("f2")), ["c2", "attr"])
        .groupBy("c1", "c2")
        .agg(F.sum(F.col("f1") * F.col("f2")).alias("dot"))
        .join(na, "c1")
        .join(nb, "c2")
        .select("c1", "c2", (F.col("dot") / (F.col("n1") * F.col("n2"))).alias("fa"))
    )
    mixed = category_sim(fe.join(both, ["c1", "c2"], "left_semi"), fa, lam)
    return candidate_pairs(mixed, t)


def match_fitted(
    members_a: DataFrame, members_b: DataFrame, va: DataFrame, vb: DataFrame, alpha: float = 0.01, rule: str = "tail", lam: float = LAMBDA
) -> DataFrame:
    """``c1, c2, ovl, fe, fa, sim, dot, t``: pairs whose dot product passes the threshold fitted for c1.

    Products over shared attributes are made once; their moments, zeros counted in, give each c1
    an inverse Gaussian, and that its threshold. Only pairs above it are scored on both halves.
    """
    products = stage(dot(va, vb), "dots")
    fit = pick_threshold(fit_ig(dot_moments(va, vb)), rule, alpha).where("t is not null").select("c1", "t")
    above = stage(products.join(fit, "c1").where(F.round("dot", 9) > F.round("t", 9)), "above")
    na = va.groupBy(F.col("cat_id").alias("c1")).agg(F.sqrt(F.sum(F.col("f") * F.col("f"))).alias("n1"))
    nb = vb.groupBy(F.col("cat_id").alias("c2")).agg(F.sqrt(F.sum(F.col("f") * F.col("f"))).alias("n2"))
    fa = above.join(na, "c1").join(nb, "c2").select("c1", "c2", (F.col("dot") / (F.col("n1") * F.col("n2"))).alias("fa"))
    fe = element_sim(members_a, members_b).join(above.select("c1", "c2"), ["c1", "c2"], "left_semi")
    return category_sim(fe, fa, lam).join(above, ["c1", "c2"])


def closure(isa: DataFrame, max_depth: int | None = None) -> DataFrame:
    """``side, descendant, ancestor, depth``: every ancestor with its least depth; ``max_depth`` ends the climb early."""
    step = isa.select("side", F.col("child_cat").alias("descendant"), F.col("parent_cat").alias("ancestor")).distinct()
    out = step.withColumn("depth", F.lit(1))
    last = out
    for depth in itertools.count(2):
        if max_depth is not None and depth > max_depth:
            break
        up = step.select("side", F.col("descendant").alias("ancestor"), F.col("ancestor").alias("next"))
        more = last.select("side", "descendant", "ancestor").join(up, ["side", "ancestor"])
        more = more.select("side", "descendant", F.col("next").alias("ancestor")).distinct()
        more = stage(more.join(out.select("side", "descendant", "ancestor"), ["side", "descendant", "ancestor"], "left_anti"), "closure")
        if not more.take(1):
            break
        last = more.withColumn("depth", F.lit(depth))
        out = out.unionByName(last)
    return out


def apply_rules(catpair: DataFrame, isa: DataFrame, deny: DataFrame, allow: DataFrame | None = None) -> DataFrame:
    """Category pairs after hand rules on the hierarchy.

    ``deny(a1, a2)`` rejects a pair whose categories are, or lie under, a1 and a2; ``allow`` takes
    precedence. The closure is walked once for each side.
    """
    known = closure(isa).select("descendant", "ancestor")
    itself = catpair.select(F.col("c1").alias("descendant")).union(catpair.select("c2")).distinct().select("descendant", F.col("descendant").alias("ancestor"))
    up = known.unionByName(itself).distinct()

    def covered(rules: DataFrame) -> DataFrame:
        a = up.select(F.col("descendant").alias("c1"), F.col("ancestor").alias("a1"))
        b = up.select(F.col("descendant").alias("c2"), F.col("ancestor").alias("a2"))
        return catpair.select("c1", "c2").join(a, "c1").join(b, "c2").join(rules, ["a1", "a2"], "left_semi").select("c1", "c2").distinct()

    bad = covered(deny)
    if allow is not None:
        bad = bad.join(covered(allow), ["c1", "c2"], "left_anti")
    return catpair.join(bad, ["c1", "c2"], "left_anti")
