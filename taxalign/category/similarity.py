"""How alike two categories are: by shared elements and by shared attributes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LAMBDA = 0.2
KINDS = ("jaccard", "overlap", "containment", "dice", "cosine")


def set_score(ovl: Column, n1: Column, n2: Column, kind: str) -> Column:
    """Similarity of two sets from their sizes and the size of their intersection."""
    if kind == "jaccard":
        return ovl / (n1 + n2 - ovl)
    if kind == "overlap":
        return ovl / F.least(n1, n2)
    if kind == "containment":
        return ovl / n1
    if kind == "dice":
        return 2.0 * ovl / (n1 + n2)
    if kind == "cosine":
        return ovl / F.sqrt(n1 * n2)
    raise ValueError(f"kind must be one of {KINDS}")


def element_sim(a: DataFrame, b: DataFrame, kind: str = "jaccard") -> DataFrame:
    """``c1, c2, ovl, fe`` of all pairs of categories that share an element.

    ``a`` and ``b`` are members ``(cat_id, ent_id)``. Postings of equal elements are joined
    and counted; pairs without a shared element score 0 and are not written.
    """
    left = a.select(F.col("cat_id").alias("c1"), "ent_id").distinct()
    right = b.select(F.col("cat_id").alias("c2"), "ent_id").distinct()
    n1 = left.groupBy("c1").agg(F.count(F.lit(1)).alias("n1"))
    n2 = right.groupBy("c2").agg(F.count(F.lit(1)).alias("n2"))
    both = left.join(right, "ent_id").groupBy("c1", "c2").agg(F.count(F.lit(1)).alias("ovl"))
    return both.join(n1, "c1").join(n2, "c2").select("c1", "c2", "ovl", set_score(F.col("ovl"), F.col("n1"), F.col("n2"), kind).alias("fe"))


def _norms(v: DataFrame, cat: str, name: str) -> DataFrame:
    return v.groupBy(F.col("cat_id").alias(cat)).agg(F.sqrt(F.sum(F.col("f") * F.col("f"))).alias(name))


def dot(va: DataFrame, vb: DataFrame) -> DataFrame:
    """``c1, c2, dot`` over shared attributes."""
    a = va.select(F.col("cat_id").alias("c1"), "attr", F.col("f").alias("f1"))
    b = vb.select(F.col("cat_id").alias("c2"), "attr", F.col("f").alias("f2"))
    return a.join(b, "attr").groupBy("c1", "c2").agg(F.sum(F.col("f1") * F.col("f2")).alias("dot"))


def attr_cosine(va: DataFrame, vb: DataFrame) -> DataFrame:
    """``c1, c2, fa``: cosine of attribute vectors; 0, hence absent, without a shared attribute."""
    return (
        dot(va, vb)
        .join(_norms(va, "c1", "n1"), "c1")
        .join(_norms(vb, "c2", "n2"), "c2")
        .select("c1", "c2", (F.col("dot") / (F.col("n1") * F.col("n2"))).alias("fa"))
    )


def _spread(v: DataFrame, cat: str) -> DataFrame:
    total = v.groupBy("cat_id").agg(F.sum("f").alias("s"))
    return v.join(total, "cat_id").select(F.col("cat_id").alias(cat), "attr", (F.col("f") / F.col("s")).alias("p"))


def attr_kl(va: DataFrame, vb: DataFrame, eps: float = 1e-3, symmetric: bool = False) -> DataFrame:
    """``c1, c2, kl, fa`` with ``fa = exp(-kl)``, for pairs that share an attribute.

    Both vectors are made distributions over the union of their attributes, each share is
    raised by ``eps`` and the sum is made 1 again. Only shared attributes are joined: the two
    one-sided masses follow from totals, so the cost is that of the dot product.
    """

    def one(x: DataFrame, y: DataFrame) -> DataFrame:
        """Divergence of x from y, keyed by (x's category, y's category)."""
        p, q = _spread(x, "c1"), _spread(y, "c2").withColumnRenamed("p", "q")
        both = p.join(q, "attr")
        np_ = p.groupBy("c1").agg(F.count(F.lit(1)).alias("k1"))
        nq = q.groupBy("c2").agg(F.count(F.lit(1)).alias("k2"))
        shared = both.groupBy("c1", "c2").agg(F.count(F.lit(1)).alias("k"))
        sized = shared.join(np_, "c1").join(nq, "c2").withColumn("z", 1 + eps * (F.col("k1") + F.col("k2") - F.col("k")))
        term = lambda a, b: (a + eps) / F.col("z") * F.log((a + eps) / (b + eps))
        inner = both.join(sized.select("c1", "c2", "z"), ["c1", "c2"]).groupBy("c1", "c2").agg(
            F.sum(term(F.col("p"), F.col("q"))).alias("in_both"),
            F.sum((F.col("p") + eps) * F.log((F.col("p") + eps) / eps)).alias("p_seen"),
            F.sum(eps * F.log(eps / (F.col("q") + eps))).alias("q_seen"),
        )
        p_all = p.groupBy("c1").agg(F.sum((F.col("p") + eps) * F.log((F.col("p") + eps) / eps)).alias("p_all"))
        q_all = q.groupBy("c2").agg(F.sum(eps * F.log(eps / (F.col("q") + eps))).alias("q_all"))
        return (
            inner.join(sized.select("c1", "c2", "z"), ["c1", "c2"])
            .join(p_all, "c1")
            .join(q_all, "c2")
            .select("c1", "c2", (F.col("in_both") + (F.col("p_all") - F.col("p_seen") + F.col("q_all") - F.col("q_seen")) / F.col("z")).alias("kl"))
        )

    out = one(va, vb)
    if symmetric:
        back = one(vb, va).select(F.col("c2").alias("c1"), F.col("c1").alias("c2"), F.col("kl").alias("lk"))
        out = out.join(back, ["c1", "c2"]).select("c1", "c2", ((F.col("kl") + F.col("lk")) / 2).alias("kl"))
    return out.select("c1", "c2", "kl", F.exp(-F.col("kl")).alias("fa"))


def all_pairs(va: DataFrame, vb: DataFrame) -> DataFrame:
    """Every pair of classes with its cosine, zeros included: the naive baseline, for small inputs."""
    c1, c2 = va.select(F.col("cat_id").alias("c1")).distinct(), vb.select(F.col("cat_id").alias("c2")).distinct()
    return c1.crossJoin(c2).join(attr_cosine(va, vb), ["c1", "c2"], "left").select("c1", "c2", F.coalesce("fa", F.lit(0.0)).alias("fa"))


def category_sim(fe: DataFrame, fa: DataFrame, lam: float = LAMBDA) -> DataFrame:
    """``c1, c2, ovl, fe, fa, sim`` with ``sim = lam * fe + (1 - lam) * fa``; a missing half is 0."""
    both = fe.select("c1", "c2", "ovl", "fe").join(fa.select("c1", "c2", "fa"), ["c1", "c2"], "full")
    e, a = F.coalesce("fe", F.lit(0.0)), F.coalesce("fa", F.lit(0.0))
    return both.select("c1", "c2", F.coalesce("ovl", F.lit(0)).alias("ovl"), e.alias("fe"), a.alias("fa"), (lam * e + (1 - lam) * a).alias("sim"))
