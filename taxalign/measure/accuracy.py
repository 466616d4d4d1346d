"""Accuracy of mappings, volumes, and side-by-side lists."""

from __future__ import annotations

from collections.abc import Iterable
from itertools import chain

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from taxalign.session import stage_each


def sample_gold(entities: DataFrame, frac: float = 1.0, seed: int = 0) -> DataFrame:
    """``entity``: a share of the entities drawn by a hash of name and seed, the same on every run."""
    h = F.conv(F.substr(F.md5(F.concat_ws("|", "entity", F.lit(str(seed)))), F.lit(1), F.lit(8)), 16, 10).cast("double")
    return entities.select("entity").distinct().where((h + 0.5) / 4294967296.0 < frac)


def precision_recall(mapping: DataFrame, gold: DataFrame, sample: DataFrame | None = None) -> DataFrame:
    """One row ``precision, recall, f1, correct, produced, expected, size``.

    Precision counts the mappings of sampled entities, recall the gold pairs of sampled
    entities; size is the number of all mappings.
    """
    m = mapping.select("mention", "entity").distinct()
    g = gold.select("mention", "entity").distinct()
    size = m.agg(F.count(F.lit(1)).alias("size"))
    if sample is not None:
        m, g = m.join(sample, "entity", "left_semi"), g.join(sample, "entity", "left_semi")
    correct = m.join(g, ["mention", "entity"], "left_semi").agg(F.count(F.lit(1)).alias("correct"))
    produced, expected = m.agg(F.count(F.lit(1)).alias("produced")), g.agg(F.count(F.lit(1)).alias("expected"))
    one = correct.crossJoin(produced).crossJoin(expected).crossJoin(size)  # one row each
    p, r = F.try_divide("correct", "produced"), F.try_divide("correct", "expected")
    return one.select(p.alias("precision"), r.alias("recall"), F.try_divide(2 * p * r, p + r).alias("f1"), "correct", "produced", "expected", "size")


def precision_recall_each(made: DataFrame, gold: DataFrame, rows: DataFrame, by: str, run: str) -> DataFrame:
    """``by, run, precision, recall, size`` for every row of ``rows(by, run)``: :func:`precision_recall` of many mappings in one pass.

    ``made(by, run, mention, entity)`` are mappings of several runs, ``gold(by, mention, entity)``
    is their truth; a run without a mapping has size 0.
    """
    m = made.select(by, run, "mention", "entity").distinct()
    g = gold.select(by, "mention", "entity").distinct()
    hit = m.join(g.withColumn("hit", F.lit(1)), [by, "mention", "entity"], "left")
    n = hit.groupBy(by, run).agg(F.count(F.lit(1)).alias("produced"), F.count("hit").alias("correct"))
    out = rows.join(n, [by, run], "left").join(g.groupBy(by).agg(F.count(F.lit(1)).alias("expected")), by, "left").fillna(0, ["produced", "correct", "expected"])
    p, r = F.try_divide("correct", "produced"), F.try_divide("correct", "expected")
    return out.select(by, run, p.alias("precision"), r.alias("recall"), F.col("produced").alias("size"))


def cluster_pr(label: DataFrame, gold: DataFrame) -> DataFrame:
    """Pairwise ``precision, recall`` of clusters ``(node, comp)`` against ``gold(node, truth)``.

    Pairs are counted from sizes of clusters, truths and their meets; none is written.
    """
    rows = label.join(gold, "node")
    pairs = lambda keys: rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).agg(F.sum(F.col("n") * (F.col("n") - 1) / 2).alias("p"))
    both, made, true = pairs(["comp", "truth"]), pairs(["comp"]), pairs(["truth"])
    one = both.select(F.col("p").alias("b")).crossJoin(made.select(F.col("p").alias("m"))).crossJoin(true.select(F.col("p").alias("t")))
    return one.select(F.try_divide("b", "m").alias("precision"), F.try_divide("b", "t").alias("recall"))


def pair_volume(catpair: DataFrame, sizes1: DataFrame, sizes2: DataFrame) -> DataFrame:
    """``c1, c2, n1, n2, pairs``: nominal instance pairs of matched categories, as longs."""
    return catpair.select("c1", "c2").join(sizes1, "c1").join(sizes2, "c2").select("c1", "c2", "n1", "n2", (F.col("n1") * F.col("n2")).cast("long").alias("pairs"))


def evidence_counts(claims: Iterable[DataFrame], bags: Iterable[DataFrame]) -> DataFrame:
    """``kind, source, n, total``: claims (and their counts) and bags (and their names) by source.

    Every table has sources of its own, and is counted before the next is made.
    """
    c = (x.groupBy("source").agg(F.count(F.lit(1)).alias("n"), F.sum("t").alias("total")).withColumn("kind", F.lit("claim")) for x in claims)
    b = (x.groupBy("source").agg(F.countDistinct("bag_id").alias("n"), F.count(F.lit(1)).alias("total")).withColumn("kind", F.lit("bag")) for x in bags)
    return stage_each((x.select("kind", "source", "n", "total") for x in chain(c, b)), "counts", rows=1)


def taxonomy_stats(member: DataFrame, isa: DataFrame) -> DataFrame:
    """``side, categories, entities, memberships, parents``: size and topology (most parents of a category)."""
    size = member.groupBy("side").agg(
        F.countDistinct("cat_id").alias("categories"), F.countDistinct("ent_id").alias("entities"), F.count(F.lit(1)).alias("memberships")
    )
    up = isa.groupBy("side", "child_cat").agg(F.countDistinct("parent_cat").alias("k")).groupBy("side").agg(F.max("k").alias("parents"))
    return size.join(up, "side", "left")


def listing(mappings: DataFrame) -> DataFrame:
    """``method, entity, mentions``: every entity's mentions in one string, for side-by-side reading."""
    return mappings.groupBy("method", "entity").agg(F.array_join(F.sort_array(F.collect_set("mention")), ", ").alias("mentions"))


def task_sets(volume: DataFrame, sets: int = 4) -> DataFrame:
    """``task_set, cumulative``: category pairs dealt to sets of nearly equal volume, and running totals."""
    total = deal(volume, sets).groupBy("task_set").agg(F.sum("pairs").alias("pairs"), F.count(F.lit(1)).alias("n"))
    upto = Window.orderBy("task_set").rowsBetween(Window.unboundedPreceding, 0)
    return total.select("task_set", "n", "pairs", F.sum("pairs").over(upto).alias("cumulative"))


def deal(volume: DataFrame, sets: int = 4) -> DataFrame:
    """``volume`` with its ``task_set``.

    Pairs are ordered by volume and dealt forth and back, so sets differ by little; only the
    rank is global, and it is taken over one row per category pair.
    """
    ranked = volume.withColumn("r", F.row_number().over(Window.orderBy(F.desc("pairs"), "c1", "c2")) - 1)
    turn = F.col("r") % (2 * sets)
    return ranked.withColumn("task_set", F.when(turn < sets, turn).otherwise(2 * sets - 1 - turn) + 1).drop("r")
