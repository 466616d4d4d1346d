"""Lexical evidence between names of matched categories."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from taxalign.session import stage, unsent
from taxalign.text import bigrams, tokens


def token_jaccard(a: Column | str, b: Column | str) -> Column:
    """Shared tokens over all tokens; 0 when both names are blank."""
    x, y = tokens(a), tokens(b)
    both = F.size(F.array_intersect(x, y))
    return F.coalesce(F.try_divide(both, F.size(F.array_union(x, y))), F.lit(0.0))


def bigram_dice(a: Column | str, b: Column | str, multiset: bool = False) -> Column:
    """Twice the shared bigrams over all bigrams; 0 for names of one character."""
    x, y = bigrams(a, multiset), bigrams(b, multiset)
    if multiset:
        kinds = F.array_distinct(x)
        count = lambda bag, g: F.size(F.filter(bag, lambda i: i == g))
        both = F.aggregate(kinds, F.lit(0), lambda acc, g: acc + F.least(count(x, g), count(y, g)))
    else:
        both = F.size(F.array_intersect(x, y))
    return F.coalesce(F.try_divide(2.0 * both, F.size(x) + F.size(y)), F.lit(0.0))


def dice_pairs(pairs: DataFrame, least: float = 0.0) -> DataFrame:
    """``x, y, score`` of at least ``least`` for ``pairs(x, y)``: bigram Dice with every name split once.

    Sizes alone bound the score, so pairs of unlike length are left out before sets are compared.
    """
    names = pairs.select(F.col("x").alias("name")).union(pairs.select("y")).distinct().select("name", bigrams("name").alias("b"))
    names = unsent(names)  # bigrams take many times the room of the names
    left = names.select(F.col("name").alias("x"), F.col("b").alias("bx"))
    right = names.select(F.col("name").alias("y"), F.col("b").alias("by"))
    nx, ny = F.size("bx"), F.size("by")
    joined = pairs.select("x", "y").join(left, "x").join(right, "y").where(2.0 * F.least(nx, ny) >= (least - 1e-9) * (nx + ny))
    score = F.coalesce(F.try_divide(2.0 * F.size(F.array_intersect("bx", "by")), nx + ny), F.lit(0.0))
    return joined.select("x", "y", score.alias("score")).where(F.round("score", 9) >= least)


def token_frequency(names: DataFrame, cat: str, name: str) -> DataFrame:
    """``cat, tok, tf``: number of names of a category that hold a token."""
    rows = names.select(F.col(cat).alias("cat"), F.col(name).alias("name")).distinct()
    return rows.select("cat", F.explode(tokens("name")).alias("tok")).groupBy("cat", "tok").agg(F.count(F.lit(1)).alias("tf"))


def _token_weight(tf: Column, n: Column, scheme: str) -> Column:
    if scheme == "inv":
        return 1.0 / tf
    if scheme == "inv_log":
        return 1.0 / (1.0 + F.log(tf))
    if scheme == "idf":
        return F.log(1.0 + n / tf)
    raise ValueError("scheme must be inv, inv_log or idf")


def weighted_jaccard_pairs(pairs: DataFrame, freq: DataFrame, scheme: str = "inv") -> DataFrame:
    """``cat, x, y, score``: Jaccard with rare tokens weighing more, for ``pairs(cat, x, y)``.

    ``freq(cat, tok, tf)`` gives the weights. Each distinct name is split and weighed once;
    its tokens travel as a map, so a pair costs two lookups of its own size.
    """
    sizes = freq.groupBy("cat").agg(F.max("tf").alias("n"))
    weights = freq.join(sizes, "cat").select("cat", "tok", _token_weight(F.col("tf"), F.col("n"), scheme).alias("w"))
    names = pairs.select("cat", F.col("x").alias("name")).union(pairs.select("cat", F.col("y").alias("name"))).distinct()
    bags = (
        names.select("cat", "name", F.explode(tokens("name")).alias("tok"))
        .join(weights, ["cat", "tok"])
        .groupBy("cat", "name")
        .agg(F.map_from_entries(F.collect_list(F.struct("tok", "w"))).alias("bag"), F.sum("w").alias("total"))
    )
    bags = unsent(bags)
    left = bags.select("cat", F.col("name").alias("x"), F.col("bag").alias("bx"), F.col("total").alias("tx"))
    right = bags.select("cat", F.col("name").alias("y"), F.col("bag").alias("by"), F.col("total").alias("ty"))
    shared = F.aggregate(
        F.filter(F.map_keys("bx"), lambda k: F.map_contains_key("by", k)), F.lit(0.0), lambda s, k: s + F.element_at("bx", k)
    )
    return (
        pairs.select("cat", "x", "y")
        .join(left, ["cat", "x"])
        .join(right, ["cat", "y"])
        .withColumn("shared", shared)
        .select("cat", "x", "y", F.least(F.try_divide("shared", F.col("tx") + F.col("ty") - F.col("shared")), F.lit(1.0)).alias("score"))
    )


def lexical_candidates(left: DataFrame, right: DataFrame, catpair: DataFrame) -> DataFrame:
    """``c1, c2, x, y``: name pairs inside matched category pairs only.

    ``left(cat, name)`` and ``right(cat, name)`` are members, ``catpair(c1, c2)`` the matches;
    an equi-join on categories, so no pair outside a match is ever made.
    """
    l = left.select(F.col("cat").alias("c1"), F.col("name").alias("x"))
    r = right.select(F.col("cat").alias("c2"), F.col("name").alias("y"))
    return l.join(catpair.select("c1", "c2"), "c1").join(r, "c2").select("c1", "c2", "x", "y").distinct()


def pair_name() -> Column:
    """Name of a pair of categories ``c1, c2``: that of the category itself where both agree."""
    return F.when(F.col("c1") == F.col("c2"), F.col("c1")).otherwise(F.concat_ws("~", "c1", "c2"))


def paired(names: DataFrame, catpair: DataFrame, side: str) -> DataFrame:
    """``cat, name``: members of matched categories, under the name of their pair."""
    pair = catpair.select("c1", "c2", pair_name().alias("pair"))
    return names.withColumnRenamed("cat", side).join(pair, side).select(F.col("pair").alias("cat"), "name").distinct()


def _met(left: DataFrame, right: DataFrame, least: DataFrame) -> DataFrame:
    """``cat, x, y`` of names whose prefixes ``least(cat, name, key)`` share a key."""
    x = left.join(least, ["cat", "name"]).select("cat", "key", F.col("name").alias("x"))
    y = right.join(least, ["cat", "name"]).select("cat", "key", F.col("name").alias("y"))
    return x.join(y, ["cat", "key"]).select("cat", "x", "y").distinct()


def weighted_jaccard_join(left: DataFrame, right: DataFrame, freq: DataFrame, least: float, scheme: str = "inv") -> DataFrame:
    """``cat, x, y, score`` of at least ``least`` between ``left(cat, name)`` and ``right(cat, name)``, without all pairs."""
    pairs = stage(weighted_prefix_pairs(left, right, freq, least, scheme), "pairs")
    return weighted_jaccard_pairs(pairs, freq, scheme).where(F.round("score", 9) >= least)


def weighted_prefix_pairs(left: DataFrame, right: DataFrame, freq: DataFrame, least: float, scheme: str = "inv") -> DataFrame:
    """``cat, x, y``: every pair whose weighted Jaccard can reach ``least``.

    Tokens of a name stand in one order, the heaviest first. Names as alike as ``least`` share
    tokens of at least that part of either's weight, so the first token they share lies where
    that much of the weight is still to come: only these prefixes are joined, and no pair is lost.
    """
    sizes = freq.groupBy("cat").agg(F.max("tf").alias("n"))
    weights = freq.join(sizes, "cat").select("cat", "tok", _token_weight(F.col("tf"), F.col("n"), scheme).alias("w"))
    names = left.select("cat", "name").union(right.select("cat", "name")).distinct()
    rows = names.select("cat", "name", F.explode(tokens("name")).alias("tok")).join(weights, ["cat", "tok"])
    order = Window.partitionBy("cat", "name").orderBy(F.desc("w"), "tok")
    whole = Window.partitionBy("cat", "name")
    before = F.coalesce(F.sum("w").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    rest = F.sum("w").over(whole)
    prefix = rows.select("cat", "name", F.col("tok").alias("key"), (rest - before >= (least - 1e-9) * rest).alias("in")).where("in")
    return _met(left, right, stage(prefix.drop("in"), "prefix"))


def dice_join(left: DataFrame, right: DataFrame, least: float) -> DataFrame:
    """``x, y, score`` of at least ``least`` by bigram Dice, without all pairs."""
    return dice_pairs(stage(dice_prefix_pairs(left, right, least), "pairs"), least)


def dice_prefix_pairs(left: DataFrame, right: DataFrame, least: float) -> DataFrame:
    """``x, y``: every pair whose bigram Dice can reach ``least``.

    Bigrams stand in one order per category, the rarest first. Names of n bigrams must share
    ``least / (2 - least) * n`` of them, so the first they share is among the first of the rest.
    """
    names = left.select("cat", "name").union(right.select("cat", "name")).distinct()
    rows = names.select("cat", "name", F.explode(bigrams("name")).alias("key"))
    held = rows.groupBy("cat", "key").agg(F.count(F.lit(1)).alias("df"))
    order = Window.partitionBy("cat", "name").orderBy("df", "key")
    n = F.count(F.lit(1)).over(Window.partitionBy("cat", "name"))
    ranked = rows.join(held, ["cat", "key"]).select("cat", "name", "key", F.row_number().over(order).alias("rank"), n.alias("n"))
    prefix = ranked.where(F.col("rank") <= F.col("n") - F.ceil(least / (2 - least) * F.col("n") - 1e-9) + 1).drop("rank", "n")
    return _met(left, right, stage(prefix, "prefix")).select("x", "y").distinct()


def token_block_candidates(left: DataFrame, right: DataFrame, max_df: int) -> DataFrame:
    """``x, y`` that share a token held by at most ``max_df`` names of either side, in one category.

    A block for methods without an exact prefix: pairs that share only commoner tokens are
    left out, so ``max_df`` trades recall for cost. The graph does not use it.
    """
    l = left.select("cat", F.col("name").alias("x"), F.explode(tokens("name")).alias("tok"))
    r = right.select("cat", F.col("name").alias("y"), F.explode(tokens("name")).alias("tok"))
    df = l.select("cat", "tok").union(r.select("cat", "tok")).groupBy("cat", "tok").count().where(F.col("count") <= max_df)
    return l.join(df.select("cat", "tok"), ["cat", "tok"]).join(r, ["cat", "tok"]).select("cat", "x", "y").distinct()
