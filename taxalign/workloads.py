"""The experiment workloads on the given tables: claims, bags, graphs, and method comparisons."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from taxalign import fixtures
from taxalign.baselines.jaro_winkler import jaro_winkler_match
from taxalign.baselines.markov import markov_by_category
from taxalign.baselines.strongest import strongest_evidence
from taxalign.category.match import match_fitted
from taxalign.category.vectors import attribute_vectors
from taxalign.evidence import positive
from taxalign.evidence.lexical import dice_join, lexical_candidates, pair_name, paired, token_frequency, weighted_jaccard_join
from taxalign.evidence.negative import group_bags
from taxalign.graph.build import build_graph
from taxalign.graph.solve import greedy_cut, monte_carlo_cut
from taxalign.mapping import CURATED, MENTION, solved_mapping
from taxalign.measure.accuracy import precision_recall_each
from taxalign.session import load, stage, stage_each

#: Least lexical scores that make a claim.
MIN_JACCARD, MIN_DICE = 0.3, 0.8
#: Monte Carlo trials of the workloads.
TRIALS = 8


def category_pairs(spark: SparkSession, sf_dir: str, alpha: float = 0.01) -> DataFrame:
    """Matched pairs of the finest categories: attribute vectors, fitted thresholds, both halves of the similarity."""
    va = attribute_vectors(fixtures.leaf_table(spark, sf_dir, "curated"), binary=True)
    vb = attribute_vectors(fixtures.leaf_table(spark, sf_dir, "harvested"))
    members = [fixtures.leaf_member(spark, sf_dir, side) for side in ("curated", "harvested")]
    return stage(match_fitted(*members, stage(va, "va"), stage(vb, "vb"), alpha), "matched")


def sides(spark: SparkSession, sf_dir: str, pairs: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """(forms, entities) as ``cat, name`` under the matched category pairs they belong to."""
    pairs = category_pairs(spark, sf_dir) if pairs is None else pairs
    named = lambda side: fixtures.leaf_member(spark, sf_dir, side).select(F.col("cat_id").alias("cat"), F.col("ent_id").alias("name"))
    return paired(named("harvested"), pairs, "c2"), paired(named("curated"), pairs, "c1")


def candidates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``cat, x, y``: all forms and entities of one matched category pair, for measures of every pair."""
    named = lambda side: fixtures.leaf_member(spark, sf_dir, side).select(F.col("cat_id").alias("cat"), F.col("ent_id").alias("name"))
    found = lexical_candidates(named("curated"), named("harvested"), category_pairs(spark, sf_dir))
    return found.select(pair_name().alias("cat"), F.col("y").alias("x"), F.col("x").alias("y"))


def frequency(forms: DataFrame, ents: DataFrame) -> DataFrame:
    """Token frequencies over the names of both sides of a category pair."""
    return token_frequency(forms.union(ents), "cat", "name")


def link_claims(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fixtures.link(spark, sf_dir).select(
        F.lit("link").alias("source"), F.col("form").alias("x"), F.col("ent").alias("y"), "t", F.lit(None).cast("double").alias("score")
    )


def sense_claims(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fixtures.disambiguation(spark, sf_dir).select(
        F.lit("disambiguation").alias("source"), F.col("form").alias("x"), F.col("ent").alias("y"), F.lit(1).cast("long").alias("t"), F.lit(None).cast("double").alias("score")
    )


def redirect_claims(spark: SparkSession, sf_dir: str) -> DataFrame:
    return positive.redirect_claims(fixtures.redirect(spark, sf_dir), "form", "ent")


def pattern_claims(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Claims of the published patterns; the entity is named first in these sentences."""
    found = positive.pattern_claims(fixtures.sentence(spark, sf_dir), "text")
    return found.select("source", F.col("y").alias("x"), F.col("x").alias("y"), "t", "score")


def lexical_claims(spark: SparkSession, sf_dir: str, dice: bool = True, pairs: DataFrame | None = None) -> DataFrame:
    forms, ents = (stage(df, "side") for df in sides(spark, sf_dir, pairs))
    claim = lambda df, source: df.select(F.lit(source).alias("source"), "x", "y", F.lit(1).cast("long").alias("t"), "score")
    freq = stage(frequency(forms, ents), "frequency")
    joins = [lambda: claim(weighted_jaccard_join(forms, ents, freq, MIN_JACCARD), "weighted_jaccard")]
    if dice:
        joins.append(lambda: claim(dice_join(forms, ents, MIN_DICE), "bigram_dice"))
    return stage_each((join() for join in joins), "claims")


def sided(claims: DataFrame) -> DataFrame:
    """Claims between a mention (x) and an entity (y), with sides in the names."""
    return claims.withColumns({"x": F.concat(F.lit(MENTION), "x"), "y": F.concat(F.lit(CURATED), "y")})


def all_claims(spark: SparkSession, sf_dir: str, dice: bool = True, pairs: DataFrame | None = None) -> DataFrame:
    """Claims of every source: links, redirects, senses, patterns, and lexical likeness inside matched categories.

    Each source is staged before the next: the graph reads claims twice, and a plan of all of them is long.
    """
    likeness = lexical_claims(spark, sf_dir, dice, pairs)
    sources = (link_claims, redirect_claims, sense_claims, pattern_claims)
    return sided(likeness.unionByName(stage_each((source(spark, sf_dir) for source in sources), "claims")))


def graph(spark: SparkSession, sf_dir: str, dice: bool = True, min_w: float = 0.005) -> DataFrame:
    """``u, v, w``: fused evidence between mentions and entities of matched categories."""
    pairs = category_pairs(spark, sf_dir)
    leaf = lambda side, mark: fixtures.leaf_member(spark, sf_dir, side).withColumn("ent_id", F.concat(F.lit(mark), "ent_id"))
    members = leaf("curated", CURATED).unionByName(leaf("harvested", MENTION))
    return build_graph(all_claims(spark, sf_dir, dice, pairs), members, pairs.select("c1", "c2"), min_w)


def curated_bag(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All curated entities in one clean bag: the merged terminal set."""
    node = F.concat(F.lit(CURATED), "ent")
    return fixtures.curated_entity(spark, sf_dir).select(
        F.lit("curated:all").alias("bag_id"), F.lit("curated").alias("source"), F.lit(True).alias("clean"), node.alias("node"), node.alias("key")
    )


def order_bags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The forms of one order, presumed distinct (dirty)."""
    rows = fixtures.mention_row(spark, sf_dir).select("l_orderkey", F.concat(F.lit(MENTION), "form").alias("node"))
    return group_bags(rows, "l_orderkey", "node", "order")


def bags(spark: SparkSession, sf_dir: str) -> DataFrame:
    return curated_bag(spark, sf_dir).unionByName(order_bags(spark, sf_dir))


def mapped(spark: SparkSession, sf_dir: str, theta: float = 0.0) -> DataFrame:
    """``mention, entity, score``: the whole method, from evidence and matched categories to the Monte Carlo cut and its walks."""
    edges = stage(graph(spark, sf_dir), "graph")
    return solved_mapping(stage(monte_carlo_cut(edges, bags(spark, sf_dir), TRIALS), "solved"), theta=theta)


def restricted(edges: DataFrame, spark: SparkSession, sf_dir: str, column: str, value: str) -> DataFrame:
    """Edges whose curated end lies in one category."""
    ents = fixtures.curated_entity(spark, sf_dir).where(F.col(column) == value).select(F.concat(F.lit(CURATED), "ent").alias("u"))
    return edges.join(ents, "u", "left_semi")


def comparison(spark: SparkSession, sf_dir: str, column: str, values: list[str], thetas=(0.0, 0.05, 0.10), delta: float = 0.9) -> DataFrame:
    """``pair, method, theta, precision, recall, size``: three baselines and the method for each category."""
    edges = stage(graph(spark, sf_dir), "graph")
    gold = stage(fixtures.gold(spark, sf_dir), "gold")
    # every curated entity is a terminal, whatever its category
    ours = stage(solved_mapping(stage(monte_carlo_cut(edges, bags(spark, sf_dir), TRIALS), "solved")), "ours")
    greedy = stage(solved_mapping(stage(greedy_cut(edges, bags(spark, sf_dir)), "solved")), "greedy")
    links = link_claims(spark, sf_dir)
    strong = stage(strongest_evidence(links.unionByName(sense_claims(spark, sf_dir))), "b1")
    similar = stage(jaro_winkler_match(candidates(spark, sf_dir).select("x", "y"), delta), "b2")
    ents = fixtures.curated_entity(spark, sf_dir)
    category = ents.select(F.concat(F.lit(CURATED), "ent").alias("u"), F.col(column).alias("category"))
    clustered = stage(markov_by_category(edges, category.where(F.col("category").isin(values))), "b3")
    methods = [("B1 strongest evidence", None, strong), ("B2 string similarity", None, similar), ("B3 Markov clustering", None, clustered)]
    methods += [("Monte Carlo cut and walk", t, ours.where(F.round("score", 9) >= t)) for t in thetas]
    methods += [("greedy cut and walk", t, greedy.where(F.round("score", 9) >= t)) for t in thetas]
    # one plan for all rows: its length does not grow with categories times methods
    sample = ents.select(F.col("ent").alias("entity"), F.col(column).alias("pair")).where(F.col("pair").isin(values)).distinct()
    made = None
    for run, (_, _, mapping) in enumerate(methods):
        held = F.col("category") == F.col("pair") if "category" in mapping.columns else F.lit(True)
        one = mapping.join(sample, "entity").where(held).select("pair", F.lit(run).alias("run"), "mention", "entity")
        made = one if made is None else made.unionByName(one)
    names = F.array(*[F.struct(F.lit(run).alias("run"), F.lit(m).alias("method"), F.lit(t).cast("double").alias("theta")) for run, (m, t, _) in enumerate(methods)])
    rows = spark.range(1).select(F.explode(F.array(*map(F.lit, values))).alias("pair"), names.alias("names")).select("pair", F.inline("names"))
    measured = precision_recall_each(made, gold.join(sample, "entity"), rows.select("pair", "run"), "pair", "run")
    out = rows.join(measured, ["pair", "run"])
    return out.select("pair", "method", "theta", F.round("precision", 6).alias("precision"), F.round("recall", 6).alias("recall"), "size")


def doc_members(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``cat_id, ent_id``: lines of 20 characters or more of the documents of a language and source."""
    docs = load(spark, sf_dir, "documents")
    lines = docs.select(F.concat_ws("/", "lang", "source").alias("cat_id"), F.explode(F.split("text", "\n")).alias("ent_id"))
    return lines.where(F.char_length("ent_id") >= 20).distinct()


def doc_tables(spark: SparkSession, sf_dir: str, by: str = "lang/source", quality: bool = False) -> DataFrame:
    """``cat_id, instance, attr``: words of four letters or more as attributes, documents as table instances."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    if quality:
        docs = docs.join(load(spark, sf_dir, "labels").where("quality = 1").select("doc_id"), "doc_id", "left_semi")
    cat = F.concat_ws("/", *by.split("/"))
    words = F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]{4,}"), F.lit(0)))
    return docs.select(cat.alias("cat_id"), F.col("doc_id").alias("instance"), F.explode(words).alias("attr"))


def buyer_sets(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(suppliers, customers) as categories of the parts they sold and bought."""
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_partkey")
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    sold = li.select(F.col("l_suppkey").alias("cat_id"), F.col("l_partkey").alias("ent_id")).distinct()
    bought = li.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_custkey").alias("cat_id"), F.col("l_partkey").alias("ent_id"))
    return sold, bought.distinct()


#: The six-node example: edges, and the two bags that must stay apart.
SIX_EDGES = [("a", "b", 0.9), ("c", "d", 0.85), ("a", "e", 0.8), ("c", "f", 0.7), ("a", "f", 0.6), ("b", "f", 0.6), ("b", "c", 0.4), ("a", "d", 0.3), ("d", "f", 0.1)]
SIX_BAGS = [("1", "t", True, "a", "a"), ("1", "t", True, "c", "c"), ("2", "t", True, "b", "b"), ("2", "t", True, "d", "d")]


def six(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    rows = lambda r, cols: spark.sql("select * from values " + ", ".join(str(x).replace("True", "true") for x in r) + f" as t({cols})")
    return rows(SIX_EDGES, "u, v, w").withColumn("w", F.col("w").cast("double")), rows(SIX_BAGS, "bag_id, source, clean, node, key")
