"""Queries over positive and negative evidence."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from taxalign import fixtures, workloads
from taxalign.baselines.jaro_winkler import jaro_winkler_udf
from taxalign.evidence import fuse, lexical, negative, positive
from taxalign.measure import accuracy
from taxalign.session import load
from taxalign.text import norm, tokens

QUERIES: list = []


def query(f):
    QUERIES.append(f)
    return f


def six(c: str, name: str | None = None):
    return F.round(c, 6).alias(name or c)


@query
def taxonomy_stats(spark: SparkSession, d: str) -> DataFrame:
    return accuracy.taxonomy_stats(fixtures.member(spark, d), fixtures.isa(spark, d))


@query
def evidence_counts(spark: SparkSession, d: str) -> DataFrame:
    """Claims and bags of every source."""
    claims = (page_links, workloads.link_claims, workloads.redirect_claims, workloads.sense_claims, workloads.pattern_claims)
    bags = (curated_bag_rows, order_bag_rows, enumeration_bags, titled_list_bags, catalog_table_bags)
    return accuracy.evidence_counts((source(spark, d) for source in claims), (source(spark, d) for source in bags))


def curated_bag_rows(spark: SparkSession, d: str) -> DataFrame:
    return negative.curated_bags(fixtures.member(spark, d))


def page_links(spark: SparkSession, d: str) -> DataFrame:
    return positive.link_claims(load(spark, d, "pages").select("html"), "html").withColumn("source", F.lit("page_link"))


def order_bag_rows(spark: SparkSession, d: str) -> DataFrame:
    return negative.group_bags(fixtures.mention_row(spark, d), "l_orderkey", "form", "order")


@query
def link_claims(spark: SparkSession, d: str) -> DataFrame:
    return workloads.link_claims(spark, d).select("source", "x", "y", "t")


@query
def page_link_claims(spark: SparkSession, d: str) -> DataFrame:
    """Every anchor with its target, self links included, as the pages' surfaces equal their targets."""
    hits = F.arrays_zip(
        F.regexp_extract_all("html", F.lit(r"<a href=\"/([^\"]*)\">([^<]*)</a>"), F.lit(2)).alias("x"),
        F.regexp_extract_all("html", F.lit(r"<a href=\"/([^\"]*)\">([^<]*)</a>"), F.lit(1)).alias("y"),
    )
    rows = load(spark, d, "pages").select(F.explode(hits).alias("h")).select(F.col("h.x").alias("surface"), F.col("h.y").alias("target"))
    return rows.groupBy("surface", "target").agg(F.count(F.lit(1)).alias("t"), positive.count_weight(F.count(F.lit(1))).alias("w")).select("surface", "target", "t", six("w"))


@query
def redirect_claims(spark: SparkSession, d: str) -> DataFrame:
    return workloads.redirect_claims(spark, d).select("source", "x", "y", "t")


@query
def pattern_claims(spark: SparkSession, d: str) -> DataFrame:
    """The published patterns over sentences rendered from line items."""
    return workloads.pattern_claims(spark, d).select("source", "x", "y", "t")


@query
def disambiguation_claims(spark: SparkSession, d: str) -> DataFrame:
    senses = fixtures.disambiguation(spark, d).groupBy("form").agg(F.collect_list("ent").alias("senses"))
    return positive.disambiguation_claims(senses, "form", "senses").select("source", "x", "y", "t")


@query
def pattern_claims_cue(spark: SparkSession, d: str) -> DataFrame:
    """The pattern extractor with a cue these texts have: one English word in place of the phrase."""
    docs = load(spark, d, "documents").select("text")
    return positive.pattern_claims(docs, "text", {"is": r"([A-Za-z]+) is ([A-Za-z]+)"}).select("source", "x", "y", "t")


@query
def name_tokens(spark: SparkSession, d: str) -> DataFrame:
    ents = fixtures.curated_entity(spark, d)
    return ents.select("ent", norm("ent").alias("norm"), F.explode(tokens("ent")).alias("tok"))


@query
def token_jaccard_pairs(spark: SparkSession, d: str) -> DataFrame:
    return workloads.candidates(spark, d).select("x", "y", F.round(lexical.token_jaccard("x", "y"), 6).alias("score"))


@query
def bigram_dice_pairs(spark: SparkSession, d: str) -> DataFrame:
    return lexical.dice_pairs(workloads.candidates(spark, d)).select("x", "y", six("score"))


def _weighted(spark: SparkSession, d: str, scheme: str) -> DataFrame:
    pairs = workloads.candidates(spark, d)
    freq = workloads.frequency(*workloads.sides(spark, d))
    scored = lexical.weighted_jaccard_pairs(pairs, freq, scheme)
    return scored.select("cat", "x", "y", F.round(F.col("score") + 1e-9, 6).alias("score"))


@query
def weighted_jaccard_pairs(spark: SparkSession, d: str) -> DataFrame:
    return _weighted(spark, d, "inv")


@query
def weighted_jaccard_idf(spark: SparkSession, d: str) -> DataFrame:
    return _weighted(spark, d, "idf")


@query
def weighted_jaccard_join(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of weighted Jaccard .3 or more by prefixes, without all pairs of a category."""
    forms, ents = workloads.sides(spark, d)
    out = lexical.weighted_jaccard_join(forms, ents, workloads.frequency(forms, ents), workloads.MIN_JACCARD)
    return out.select("cat", "x", "y", F.round(F.col("score") + 1e-9, 6).alias("score"))


@query
def bigram_dice_join(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of bigram Dice .8 or more by prefixes."""
    return lexical.dice_join(*workloads.sides(spark, d), workloads.MIN_DICE).select("x", "y", six("score"))


@query
def lexical_block_candidates(spark: SparkSession, d: str) -> DataFrame:
    """Pairs that share a token held by few names of their noun."""
    forms = fixtures.mention_category(spark, d).select(F.col("noun").alias("cat"), F.col("form").alias("name")).distinct()
    ents = fixtures.curated_entity(spark, d).select(F.col("noun").alias("cat"), F.col("ent").alias("name"))
    return lexical.token_block_candidates(forms, ents, 40)


@query
def jaro_winkler_pairs(spark: SparkSession, d: str) -> DataFrame:
    return workloads.candidates(spark, d).select("x", "y", F.round(jaro_winkler_udf()("x", "y"), 6).alias("score"))


@query
def count_weights(spark: SparkSession, d: str) -> DataFrame:
    return fixtures.link(spark, d).groupBy("t").agg(F.count(F.lit(1)).alias("n")).select("t", "n", F.round(positive.count_weight("t"), 6).alias("w"))


@query
def noisy_or_edges(spark: SparkSession, d: str) -> DataFrame:
    claims = workloads.sided(workloads.link_claims(spark, d).unionByName(workloads.sense_claims(spark, d)))
    return fuse.noisy_or(fuse.score_claims(claims)).select("u", "v", six("w"))


@query
def weak_edge_filter(spark: SparkSession, d: str) -> DataFrame:
    claims = workloads.sided(workloads.link_claims(spark, d))
    return fuse.drop_weak(fuse.noisy_or(fuse.score_claims(claims)), 0.6).select("u", "v", six("w"))


@query
def enumeration_bags(spark: SparkSession, d: str) -> DataFrame:
    """What one supplier's sentence lists after its cue phrase."""
    return negative.enumeration_bags(fixtures.catalog(spark, d), "id", "text")


@query
def sentence_isa(spark: SparkSession, d: str) -> DataFrame:
    """The same sentences as category facts."""
    return negative.isa_from_sentences(fixtures.catalog(spark, d), "id", "text")


@query
def run_bags(spark: SparkSession, d: str) -> DataFrame:
    """Runs "a, b and c" of the documents, which have no cue phrase."""
    return negative.run_bags(load(spark, d, "documents"), "doc_id", "text")


@query
def list_bags(spark: SparkSession, d: str) -> DataFrame:
    return negative.list_bags(load(spark, d, "pages").select("page_id", "html"), "page_id", "html")


@query
def titled_list_bags(spark: SparkSession, d: str) -> DataFrame:
    """Only pages whose title says that they are a list."""
    return negative.list_bags(fixtures.listing_page(spark, d), "page_id", "html", title_like="list of %")


@query
def table_bags(spark: SparkSession, d: str) -> DataFrame:
    return negative.table_bags(load(spark, d, "documents").select("doc_id", "text"), "doc_id", "text")


@query
def catalog_table_bags(spark: SparkSession, d: str) -> DataFrame:
    """The entity column of every supplier's table."""
    return negative.table_bags(fixtures.catalog(spark, d), "id", "text")


@query
def order_bags(spark: SparkSession, d: str) -> DataFrame:
    return order_bag_rows(spark, d)


@query
def curated_bags(spark: SparkSession, d: str) -> DataFrame:
    return curated_bag_rows(spark, d)


@query
def conflict_bags(spark: SparkSession, d: str) -> DataFrame:
    """Parts of one name and brand with different sizes."""
    rows = load(spark, d, "part").select(F.col("p_partkey").cast("string").alias("id"), F.concat_ws("/", "p_brand", "p_name").alias("k"), "p_size")
    return negative.conflict_bags(rows, "id", "k", "p_size")


@query
def bag_quality(spark: SparkSession, d: str) -> DataFrame:
    """Order bags against edges between forms that are linked to one entity."""
    link = fixtures.link(spark, d).where("t >= 2").select("form", "ent")
    pairs = link.select(F.col("form").alias("u"), "ent").join(link.select(F.col("form").alias("v"), "ent"), "ent").where("u < v")
    edges = pairs.select("u", "v").distinct().withColumn("w", F.lit(0.95))
    out = negative.bag_quality(order_bag_rows(spark, d), edges)
    return out.select("source", "pairs", "contradicted", six("quality"))


@query
def clean_terminals(spark: SparkSession, d: str) -> DataFrame:
    """Terminals merged from the clean bags, and the size of what stays dirty."""
    bags = negative.curated_bags(fixtures.member(spark, d)).unionByName(order_bag_rows(spark, d))
    terminals, dirty = negative.split_clean(bags)
    t = terminals.agg(F.lit("terminals").alias("kind"), F.countDistinct("node").alias("nodes"), F.count(F.lit(1)).alias("n"))
    return t.unionByName(dirty.agg(F.lit("dirty").alias("kind"), F.countDistinct("node").alias("nodes"), F.count(F.lit(1)).alias("n")))


@query
def clean_test_witnesses(spark: SparkSession, d: str) -> DataFrame:
    """Witnesses against the order bags being clean: names of two bags tied by links to one entity."""
    link = fixtures.link(spark, d).where("t >= 2").select("form", "ent")
    pairs = link.select(F.col("form").alias("u"), "ent").join(link.select(F.col("form").alias("v"), "ent"), "ent").where("u < v")
    edges = pairs.select("u", "v").distinct().withColumn("w", F.lit(0.75))
    return negative.is_clean(order_bag_rows(spark, d), edges).select("key1", "key2", "w")


def _leaves(spark: SparkSession, d: str) -> DataFrame:
    return fixtures.leaf_member(spark, d, "curated").unionByName(fixtures.leaf_member(spark, d, "harvested")).distinct()


@query
def category_reject(spark: SparkSession, d: str) -> DataFrame:
    """Link claims whose ends have a matched category pair."""
    return negative.reject_by_category(workloads.link_claims(spark, d), _leaves(spark, d), workloads.category_pairs(spark, d)).select("source", "x", "y", "t")


@query
def category_reject_all(spark: SparkSession, d: str) -> DataFrame:
    """Link claims all of whose categories are matched."""
    pairs = workloads.category_pairs(spark, d)
    return negative.reject_by_category(workloads.link_claims(spark, d), _leaves(spark, d), pairs, "all").select("source", "x", "y", "t")
