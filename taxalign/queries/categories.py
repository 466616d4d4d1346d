"""Queries over category matching."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from taxalign import fixtures, workloads
from taxalign.baselines.strongest import strongest_evidence
from taxalign.category import invindex, match, refine, setjoin, similarity, threshold, vectors
from taxalign.queries.evidence import six
from taxalign.session import stage

QUERIES: list = []


def query(f):
    QUERIES.append(f)
    return f


def _curated(spark: SparkSession, d: str) -> DataFrame:
    return vectors.attribute_vectors(workloads.doc_tables(spark, d, "lang", quality=True), binary=True)


def _curated_shares(spark: SparkSession, d: str) -> DataFrame:
    return vectors.attribute_vectors(workloads.doc_tables(spark, d, "lang", quality=True))


def _harvested(spark: SparkSession, d: str) -> DataFrame:
    return vectors.attribute_vectors(workloads.doc_tables(spark, d))


@query
def element_jaccard(spark: SparkSession, d: str) -> DataFrame:
    m = workloads.doc_members(spark, d)
    return similarity.element_sim(m, m).where("c1 < c2").select("c1", "c2", "ovl", six("fe"))


@query
def element_overlap_coeff(spark: SparkSession, d: str) -> DataFrame:
    sold, bought = workloads.buyer_sets(spark, d)
    return similarity.element_sim(sold, bought, "overlap").select("c1", "c2", "ovl", six("fe"))


@query
def element_kinds(spark: SparkSession, d: str) -> DataFrame:
    m = workloads.doc_members(spark, d)
    out = None
    for kind in ("containment", "dice", "cosine"):
        one = similarity.element_sim(m, m, kind).where("c1 < c2").select(F.lit(kind).alias("kind"), "c1", "c2", "ovl", six("fe"))
        out = one if out is None else out.unionByName(one)
    return out


@query
def attribute_vectors(spark: SparkSession, d: str) -> DataFrame:
    return _harvested(spark, d).select("cat_id", "attr", six("f"))


@query
def attribute_cosine(spark: SparkSession, d: str) -> DataFrame:
    return similarity.attr_cosine(_curated(spark, d), _harvested(spark, d)).select("c1", "c2", six("fa"))


@query
def attribute_kl(spark: SparkSession, d: str) -> DataFrame:
    out = similarity.attr_kl(_curated_shares(spark, d), _harvested(spark, d))
    return out.select("c1", "c2", F.round("kl", 5).alias("kl"), F.round("fa", 5).alias("fa"))


@query
def dot_products(spark: SparkSession, d: str) -> DataFrame:
    return similarity.dot(_curated(spark, d), _harvested(spark, d)).select("c1", "c2", six("dot"))


@query
def dot_moments(spark: SparkSession, d: str) -> DataFrame:
    out = threshold.dot_moments(_curated(spark, d), _harvested(spark, d))
    return out.select("c1", F.round("mean", 4).alias("mean"), F.round("var", 3).alias("var"))


@query
def ig_fit(spark: SparkSession, d: str) -> DataFrame:
    out = threshold.fit_ig(threshold.dot_moments(_curated(spark, d), _harvested(spark, d)))
    return out.select("c1", F.round("mean", 4).alias("mean"), F.round("shape", 3).alias("shape"), F.round("mode", 4).alias("mode"))


@query
def ig_thresholds(spark: SparkSession, d: str) -> DataFrame:
    fit = stage(threshold.fit_ig(threshold.dot_moments(_curated(spark, d), _harvested(spark, d))), "fit")
    out = None
    for rule in threshold.RULES:
        one = threshold.pick_threshold(fit, rule).select("c1", F.lit(rule).alias("rule"), six("t"), "reason")
        out = one if out is None else out.unionByName(one)
    return out


@query
def inverted_index(spark: SparkSession, d: str) -> DataFrame:
    return invindex.build_index(_harvested(spark, d)).groupBy("attr").agg(
        F.count(F.lit(1)).alias("n"), F.round(F.max("top"), 6).alias("top"), F.round(F.sum("share"), 6).alias("total")
    )


@query
def index_lookup(spark: SparkSession, d: str) -> DataFrame:
    """The classes of cosine .3 or more, by lists that stop early; equals the naive scores filtered."""
    index = stage(invindex.build_index(_harvested(spark, d)), "index")
    return invindex.lookup(_curated(spark, d), index, 0.3).select("c1", "c2", six("fa"))


@query
def index_lookup_top(spark: SparkSession, d: str) -> DataFrame:
    index = stage(invindex.build_index(_harvested(spark, d)), "index")
    return invindex.lookup(_curated(spark, d), index, 0.1, k=3).select("c1", "c2", six("fa"))


@query
def index_postings_read(spark: SparkSession, d: str) -> DataFrame:
    index = stage(invindex.build_index(_harvested(spark, d)), "index")
    return invindex.postings_read(_curated(spark, d), index, 0.3).select("c1", (F.col("read") < F.col("all")).alias("fewer"), "all")


@query
def naive_all_pairs(spark: SparkSession, d: str) -> DataFrame:
    return similarity.all_pairs(_curated(spark, d), _harvested(spark, d)).select("c1", "c2", six("fa"))


@query
def prefix_join_jaccard(spark: SparkSession, d: str) -> DataFrame:
    sold, bought = workloads.buyer_sets(spark, d)
    return setjoin.set_join(sold, bought, "jaccard", 0.05).select("c1", "c2", "ovl", six("score"))


@query
def prefix_join_overlap(spark: SparkSession, d: str) -> DataFrame:
    sold, bought = workloads.buyer_sets(spark, d)
    return setjoin.set_join(sold, bought, "overlap", 25).select("c1", "c2", "ovl", six("score"))


@query
def prefix_join_cosine(spark: SparkSession, d: str) -> DataFrame:
    m = workloads.doc_members(spark, d)
    return setjoin.set_join(m, m, "cosine", 0.05).where("c1 <> c2").select("c1", "c2", "ovl", six("score"))


@query
def prefix_join_dice(spark: SparkSession, d: str) -> DataFrame:
    m = workloads.doc_members(spark, d)
    return setjoin.set_join(m, m, "dice", 0.05).where("c1 <> c2").select("c1", "c2", "ovl", six("score"))


@query
def self_set_join(spark: SparkSession, d: str) -> DataFrame:
    m = workloads.doc_members(spark, d)
    return setjoin.set_join(m, m, "jaccard", 0.02, self=True).select("c1", "c2", "ovl", six("score"))


@query
def set_join_candidates(spark: SparkSession, d: str) -> DataFrame:
    """Candidates left by each set of filters: every filter lowers the count, none changes the result."""
    m = workloads.doc_members(spark, d)
    out = None
    for filters in ((), ("prefix",), ("prefix", "length"), ("prefix", "length", "position")):
        n = setjoin.candidates(m, m, "jaccard", 0.1, filters, self=True).agg(F.count(F.lit(1)).alias("candidates"))
        one = n.select(F.lit("+".join(filters) or "none").alias("filters"), "candidates")
        out = one if out is None else out.unionByName(one)
    return out


def halves(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    lang = workloads.doc_members(spark, d).select(F.substring_index("cat_id", "/", 1).alias("cat_id"), "ent_id").distinct()
    return similarity.element_sim(lang, workloads.doc_members(spark, d)), similarity.attr_cosine(_curated(spark, d), _harvested(spark, d))


@query
def category_sim(spark: SparkSession, d: str) -> DataFrame:
    fe, fa = halves(spark, d)
    return similarity.category_sim(fe, fa).select("c1", "c2", "ovl", six("fe"), six("fa"), six("sim"))


@query
def best_match_topk(spark: SparkSession, d: str) -> DataFrame:
    fe, fa = halves(spark, d)
    return match.best_match(similarity.category_sim(fe, fa), 3).select("c1", "c2", six("sim"), "rank")


@query
def candidate_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Pairs over the threshold by the split threshold, without scoring all pairs on both halves."""
    lang = workloads.doc_members(spark, d).select(F.substring_index("cat_id", "/", 1).alias("cat_id"), "ent_id").distinct()
    out = match.match_categories(lang, workloads.doc_members(spark, d), _curated(spark, d), _harvested(spark, d), 0.2)
    return out.select("c1", "c2", "ovl", six("fe"), six("fa"), six("sim"))


@query
def matched_categories(spark: SparkSession, d: str) -> DataFrame:
    """The finest categories of both taxonomies above their fitted thresholds: what the graph is built in."""
    return workloads.category_pairs(spark, d).select("c1", "c2", "ovl", six("fe"), six("fa"), six("sim"), six("dot"))


@query
def hierarchy_closure(spark: SparkSession, d: str) -> DataFrame:
    return match.closure(fixtures.isa(spark, d))


@query
def rule_filter(spark: SparkSession, d: str) -> DataFrame:
    """Category pairs of nouns and names after a rule that keeps rings and rods apart."""
    isa = fixtures.isa(spark, d).where("side = 'harvested'")
    names = fixtures.curated_entity(spark, d).select(F.concat(F.lit("name/"), "name").alias("c2")).distinct()
    nouns = fixtures.curated_entity(spark, d).select(F.concat(F.lit("noun/"), "noun").alias("c1")).distinct()
    pairs = nouns.join(names, F.substring_index("c2", " ", -1) != F.substring_index("c1", "/", -1))
    deny = spark.sql("select * from values ('noun/ring', 'noun/rod'), ('noun/rod', 'noun/ring') as t(a1, a2)")
    return match.apply_rules(pairs.select("c1", "c2"), isa, deny)


def _nouns(spark: SparkSession, d: str, side: str) -> DataFrame:
    return fixtures.member(spark, d).where((F.col("side") == side) & F.col("cat_id").startswith("noun/")).select("cat_id", "ent_id")


@query
def refine_round(spark: SparkSession, d: str) -> DataFrame:
    """Overlap and similarity of category pairs before and after mentions are replaced by their entities, as the strongest evidence has them."""
    curated, harvested = _nouns(spark, d, "curated"), _nouns(spark, d, "harvested")
    mapping = strongest_evidence(workloads.link_claims(spark, d).unionByName(workloads.sense_claims(spark, d)))
    before = similarity.element_sim(curated, harvested)
    after = similarity.element_sim(curated, refine.resolved(harvested, mapping))
    return refine.refine_report(before, after).select("c1", "c2", "ovl_before", "ovl_after", six("fe_before"), six("fe_after"))


@query
def refine_loop(spark: SparkSession, d: str) -> DataFrame:
    """Size of matched pairs and mappings before refinement and after it, with the mapping of the cut."""
    pairs = workloads.category_pairs(spark, d)
    mapping = stage(workloads.mapped(spark, d), "mapping")
    members = [fixtures.leaf_member(spark, d, side) for side in ("curated", "harvested")]
    after, kept, rounds = refine.refine(*members, mapping, pairs, refine.floor(pairs))
    size = lambda p, m, name, n: p.agg(F.lit(name).alias("state"), F.lit(n).alias("rounds"), F.count(F.lit(1)).alias("pairs"), six(F.avg("fe"), "fe")).crossJoin(
        m.agg(F.count(F.lit(1)).alias("mappings"))
    )
    return size(pairs, mapping, "matched", 0).unionByName(size(after, kept, "refined", rounds))
