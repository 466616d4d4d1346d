"""Measures and reports of the experiment workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from taxalign import fixtures, workloads
from taxalign.baselines.jaro_winkler import jaro_winkler_match
from taxalign.baselines.markov import markov_by_category
from taxalign.baselines.strongest import strongest_evidence
from taxalign.category.similarity import category_sim as category_mix
from taxalign.evidence import lexical
from taxalign.graph import solve
from taxalign.graph.build import graph_stats
from taxalign.graph.components import components
from taxalign.mapping import solved_mapping
from taxalign.measure import accuracy
from taxalign.queries.categories import halves
from taxalign.queries.evidence import six
from taxalign.session import load, stage, stage_each

QUERIES: list = []


def query(f):
    QUERIES.append(f)
    return f


@query
def precision_recall(spark: SparkSession, d: str) -> DataFrame:
    """The strongest-evidence baseline against the truth."""
    mapping = strongest_evidence(workloads.link_claims(spark, d).unionByName(workloads.sense_claims(spark, d)))
    out = accuracy.precision_recall(mapping, fixtures.gold(spark, d))
    return out.select(six("precision"), six("recall"), six("f1"), "correct", "produced", "expected", "size")


@query
def gold_sample(spark: SparkSession, d: str) -> DataFrame:
    return accuracy.sample_gold(fixtures.curated_entity(spark, d).select(F.col("ent").alias("entity")), 0.1)


@query
def precision_recall_rollup(spark: SparkSession, d: str) -> DataFrame:
    """Correct and produced baseline mappings by type and noun with totals."""
    mapping = strongest_evidence(workloads.link_claims(spark, d))
    hit = fixtures.gold(spark, d).withColumn("hit", F.lit(1))
    rows = mapping.join(hit, ["mention", "entity"], "left").join(
        fixtures.curated_entity(spark, d).select(F.col("ent").alias("entity"), "type", "noun"), "entity"
    )
    out = rows.rollup("type", "noun").agg(F.count(F.lit(1)).alias("produced"), F.count("hit").alias("correct"))
    return out.select("type", "noun", "produced", "correct", F.round(F.col("correct") / F.col("produced"), 6).alias("precision"))


@query
def comparison_types(spark: SparkSession, d: str) -> DataFrame:
    """Four category pairs: three baselines and the method at three thresholds."""
    return workloads.comparison(spark, d, "type", ["standard", "economy", "medium", "promo"])


@query
def comparison_nouns(spark: SparkSession, d: str) -> DataFrame:
    """Five further category pairs."""
    return workloads.comparison(spark, d, "noun", ["ring", "bolt", "plate", "rod", "widget"], thetas=(0.0,))


def _noun_sizes(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    m = fixtures.member(spark, d)
    n1 = m.where("side = 'curated'").groupBy(F.col("cat_id").alias("c1")).agg(F.count(F.lit(1)).alias("n1"))
    n2 = m.where("side = 'harvested'").groupBy(F.col("cat_id").alias("c2")).agg(F.count(F.lit(1)).alias("n2"))
    pairs = (
        m.where("side = 'curated'").select(F.col("cat_id").alias("c1"), "ent_id")
        .join(m.where("side = 'harvested'").select(F.col("cat_id").alias("c2"), "ent_id"), "ent_id")
        .select("c1", "c2").distinct()
    )
    return pairs, n1, n2


@query
def pair_volume(spark: SparkSession, d: str) -> DataFrame:
    return accuracy.pair_volume(*_noun_sizes(spark, d))


@query
def matched_volume(spark: SparkSession, d: str) -> DataFrame:
    """Instance pairs of the matched categories: what the whole method deals with."""
    size = lambda side, c, n: fixtures.leaf_member(spark, d, side).groupBy(F.col("cat_id").alias(c)).agg(F.count(F.lit(1)).alias(n))
    return accuracy.pair_volume(workloads.category_pairs(spark, d), size("curated", "c1", "n1"), size("harvested", "c2", "n2"))


@query
def pairs_compared(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of the matched categories, those that share a prefix, and those that become edges."""
    pairs = workloads.category_pairs(spark, d)
    forms, ents = (stage(x, "side") for x in workloads.sides(spark, d, pairs))
    freq = stage(workloads.frequency(forms, ents), "frequency")
    every = forms.withColumnRenamed("name", "x").join(ents.withColumnRenamed("name", "y"), "cat")
    rows = [
        ("all", every),
        ("weighted Jaccard, by prefixes", lexical.weighted_prefix_pairs(forms, ents, freq, workloads.MIN_JACCARD)),
        ("weighted Jaccard, kept", lexical.weighted_jaccard_join(forms, ents, freq, workloads.MIN_JACCARD)),
        ("bigram Dice, by prefixes", lexical.dice_prefix_pairs(forms, ents, workloads.MIN_DICE)),
        ("bigram Dice, kept", lexical.dice_join(forms, ents, workloads.MIN_DICE)),
    ]
    out = None
    for name, df in rows:
        one = df.select("x", "y").distinct().agg(F.lit(name).alias("pairs"), F.count(F.lit(1)).alias("n"))
        out = one if out is None else out.unionByName(one)
    return out


@query
def task_sets(spark: SparkSession, d: str) -> DataFrame:
    """Category pairs dealt to four sets of nearly equal volume, with running totals."""
    return accuracy.task_sets(accuracy.pair_volume(*_noun_sizes(spark, d)))


@query
def component_growth(spark: SparkSession, d: str) -> DataFrame:
    """Nodes, edges and largest component of one noun, one type, and everything."""
    edges = stage(workloads.graph(spark, d), "graph")
    parts = [("noun ring", workloads.restricted(edges, spark, d, "noun", "ring")), ("type promo", workloads.restricted(edges, spark, d, "type", "promo")), ("all", edges)]
    stats = (graph_stats(e, components(e)).select(F.lit(name).alias("part"), "nodes", "edges", "components", "largest") for name, e in parts)
    return stage_each(stats, "growth", rows=1)


@query
def bag_ablation(spark: SparkSession, d: str) -> DataFrame:
    """Accuracy with all bags, with the clean bag alone, and with no bags, edges among mentions included."""
    edges = workloads.graph(spark, d)
    # mentions of one brand and noun whose bigrams nearly agree are tied as well
    forms = fixtures.mention_category(spark, d).select("form", F.concat_ws("/", "noun", "brand").alias("cat"))
    from taxalign.evidence.lexical import dice_join

    names = forms.select("cat", F.col("form").alias("name"))
    tied = dice_join(names, names, 0.9).where("x < y").select(F.concat(F.lit("m|"), "x").alias("u"), F.concat(F.lit("m|"), "y").alias("v"), F.col("score").alias("w")).distinct()
    edges = stage(edges.unionByName(tied), "edges")
    gold = stage(fixtures.gold(spark, d), "gold")
    from taxalign.baselines.markov import clusters_to_mapping

    cut = lambda bags: solved_mapping(stage(solve.greedy_cut(edges, bags), "solved"))
    methods = [
        ("all bags", lambda: cut(workloads.bags(spark, d))),
        ("clean bag", lambda: cut(workloads.curated_bag(spark, d))),
        ("no bags", lambda: clusters_to_mapping(components(edges).select("node", "comp"))),
    ]
    # a measure reads its mapping several times; each ends before the next is planned
    measured = (accuracy.precision_recall(stage(make(), "mapping"), gold).select(F.lit(name).alias("bags"), six("precision"), six("recall"), "size") for name, make in methods)
    return stage_each(measured, "ablation", rows=1)


@query
def entity_listing(spark: SparkSession, d: str) -> DataFrame:
    """Baseline mentions of every entity in one line."""
    mapping = strongest_evidence(workloads.link_claims(spark, d)).select(F.lit("B1").alias("method"), "entity", "mention")
    truth = fixtures.gold(spark, d).select(F.lit("truth").alias("method"), "entity", "mention")
    return accuracy.listing(mapping.unionByName(truth))


@query
def entity_listing_methods(spark: SparkSession, d: str) -> DataFrame:
    """Four methods side by side for the seven entities with most mentions."""
    gold = stage(fixtures.gold(spark, d), "gold")
    chosen = gold.groupBy("entity").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "entity").limit(7).select("entity")
    chosen = stage(chosen, "chosen", rows=7)
    edges = stage(workloads.graph(spark, d), "graph")
    everything = fixtures.curated_entity(spark, d).select(F.concat(F.lit("c|"), "ent").alias("u"), F.col("type").alias("category"))
    methods = [
        ("B1 strongest evidence", lambda: strongest_evidence(workloads.link_claims(spark, d).unionByName(workloads.sense_claims(spark, d)))),
        ("B2 string similarity", lambda: jaro_winkler_match(workloads.candidates(spark, d).select("x", "y"))),
        ("B3 Markov clustering", lambda: markov_by_category(edges, everything)),
        ("Monte Carlo cut and walk", lambda: solved_mapping(stage(solve.monte_carlo_cut(edges, workloads.bags(spark, d), workloads.TRIALS), "solved"), theta=0.1)),
        ("truth", lambda: gold),
    ]
    # seven rows are broadcast; each method ends before the next is planned
    found = (make().join(F.broadcast(chosen), "entity", "left_semi").select(F.lit(name).alias("method"), "entity", "mention") for name, make in methods)
    out = stage_each(found, "listed")
    return accuracy.listing(out)


@query
def similarity_separation(spark: SparkSession, d: str) -> DataFrame:
    """How well each half of the similarity and their mix tell right pairs of categories (of one language) from wrong ones."""
    fe, fa = halves(spark, d)
    rows = category_mix(fe, fa).withColumn("right", F.col("c1") == F.substring_index("c2", "/", 1))
    out = None
    for half in ("fe", "fa", "sim"):
        top = rows.agg(F.max(F.when(~F.col("right"), F.round(half, 9))).alias("top"))
        one = rows.crossJoin(F.broadcast(top)).agg(  # one row
            F.lit(half).alias("half"),
            F.round(F.avg(F.when(F.col("right"), F.col(half))), 6).alias("right_avg"),
            F.round(F.avg(F.when(~F.col("right"), F.col(half))), 6).alias("wrong_avg"),
            F.count(F.when(F.col("right"), 1)).alias("right_pairs"),
            F.count(F.when(F.col("right") & (F.round(half, 9) > F.col("top")), 1)).alias("right_above_all_wrong"),
        )
        out = one if out is None else out.unionByName(one)
    return out


@query
def method_overlap(spark: SparkSession, d: str) -> DataFrame:
    """Mappings shared by, and special to, links and senses."""
    a = workloads.link_claims(spark, d).select("x", "y")
    b = workloads.sense_claims(spark, d).select("x", "y")
    count = lambda df, name: df.agg(F.lit(name).alias("part"), F.count(F.lit(1)).alias("n"))
    return count(a.intersect(b), "both").unionByName(count(a.exceptAll(b), "links only")).unionByName(count(b.exceptAll(a), "senses only"))


@query
def cluster_precision(spark: SparkSession, d: str) -> DataFrame:
    """Pairwise precision and recall of link components against the truth."""
    claims = workloads.link_claims(spark, d).where("t >= 2").select(F.col("x").alias("u"), F.col("y").alias("v"))
    label = components(claims)
    truth = fixtures.gold(spark, d).groupBy(F.col("mention").alias("node")).agg(F.min("entity").alias("truth"))
    return accuracy.cluster_pr(label, truth).select(six("precision"), six("recall"))


@query
def doc_exact_copies(spark: SparkSession, d: str) -> DataFrame:
    docs = load(spark, d, "documents").select("doc_id", "text")
    reps = docs.groupBy(F.sha2("text", 256).alias("h")).agg(F.min("doc_id").alias("rep_id"))
    return docs.select("doc_id", F.sha2("text", 256).alias("h")).join(reps, "h").select("doc_id", "rep_id")


@query
def benchmark_in_docs(spark: SparkSession, d: str) -> DataFrame:
    """Documents that hold a whole benchmark text of five words or more.

    Whoever holds the text holds its second to fourth word in a row, so an equi-join on such
    triples proposes the pairs and the text itself decides.
    """
    words = lambda c: F.filter(F.split(c, "[ \\n\\t\\r]+"), lambda w: w != "")
    docs = load(spark, d, "documents").select("doc_id", "text", words("text").alias("w")).where(F.size("w") >= 5)
    triple = lambda i: F.concat_ws(" ", F.get("w", i), F.get("w", i + 1), F.get("w", i + 2))
    held = docs.select("doc_id", F.explode(F.array_distinct(F.transform(F.sequence(F.lit(0), F.size("w") - 3), triple))).alias("key"))
    items = load(spark, d, "benchmark").select("item_id", F.col("text").alias("item"), words("text").alias("w")).where(F.size("w") >= 5)
    keyed = items.select("item_id", "item", triple(F.lit(1)).alias("key"))
    pairs = held.join(keyed, "key").select("doc_id", "item_id", "item")
    return pairs.join(docs.select("doc_id", "text"), "doc_id").where(F.contains("text", F.col("item"))).select("item_id", "doc_id").distinct()


@query
def embedding_topk(spark: SparkSession, d: str) -> DataFrame:
    """The three nearest of all vectors for every twentieth, by cosine."""
    e = load(spark, d, "embeddings").select("vec_id", "embedding")
    asked = e.where("vec_id % 20 = 0").select(F.col("vec_id").alias("q"), F.col("embedding").alias("qe"))
    score = F.aggregate(F.zip_with("qe", "embedding", lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda s, x: s + x)
    scored = asked.join(e, F.col("q") != F.col("vec_id")).select("q", "vec_id", F.round(score, 6).alias("score"))
    # the rank is limited in every partition before scores meet by query
    best = Window.partitionBy("q").orderBy(F.desc("score"), "vec_id")
    ranked = scored.withColumn("place", F.row_number().over(best)).where("place <= 3")
    return ranked.select("q", (F.col("place") - 1).alias("rank"), "vec_id", "score")


@query
def evidence_pivot(spark: SparkSession, d: str) -> DataFrame:
    """Claims per source and count, sources side by side."""
    claims = workloads.link_claims(spark, d).unionByName(workloads.sense_claims(spark, d))
    return claims.groupBy("t").pivot("source", ["link", "disambiguation"]).agg(F.count(F.lit(1))).na.fill(0)


@query
def evidence_cube(spark: SparkSession, d: str) -> DataFrame:
    rows = fixtures.mention_row(spark, d)
    return rows.cube("type", "v").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("form").alias("forms"))
