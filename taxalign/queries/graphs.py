"""Queries over the graph: components, cuts, walks, clusterings, mappings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from taxalign import fixtures, workloads
from taxalign.baselines import classic, markov
from taxalign.baselines.jaro_winkler import all_pairs_match, jaro_winkler_match
from taxalign.baselines.strongest import strongest_evidence
from taxalign.graph import build, giant, solve
from taxalign.graph.components import components as find_components
from taxalign.mapping import CURATED, solved_mapping, two_curated
from taxalign.queries.evidence import six
from taxalign.session import load, stage

QUERIES: list = []


def query(f):
    QUERIES.append(f)
    return f


def _links(spark: SparkSession, d: str) -> DataFrame:
    """Edges from links and senses only: the fixture whose components SQL can follow."""
    claims = workloads.sided(workloads.link_claims(spark, d).where("t >= 2"))
    from taxalign.evidence.fuse import noisy_or, score_claims

    return noisy_or(score_claims(claims))


@query
def graph_edges(spark: SparkSession, d: str) -> DataFrame:
    return workloads.graph(spark, d).select("u", "v", F.round(F.col("w") + 1e-9, 6).alias("w"))


@query
def components(spark: SparkSession, d: str) -> DataFrame:
    return find_components(_links(spark, d))


@query
def graph_stats(spark: SparkSession, d: str) -> DataFrame:
    edges = stage(_links(spark, d), "links")
    return build.graph_stats(edges, find_components(edges))


def _by_entity(spark: SparkSession, d: str) -> DataFrame:
    """A labelling to measure cuts with: every node by its noun."""
    ents = fixtures.curated_entity(spark, d).select(F.concat(F.lit(CURATED), "ent").alias("node"), F.col("noun").alias("comp"))
    forms = fixtures.mention_category(spark, d).groupBy(F.concat(F.lit("m|"), "form").alias("node")).agg(F.min("noun").alias("comp"))
    return ents.unionByName(forms)


@query
def cut_cost(spark: SparkSession, d: str) -> DataFrame:
    """Weight of the link edges between nouns."""
    claims = workloads.sided(workloads.link_claims(spark, d))
    from taxalign.evidence.fuse import noisy_or, score_claims

    return build.cut_cost(noisy_or(score_claims(claims)), _by_entity(spark, d)).select(six("cost"), "cut_edges")


@query
def violations(spark: SparkSession, d: str) -> DataFrame:
    """Bags that the plain components of the links would violate."""
    label = find_components(_links(spark, d))
    return build.violations(label, workloads.bags(spark, d)).select("comp", "bag_id", "keys")


@query
def greedy_cut_fig2(spark: SparkSession, d: str) -> DataFrame:
    e, b = workloads.six(spark)
    return solve.greedy_cut(e, b).select("u", "v", six("w"), "kept")


@query
def exact_cut_small(spark: SparkSession, d: str) -> DataFrame:
    e, b = workloads.six(spark)
    return solve.exact_cut(e, b).select("u", "v", six("w"), "kept")


@query
def distributed_insertion_fig2(spark: SparkSession, d: str) -> DataFrame:
    e, b = workloads.six(spark)
    return giant.insert_in_order_distributed(e, b).select("u", "v", six("w"), "kept")


def _solved(spark: SparkSession, d: str, how: str, edges: DataFrame | None = None) -> DataFrame:
    """The graph cut by a method; ``edges`` spares building it where it is staged already."""
    edges = stage(workloads.graph(spark, d), "graph") if edges is None else edges
    if how == "greedy":
        return solve.greedy_cut(edges, workloads.bags(spark, d))
    if how == "monte_carlo":
        return solve.monte_carlo_cut(edges, workloads.bags(spark, d), workloads.TRIALS)
    if how == "isolation":
        return solve.isolation_cut(edges, workloads.curated_bag(spark, d).select("node", "key"))
    if how == "distributed":
        return giant.insert_in_order_distributed(edges, workloads.bags(spark, d), stop_at=1_000)
    return solve.two_phase_cut(edges, workloads.curated_bag(spark, d).select("node", "key"), workloads.order_bags(spark, d))


@query
def greedy_cut(spark: SparkSession, d: str) -> DataFrame:
    return _solved(spark, d, "greedy").select("u", "v", six("w"), "kept")


@query
def monte_carlo_cut(spark: SparkSession, d: str) -> DataFrame:
    return _solved(spark, d, "monte_carlo").select("u", "v", six("w"), "kept")


@query
def monte_carlo_trials(spark: SparkSession, d: str) -> DataFrame:
    """Cost of every trial over all components, and of the best trial per component."""
    costs = stage(solve.trial_costs(stage(workloads.graph(spark, d), "graph"), workloads.bags(spark, d), workloads.TRIALS), "trials")
    each = costs.groupBy("trial").agg(F.sum("cost").alias("cost")).select(F.col("trial").cast("string").alias("trial"), "cost")
    best = solve.best_trial(costs).agg(F.lit("best per component").alias("trial"), F.sum("cost").alias("cost"))
    return each.unionByName(best).select("trial", six("cost"))


@query
def isolation_cut(spark: SparkSession, d: str) -> DataFrame:
    return _solved(spark, d, "isolation").select("u", "v", six("w"), "kept")


@query
def two_phase_cut(spark: SparkSession, d: str) -> DataFrame:
    return _solved(spark, d, "two_phase").select("u", "v", six("w"), "kept")


@query
def distributed_insertion(spark: SparkSession, d: str) -> DataFrame:
    return _solved(spark, d, "distributed").select("u", "v", six("w"), "kept")


@query
def cut_violations(spark: SparkSession, d: str) -> DataFrame:
    """Bags violated, and components with two curated entities, after each cut: none."""
    edges, out = stage(workloads.graph(spark, d), "graph"), None
    for how in ("greedy", "monte_carlo", "two_phase"):
        label = stage(solve.label_of(_solved(spark, d, how, edges)), "label")
        bad = build.violations(label, workloads.bags(spark, d)).select(F.lit(how).alias("method"), F.col("comp").alias("what"))
        two = two_curated(label).select(F.lit(how).alias("method"), F.col("comp").alias("what"))
        one = bad.unionByName(two)
        out = one if out is None else out.unionByName(one)
    return out


@query
def cut_reinsertable(spark: SparkSession, d: str) -> DataFrame:
    """Cut edges that could be put back without joining two keys of a bag: none after insertion."""
    edges, out = stage(workloads.graph(spark, d), "graph"), None
    for how in ("greedy", "monte_carlo"):
        solved = stage(_solved(spark, d, how, edges), "solved")
        held = workloads.bags(spark, d).join(solve.label_of(solved), "node").select("comp", "bag_id", "key").distinct()
        u = held.select(F.col("comp").alias("cu"), "bag_id", F.col("key").alias("ku"))
        v = held.select(F.col("comp").alias("cv"), "bag_id", F.col("key").alias("kv"))
        cut = solved.where("cu <> cv").select("cu", "cv").distinct()
        apart = cut.join(u, "cu").join(v, ["cv", "bag_id"]).where("ku <> kv").select("cu", "cv").distinct()
        one = cut.join(apart, ["cu", "cv"], "left_anti").select(F.lit(how).alias("method"), "cu", "cv")
        out = one if out is None else out.unionByName(one)
    return out


@query
def insertion_differences(spark: SparkSession, d: str) -> DataFrame:
    """Edges that the kernel and the rounds of joins decide differently, greedy and in one random draw: none."""
    edges, bags = stage(workloads.graph(spark, d), "graph"), workloads.bags(spark, d)
    pairs = [
        ("greedy", solve.greedy_cut(edges, bags), solve.greedy_cut(edges, bags, max_task_edges=0)),
        ("monte_carlo", solve.monte_carlo_cut(edges, bags, 1), solve.monte_carlo_cut(edges, bags, 1, max_task_edges=0)),
    ]
    out = None
    for how, one, two in pairs:
        other = two.select("u", "v", F.col("kept").alias("k2"))
        diff = one.select("u", "v", F.col("kept").alias("k1")).join(other, ["u", "v"], "full").where("not (k1 <=> k2)")
        diff = diff.select(F.lit(how).alias("method"), "u", "v")
        out = diff if out is None else out.unionByName(diff)
    return out


@query
def cut_report(spark: SparkSession, d: str) -> DataFrame:
    """Cost and edges cut by every method on one graph."""
    edges, out = stage(workloads.graph(spark, d), "graph"), None
    for how in ("greedy", "monte_carlo", "two_phase"):
        solved = _solved(spark, d, how, edges)
        one = solved.where("cu <> cv").agg(F.sum("w").alias("cost"), F.count(F.lit(1)).alias("cut_edges"))
        one = one.select(F.lit(how).alias("method"), six("cost"), "cut_edges")
        out = one if out is None else out.unionByName(one)
    return out


@query
def reduced_graph(spark: SparkSession, d: str) -> DataFrame:
    edges, _ = giant.reduce_graph(workloads.graph(spark, d), workloads.curated_bag(spark, d).select("node"))
    return edges.select("u", "v", six("w"))


@query
def walk_scores(spark: SparkSession, d: str) -> DataFrame:
    """Four rounds of the walk on the link graph, by joins; SQL unrolls the same rounds."""
    edges = stage(_links(spark, d), "links")
    seeds = edges.select(F.col("u").alias("node")).distinct()
    return solve.walk_rounds(edges, seeds, rounds=4).select("node", six("score"))


@query
def prune_theta(spark: SparkSession, d: str) -> DataFrame:
    """Mappings left at each pruning threshold."""
    ours = stage(workloads.mapped(spark, d), "ours")
    out = None
    for theta in (0.0, 0.05, 0.10):
        one = ours.where(F.round("score", 9) >= theta).agg(F.count(F.lit(1)).alias("size")).select(F.lit(theta).alias("theta"), "size")
        out = one if out is None else out.unionByName(one)
    return out


@query
def instance_mapping(spark: SparkSession, d: str) -> DataFrame:
    """The whole method: evidence, matched categories, graph, Monte Carlo cut, walk, mapping."""
    return workloads.mapped(spark, d).select("mention", "entity", six("score"))


@query
def greedy_mapping(spark: SparkSession, d: str) -> DataFrame:
    """The same with one greedy insertion in place of the trials."""
    return solved_mapping(stage(_solved(spark, d, "greedy"), "solved")).select("mention", "entity", six("score"))


@query
def strongest_evidence_mapping(spark: SparkSession, d: str) -> DataFrame:
    claims = workloads.link_claims(spark, d).unionByName(workloads.sense_claims(spark, d))
    return strongest_evidence(claims)


@query
def jw_mapping(spark: SparkSession, d: str) -> DataFrame:
    return jaro_winkler_match(workloads.candidates(spark, d).select("x", "y")).select("mention", "entity", six("score"))


@query
def all_pairs_mapping(spark: SparkSession, d: str) -> DataFrame:
    """The naive baseline: every form with every entity."""
    forms = fixtures.mention_category(spark, d).select(F.col("form").alias("x"))
    ents = fixtures.curated_entity(spark, d).select(F.col("ent").alias("y"))
    return all_pairs_match(forms, ents).select("mention", "entity", six("score"))


@query
def markov_two_steps(spark: SparkSession, d: str) -> DataFrame:
    """Two rounds of expansion and inflation as joins, on strong links."""
    return solve.markov_steps(_links(spark, d), 2).select("i", "j", six("p"))


@query
def markov_mapping(spark: SparkSession, d: str) -> DataFrame:
    """Markov clusters of every type's own graph as mappings."""
    types = fixtures.curated_entity(spark, d).select(F.concat(F.lit(CURATED), "ent").alias("u"), F.col("type").alias("category"))
    return markov.markov_by_category(stage(workloads.graph(spark, d), "graph"), types).select("category", "mention", "entity")


def _small_parts(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "part").select("p_partkey", "p_brand", "p_type", "p_name", "p_size")


def _sellers(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").select(F.col("l_partkey").alias("id"), F.col("l_suppkey").alias("other")).repartition("id").distinct()


@query
def attribute_er(spark: SparkSession, d: str) -> DataFrame:
    out = classic.attribute_er(_small_parts(spark, d), "p_partkey", ["p_brand"], ["p_type", "p_name", "p_size"], 0.6)
    return out.select("a", "b", six("score"))


@query
def relational_er(spark: SparkSession, d: str) -> DataFrame:
    out = classic.relational_er(_small_parts(spark, d), "p_partkey", ["p_brand", "p_name"], ["p_type", "p_size"], _sellers(spark, d), 0.3, 0.35)
    return out.select("a", "b", six("score"))


@query
def collective_er(spark: SparkSession, d: str) -> DataFrame:
    """Parts of one brand and name; a part is related to the parts that the orders of its line items hold.

    Half the attributes score .35, short of the threshold: such a pair needs a sixtieth of its related parts in common.
    """
    li = load(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    both = li.select("l_orderkey", F.col("l_partkey").alias("id")).join(li.select("l_orderkey", F.col("l_partkey").alias("other")), "l_orderkey")
    relation = both.where("id <> other").select("id", "other").repartition("other").distinct()
    return classic.collective_er(_small_parts(spark, d), "p_partkey", ["p_brand", "p_name"], ["p_type", "p_size"], relation, 0.3, 0.355)
