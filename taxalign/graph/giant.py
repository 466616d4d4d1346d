"""Insertion under bag constraints for components beyond one task, and safe reductions before flows."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from taxalign.graph.components import components
from taxalign.graph.solve import HEAVIEST, greedy_cut
from taxalign.session import stage


def insert_in_order_distributed(edges: DataFrame, bags: DataFrame, max_rounds: int | None = None, stop_at: int = 0) -> DataFrame:
    """``u, v, w, kept, cu, cv``: the greedy result, edge for edge, by rounds of joins.

    In every round, on the graph of clusters: edges inside a cluster are kept; edges whose
    clusters hold different keys of one bag are rejected, as conflicts only grow; an edge that
    is first among the undecided ones at both its clusters, or at one cluster without any bag
    key, is accepted. Accepted edges are contracted. Rounds end when nothing is undecided, or
    when at most ``stop_at`` undecided edges are left, which one kernel call then finishes.
    Edges come in order of a column ``key`` where they have one, else the heaviest first;
    ties by names. A round that decides nothing, or edges undecided after ``max_rounds``, are an error.
    """
    first = F.col("key") if "key" in edges.columns else F.expr(HEAVIEST)
    order = F.struct(first.alias("key"), "u", "v")
    e = stage(edges.withColumn("w", F.col("w").cast("double")).select("u", "v", "w", order.alias("o")), "giant")
    nodes = e.select(F.col("u").alias("node")).union(e.select("v")).distinct()
    label = stage(nodes.select("node", F.col("node").alias("comp")), "giant")
    held = stage(bags.select("bag_id", "node", "key").join(nodes, "node").distinct(), "giant")
    undecided, before = e, None
    for done in itertools.count(1):
        cu = label.select(F.col("node").alias("u"), F.col("comp").alias("cu"))
        cv = label.select(F.col("node").alias("v"), F.col("comp").alias("cv"))
        now = stage(undecided.join(cu, "u").join(cv, "v"), "giant")
        keys = held.join(label, "node").select("comp", "bag_id", "key").distinct()
        clash = (
            now.where("cu <> cv")
            .select("cu", "cv")
            .distinct()
            .join(keys.select(F.col("comp").alias("cu"), "bag_id", F.col("key").alias("ku")), "cu")
            .join(keys.select(F.col("comp").alias("cv"), "bag_id", F.col("key").alias("kv")), ["cv", "bag_id"])
            .where("ku <> kv")
            .select("cu", "cv")
            .distinct()
            .withColumn("clash", F.lit(True))
        )
        now = now.join(clash, ["cu", "cv"], "left")
        inside = F.col("cu") == F.col("cv")
        rest = stage(now.where(~inside & F.col("clash").isNull()).drop("clash"), "giant")
        left = rest.count()
        if left <= stop_at:
            break
        if left == before or done == max_rounds:
            raise RuntimeError(f"{left} edges undecided after {done} rounds")
        before = left
        ends = rest.select(F.col("cu").alias("c"), "o").union(rest.select("cv", "o")).groupBy("c").agg(F.min("o").alias("first"))
        keyed = keys.select(F.col("comp").alias("c")).distinct().withColumn("keyed", F.lit(True))
        ends = ends.join(keyed, "c", "left")
        one = ends.select(F.col("c").alias("cu"), F.col("first").alias("fu"), F.col("keyed").alias("hu"))
        two = ends.select(F.col("c").alias("cv"), F.col("first").alias("fv"), F.col("keyed").alias("hv"))
        met = rest.join(one, "cu").join(two, "cv")
        at_u, at_v = F.col("o") == F.col("fu"), F.col("o") == F.col("fv")
        taken = stage(
            met.where((at_u & at_v) | (at_u & F.col("hu").isNull()) | (at_v & F.col("hv").isNull())).select("cu", "cv"), "giant"
        )
        joined = components(taken.select(F.col("cu").alias("u"), F.col("cv").alias("v"))).withColumnRenamed("comp", "to")
        label = stage(
            label.join(joined.withColumnRenamed("node", "comp"), "comp", "left").select("node", F.coalesce("to", "comp").alias("comp")), "giant"
        )
        undecided = rest.drop("cu", "cv")
    if left:
        # the residue on the graph of clusters, solved by the kernel in the same order
        small = rest.groupBy(F.least("cu", "cv").alias("u"), F.greatest("cu", "cv").alias("v")).agg(F.min("o").alias("o"))
        # at most stop_at rows: their rank stands for the weight, so ties fall as before
        small = small.withColumn("w", -F.row_number().over(Window.orderBy("o")).cast("double"))
        bags_c = held.join(label, "node").select("bag_id", F.col("comp").alias("node"), "key").distinct()
        solved = greedy_cut(small.select("u", "v", "w"), bags_c)
        merged = components(solved.where("kept").select("u", "v")).withColumnRenamed("comp", "to")
        label = stage(
            label.join(merged.withColumnRenamed("node", "comp"), "comp", "left").select("node", F.coalesce("to", "comp").alias("comp")), "giant"
        )
    cu = label.select(F.col("node").alias("u"), F.col("comp").alias("cu"))
    cv = label.select(F.col("node").alias("v"), F.col("comp").alias("cv"))
    return e.join(cu, "u").join(cv, "v").select("u", "v", "w", (F.col("cu") == F.col("cv")).alias("kept"), "cu", "cv")


def reduce_graph(edges: DataFrame, terminals: DataFrame, max_rounds: int = 200) -> tuple[DataFrame, DataFrame]:
    """(edges, merged): a smaller graph with the same least cuts, and ``merged(node, into)``.

    A node that is no terminal is merged along an edge at least as heavy as all its other
    edges together; a leaf is the simplest case. Components with fewer than two terminals need
    no cut and are left out. Parallel edges are summed. Rounds end when nothing can be merged;
    what ``max_rounds`` leaves is still a valid reduction, only a larger one.
    """
    e = stage(edges.select("u", "v", F.col("w").cast("double").alias("w")), "reduce")
    fixed = terminals.select(F.col("node").alias("a")).distinct()
    label = components(e)
    busy = label.join(fixed.withColumnRenamed("a", "node"), "node", "left_semi").groupBy("comp").count().where("count > 1")
    alive = label.join(busy, "comp", "left_semi").select(F.col("node").alias("u"))
    e = stage(e.join(alive, "u", "left_semi"), "reduce")
    merged = None
    for _ in range(max_rounds):
        both = e.select(F.col("u").alias("a"), F.col("v").alias("b"), "w").union(e.select("v", "u", "w"))
        top = both.groupBy("a").agg(F.sum("w").alias("all"), F.max_by("b", F.struct(F.round("w", 9), "b")).alias("b"), F.max("w").alias("w"))
        can = top.where(F.round(2 * F.col("w") - F.col("all"), 9) >= 0).join(fixed, "a", "left_anti").select("a", "b")
        # one end of a merge must stay where it is in this round
        still = can.join(can.select(F.col("a").alias("b")), "b", "left_semi").select("a", "b")
        chosen = can.join(still, ["a", "b"], "left_anti").unionByName(still.where(F.col("a") > F.col("b")).join(
            still.select(F.col("b").alias("a")), "a", "left_anti"))
        chosen = stage(chosen, "reduce")
        if not chosen.take(1):
            break
        step = chosen.select(F.col("a").alias("node"), F.col("b").alias("into"))
        if merged is None:
            merged = step
        else:
            onward = step.select(F.col("node").alias("into"), F.col("into").alias("last"))
            merged = merged.join(onward, "into", "left").select("node", F.coalesce("last", "into").alias("into")).unionByName(step)
        merged = stage(merged, "reduce")
        mu = step.select(F.col("node").alias("u"), F.col("into").alias("iu"))
        mv = step.select(F.col("node").alias("v"), F.col("into").alias("iv"))
        moved = e.join(mu, "u", "left").join(mv, "v", "left").select(F.coalesce("iu", "u").alias("x"), F.coalesce("iv", "v").alias("y"), "w").where("x <> y")
        e = stage(moved.groupBy(F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v")).agg(F.sum("w").alias("w")), "reduce")
    if merged is None:
        merged = e.select(F.col("u").alias("node"), F.col("v").alias("into")).limit(0)
    return e, merged
