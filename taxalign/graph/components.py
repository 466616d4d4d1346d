"""Connected components by alternating large-star and small-star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxalign.session import stage


#: Nodes above a round's degree limit: their least neighbours, two numbers or names each, are sent to every task.
HUBS = 500_000
#: Edges of a node below which it is no hub, however few nodes there are.
FEW = 1000


def _signature(edges: DataFrame) -> tuple:
    row = edges.agg(
        F.count(F.lit(1)).alias("n"),
        F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s"),
    ).first()
    return row["n"], row["s"]


def _with_least(rows: DataFrame, n: int) -> DataFrame:
    """``rows(u, v)`` with ``m``, the least of u's neighbourhood; ``n`` is the number of rows at most.

    Fewer than ``HUBS`` nodes can have more than ``n / HUBS`` rows each. What is least for
    these is sent to their rows, so that no hub is gathered in one task; the others are joined.
    """
    least = rows.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("degree"))
    least = least.select("u", F.least("u", "m").alias("m"), "degree")
    limit = max(FEW, n // HUBS)
    if n <= limit:
        return rows.join(least.select("u", "m"), "u")
    hubs, usual = least.where(F.col("degree") > limit), least.where(F.col("degree") <= limit)
    rest = rows.join(F.broadcast(hubs.select("u")), "u", "left_anti").join(usual.select("u", "m"), "u")
    return rows.join(F.broadcast(hubs.select("u", "m")), "u").unionByName(rest)


def components(edges: DataFrame, nodes: DataFrame | None = None, max_rounds: int = 100) -> DataFrame:
    """``edges(u, v)`` to ``label(node, comp)``; ``comp`` is the least node of the component.

    Works for any orderable node type. Loops, repeated and null-ended edges are harmless.
    ``nodes(node)`` adds nodes without an edge as components of their own. Every round
    aggregates before it shuffles back, and the least neighbours of hubs are sent to their
    edges, so a hub is never gathered in one task. Rounds are few (the logarithm of the
    longest path); edges still moving after ``max_rounds`` are an error.
    """
    e = (
        edges.select("u", "v")
        .where("u is not null and v is not null and u <> v")
        .select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        .distinct()
    )
    e = stage(e, "cc")
    before = _signature(e)
    done = not before[0]
    for _ in range(max_rounds):
        if done:
            break
        # large star: every larger neighbour of u is hung on the least of u's neighbourhood
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = (
            _with_least(both, 2 * before[0]).where("v > u and v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        )
        # small star: u and its smaller neighbours are hung on the least of them
        large = stage(large, "cc", 2 * before[0])
        small = (
            _with_least(large, 2 * before[0])
            .select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
            .where("u <> v")
            .distinct()
        )
        after_e = stage(small, "cc", before[0])
        after = _signature(after_e)
        e, done = after_e, after == before
        before = after
    if not done:
        raise RuntimeError(f"components still change after {max_rounds} rounds")
    label = e.select(F.col("u").alias("node"), F.col("v").alias("comp"))
    roots = e.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("comp"))
    out = label.unionByName(roots)
    if nodes is not None:
        every = nodes.select("node").where("node is not null").distinct()
        out = every.join(out, "node", "left").select("node", F.coalesce("comp", "node").alias("comp"))
    return out
