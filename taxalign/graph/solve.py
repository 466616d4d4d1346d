"""Cuts, walks and clusterings over all components: kernels per group of components.

Components are independent, so small ones are dealt to groups by a hash and solved together;
one kernel call per group. Bag rows that cannot bind (one key in a component) are left out
before. Insertion (greedy, Monte Carlo) in components above ``max_task_edges`` is done by
rounds of joins in :mod:`taxalign.graph.giant`, with the same result, edge for edge.
"""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from taxalign.graph import kernel
from taxalign.graph.components import components
from taxalign.session import stage

#: Edges of a component inserted in one task, about 200 bytes each; larger ones are inserted by joins.
MAX_TASK_EDGES = 5_000_000
#: Edges aimed at per group of small components.
GROUP_EDGES = 50_000
TRIALS = 16


def binding(label: DataFrame, bags: DataFrame) -> DataFrame:
    """``comp, bag_id, node, key`` of bags with different keys in one component; the rest cannot bind."""
    rows = bags.select("bag_id", "node", "key").join(label, "node")
    tight = rows.groupBy("comp", "bag_id").agg(F.min("key").alias("a"), F.max("key").alias("b")).where("a <> b")
    return rows.join(tight.select("comp", "bag_id"), ["comp", "bag_id"]).select("comp", "bag_id", "node", "key").distinct()


def grouped(
    edges: DataFrame, bags: DataFrame | None, group_edges: int = GROUP_EDGES, label: DataFrame | None = None
) -> tuple[DataFrame, DataFrame | None, DataFrame]:
    """(edges, bags, label): rows with ``grp``, the group of components they are solved in.

    ``label(node, comp)`` spares the search for components where they are known.
    """
    e = edges.select("u", "v", F.col("w").cast("double").alias("w"))
    label = stage(components(e) if label is None else label, "label")
    sized = stage(e.join(label.select(F.col("node").alias("u"), "comp"), "u"), "edges")
    sizes = sized.groupBy("comp").agg(F.count(F.lit(1)).alias("n"))
    total = sizes.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()["n"]
    parts = max(1, -(-int(total) // group_edges))
    own = F.when(F.col("n") >= group_edges, F.concat(F.lit("c"), F.col("comp").cast("string"))).otherwise(
        F.concat(F.lit("g"), F.pmod(F.xxhash64("comp"), F.lit(parts)).cast("string"))
    )
    placed = stage(sizes.select("comp", own.alias("grp")), "groups")
    rows = sized.join(placed, "comp")
    again = placed.select("comp", F.col("grp").alias("grp"))
    tied = binding(label, bags).join(again, "comp") if bags is not None else None
    return rows, tied, label


class Local:
    """One group as numbers: nodes, edges in a fixed order, keys per node."""

    def __init__(self, e: pd.DataFrame, b: pd.DataFrame | None):
        self.e = e.sort_values(["u", "v"], kind="stable").reset_index(drop=True)
        self.names = pd.Index(np.unique(np.concatenate([self.e["u"], self.e["v"]]) if len(e) else np.array([], object)))
        self.u, self.v = self.names.get_indexer(self.e["u"]), self.names.get_indexer(self.e["v"])
        self.w = self.e["w"].to_numpy(float)
        self.comp = np.zeros(len(self.names), object)
        self.comp[self.u] = self.e["comp"]
        self.comp[self.v] = self.e["comp"]
        self.keys: list[dict] = [{} for _ in self.names]
        if b is not None:
            for bag, node, key in zip(b["bag_id"], self.names.get_indexer(b["node"]), b["key"], strict=True):
                if node >= 0:
                    self.keys[node][bag] = key

    def least(self, cluster: np.ndarray) -> np.ndarray:
        """Clusters by the least name in them."""
        out = np.full(len(self.names), len(self.names))
        np.minimum.at(out, cluster, np.arange(len(self.names)))
        return self.names.to_numpy()[out[cluster]]

    def listed(self) -> list[tuple[int, int, float]]:
        return list(zip(self.u.tolist(), self.v.tolist(), self.w.tolist(), strict=True))

    def result(self, kept: np.ndarray, cluster: np.ndarray) -> pd.DataFrame:
        label = self.least(cluster)
        return pd.DataFrame({"u": self.e["u"], "v": self.e["v"], "w": self.w, "kept": kept, "cu": label[self.u], "cv": label[self.v], "comp": self.e["comp"]})


SOLVED = "u string, v string, w double, kept boolean, cu string, cv string, comp string"


def _apply(edges: DataFrame, bags: DataFrame, solve: Callable[[Local], pd.DataFrame], schema: str) -> DataFrame:
    rows, tied, _ = grouped(edges, bags)
    return rows.groupBy("grp").cogroup(tied.groupBy("grp")).applyInPandas(
        lambda e, b: solve(Local(e, b)) if len(e) else pd.DataFrame(columns=[x.split()[0] for x in schema.split(", ")]), schema
    )


def label_of(solved: DataFrame) -> DataFrame:
    """``node, comp`` from solved edges."""
    return (
        solved.select(F.col("u").alias("node"), F.col("cu").alias("comp"))
        .union(solved.select(F.col("v").alias("node"), F.col("cv").alias("comp")))
        .distinct()
    )


#: Order in which edges are inserted, the least first; equal keys by names.
HEAVIEST = "-round(w, 9)"


def _waits(trials, seed: int, beta: float, include_greedy: bool) -> Column:
    """Per trial of an array column, the key an edge is drawn by: the least is drawn first.

    Drawing without replacement with chances in proportion to w**beta is the order of
    exponential waiting times of that rate. The uniform number behind a time is a hash of edge,
    trial and seed, so a task run again draws alike. Weights of 0 come last. Trial 0 is the
    greedy order where that is asked for.
    """

    def one(t: Column) -> Column:
        h = F.shiftrightunsigned(F.xxhash64("u", "v", t.cast("long"), F.lit(seed).cast("long")), 11)
        wait = F.when(F.col("w") > 0, -F.log((h + 0.5) / float(1 << 53)) / F.pow("w", F.lit(beta))).otherwise(F.lit(float("inf")))
        return F.when(t == 0, F.expr(HEAVIEST)).otherwise(wait) if include_greedy else wait

    return F.transform(trials, one)


def _by_size(edges: DataFrame, limit: int) -> tuple[DataFrame, DataFrame | None]:
    """Edges of the components of at most ``limit`` edges, and those of the others if there are any."""
    e = edges.select("u", "v", F.col("w").cast("double").alias("w"))
    if e.count() <= limit:
        return e, None
    label = stage(components(e), "label")
    sized = stage(e.join(label.select(F.col("node").alias("u"), "comp"), "u"), "edges")
    large = sized.groupBy("comp").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > limit).select("comp")
    small = sized.join(large, "comp", "left_anti").select("u", "v", "w")
    return small, sized.join(large, "comp", "left_semi").select("u", "v", "w", "comp")


def _inserted(x: Local, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((x.v, x.u, key))
    kept = np.zeros(len(order), bool)
    kept[order], cluster = kernel.insert_in_order(len(x.names), x.u[order].tolist(), x.v[order].tolist(), x.keys)
    return kept, cluster


def _distributed(edges: DataFrame, bags: DataFrame) -> DataFrame:
    """Edges ``u, v, w, key`` inserted by joins; ``comp`` is the least node of the whole component."""
    from taxalign.graph.giant import insert_in_order_distributed  # which itself ends with a kernel of this module

    solved = insert_in_order_distributed(edges, bags)
    label = components(edges).select(F.col("node").alias("u"), "comp")
    return solved.join(label, "u").select(*[x.split()[0] for x in SOLVED.split(", ")])


def greedy_cut(edges: DataFrame, bags: DataFrame, max_task_edges: int = MAX_TASK_EDGES) -> DataFrame:
    """Heaviest edge first, skipping what would join two keys of a bag; ties by names."""
    small, large = _by_size(edges, max_task_edges)

    def solve(x: Local) -> pd.DataFrame:
        return x.result(*_inserted(x, -np.round(x.w, 9)))

    out = _apply(small, bags, solve, SOLVED)
    return out if large is None else out.unionByName(_distributed(large.withColumn("key", F.expr(HEAVIEST)), bags))


def _costs(x: Local, cluster: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(components, cut weight of each)."""
    names, back = np.unique(x.comp[x.u].astype(str), return_inverse=True)
    return names, np.bincount(back, x.w * (cluster[x.u] != cluster[x.v]), len(names))


def trial_costs(
    edges: DataFrame, bags: DataFrame, trials: int = TRIALS, seed: int = 0, beta: float = 1.0, include_greedy: bool = False, max_task_edges: int = MAX_TASK_EDGES
) -> DataFrame:
    """``comp, trial, cost`` of every Monte Carlo trial.

    A group of small components is one task for all trials; a component that is a group by
    itself is a task for each trial, so trials run side by side.
    """
    small, large = _by_size(edges, max_task_edges)
    rows, tied, _ = grouped(small, bags)
    return _trial_costs(rows, tied, large, bags, trials, seed, beta, include_greedy)


def _trial_costs(rows: DataFrame, tied: DataFrame, large: DataFrame | None, bags: DataFrame, trials: int, seed: int, beta: float, include_greedy: bool) -> DataFrame:
    """:func:`trial_costs` of grouped rows, and of the components beyond a task."""
    alone = F.col("grp").startswith("c")
    slot = F.explode(F.sequence(F.lit(0), F.when(alone, trials - 1).otherwise(0)))
    rows = rows.withColumn("slot", slot)
    mine = F.when(alone, F.array("slot")).otherwise(F.sequence(F.lit(0), F.lit(trials - 1)))
    rows = rows.withColumn("waits", _waits(mine, seed, beta, include_greedy))
    tied = tied.withColumn("slot", slot)

    def solve(e: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(e):
            return pd.DataFrame(columns=["comp", "trial", "cost"])
        x = Local(e, b)
        waits = np.stack(x.e["waits"].to_numpy())
        out = []
        for k in range(waits.shape[1]):
            names, cost = _costs(x, _inserted(x, waits[:, k])[1])
            out.append(pd.DataFrame({"comp": names, "trial": int(e["slot"].iloc[0]) + k, "cost": cost}))
        return pd.concat(out)

    out = rows.groupBy("grp", "slot").cogroup(tied.groupBy("grp", "slot")).applyInPandas(solve, "comp string, trial int, cost double")
    for t in range(trials if large is not None else 0):
        wait = F.get(_waits(F.array(F.lit(t)), seed, beta, include_greedy), F.lit(0))
        solved = stage(_distributed(large.withColumn("key", wait), bags), "trial")
        cost = F.sum(F.when(F.col("cu") != F.col("cv"), F.col("w")).otherwise(0.0))
        out = out.unionByName(solved.groupBy("comp").agg(F.lit(t).alias("trial"), cost.alias("cost")))
    return out


def task_seconds(edges: DataFrame, bags: DataFrame, trials: int = 1, seed: int = 0, markov: bool = False) -> DataFrame:
    """``grp, edges, seconds``: how long each task's kernel runs, of insertion with ``trials`` draws and the walk, or of Markov clustering."""
    rows, tied, _ = grouped(edges, bags)
    rows = rows.withColumn("waits", _waits(F.sequence(F.lit(0), F.lit(trials - 1)), seed, 1.0, False))

    def solve(e: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(e):
            return pd.DataFrame(columns=["grp", "edges", "seconds"])
        began = time.perf_counter()
        x = Local(e, None if markov else b)
        if markov:
            kernel.markov(len(x.names), x.u, x.v, x.w, 2.0, 1e-5, 100)
        else:
            waits = np.stack(x.e["waits"].to_numpy())
            for k in range(trials):
                kept, cluster = _inserted(x, waits[:, k])
            kernel.walk(len(x.names), x.u[kept], x.v[kept], x.w[kept], np.unique(cluster), 0.15, 1e-9, 1000)
        return pd.DataFrame({"grp": [e["grp"].iloc[0]], "edges": [len(e)], "seconds": [time.perf_counter() - began]})

    return rows.groupBy("grp").cogroup(tied.groupBy("grp")).applyInPandas(solve, "grp string, edges long, seconds double")


def best_trial(costs: DataFrame, scope: str = "component") -> DataFrame:
    """``comp, trial, cost``: the cheapest trial of each component, or one trial for all."""
    if scope == "component":
        return costs.groupBy("comp").agg(F.min_by("trial", F.struct(F.round("cost", 9), "trial")).alias("trial"), F.min("cost").alias("cost"))
    total = costs.groupBy("trial").agg(F.sum("cost").alias("all"))
    one = total.agg(F.min_by("trial", F.struct(F.round("all", 9), "trial")).alias("trial"))
    return costs.join(F.broadcast(one), "trial").select("comp", "trial", "cost")  # one row


def monte_carlo_cut(
    edges: DataFrame,
    bags: DataFrame,
    trials: int = TRIALS,
    seed: int = 0,
    beta: float = 1.0,
    include_greedy: bool = False,
    scope: str = "component",
    max_task_edges: int = MAX_TASK_EDGES,
) -> DataFrame:
    """Repeated insertion in random order, chances in proportion to weight; the cheapest result per component.

    Trials are run for their costs alone; then the chosen trial of each component, which draws
    as before, is run again for its cut. Costs add over components, so the best per component is
    at most the best single trial, which ``scope="global"`` gives. ``beta`` other than 1 and
    ``include_greedy`` are extensions.
    """
    small, large = _by_size(edges, max_task_edges)
    rows, tied, _ = grouped(small, bags)
    rows, tied = stage(rows, "rows"), stage(tied, "tied")
    if trials == 1:  # nothing to choose from, so no costs to run for
        chosen = rows.select("comp") if large is None else rows.select("comp").unionByName(large.select("comp"))
        chosen = stage(chosen.distinct().select("comp", F.lit(0).alias("trial")), "chosen")
    else:
        chosen = stage(best_trial(_trial_costs(rows, tied, large, bags, trials, seed, beta, include_greedy), scope).select("comp", "trial"), "chosen")
    wait = F.get(_waits(F.array("trial"), seed, beta, include_greedy), F.lit(0))
    rows = rows.join(chosen, "comp").withColumn("wait", wait)

    def solve(e: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(e):
            return pd.DataFrame(columns=[c.split()[0] for c in SOLVED.split(", ")])
        x = Local(e, b)
        return x.result(*_inserted(x, x.e["wait"].to_numpy(float)))

    out = rows.groupBy("grp").cogroup(tied.groupBy("grp")).applyInPandas(solve, SOLVED)
    if large is not None:
        keyed = large.join(chosen, "comp").withColumn("key", wait)
        out = out.unionByName(_distributed(keyed.drop("comp", "trial"), bags))
    return out


def two_phase_cut(edges: DataFrame, terminals: DataFrame, dirty: DataFrame, drop: str = "heaviest") -> DataFrame:
    """Isolating cuts of all terminals of a component, then least cuts between pairs that dirty bags still forbid.

    ``terminals(node, key)`` come from clean bags; a component with fewer than two needs no cut,
    and one without a violated pair no second phase.
    """
    clean = terminals.select(F.lit("\u0001clean").alias("bag_id"), "node", "key")
    bags = clean.unionByName(dirty.select("bag_id", "node", "key"))

    def solve(x: Local) -> pd.DataFrame:
        edges_ = x.listed()
        per: dict = {}
        for k, node in enumerate(x.keys):
            if "\u0001clean" in node:
                per.setdefault(x.comp[k], []).append(k)
        gone: set[int] = set()
        for t in per.values():
            gone |= kernel.isolation(len(x.names), edges_, sorted(t), drop)
        bag: dict = {}
        for k, node in enumerate(x.keys):
            for name, key in node.items():
                bag.setdefault(name, {})[k] = key
        gone = kernel.separate(len(x.names), edges_, gone, bag)
        cluster = np.array(kernel.labels(len(x.names), edges_, gone))
        return x.result(cluster[x.u] == cluster[x.v], cluster)

    return _apply(edges, bags, solve, SOLVED)


def isolation_cut(edges: DataFrame, terminals: DataFrame, drop: str = "heaviest", reduce: bool = True) -> DataFrame:
    """Phase one alone. The graph is made smaller first, by steps that keep least cuts, unless ``reduce`` is false."""
    none = terminals.select(F.lit("").alias("bag_id"), "node", "key").limit(0)
    if not reduce:
        return two_phase_cut(edges, terminals, none, drop)
    from taxalign.graph.giant import reduce_graph  # which itself needs components of this graph

    small, merged = reduce_graph(edges, terminals)
    cut = stage(label_of(two_phase_cut(small, terminals, none, drop)), "label")
    # every node goes where the node it was merged into goes; components left out needed no cut
    moved = merged.join(cut.withColumnRenamed("node", "into"), "into", "left").select("node", "into", F.coalesce("comp", "into").alias("c"))
    ends = moved.select(F.col("into").alias("node"), "c").distinct().join(cut, "node", "left_anti")
    whole = stage(components(edges), "whole")
    kept = moved.select("node", "c").unionByName(ends).unionByName(cut.select("node", F.col("comp").alias("c")))
    place = whole.join(kept, "node", "left").select("node", F.coalesce("c", "comp").alias("c"), "comp")
    place = stage(place, "place")
    u = place.select(F.col("node").alias("u"), F.col("c").alias("cu"), "comp")
    v = place.select(F.col("node").alias("v"), F.col("c").alias("cv"))
    out = edges.select("u", "v", F.col("w").cast("double").alias("w")).join(u, "u").join(v, "v")
    return out.select("u", "v", "w", (F.col("cu") == F.col("cv")).alias("kept"), "cu", "cv", "comp")


def exact_cut(edges: DataFrame, bags: DataFrame, max_nodes: int = 12) -> DataFrame:
    """The cheapest valid cut of components of at most ``max_nodes`` nodes; larger ones are an error."""

    def solve(x: Local) -> pd.DataFrame:
        out = []
        for c in pd.unique(x.e["comp"]):
            part = Local(x.e[x.e["comp"] == c], None)
            if len(part.names) > max_nodes:
                raise ValueError(f"component {c} has {len(part.names)} nodes; exact search takes {max_nodes}")
            part.keys = [x.keys[k] for k in x.names.get_indexer(part.names)]
            _, kept = kernel.exact(len(part.names), part.listed(), part.keys)
            gone = {k for k, keep in enumerate(kept) if not keep}
            out.append(part.result(np.array(kept, bool), np.array(kernel.labels(len(part.names), part.listed(), gone))))
        return pd.concat(out)

    return _apply(edges, bags, solve, SOLVED)


def walk_scores(
    kept: DataFrame,
    seeds: DataFrame,
    restart: float = 0.15,
    eps: float = 1e-9,
    max_iter: int = 1000,
    scale: str = "seed",
    label: DataFrame | None = None,
) -> DataFrame:
    """``node, seed, score``: belief spread from the one seed of each component over kept edges.

    ``kept(u, v, w)``, ``seeds(node)``. The seed is believed with 1.0, and scores are shares of
    its own, so a threshold means the same in components of any size; ``scale="sum"`` gives
    the walk's probabilities, which sum to 1 in a component. A seed without an edge scores 1
    on itself; components without a seed have no rows. ``label(node, comp)`` names the
    components of the kept edges where they are known. A walk that still moves after
    ``max_iter`` steps is an error.
    """
    if scale not in ("seed", "sum"):
        raise ValueError("scale must be seed or sum")
    rows, _, label = grouped(kept, None, label=label)
    seed_rows = seeds.select("node").distinct().join(label, "node")
    placed = rows.select("comp", F.col("grp").alias("grp")).distinct()
    started = seed_rows.join(placed, "comp").select("node", "comp", F.col("grp").alias("grp"))

    def solve(e: pd.DataFrame, s: pd.DataFrame) -> pd.DataFrame:
        columns = ["node", "seed", "score"]
        if not len(e) or not len(s):
            return pd.DataFrame(columns=columns)
        x = Local(e, None)
        at = x.names.get_indexer(s["node"])
        r = kernel.walk(len(x.names), x.u, x.v, x.w, at, restart, eps, max_iter)
        seed_of = dict(zip(s["comp"], s["node"], strict=True))
        seed = [seed_of.get(c) for c in x.comp]
        out = pd.DataFrame({"node": x.names, "seed": seed, "score": r})
        out = out[out["seed"].notna()]
        if scale == "seed":
            of = dict(zip(out["node"], out["score"], strict=True))
            out["score"] = out["score"] / out["seed"].map(of)
        return out

    spread = rows.groupBy("grp").cogroup(started.groupBy("grp")).applyInPandas(solve, "node string, seed string, score double")
    lone = seeds.select("node").distinct().join(label.select("node"), "node", "left_anti")
    return spread.unionByName(lone.select("node", F.col("node").alias("seed"), F.lit(1.0).alias("score")))


def walk_rounds(kept: DataFrame, seeds: DataFrame, restart: float = 0.15, rounds: int = 10) -> DataFrame:
    """The same walk for components of any size: a join and a sum per round, a fixed number of rounds."""
    both = kept.select("u", "v", "w").union(kept.select(F.col("v"), F.col("u"), "w"))
    degree = both.groupBy("u").agg(F.sum("w").alias("d"))
    steps = stage(both.join(degree, "u").select("u", "v", (F.col("w") / F.col("d")).alias("p")), "steps")
    start = seeds.select("node").distinct().withColumn("score", F.lit(1.0))
    r = start
    for _ in range(rounds):
        moved = r.join(steps, F.col("node") == F.col("u")).groupBy(F.col("v").alias("node")).agg(((1 - restart) * F.sum(F.col("score") * F.col("p"))).alias("score"))
        back = start.select("node", (F.col("score") * restart).alias("score"))
        r = stage(moved.unionByName(back).groupBy("node").agg(F.sum("score").alias("score")), "walk")
    return r


def markov_cluster(
    edges: DataFrame, inflation: float = 2.0, prune: float = 1e-5, max_iter: int = 100, max_task_edges: int = MAX_TASK_EDGES
) -> DataFrame:
    """``node, comp``: Markov clusters, per group of components; components beyond a task's limit by joins."""
    small, large = _by_size(edges, max_task_edges)
    rows, _, _ = grouped(small, None)

    def solve(e: pd.DataFrame) -> pd.DataFrame:
        x = Local(e, None)
        cluster = kernel.markov(len(x.names), x.u, x.v, x.w, inflation, prune, max_iter)
        return pd.DataFrame({"node": x.names, "comp": x.names.to_numpy()[cluster]})

    out = rows.groupBy("grp").applyInPandas(solve, "node string, comp string")
    return out if large is None else out.unionByName(markov_joined(large, inflation, prune, max_iter))


def markov_joined(edges: DataFrame, inflation: float = 2.0, prune: float = 1e-5, max_iter: int = 100, eps: float = 1e-6) -> DataFrame:
    """``node, comp``: the same clusters by rounds of joins, until no entry moves by ``eps``; still moving ones are an error."""
    m = markov_steps(edges, 0, inflation, prune)
    for _ in range(max_iter):
        after = _markov_step(m, inflation, prune)
        moved = m.select("i", "j", F.col("p").alias("old")).join(after, ["i", "j"], "full")
        largest = moved.agg(F.max(F.abs(F.coalesce("p", F.lit(0.0)) - F.coalesce("old", F.lit(0.0)))).alias("d")).first()["d"]
        m = after
        if (largest or 0.0) < eps:
            return components(m.select(F.col("i").alias("u"), F.col("j").alias("v")), m.select(F.col("j").alias("node")))
    raise RuntimeError(f"clusters still change after {max_iter} rounds")


def _normal(x: DataFrame) -> DataFrame:
    total = x.groupBy("j").agg(F.sum("p").alias("s"))
    return x.join(total, "j").select("i", "j", (F.col("p") / F.col("s")).alias("p"))


def _markov_step(m: DataFrame, inflation: float, prune: float) -> DataFrame:
    """One expansion and inflation of ``i, j, p``."""
    square = (
        m.select("i", F.col("j").alias("k"), F.col("p").alias("p1"))
        .join(m.select(F.col("i").alias("k"), "j", F.col("p").alias("p2")), "k")
        .groupBy("i", "j")
        .agg(F.sum(F.col("p1") * F.col("p2")).alias("p"))
    )
    inflated = _normal(square.select("i", "j", F.pow("p", F.lit(inflation)).alias("p")))
    return stage(_normal(inflated.where(F.col("p") >= prune)), "mcl")


def markov_steps(edges: DataFrame, steps: int = 2, inflation: float = 2.0, prune: float = 1e-5) -> DataFrame:
    """``i, j, p`` after a number of rounds, as joins and sums, for graphs of any size."""
    nodes = edges.select("u").union(edges.select("v")).distinct()
    m = (
        edges.select(F.col("u").alias("i"), F.col("v").alias("j"), F.col("w").alias("p"))
        .union(edges.select("v", "u", "w"))
        .union(nodes.select("u", "u", F.lit(1.0)))
    )

    m = stage(_normal(m), "mcl")
    for _ in range(steps):
        m = _markov_step(m, inflation, prune)
    return m


def prune_scores(scores: DataFrame, theta: float) -> DataFrame:
    """Scores of at least theta; 0 keeps all."""
    return scores.where(F.round("score", 9) >= theta)
