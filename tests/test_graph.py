"""Invariants of cuts, on the fixture and on random graphs."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from taxalign import workloads
from taxalign.graph import giant, kernel, solve
from taxalign.graph.build import violations
from taxalign.graph.components import components
from taxalign.mapping import solved_mapping, two_curated
from taxalign.session import stage


def random_graph(rng, n, m, bags):
    nodes = [f"n{i:02d}" for i in range(n)]
    edges = [(a, b, round(rng.random(), 3)) for a, b in rng.sample(list(itertools.combinations(nodes, 2)), min(m, n * (n - 1) // 2))]
    held = []
    for b in range(bags):
        for node in rng.sample(nodes, min(n, rng.randint(2, 4))):
            held.append((str(b), node, node))
    return edges, held


def frames(spark, edges, bags):
    return spark.createDataFrame(edges, "u string, v string, w double"), spark.createDataFrame(bags, "bag_id string, node string, key string")


@pytest.fixture(scope="module")
def fixture(spark, sf):
    return stage(workloads.graph(spark, sf)), stage(workloads.bags(spark, sf))


def test_components(spark):
    rows = [("a", "b"), ("b", "c"), ("d", "e"), ("x", "x"), ("c", "a"), (None, "q"), ("z", "y"), ("y", "w")]
    nodes = spark.createDataFrame([("x",), ("lone",), ("a",)], "node string")
    got = {r.node: r.comp for r in components(spark.createDataFrame(rows, "u string, v string"), nodes).collect()}
    assert got == {"a": "a", "x": "x", "lone": "lone"}
    every = {r.node: r.comp for r in components(spark.createDataFrame(rows, "u string, v string")).collect()}
    assert every == {"a": "a", "b": "a", "c": "a", "d": "d", "e": "d", "w": "w", "y": "w", "z": "w"}
    chain = spark.range(60).select(F.col("id").alias("u"), (F.col("id") + 1).alias("v"))
    assert components(chain).agg(F.max("comp")).first()[0] == 0
    assert components(chain.limit(0)).count() == 0


def test_components_with_hubs(spark, monkeypatch):
    """Stars larger than the limit, at either end of the order, joined by a path."""
    from taxalign.graph import components as module

    monkeypatch.setattr(module, "FEW", 3)
    rows = [(0, i) for i in range(1, 30)] + [(1000, i) for i in range(100, 130)] + [(29, 100), (500, 501)]
    got = {r.node: r.comp for r in components(spark.createDataFrame(rows, "u long, v long")).collect()}
    assert got == {**{n: 0 for n in [*range(30), *range(100, 130), 1000]}, 500: 500, 501: 500}


def test_distributed_equals_kernel(spark):
    rng = random.Random(4)
    for _ in range(3):
        edges, bags = frames(spark, *random_graph(rng, 12, 30, 4))
        one = {(r.u, r.v): r.kept for r in solve.greedy_cut(edges, bags).collect()}
        two = {(r.u, r.v): r.kept for r in giant.insert_in_order_distributed(edges, bags).collect()}
        mixed = {(r.u, r.v): r.kept for r in giant.insert_in_order_distributed(edges, bags, max_rounds=1, stop_at=1000).collect()}
        assert one == two == mixed


def test_distributed_ends_decided_or_raises(spark):
    edges, bags = frames(spark, *random_graph(random.Random(5), 14, 40, 4))
    one = {(r.u, r.v): r.kept for r in solve.greedy_cut(edges, bags).collect()}
    got = giant.insert_in_order_distributed(edges, bags, stop_at=5)
    assert one == {(r.u, r.v): r.kept for r in got.collect()}
    with pytest.raises(RuntimeError, match="undecided"):
        giant.insert_in_order_distributed(edges, bags, max_rounds=1)


def brute(n, edges, keys):
    best = float("inf")

    def go(i, groups):
        nonlocal best
        if i == n:
            where = {x: k for k, g in enumerate(groups) for x in g}
            for g in groups:
                seen = {}
                for x in g:
                    for bag, key in keys[x].items():
                        if seen.setdefault(bag, key) != key:
                            return
            best = min(best, sum(w for a, b, w in edges if where[a] != where[b]))
            return
        for g in groups:
            g.append(i)
            go(i + 1, groups)
            g.pop()
        groups.append([i])
        go(i + 1, groups)
        groups.pop()

    go(0, [])
    return best


def test_kernels_against_all_partitions():
    rng = random.Random(7)
    for _ in range(40):
        n = rng.randint(3, 7)
        edges = [(a, b, round(rng.random(), 3)) for a, b in itertools.combinations(range(n), 2) if rng.random() < 0.7]
        m = rng.randint(2, min(4, n))
        terminals = rng.sample(range(n), m)
        keys = [{"t": x} if x in terminals else {} for x in range(n)]
        best = brute(n, edges, keys)
        found, kept = kernel.exact(n, edges, keys)
        assert found == pytest.approx(best)
        gone = kernel.isolation(n, edges, terminals)
        label = kernel.labels(n, edges, gone)
        assert len({label[t] for t in terminals}) == m
        assert sum(w for a, b, w in edges if label[a] != label[b]) <= (2 - 2 / m) * best + 1e-9
        for drop in ("lightest", "none"):
            label = kernel.labels(n, edges, kernel.isolation(n, edges, terminals, drop))
            assert len({label[t] for t in terminals}) == m
        bags = {"a": {x: x for x in rng.sample(range(n), 2)}, "b": {x: x for x in rng.sample(range(n), 2)}}
        label = kernel.labels(n, edges, kernel.separate(n, edges, set(), bags))
        assert all(len({label[x] for x in b}) == len(b) for b in bags.values())


def test_draw_law(spark):
    """The first edge drawn is each edge in proportion to its weight; drawing again draws alike."""
    w = np.array([0.1, 0.2, 0.3, 0.4, 0.0])
    edges = spark.createDataFrame([(f"u{k}", f"v{k}", float(x)) for k, x in enumerate(w)], "u string, v string, w double")
    waits = solve._waits(F.sequence(F.lit(0), F.lit(3999)), 5, 1.0, False)
    drawn = edges.select("u", F.posexplode(waits).alias("trial", "wait"))
    found = drawn.groupBy("trial").agg(F.min_by("u", "wait").alias("u")).groupBy("u").count().collect()
    first = {r.u: r["count"] for r in found}
    assert "u4" not in first
    expected = w[:4] / w.sum() * 4000
    seen = np.array([first[f"u{k}"] for k in range(4)])
    assert (((seen - expected) ** 2) / expected).sum() < 16.3  # chi-square, 3 degrees, p = .001


def test_large_components_are_solved_by_joins_alike(spark):
    """Whatever the limit of a task: greedy, trials and their costs, the best trial's cut."""
    edges, bags = frames(spark, *random_graph(random.Random(9), 12, 26, 4))
    kept = lambda df: {(r.u, r.v): r.kept for r in df.collect()}
    assert kept(solve.greedy_cut(edges, bags)) == kept(solve.greedy_cut(edges, bags, max_task_edges=5))
    costs = lambda limit: {(r.comp, r.trial): round(r.cost, 9) for r in solve.trial_costs(edges, bags, 3, max_task_edges=limit).collect()}
    assert costs(1000) == costs(5)
    assert kept(solve.monte_carlo_cut(edges, bags, 3)) == kept(solve.monte_carlo_cut(edges, bags, 3, max_task_edges=5))


def test_trials_of_a_large_component_run_side_by_side(spark, monkeypatch):
    edges, bags = frames(spark, *random_graph(random.Random(10), 12, 26, 4))
    want = {(r.comp, r.trial): round(r.cost, 9) for r in solve.trial_costs(edges, bags, 4).collect()}
    monkeypatch.setattr(solve.grouped, "__defaults__", (5, None))  # every component is a group by itself
    got = {(r.comp, r.trial): round(r.cost, 9) for r in solve.trial_costs(edges, bags, 4).collect()}
    assert got == want and {t for _, t in got} == {0, 1, 2, 3}


def test_reduced_isolation_is_valid_and_no_dearer(spark):
    rng = random.Random(11)
    for _ in range(3):
        edges, _ = frames(spark, *random_graph(rng, 14, 24, 1))
        terminals = spark.createDataFrame([(x, x) for x in ("n01", "n05", "n09")], "node string, key string")
        cost = lambda df: round(sum(r.w for r in df.collect() if r.cu != r.cv), 6)
        one, two = stage(solve.isolation_cut(edges, terminals)), stage(solve.isolation_cut(edges, terminals, reduce=False))
        assert one.count() == edges.count() and cost(one) == pytest.approx(cost(two))
        label = {r.node: r.comp for r in solve.label_of(one).collect()}
        assert len({label[x] for x in ("n01", "n05", "n09") if x in label}) == len([x for x in ("n01", "n05", "n09") if x in label])


def test_cuts_are_valid_and_maximal(spark, sf, fixture):
    edges, bags = fixture
    terminals = workloads.curated_bag(spark, sf).select("node", "key")
    for solved in (
        solve.greedy_cut(edges, bags),
        solve.monte_carlo_cut(edges, bags, trials=4),
        solve.two_phase_cut(edges, terminals, workloads.order_bags(spark, sf)),
    ):
        solved = stage(solved)
        label = stage(solve.label_of(solved))
        assert violations(label, bags).count() == 0 and two_curated(label).count() == 0
        assert solved.count() == edges.count()
        # kept edges make exactly the labels
        again = components(solved.where("kept").select("u", "v"))
        assert again.join(label, "node").select(again.comp, label.comp).distinct().groupBy(again.comp).count().where("count > 1").count() == 0
    greedy = stage(solve.greedy_cut(edges, bags))
    # no cut edge can be put back: its clusters hold different keys of one bag
    cut = greedy.where("not kept").select("cu", "cv").distinct()
    held = bags.join(solve.label_of(greedy), "node").select("comp", "bag_id", "key").distinct()
    a = held.select(F.col("comp").alias("cu"), "bag_id", F.col("key").alias("ku"))
    b = held.select(F.col("comp").alias("cv"), "bag_id", F.col("key").alias("kv"))
    blocked = cut.join(a, "cu").join(b, ["cv", "bag_id"]).where("ku <> kv").select("cu", "cv").distinct()
    assert blocked.count() == cut.count()


def test_best_trial_per_component_is_at_most_any_trial(spark, fixture):
    edges, bags = fixture
    costs = stage(solve.trial_costs(edges, bags, trials=3))
    best = solve.best_trial(costs).agg(F.sum("cost")).first()[0]
    assert best <= min(r["c"] for r in costs.groupBy("trial").agg(F.sum("cost").alias("c")).collect()) + 1e-9
    assert best <= solve.best_trial(costs, "global").agg(F.sum("cost")).first()[0] + 1e-9


def test_never_transitive_over_a_bag(spark):
    bags = spark.createDataFrame([("1", "a", "a"), ("1", "c", "c")], "bag_id string, node string, key string")
    for x, y in ((0.9, 0.1), (0.1, 0.9), (0.5, 0.5), (1.0, 1.0), (0.0, 1.0)):
        edges = spark.createDataFrame([("a", "b", x), ("b", "c", y)], "u string, v string, w double")
        for solved in (solve.greedy_cut(edges, bags), solve.monte_carlo_cut(edges, bags, 3)):
            label = {r.node: r.comp for r in solve.label_of(solved).collect()}
            assert label["a"] != label["c"]


def test_walk(spark):
    edges = spark.createDataFrame([("c|a", "m|b", 0.9), ("m|b", "m|c", 0.3), ("c|z", "m|y", 0.5)], "u string, v string, w double")
    seeds = spark.createDataFrame([("c|a",), ("c|z",), ("c|lone",)], "node string")
    scaled = {r.node: r.score for r in solve.walk_scores(edges, seeds).collect()}
    got = {r.node: r.score for r in solve.walk_scores(edges, seeds, scale="sum").collect()}
    assert scaled["c|a"] == scaled["c|z"] == scaled["c|lone"] == 1.0 and scaled["m|b"] == pytest.approx(got["m|b"] / got["c|a"])
    assert got["c|lone"] == 1.0 and got["c|a"] + got["m|b"] + got["m|c"] == pytest.approx(1)
    # the linear equations the walk settles at
    w = np.array([[0, 0.9, 0], [0.9, 0, 0.3], [0, 0.3, 0]])
    p = w / w.sum(1, keepdims=True)
    r = np.linalg.solve(np.eye(3) - 0.85 * p.T, 0.15 * np.array([1, 0, 0]))
    assert [got["c|a"], got["m|b"], got["m|c"]] == pytest.approx(list(r), abs=1e-6)
    far = {x.node: x.score for x in solve.walk_rounds(edges, seeds, rounds=60).collect()}
    assert far["m|c"] == pytest.approx(got["m|c"], abs=1e-4)


def test_markov_splits_two_cliques(spark):
    two = [(a, b, 1.0) for g in ("pqr", "xyz") for a, b in itertools.combinations(g, 2)] + [("r", "x", 0.05)]
    got = {r.node: r.comp for r in solve.markov_cluster(spark.createDataFrame(two, "u string, v string, w double")).collect()}
    assert got["p"] == got["q"] == got["r"] != got["x"] == got["y"] == got["z"]
    joined = solve.markov_cluster(spark.createDataFrame(two, "u string, v string, w double"), max_task_edges=2)
    assert {r.node: r.comp for r in joined.collect()} == got


def test_markov_keeps_every_entry_above_the_threshold():
    """Against dense matrices, on a graph whose columns pass 60 entries; in one range of columns and in many."""
    rng = np.random.default_rng(0)
    n = 300
    u, v = np.triu_indices(n, 1)
    some = rng.random(len(u)) < 0.05
    u, v, w = u[some], v[some], np.round(rng.random(some.sum()), 3) + 0.001
    m = np.eye(n)
    m[u, v] = m[v, u] = w
    m /= m.sum(0)
    for _ in range(100):
        before = m
        m = (m @ m) ** 2
        m /= m.sum(0)
        m[m < 1e-5] = 0
        m /= m.sum(0)
        if np.abs(m - before).max() < 1e-6:
            break
    tied = (m > 0) | (m.T > 0) | np.eye(n, dtype=bool)
    want = np.arange(n)
    for _ in range(n):
        want = np.array([want[row].min() for row in tied])
    for chunk in (4_000_000, 500):
        assert (kernel.markov(n, u, v, w, 2.0, 1e-5, 100, chunk=chunk) == want).all()


def test_reductions_keep_the_least_cut():
    rng = random.Random(3)
    from pyspark.sql import SparkSession

    spark = SparkSession.getActiveSession()
    for _ in range(3):
        n = 7
        edges = [(str(a), str(b), round(rng.random(), 3)) for a, b in itertools.combinations(range(n), 2) if rng.random() < 0.5]
        terminals = [str(x) for x in rng.sample(range(n), 3)]
        small, _ = giant.reduce_graph(
            spark.createDataFrame(edges, "u string, v string, w double"), spark.createDataFrame([(t,) for t in terminals], "node string")
        )

        def least(rows):
            names = sorted({x for a, b, _ in rows for x in (a, b)})
            at = {x: i for i, x in enumerate(names)}
            keys = [{"t": x} if x in terminals else {} for x in names]
            return kernel.exact(len(names), [(at[a], at[b], w) for a, b, w in rows], keys)[0] if rows else 0.0

        assert least([(r.u, r.v, r.w) for r in small.collect()]) == pytest.approx(least(edges), abs=1e-6)


def test_mapping_recall_beats_baselines(spark, sf, fixture):
    edges, bags = fixture
    from taxalign import fixtures
    from taxalign.baselines.strongest import strongest_evidence
    from taxalign.measure.accuracy import precision_recall

    gold = fixtures.gold(spark, sf)
    ours = precision_recall(solved_mapping(solve.greedy_cut(edges, bags)), gold).first()
    base = precision_recall(strongest_evidence(workloads.link_claims(spark, sf).unionByName(workloads.sense_claims(spark, sf))), gold).first()
    assert ours.recall > base.recall + 0.2 and ours.precision > 0.9


def test_empty_graph(spark):
    edges = spark.createDataFrame([], "u string, v string, w double")
    bags = spark.createDataFrame([], "bag_id string, node string, key string")
    assert solve.greedy_cut(edges, bags).count() == 0
    assert solve.walk_scores(edges, spark.createDataFrame([("x",)], "node string")).count() == 1


def test_one_trial_is_inserted_once(spark, monkeypatch):
    """A single trial has no rival: it is run for its cut alone, in a kernel and by joins."""
    edges, bags = workloads.six(spark)
    kept = lambda df: {(r.u, r.v): r.kept for r in df.collect()}
    cost = sum(r.cost for r in solve.trial_costs(edges, bags, 1).collect())
    monkeypatch.setattr(solve, "_trial_costs", lambda *a, **b: pytest.fail("costs of a single trial"))
    one = stage(solve.monte_carlo_cut(edges, bags, 1))
    assert kept(one) == kept(solve.monte_carlo_cut(edges, bags, 1, max_task_edges=5))
    assert one.count() == edges.count() and sum(r.w for r in one.collect() if r.cu != r.cv) == pytest.approx(cost)
