"""Plans keep the shape that large inputs need."""

from pyspark.sql import functions as F

from taxalign import fixtures, workloads
from taxalign.baselines import classic
from taxalign.baselines.jaro_winkler import all_pairs_match, jaro_winkler, jaro_winkler_match
from taxalign.category import similarity
from taxalign.evidence import lexical
from taxalign.queries import queries
from taxalign.session import load, stage_each


def plan(df):
    return df._jdf.queryExecution().toString()


def test_no_cross_join_in_the_hot_paths(spark, sf):
    for name in ("graph_edges", "link_claims", "weighted_jaccard_pairs", "element_jaccard", "prefix_join_jaccard", "index_lookup", "strongest_evidence_mapping", "benchmark_in_docs"):
        text = plan(queries()[name](spark, sf))
        assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text, name


def test_scans_are_pruned(spark, sf):
    text = plan(fixtures.link(spark, sf))
    scans = [x for x in text.split("\n") if "ReadSchema" in x and "lineitem" in x]
    assert scans and all("l_tax" not in x and "l_comment" not in x for x in scans)


def test_filters_reach_the_scan(spark, sf):
    text = plan(workloads.doc_tables(spark, sf, "lang", quality=True))
    assert "EqualTo(quality,1)" in text


def test_evidence_stays_out_of_python(spark, sf):
    for name in ("graph_edges", "noisy_or_edges", "category_sim", "refine_round"):
        assert "Python" not in plan(queries()[name](spark, sf)), name


def test_sums_are_partial(spark, sf):
    sold, bought = workloads.buyer_sets(spark, sf)
    assert "partial_count" in plan(similarity.element_sim(sold, bought).agg(F.count(F.lit(1))))


def test_tables_of_repeated_names_are_not_sent_by_the_size_of_their_files(spark, sf):
    for df in (fixtures.mention_row(spark, sf), fixtures.link(spark, sf), fixtures.catalog(spark, sf), fixtures.member(spark, sf)):
        text = plan(df)
        assert "SortMergeJoin" in text and "BroadcastHashJoin" not in text


def test_bags_of_bigrams_and_tokens_are_not_sent(spark, sf):
    pairs = load(spark, sf, "part").select(F.lit("c").alias("cat"), F.col("p_name").alias("x"), F.col("p_type").alias("y"))
    freq = lexical.token_frequency(pairs, "cat", "x")
    for df in (lexical.dice_pairs(pairs), lexical.weighted_jaccard_pairs(pairs, freq), jaro_winkler_match(pairs.select("x", "y"))):
        physical = plan(df).split("== Physical Plan ==")[1]
        assert physical.count("SortMergeJoin") >= 2


def test_all_pairs_are_not_joined_again(spark):
    names = ["", "a", "ab", "abab", "aaaaaaaabb", "brand#1 large", "large brand#1", "aé漢", None]
    a = spark.createDataFrame([(x,) for x in names], "x string")
    b = spark.createDataFrame([(x and x[1:] + x[:1],) for x in names], "y string")
    out = all_pairs_match(a, b, 0.6)
    above = plan(out).split("== Physical Plan ==")[1].split("NestedLoopJoin" if "NestedLoopJoin" in plan(out) else "CartesianProduct")[0]
    assert "SortMergeJoin" not in above and "HashJoin" not in above
    want = set()
    for x in filter(lambda x: x is not None, names):
        scores = [(-round(jaro_winkler(x, y), 9), y) for (y,) in b.where("y is not null").collect() if round(jaro_winkler(x, y), 9) >= 0.6]
        want |= {(x, min(scores)[1], -min(scores)[0])} if scores else set()
    assert {(r.mention, r.entity, round(r.score, 9)) for r in out.collect()} == want


def test_pairs_that_no_relation_can_save_meet_none(spark, monkeypatch):
    df = spark.sql("select * from values (1, 'k', 'p', 'r'), (2, 'k', 'p', 's'), (3, 'k', 'q', 't') as t(id, k, x, y)")
    relation = spark.sql("select * from values (1, 9), (2, 9), (3, 9) as t(id, other)")
    related, seen = classic._related, []
    monkeypatch.setattr(classic, "_related", lambda pairs, r: seen.append(pairs) or related(pairs, r))
    out = classic.relational_er(df, "id", ["k"], ["x", "y"], relation, 0.3, 0.35)
    assert [(r.a, r.b, round(r.score, 9)) for r in out.collect()] == [(1, 2, 0.65)]
    assert [(r.a, r.b) for r in seen[0].collect()] == [(1, 2)]


def test_things_of_pairs_are_counted_in_their_block(spark, monkeypatch):
    """No join meets a pair after it is made; equal to all pairs by hand, with repeats, unnamed things and small tiles."""
    import numpy as np
    import pyarrow as pa

    people = [(f"p{i}", "k" if i % 5 else "m", i % 2, None if i % 3 else i % 4) for i in range(40)] + [("p1", "k", 0, 3), (None, "k", 1, 1)]
    held = [(f"p{i}", None if (i * j) % 11 == 5 else (i * j) % 7) for i in range(38) for j in range(1, i % 6)] * 2
    df, relation = spark.createDataFrame(people, "id string, k string, x int, y int"), spark.createDataFrame(held, "id string, other int")
    out = classic.relational_er(df, "id", ["k"], ["x", "y"], relation, 0.3, 0.36)
    assert "Join" not in plan(out).split("FlatMapGroupsInArrow")[0]
    of, want = {}, []
    for i, o in held:
        of.setdefault(i, set()).add(o)
    for a, k, x, y in people:
        for b, l, x2, y2 in people:
            if a is not None and b is not None and a < b and k == l:
                one, two = of.get(a, set()), of.get(b, set())
                both = len((one & two) - {None})
                every = len(one) + len(two) - both
                score = 0.7 * ((x == x2) + (y == y2)) / 2 + 0.3 * (both / every if every else 0)
                want += [(a, b, round(score, 6))] if round(score, 9) >= 0.36 else []
    assert sorted((r.a, r.b, round(r.score, 6)) for r in out.collect()) == sorted(want)
    rows = pa.table({"id": [3, 1, 2, 2], "col0": ["a", "a", None, "b"], "things": pa.array([[1, 2], [2, 3, 4], None, [4]], pa.list_(pa.int64())), "n": [2, 3, None, 2]})
    for size in (1, 5, 4_000_000):
        monkeypatch.setattr(classic, "TILE", size)
        x = classic._Block(rows)
        got = [np.concatenate(z) for z in zip(*[(later, attr, *x.shared(lo, hi)) for lo, hi, later, attr in x.tiles()])]
        assert x.ids.to_pylist() == [1, 2, 2, 3] and got[0].astype(int).tolist() == [[0, 1, 1, 1], [0, 0, 0, 1], [0, 0, 0, 1], [0, 0, 0, 0]]
        assert got[2][0].tolist() == [3, 0, 1, 1] and got[3][0].tolist() == [3, 3, 4, 4] and got[1][0].tolist() == [1, 0, 0, 1]


def test_cut_reports_build_the_graph_once(spark, sf, monkeypatch):
    from taxalign.queries import graphs

    edges, bags = workloads.six(spark)
    built = []
    monkeypatch.setattr(workloads, "graph", lambda *a, **k: built.append(1) or edges)
    monkeypatch.setattr(workloads, "bags", lambda *a: bags)
    clean = bags.where("bag_id = '1'")
    monkeypatch.setattr(workloads, "curated_bag", lambda *a: clean)
    monkeypatch.setattr(workloads, "order_bags", lambda *a: bags.where("bag_id = '2'"))
    got = {r.method: r.cost for r in graphs.cut_report(spark, sf).collect()}
    assert len(got) == 3 and got["greedy"] == 1.9 and len(built) == 1
    assert graphs.cut_reinsertable(spark, sf).count() == 0 and len(built) == 2


def test_evidence_is_counted_source_by_source(spark, sf):
    """What is returned reads counts: no plan holds the joins of all sources."""
    text = plan(queries()["evidence_counts"](spark, sf))
    assert "Join" not in text and "lineitem" not in text


def test_tables_are_staged_one_after_another(spark):
    """A table is made when the one before it is written."""
    seen = []

    def tables():
        for k in range(3):
            seen.append(k)
            yield spark.range(k + 1).select((F.col("id") + 10 * k).alias("x"))

    out = stage_each(tables())
    assert seen == [0, 1, 2] and "Range" not in plan(out)
    assert sorted(r["x"] for r in out.collect()) == [0, 10, 11, 20, 21, 22]


def test_the_graph_reads_staged_claims(spark, sf):
    """Sources are joined once each and one after another, though the graph reads claims twice."""
    text = plan(workloads.all_claims(spark, sf))
    assert "Join" not in text and "lineitem" not in text


def test_markov_mapping_builds_its_graph_once(spark, sf, monkeypatch):
    """Counting, components and clustering all read edges: they get a staged table, not the plan of the graph."""
    from taxalign.baselines import markov

    seen, cluster = [], markov.markov_cluster
    monkeypatch.setattr(markov, "markov_cluster", lambda edges, *more: seen.append(plan(edges)) or cluster(edges, *more))
    monkeypatch.setattr(workloads, "graph", lambda s, d: s.range(3).selectExpr("concat('c|', id) as u", "concat('m|', id) as v", "0.5D as w"))
    queries()["markov_mapping"](spark, sf)
    assert len(seen) == 1 and "Range" not in seen[0] and "Join" not in seen[0]


def test_a_comparison_is_one_short_plan(spark, sf, monkeypatch):
    """Rows of a comparison are measured together, as each alone would be: its plan does not grow by category and method."""
    table = lambda rows, cols: spark.sql("select * from values " + ", ".join(map(str, rows)) + f" as t({cols})")
    ents = table([("e1", "a"), ("e2", "a"), ("e3", "b"), ("e4", "c")], "ent, type")
    gold = table([("m1", "e1"), ("m2", "e1"), ("m3", "e2"), ("m4", "e3"), ("m5", "e4")], "mention, entity")
    scored = table([("m1", "e1", 0.5), ("m1", "e1", 0.5), ("m3", "e1", 0.04), ("m4", "e3", 0.2), ("m5", "e4", 0.9)], "mention, entity, score")
    scored = scored.withColumn("score", F.col("score").cast("double"))
    clusters = table([("a", "m1", "e1"), ("b", "m2", "e1"), ("b", "m4", "e3")], "category, mention, entity")
    none = lambda *a, **k: scored.limit(0)
    for name in ("graph", "bags", "link_claims", "sense_claims", "candidates"):
        monkeypatch.setattr(workloads, name, lambda *a, **k: spark.range(1).selectExpr("'x' as x", "'y' as y"))
    for name in ("monte_carlo_cut", "greedy_cut"):
        monkeypatch.setattr(workloads, name, lambda *a, **k: spark.range(1))
    monkeypatch.setattr(workloads, "solved_mapping", lambda *a, **k: scored)
    monkeypatch.setattr(workloads, "strongest_evidence", none)
    monkeypatch.setattr(workloads, "jaro_winkler_match", none)
    monkeypatch.setattr(workloads, "markov_by_category", lambda *a, **k: clusters)
    monkeypatch.setattr(fixtures, "gold", lambda *a: gold)
    monkeypatch.setattr(fixtures, "curated_entity", lambda *a: ents)
    out = workloads.comparison(spark, sf, "type", ["a", "b", "d"])
    assert out.columns == ["pair", "method", "theta", "precision", "recall", "size"]
    got = {(r["pair"], r["method"], r["theta"]): (r["precision"], r["recall"], r["size"]) for r in out.collect()}
    assert len(got) == 27
    assert got["a", "B1 strongest evidence", None] == (None, 0.0, 0) and got["d", "B3 Markov clustering", None] == (None, None, 0)
    assert got["a", "B3 Markov clustering", None] == (1.0, 0.333333, 1) and got["b", "B3 Markov clustering", None] == (1.0, 1.0, 1)
    assert got["a", "greedy cut and walk", 0.0] == (0.5, 0.333333, 2) and got["a", "Monte Carlo cut and walk", 0.05] == (1.0, 0.333333, 1)
    assert got["b", "Monte Carlo cut and walk", 0.1] == (1.0, 1.0, 1)
    text = out._jdf.queryExecution().executedPlan().toString()
    assert text.count("Join") < 60


def test_reports_of_methods_are_staged_one_by_one(spark, sf, monkeypatch):
    """No plan holds the cuts, walks and clusterings of several methods."""
    table = lambda s, d: s.sql("select * from values ('c|a', 'm|x', 0.9D), ('c|b', 'm|y', 0.8D), ('c|b', 'm|x', 0.2D) as t(u, v, w)")
    monkeypatch.setattr(workloads, "graph", table)
    monkeypatch.setattr(workloads, "candidates", lambda s, d: s.sql("select 'x' as x, 'a' as y"))
    for name in ("bag_ablation", "entity_listing_methods"):
        text = plan(queries()[name](spark, sf))
        assert "Join" not in text and "FlatMapCoGroups" not in text, name
