"""Smaller pieces: names, rules, refinement, sources, measures, degenerate input."""

import random

import pytest
from pyspark.sql import functions as F

from taxalign import fixtures, session, sources, workloads
from taxalign.baselines.classic import collective_er
from taxalign.baselines.markov import clusters_to_mapping
from taxalign.baselines.jaro_winkler import jaro_winkler, jaro_winkler_match
from taxalign.category import invindex, match, refine, similarity
from taxalign.evidence import lexical, negative
from taxalign.measure import accuracy
from taxalign.session import stage
from taxalign.text import norm, tokens


def test_names(spark):
    row = spark.range(1).select(norm(F.lit("  The  H.W.-Bush, #1! ")).alias("n"), tokens(F.lit("a b a")).alias("t"), tokens(F.lit(None).cast("string")).alias("e")).first()
    assert (row.n, row.t, row.e) == ("the h w bush #1", ["a", "b"], [])


def test_sources(spark, tmp_path):
    rows = sources.in_memory(spark, [("a", 1), ("b", 2)], "k string, n long")
    sources.save(rows, str(tmp_path / "p"), by=["k"], sort=["n"])
    assert sources.read(spark, str(tmp_path / "p")).where("k = 'a'").count() == 1
    sources.save(rows, str(tmp_path / "c"), "csv")
    assert sources.read(spark, str(tmp_path / "c"), "csv", "k string, n long").count() == 2
    sources.save(rows, str(tmp_path / "j"), "json")
    assert sources.read(spark, str(tmp_path / "j"), "json", "k string, n long").agg(F.sum("n")).first()[0] == 3
    with pytest.raises(ValueError):
        sources.read(spark, str(tmp_path / "c"), "csv")
    with pytest.raises(ValueError):
        sources.read(spark, "x", "orc")


def test_hierarchy_rules(spark):
    isa = spark.createDataFrame([("s", "novel", "book", 1.0), ("s", "book", "thing", 1.0), ("s", "city", "place", 1.0)], "side string, child_cat string, parent_cat string, p double")
    got = {(r.descendant, r.ancestor, r.depth) for r in match.closure(isa).collect()}
    assert got == {("novel", "book", 1), ("book", "thing", 1), ("city", "place", 1), ("novel", "thing", 2)}
    pairs = spark.createDataFrame([("novel", "city"), ("novel", "book"), ("city", "city")], "c1 string, c2 string")
    deny = spark.createDataFrame([("thing", "place")], "a1 string, a2 string")
    allow = spark.createDataFrame([("novel", "city")], "a1 string, a2 string")
    assert match.apply_rules(pairs, isa, deny).count() == 2
    assert match.apply_rules(pairs, isa, deny, allow).count() == 3


def test_refinement_ends(spark):
    curated = spark.createDataFrame([("C", "x"), ("C", "y")], "cat_id string, ent_id string")
    harvested = spark.createDataFrame([("H", "mx"), ("H", "y"), ("J", "z")], "cat_id string, ent_id string")
    mapping = spark.createDataFrame([("mx", "x", 1.0), ("z", "x", 1.0)], "mention string, entity string, score double")
    pairs = spark.createDataFrame([("C", "H", 1, 0.3, 0.5, 0.4), ("C", "J", 0, 0.0, 0.0, 0.0)], "c1 string, c2 string, ovl long, fe double, fa double, sim double")
    kept, left, rounds = refine.refine(curated, harvested, mapping, pairs, 0.2)
    assert [(r.c1, r.c2, r.ovl) for r in kept.collect()] == [("C", "H", 2)] and [r.mention for r in left.collect()] == ["mx"] and rounds <= 3


def test_clusters_to_mapping_draws_one(spark):
    label = spark.createDataFrame([("c|a", "1"), ("c|b", "1"), ("m|x", "1"), ("m|y", "2")], "node string, comp string")
    rows = clusters_to_mapping(label).collect()
    assert len(rows) == 1 and rows[0].mention == "x" and rows[0].entity in ("a", "b")
    assert rows == clusters_to_mapping(label).collect()


def test_collective_uses_resolved_neighbours(spark):
    people = spark.createDataFrame([(1, "k", "p", "q"), (2, "k", "p", "z"), (3, "l", "m", "n"), (4, "l", "m", "n")], "id long, blk string, a string, b string")
    relation = spark.createDataFrame([(1, 3), (2, 4)], "id long, other long")
    first = {r.id: r.comp for r in collective_er(people, "id", ["blk"], ["a", "b"], relation, 0.5, 0.5, rounds=1).collect()}
    later = {r.id: r.comp for r in collective_er(people, "id", ["blk"], ["a", "b"], relation, 0.5, 0.5, rounds=3).collect()}
    assert first[1] != first[2] and first[3] == first[4]
    assert later[1] == later[2] and later[3] == later[4]


def test_related_parts_decide_the_collective_query(spark, tmp_path):
    """Parts 1 and 2, and 4 and 5, agree in half their attributes; only 1 and 2 share an order's part."""
    from taxalign.queries import graphs

    parts = "(1, 'b', 't', 'n', 1), (2, 'b', 't', 'n', 2), (3, 'c', 't', 'n', 1), (4, 'd', 't', 'n', 1), (5, 'd', 't', 'n', 2), (6, 'e', 't', 'n', 1), (7, 'f', 't', 'n', 1)"
    spark.sql(f"select * from values {parts} as t(p_partkey, p_brand, p_type, p_name, p_size)").write.parquet(f"{tmp_path}/part.parquet")
    lines = "(1, 1), (1, 3), (2, 2), (2, 3), (3, 4), (3, 6), (4, 5), (4, 7)"
    spark.sql(f"select * from values {lines} as t(l_orderkey, l_partkey)").write.parquet(f"{tmp_path}/lineitem.parquet")
    got = {r.id: r.comp for r in graphs.collective_er(spark, str(tmp_path)).collect()}
    assert got == {1: 1, 2: 1, 3: 3, 4: 4, 5: 5, 6: 6, 7: 7}


def test_collective_stages_no_pairs(spark, monkeypatch):
    """30 equal people are 435 pairs; 29 links join them, and nothing staged holds more rows than people."""
    from taxalign.baselines import classic

    people = spark.range(30).selectExpr("id", "'k' as blk", "'p' as a", "'q' as b")
    relation = spark.range(30).selectExpr("id", "id + 100 as other")
    seen, stage = [], classic.stage
    monkeypatch.setattr(classic, "stage", lambda *x: seen.append(stage(*x)) or seen[-1])
    assert {r.comp for r in collective_er(people, "id", ["blk"], ["a", "b"], relation, 0.5, 0.5).collect()} == {0}
    assert max(x.count() for x in seen) == 30


def test_measures_of_nothing(spark):
    none = spark.createDataFrame([], "mention string, entity string")
    row = accuracy.precision_recall(none, none).first()
    assert row.precision is None and row.recall is None and row.size == 0
    full = accuracy.sample_gold(spark.createDataFrame([("a",), ("b",), ("a",)], "entity string"))
    assert full.count() == 2


def test_bags_of_one_and_blank_names(spark):
    rows = spark.createDataFrame([(1, "a"), (1, ""), (1, None), (2, "b"), (2, "c"), (2, "c")], "g long, i string")
    assert sorted(r.node for r in negative.group_bags(rows, "g", "i").collect()) == ["b", "c"]


def test_entry_module(spark, sf):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert e.entry(spark).limit(1).count() == 1


def test_matched_categories_are_the_finest_ones(spark, sf):
    got = workloads.category_pairs(spark, sf).select("c1", "c2", "dot", "t").collect()
    assert got and all(r.c1 == r.c2 and r.dot > r.t for r in got)
    assert len(got) == fixtures.leaf_member(spark, sf, "curated").select("cat_id").distinct().count()


def test_prefix_joins_lose_no_pair(spark, sf):
    """Both lexical joins against all pairs of every category, at several thresholds."""
    forms, ents = workloads.sides(spark, sf)
    freq = stage(workloads.frequency(forms, ents))
    every = stage(forms.withColumnRenamed("name", "x").join(ents.withColumnRenamed("name", "y"), "cat"))
    weighted = stage(lexical.weighted_jaccard_pairs(every, freq))
    dice = stage(lexical.dice_pairs(every.select("x", "y").distinct()))
    for least in (0.3, 0.6, 0.9):
        want = weighted.where(F.round("score", 9) >= least).count()
        got = lexical.weighted_jaccard_join(forms, ents, freq, least)
        assert want > 0 and got.count() == want and got.join(weighted, ["cat", "x", "y"], "left_anti").count() == 0
        assert lexical.dice_join(forms, ents, least).count() == dice.where(F.round("score", 9) >= least).count()
    assert lexical.weighted_prefix_pairs(forms, ents, freq, 0.6).count() < every.count()


def test_index_lists_are_cut_without_loss(spark):
    rng = random.Random(7)
    rows = [(f"c{c}", f"a{a}", rng.random() ** 3) for c in range(40) for a in rng.sample(range(30), 8)]
    v = spark.createDataFrame(rows, "cat_id string, attr string, f double")
    index = stage(invindex.build_index(v))
    naive = stage(similarity.attr_cosine(v, v))
    for t in (0.2, 0.5, 0.8):
        assert invindex.lookup(v, index, t).count() == naive.where(F.round("fa", 9) >= t).count()
        read = invindex.postings_read(v, index, t).agg(F.sum("read").alias("r"), F.sum("all").alias("a")).first()
        assert read.r < read.a


def test_string_similarity_filter_loses_no_pair(spark):
    rng = random.Random(8)
    names = ["".join(rng.choice("abcd e") for _ in range(rng.randint(0, 9))) for _ in range(60)]
    names += [n[:-1] + "x" for n in names[:20]] + ["", "a"]
    pairs = spark.createDataFrame([(x, y) for x in set(names) for y in set(names)], "x string, y string")
    for delta in (0.7, 0.9):
        want = {}
        for x in set(names):
            best = min(((-round(jaro_winkler(x, y), 9), y) for y in set(names) if round(jaro_winkler(x, y), 9) >= delta), default=None)
            if best:
                want[x] = best[1]
        assert {r.mention: r.entity for r in jaro_winkler_match(pairs, delta).collect()} == want


def test_shared_folder_is_required_off_one_machine():
    class Context:
        master = "yarn"

        class _jsc:
            @staticmethod
            def sc():
                return Context

        @staticmethod
        def getCheckpointDir():
            return Context

        @staticmethod
        def isDefined():
            return False

    class Session:
        sparkContext = Context

        class conf:
            @staticmethod
            def get(_, default):
                return default

    with pytest.raises(RuntimeError, match="share no folder"):
        session.shared_dir(Session)


def test_staging_lets_a_grown_driver_heap_collect(spark, monkeypatch):
    import gc

    heap = spark.sparkContext._jvm.java.lang.Runtime.getRuntime()
    used = lambda: heap.totalMemory() - heap.freeMemory()
    gateway = spark.sparkContext._gateway
    monkeypatch.setattr(session, "TIDY", 1.0)
    assert not session.tidy(spark)  # nothing to do in a heap within its part
    monkeypatch.setattr(session, "TIDY", 0.0)
    garbage = gateway.new_array(gateway.jvm.byte, 200 << 20)
    del garbage
    gc.collect()
    before = used()
    stage(spark.range(1))
    assert used() < before - (100 << 20)
