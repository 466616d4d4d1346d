import random

from pyspark.sql import functions as F

from taxalign.llm import decontaminate as D
from taxalign.llm.queries import OP10, op10_decontamination
from tests.conftest import same_rows

ITEM = "one two three four five six seven eight nine ten eleven twelve"


def bench(spark, *texts):
    return spark.createDataFrame(list(enumerate(texts)), "item_id long, text string")


def test_query_equals_sql(spark, sf, duck):
    same_rows(op10_decontamination(spark, sf), duck, OP10)


def docs_of(spark, *texts):
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")


def test_windows(spark):
    docs = docs_of(spark, f"x {ITEM.upper()}, y", "one two three four five six seven eight nine", "short thing", "a short, thing b", None, "", "two three four five six seven eight nine ten eleven")
    b = bench(spark, ITEM, "Short thing!", "", None, ITEM)
    got = {r.doc_id: r for r in D.contamination(docs, b).collect()}
    assert (got[0].n_words, got[0].n_hit, got[0].items) == (14, 12, [0, 4])
    assert got[1].n_hit == 0 and got[2].items == [1] and got[3].n_hit == 2
    assert got[4].n_words == got[5].n_words == 0 and got[6].n_hit == 10
    assert [got[d].longest for d in (0, 1, 2, 3, 6)] == [12, 0, 2, 2, 10]
    few = D.contamination(docs, b, part=20, shard=10)  # several parts, one document a shard
    assert {r.doc_id: (r.n_words, r.n_hit, r.items, r.longest) for r in few.collect()} == {d: (r.n_words, r.n_hit, r.items, r.longest) for d, r in got.items()}


def test_longest_matches(spark):
    docs = docs_of(spark, f"zero {ITEM} zero", "eleven twelve " + ITEM[:-7])
    rows = {tuple(r) for r in D.longest_matches(docs, bench(spark, ITEM)).collect()}
    assert rows == {(0, 0, 1, 0, 12), (1, 0, 2, 0, 11)}


def test_matches_equal_brute_force(spark):
    rng = random.Random(3)
    for alphabet in ("ab", "abcdefghijklmnop"):
        items = [[rng.choice(alphabet) for _ in range(rng.randint(0, 30))] for _ in range(6)]
        docs = [[rng.choice(alphabet) for _ in range(rng.randint(0, 60))] + rng.choice(items)[2:] for _ in range(12)]
        want = set()
        for d, doc in enumerate(docs):
            for t, item in enumerate(items):
                for i in range(len(doc)):
                    for j in range(len(item)):
                        n = 0
                        while i + n < len(doc) and j + n < len(item) and doc[i + n] == item[j + n]:
                            n += 1
                        if n >= min(4, len(item)) and not (i and j and doc[i - 1] == item[j - 1]):
                            want.add((d, t, i, j, n))
        text = lambda rows: [" ".join(r) for r in rows]
        got = D.longest_matches(docs_of(spark, *text(docs)), bench(spark, *text(items)), window=4, shard=100)
        assert {tuple(r) for r in got.collect()} == want


def test_decontaminate_keeps_the_rest(spark, odd, none):
    b = bench(spark, "quick brown fox jumps over the lazy dog and runs")
    odd = odd.withColumns({"bad_key": F.lit(1), "own_key": F.lit(2), "row": F.lit(3)})  # names used inside
    left = D.decontaminate(odd, b)
    assert left.columns == odd.columns and left.count() == odd.count() - 2
    assert D.decontaminate(odd, b.limit(0)).count() == odd.count()
    assert D.decontaminate(none, b).count() == 0
    assert len(D.digest(odd, b).collect()) == odd.count()


def test_decontaminate_shuffles_no_text(spark, odd):
    left = D.decontaminate(odd, bench(spark, ITEM))
    assert "Exchange" not in left._jdf.queryExecution().executedPlan().toString()


def test_decontaminate_in_parts(spark, odd, monkeypatch):
    b = bench(spark, "quick brown fox jumps over the lazy dog and runs", ITEM, "ein zwei drei", None)
    once = {(r.doc_id, r.text) for r in D.decontaminate(odd, b).collect()}
    monkeypatch.setattr(D, "MAX_PART", 40)
    assert len(D._items(b, 40)) > 1 and {(r.doc_id, r.text) for r in D.decontaminate(odd, b).collect()} == once
    hits = D.contamination(odd, b).where("n_hit > 0").select("doc_id").distinct().collect()
    assert {r.doc_id for r in hits} == {1, 2, 8} and once == {(r.doc_id, r.text) for r in odd.collect() if r.doc_id not in (1, 2, 8)}
