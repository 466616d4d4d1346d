import random

import pytest

from taxalign.llm import ngram_join as J
from tests.llm.brute import jaccard_classes


def found(df):
    return {r.doc_id: (r.class_id, r.n_links) for r in J.digest(df).collect()}


def test_query_equals_brute_force(docs, texts):
    assert found(docs) == jaccard_classes(texts)


@pytest.mark.parametrize("side,size", [(3, 4000), (2, 1)])
def test_small_blocks_give_the_same(spark, monkeypatch, side, size):
    rng = random.Random(5)
    base = [f"w{rng.randint(0, 500)}" for _ in range(120)]
    rows = []
    for i in range(40):
        words = list(base)
        for _ in range(rng.randint(0, 3)):
            words[rng.randrange(len(words))] = f"x{rng.randint(0, 10**6)}"
        rows.append((i, " ".join(words)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = jaccard_classes(dict(rows))
    assert found(df) == want
    monkeypatch.setattr(J, "SIDE", side)
    monkeypatch.setattr(J, "SIDE_BYTES", size)
    assert found(df) == want


def test_odd_rows(odd, none):
    rows = J.digest(odd).collect()
    assert len(rows) == odd.count()
    got = {r.doc_id: (r.class_id, r.n_links, r.n_copies) for r in rows}
    assert got[1] == (1, 1, 2) and got[2] == (1, 1, 2)
    assert got[8] == (8, 1, 2) and got[None] == (None, 0, 1)
    assert got[3] == (3, 0, 1) and got[4] == (4, 0, 1) and got[7] == (7, 0, 1)
    assert J.digest(none).count() == 0


def test_keep_one(odd, none):
    left = J.keep_one(odd)
    assert left.columns == odd.columns
    assert sorted(r.doc_id or -1 for r in left.collect()) == [-1, 1, 3, 4, 5, 6, 7, 8, 9]
    assert J.keep_one(none).count() == 0


def test_keep_one_judges_rows_by_their_own_text(spark):
    a, b = " ".join(f"a{i}" for i in range(20)), " ".join(f"b{i}" for i in range(20))
    shape = "doc_id long, text string, gone string, own_id int, own_key int, class_id int"
    rows = lambda *x: spark.createDataFrame([(d, t, "g", 1, 2, 3) for d, t in x], shape)
    left = J.keep_one(rows((3, a), (5, a), (5, b)))
    assert left.columns == ["doc_id", "text", "gone", "own_id", "own_key", "class_id"]
    assert sorted((r.doc_id, r.text, r.gone) for r in left.collect()) == [(3, a, "g"), (5, b, "g")]
    assert sorted((r.doc_id, r.text) for r in J.keep_one(rows((5, a), (5, b), (5, b))).collect()) == [(5, a), (5, b)]


def test_bands_meet_the_recall():
    assert 1 - (1 - 0.8**J.ROWS) ** J.bands_for() >= J.RECALL > 1 - (1 - 0.8**J.ROWS) ** (J.bands_for() - 1)


def test_case_and_punctuation_do_not_count(spark):
    df = spark.createDataFrame([(1, "One two, three four five six!"), (2, "one TWO three; four five six")], "doc_id long, text string")
    assert found(df) == {1: (1, 1), 2: (1, 1)}
