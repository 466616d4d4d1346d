import numpy as np
import pytest

from taxalign.llm import pii
from taxalign.llm.queries import op5_pii
from tests.llm.brute import base_spans, spans_digest

TEXTS = [
    "write to a.b@mail.example.com, or a@b.c%x@d.e now; a@b. @c.d x@y",
    "ips 10.0.0.1 256.1.1.1 1.2.3.4.5.6.7.8 001.002.003.255 1.2.3 999.999.999.999",
    "card 4111 1111 1111 1111, 4111-1111-1111-1112, 4994776354131554 and 12345678901234567890123",
    "call +1 (279) 555-0024 or +44 20 7946 0958. or +12 or ++1234567890 +1-----2 +123456789012345678",
    "😀 é +1 (279) 555-0024 日本 a@b.co",
    "1" * 5000 + " " + "a" * 5000 + " a." * 2000 + "x@y" + ".z" * 3000,
    "",
    None,
    "0" * 16 + " 0.0.0.0 " + "@" * 50 + "+" * 50,
]


def test_base_spans(spark):
    df = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")
    for r in pii.digest(df).collect():
        want = base_spans(TEXTS[r.doc_id])
        assert r.base_sha256 == spans_digest(want), r.doc_id
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(k == x for k, _, _ in want) for x in ("email", "ip", "card", "phone")]
        own = [s for s in r.spans.split(",") if s.split(":")[0] in ("email", "ip", "card", "phone")]
        assert own == [f"{k}:{s}:{e}" for k, s, e in want]


def test_query_equals_brute_force(spark, sf, texts):
    for r in op5_pii(spark, sf).collect():
        assert r.base_sha256 == spans_digest(base_spans(texts[r.doc_id]))


def test_many_matches(spark):
    text = " ".join(f"u{i}@h.example.com" for i in range(1500))
    row = pii.digest(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert row.n_email == 1500 and row.base_sha256 == spans_digest(base_spans(text))


def test_trees_on_held_out_rows(spark):
    """Accuracy on generated rows that the fit has not seen."""
    trees, (slope, shift), limits = pii.model(spark)
    df = pii._proposed(pii.training_texts(spark, 5000).where("id >= 3000"))
    from pyspark.sql import functions as F

    every = F.concat(*[F.col(f"p_{n}") for n in pii.PROPOSALS])
    rows = df.select("kind", "label", F.explode(every).alias("c")).where("c.kind = kind + 4").select("kind", "label", "c.f").collect()
    x, y, kind = np.array([r.f for r in rows]), np.array([r.label for r in rows]), np.array([r.kind for r in rows])
    p = 1 / (1 + np.exp(-(slope * trees.margin(x) + shift)))
    chosen = p >= np.array(limits)[kind]
    assert y[chosen].mean() > 0.95 and chosen[y == 1].mean() > 0.9
    # the SQL form of the trees gives the same margins
    one = spark.createDataFrame([(r.f,) for r in rows[:200]], "f array<double>").select(trees.column(F.col("f")).alias("m")).collect()
    assert [r.m for r in one] == pytest.approx(list(trees.margin(x[:200])))


def test_secrets_are_added_and_hashes_in_prose_are_not(spark):
    rows = [(1, 'set token = "49ab8b03847754d938118ecf003181de2dc09b88" here'), (2, "commit of 49ab8b03847754d938118ecf003181de2dc09b88 went in"), (3, "an internationalisation_of_words stays")]
    got = {r.doc_id: r.spans for r in pii.digest(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1].startswith("secret:13:53") and got[2] == "" and got[3] == ""


def test_redaction(spark, odd, none):
    df = spark.createDataFrame([(1, "mail a@b.co now", 15, "k"), (2, None, None, "k"), (3, "+1 (279) 555-0024", 17, "k")], "doc_id long, text string, n_chars long, spans string")
    got = {r.doc_id: (r.text, r.n_chars) for r in pii.redact(df).collect()}
    assert got == {1: ("mail <email> now", 16), 2: (None, None), 3: ("<phone>", 7)}
    assert {r.spans for r in pii.redact(df).collect()} == {"k"} and pii.redact(df).columns == df.columns
    assert pii.detect(df).columns == ["doc_id", "text", "n_chars", "spans"] and pii.detect(df).where("doc_id = 1").first().spans[0].s == 5
    clash = odd.withColumnsRenamed({"shard": "fold"}).withColumn("clean", odd.lang).withColumn("row", odd.lang).withColumn("base", odd.lang)
    assert [r.fold for r in pii.redact(clash).collect()] == [r.shard for r in odd.collect()] and pii.redact(clash).columns == clash.columns
    assert pii.redact(odd).columns == odd.columns and pii.redact(odd).count() == odd.count()
    assert pii.redact(none).count() == 0 and pii.digest(none).count() == 0


def test_stays_native(spark, sf):
    text = op5_pii(spark, sf)._jdf.queryExecution().toString()
    assert "Python" not in text and "Arrow" not in text
