from pyspark.sql import functions as F

from taxalign.llm import urls
from taxalign.llm.queries import OP8, op8_url_filters
from tests.conftest import same_rows

SCHEMA = "page_id long, url string, html string, host string"


def test_query_equals_sql(spark, sf, duck):
    same_rows(op8_url_filters(spark, sf), duck, OP8)


def test_parts_and_rules(spark):
    cases = [
        ("http://A.Example.NET/en/1?x#y", "a.example.net", "/en/1", "example.net/en/", "allow"),
        ("https://example.net/fr/", "example.net", "/fr/", "net/", "block"),
        ("http://x.net", "x.net", "", None, "allow"),
        ("http://foonet/", "foonet", "/", None, "allow"),
        ("ftp://sub.example.com/de/a/b", "sub.example.com", "/de/a/b", "example.com/de/", "block"),
        ("http://q.org/fr/1#a?b", "q.org", "/fr/1", "org/fr/", "allow"),
        ("http://q.org?fr/", "q.org", "", None, "allow"),
        ("x://a.net/b://c.org/fr/", "a.net", "/b://c.org/fr/", "net/", "block"),
        ("no url", "", "", None, "allow"),
        ("", "", "", None, "allow"),
        (None, "", "", None, "allow"),
        ("://", "", "", None, "allow"),
    ]
    df = spark.createDataFrame([(i, c[0], None, "clash") for i, c in enumerate(cases)], SCHEMA)
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urls.judge(df).collect()}
    assert got == {i: c[1:] for i, c in enumerate(cases)}


def test_templates_learn_from_labels(spark):
    rows = [(i, f"http://h.test/spam/{i}/x", 1 if i < 30 else None) for i in range(40)]
    rows += [(100 + i, f"http://h.test/news/{i}/x", 0 if i < 30 else None) for i in range(40)]
    df = spark.createDataFrame(rows, "page_id long, url string, bad int")
    got = {r.page_id: r for r in urls.judge(df, label="bad").collect()}
    assert got[35].template == "/spam/*/x" and got[35].verdict == "block" and got[135].verdict == "allow"


def test_alike_branches_are_merged(spark):
    rows = [(i, f"http://h.test/{'abc'[i % 3]}/p", i // 3 % 2) for i in range(60)]
    got = urls.judge(spark.createDataFrame(rows, "page_id long, url string, bad int"), label="bad")
    assert {r.template for r in got.select("template").distinct().collect()} == {"/+/p"}


def test_repeats_and_empty(spark):
    df = spark.createDataFrame([(1, "http://a/b", None, None), (1, "http://a/b", None, None), (None, "http://a/" + "x/" * 3000, None, None)], SCHEMA)
    assert urls.judge(df).count() == 3
    assert urls.judge(df.limit(0)).count() == 0
    assert urls.judge(df).where(F.col("page_id").isNull()).first().verdict == "allow"


def test_unlabelled_branches_are_not_merged_with_labelled_ones(spark):
    """Only /de/ has a rule; its siblings have no labels and stay allowed."""
    rows = [(i, f"http://example.com/{('de', 'en', 'it')[i % 3]}/{i}") for i in range(30)]
    got = {r.page_id: r for r in urls.judge(spark.createDataFrame(rows, "page_id long, url string")).collect()}
    assert {r.template for r in got.values()} == {"/de/*", "/en/*", "/it/*"}
    assert all(got[i].verdict == ("block" if i % 3 == 0 else "allow") for i in got)


def test_a_spam_host_is_learned_from_its_name(spark):
    rows = [(i, f"http://www.casino-win.test/a/{i}") for i in range(40)] + [(100 + i, f"http://casinos.test/a/{i}") for i in range(40)]
    got = {r.page_id: r for r in urls.judge(spark.createDataFrame(rows, "page_id long, url string")).collect()}
    assert got[3].rule is None and got[3].verdict == "block" and got[103].verdict == "allow"


def test_one_bad_page_does_not_reject_a_template(spark):
    rows = [(i, f"http://h.test/a/{i}", 1 if i == 0 else None) for i in range(50)] + [(60 + i, f"http://g.test/b/{i}", 0) for i in range(9)]
    got = urls.judge(spark.createDataFrame(rows, "page_id long, url string, bad int"), label="bad")
    assert got.where("verdict = 'block'").count() == 0


def test_odd_branch_among_many_keeps_its_name(spark):
    rows = [(100 * k + i, f"http://h.test/slug{'abcdefghijklmnopqrst'[k]}/p", int(k == 3)) for k in range(20) for i in range(10)]
    got = urls.judge(spark.createDataFrame(rows, "page_id long, url string, bad int"), label="bad")
    assert {r.template for r in got.select("template").distinct().collect()} == {"/*/p", "/slugd/p"}
