import pytest

from taxalign import sqlapi


def test_functions_and_views(spark):
    sqlapi.register_functions(spark)
    claims = spark.createDataFrame([("a", "x", 0.5), ("a", "x", 0.5), ("b", "y", 0.2)], "u string, v string, a double")
    sqlapi.register_views(spark, scored=claims)
    for formula in ("noisy_or_agg(a)", "1 - exp(sum(ln(1 - a)))"):
        rows = {r.u: r.w for r in spark.sql(f"select u, {formula} w from scored group by u").collect()}
        assert rows == pytest.approx({"a": 0.75, "b": 0.2})
    one = spark.sql("select count_weight(1) w, count_weight(0) z, jaro_winkler('ab', 'ab') j").first()
    assert (one.w, one.z, one.j) == (0.5, 0.0, 1.0)
    got = spark.sql("select * from extract_claims('Rome, also known as the Eternal City.')").collect()
    assert [(r.x, r.y) for r in got] == [("Rome", "Eternal City")]
