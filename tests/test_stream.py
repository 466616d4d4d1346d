"""Streams against their batch twins."""

import pytest
from pyspark.sql import functions as F

from taxalign.stream import claims as S


@pytest.fixture()
def folder(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet").orderBy("ts", "event_id").limit(300)
    rows = events.collect()
    for k in range(3):
        spark.createDataFrame(rows[k * 100 : (k + 1) * 100], events.schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    return str(tmp_path / "in"), events


def run(stream, name, mode, tmp_path, partitions=2):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"ck_{name}")).trigger(availableNow=True).start()
    assert q.awaitTermination(120)
    return q


def test_running_counts(spark, folder, tmp_path):
    path, events = folder
    run(S.running_counts(S.claim_source(spark, path)), "counts", "complete", tmp_path)
    got = {tuple(r) for r in spark.sql("select * from counts").collect()}
    assert got == {tuple(r) for r in S.running_counts(S.as_claims(events)).collect()}


def test_windows_and_dedup(spark, folder, tmp_path):
    path, events = folder
    run(S.tumbling(S.watermarked(S.claim_source(spark, path)), "1 hour"), "hours", "complete", tmp_path)
    got = {tuple(r) for r in spark.sql("select * from hours").collect()}
    assert got == {tuple(r) for r in S.tumbling(S.as_claims(events), "1 hour").collect()}
    run(S.deduplicated(S.claim_source(spark, path)).select("event_id"), "once", "append", tmp_path)
    assert spark.sql("select count(*) c, count(distinct event_id) d from once").first() == (300, 300)


def test_late_claims_are_dropped(spark, sf, tmp_path):
    path = str(tmp_path / "late")
    row = lambda i, ts: (i, ts, 1, "view", 1.0, '{"k": 1}')
    import datetime as dt

    base = dt.datetime(2024, 1, 5)
    for part in ([row(1, base)], [row(2, base + dt.timedelta(hours=5))], [row(3, base - dt.timedelta(days=3)), row(4, base + dt.timedelta(hours=9))]):
        spark.createDataFrame(part, S.EVENTS).coalesce(1).write.mode("append").parquet(path)
        stream = S.tumbling(S.watermarked(S.claim_source(spark, path, 10)), "1 hour")
        out = str(tmp_path / "out")
        q = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", str(tmp_path / "ck")).outputMode("append").trigger(availableNow=True).start()
        assert q.awaitTermination(120)  # restarts from its checkpoint each time
    starts = {r.start for r in spark.read.parquet(out).collect()}
    assert base in starts and base - dt.timedelta(days=3) not in starts


def test_state_with_expiry(spark, folder, tmp_path):
    path, events = folder
    run(S.counted_with_expiry(S.claim_source(spark, path, 10)), "pairs", "update", tmp_path)
    total = spark.sql("select sum(t) s from (select x, y, max(t) t from pairs group by 1, 2)").first()["s"]
    assert total == 300


def test_recut_touches_only_what_changed(spark):
    from taxalign.graph.solve import greedy_cut

    edges = spark.createDataFrame([("a", "b", 0.9), ("p", "q", 0.9)], "u string, v string, w double")
    bags = spark.createDataFrame([("1", "b", "b"), ("1", "c", "c")], "bag_id string, node string, key string")
    label = spark.createDataFrame([("a", "a"), ("b", "a"), ("p", "old"), ("q", "old")], "node string, comp string")
    changed = spark.createDataFrame([("a", "c", 0.95)], "u string, v string, w double")
    got = {r.node: r.comp for r in S.recut(edges, changed, bags, label, greedy_cut).collect()}
    assert got["p"] == got["q"] == "old" and got["a"] == got["c"] != got["b"]


def test_static_and_interval_joins(spark, folder, tmp_path):
    path, events = folder
    cats = spark.createDataFrame([("u1", "one")], "x string, cat string")
    run(S.with_categories(S.claim_source(spark, path, 10), cats).select("event_id", "cat"), "cats", "append", tmp_path)
    assert spark.sql("select count(*) from cats").first()[0] == 300
    bags = S.claim_source(spark, path, 10).select(F.col("ts").alias("bag_ts"), "x", F.col("event_id").alias("bag_id"))
    joined = S.near_in_time(S.claim_source(spark, path, 10), bags).select("c.event_id", "b.bag_id")
    run(joined, "near", "append", tmp_path)
    assert spark.sql("select count(*) from near where event_id = bag_id").first()[0] == 300
