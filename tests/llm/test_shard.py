import zlib

from taxalign.llm import shard
from taxalign.llm.queries import OP9, op9_sharding
from tests.conftest import same_rows


def test_query_equals_sql(spark, sf, duck):
    same_rows(op9_sharding(spark, sf), duck, OP9)


def test_balance_and_slots(docs, texts):
    rows = shard.shard(docs, partitions=5).collect()
    total = sum(r.size for r in rows)
    most = max(r.size for r in rows)
    by = {}
    for r in rows:
        assert r.size == len((texts[r.doc_id] or "").encode()) + 1 and r.text_crc32 == zlib.crc32((texts[r.doc_id] or "").encode())
        by.setdefault(r.shard, []).append(r)
    assert sorted(by) == list(range(8))
    edge = []
    for s in range(8):
        own = sorted(by[s], key=lambda r: r.slot)
        assert [r.slot for r in own] == list(range(len(own)))
        assert abs(sum(r.size for r in own) - total / 8) <= most
        assert [r.doc_id for r in own] == sorted(r.doc_id for r in own)
        edge.append((own[0].doc_id, own[-1].doc_id))
    assert all(a[1] < b[0] for a, b in zip(edge, edge[1:], strict=False))


def test_odd_rows(spark, odd, none):
    rows = shard.digest(odd).collect()
    assert len(rows) == odd.count() and {r.law for r in rows} == {"bytes"}
    assert {r.size for r in rows if r.doc_id == 3} == {1}
    assert shard.digest(none).count() == 0
    one = spark.createDataFrame([(5, "x")] * 20, "doc_id long, text string")
    slots = sorted((r.shard, r.slot) for r in shard.digest(one).collect())
    assert len(set(slots)) == 20 and {s for s, _ in slots} == set(range(8))


def test_stays_native(spark, sf):
    text = op9_sharding(spark, sf)._jdf.queryExecution().toString()
    assert "Python" not in text and "Arrow" not in text
