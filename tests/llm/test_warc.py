import gzip
import hashlib

from taxalign.llm import warc
from taxalign.llm.queries import OP7, op7_warc
from tests.conftest import same_rows

SCHEMA = "page_id long, url string, html string, first string"


def test_query_equals_sql(spark, sf, duck):
    same_rows(op7_warc(spark, sf), duck, OP7)


def rows():
    out = [(i, f"http://h{i % 7}.example.org/p/{i}?q={i}", f"<p>{i % 9}</p>" * 50, None) for i in range(60)]
    return [*out, (60, None, None, None), (61, "odd\nurl", "", None), (62, "http://x", "é日\r\n\r\n" * 10, None), (62, "http://x", "é日\r\n\r\n" * 10, None)]


def test_round_trip_and_lookup(spark, tmp_path):
    archives, index, captures = warc.round_trip(spark.createDataFrame(rows(), SCHEMA))
    got = {r.page_id: r for r in captures.collect()}
    assert len(got) == 63 and captures.count() == 64
    assert bytes(got[62].payload).decode() == "é日\r\n\r\n" * 10 and got[60].length == 0
    assert got[9].type == "revisit" and got[9].refers_to == 0 and got[61].refers_to == 60 and got[0].type == "response"
    assert {r.refers_to for r in captures.where("page_id = 62").collect()} == {None}
    hit = warc.lookup(spark, archives, index, ["http://h3.example.org/p/3?q=3", "https://h4.EXAMPLE.org/p/4?q=4#x", "http://none/"]).collect()
    assert sorted(r.page_id for r in hit) == [3, 4]
    files = warc.export(archives, str(tmp_path))
    text = b"".join(gzip.open(f).read() for f in files)
    assert text.count(b"WARC/1.1\r\n") == 64


def test_index_blocks_are_sorted_and_found(spark):
    archives = warc.write(spark.createDataFrame(rows(), SCHEMA))
    index = warc.build_index(archives, lines_per_block=5)
    keys = [x[0] for r in sorted(index.collect(), key=lambda r: (r.part, r.block)) for x in warc._unpack(bytes(r.data))]
    assert keys == sorted(keys) and len(keys) == 64
    asked = spark.createDataFrame([("http://h3.example.org/p/3?q=3",), ("http://h0.example.org/p/0?q=0",), ("http://h0.example.org/none",), (None,)], "url string")
    found = [(r.part, r.block, k) for r in warc.locate(index, warc._keys(asked)).collect() for k in r["keys"]]
    held = {(r.part, r.block): [x[0] for x in warc._unpack(bytes(r.data))] for r in index.collect()}
    for url in ("http://h3.example.org/p/3?q=3", "http://h0.example.org/p/0?q=0", None):
        key = warc.capture_key(url)
        assert {(p, b) for p, b, k in found if k == key} >= {place for place, own in held.items() if key in own}


def test_a_key_over_many_blocks_is_found_whole(spark):
    same = [(i, "http://one.test/", f"<p>{i}</p>", None) for i in range(90)] + rows()
    archives = warc.write(spark.createDataFrame(same, SCHEMA)).cache()
    index = warc.build_index(archives, lines_per_block=5).cache()
    got = warc.lookup(spark, archives, index, ["http://one.test/", "http://one.test/", "http://none.test/"])
    assert sorted(r.page_id for r in got.collect()) == list(range(90))
    everything = warc.find(archives, index, spark.createDataFrame(same, SCHEMA))
    assert everything.count() == 90 + 64


def test_joined_when_too_many_to_send(spark, monkeypatch):
    monkeypatch.setattr(warc, "MAX_SENT", 0)
    got = {r.page_id: r.record_type for r in warc.digest(spark.createDataFrame(rows(), SCHEMA)).collect()}
    assert got[9] == "revisit" and got[0] == "response" and len(got) == 63


def test_keys():
    assert warc.capture_key("http://www.b.org:80/x?q#f") == "org,b)/x?q"
    assert warc.capture_key("https://A.b") == "b,a)/" and warc.capture_key(None) == ")" and warc.capture_key("nope") == ")nope"
    assert warc._sha1(b"") == "3I42H3S6NNFQ2MSVX7XZKYAYSCX5QBYJ" and hashlib.sha1(b"").hexdigest().startswith("da39")


def test_small_payloads_are_all_responses(spark):
    df = spark.createDataFrame([(1, "u", "ab", None), (2, "u", "ab", None), (3, "u", "abc", None), (4, "u", "abc", None)], SCHEMA)
    captures = warc.round_trip(df, min_payload=3)[2]
    assert {r.page_id: r.type for r in captures.collect()} == {1: "response", 2: "response", 3: "response", 4: "revisit"}


def test_empty(spark):
    assert warc.digest(spark.createDataFrame([], SCHEMA)).count() == 0
