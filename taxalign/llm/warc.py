"""WARC archives with a two-level capture index.

Archives are segments of gzip members, one member per record, held as binary rows of a
Parquet table: only Spark writes and reads them, so they live in any store Spark reaches.
:func:`export` puts the same bytes into ``.warc.gz`` files.

The index has two levels, as captures are looked up at scale: lines sorted by reversed-host
key in compressed blocks, and a sparse directory of each block's first and last key. A
lookup bisects the directory, reads the block, bisects it, and then reads a range of a
segment. Blocks are numbered within parts, which are ranges of keys, so a directory of any
size is searched part by part; only the parts' own borders are sent to every task.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from taxalign.llm.common import groups
from taxalign.session import stage

#: Compressed bytes of a segment, and lines of an index block.
SEGMENT = 4 << 20
BLOCK_LINES = 2000
#: Equal payloads below this many bytes are all written as responses.
MIN_PAYLOAD = 0
LEVEL = 4
#: Rows of a small side (about 50 bytes each) up to which payloads and segments are not shuffled.
MAX_SENT = 200_000
#: Parts of an index, which bound what is sent to search the directory.
MAX_PARTS = 100_000
#: Fixed value: the date every record carries, as pages have none.
DATE = "2024-01-01T00:00:00Z"
LINE = "line struct<key string, page_id long, segment string, at long, size long, type string>"


def capture_key(url: str | None) -> str:
    """Reversed-host key: ``http://www.b.org/x?q`` is ``org,b)/x?q``. Tabs and line ends are spaces."""
    url = re.sub(r"[\t\r\n]", " ", url or "")
    m = re.match(r"(?s)[^:/?#]*://([^/?#]*)(.*)", url or "")
    if not m:
        return ")" + (url or "")
    host = m[1].lower().rsplit("@", 1)[-1]
    host = re.sub(r":(80|443)$", "", re.sub(r"^www\d*\.", "", host))
    return ",".join(reversed(host.split("."))) + ")" + (m[2].split("#")[0] or "/")


def _sha1(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _record(page_id, url: str | None, payload: bytes, refers) -> bytes:
    uri = re.sub(r"[\r\n]", " ", url or "")
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers is None else 'revisit'}",
        f"WARC-Record-ID: <urn:page:{page_id}>",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {uri}",
        f"WARC-Payload-Digest: sha1:{_sha1(payload)}",
        f"X-Payload-Length: {len(payload)}",
    ]
    if refers is None:
        body = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n" + payload
        head.append("Content-Type: application/http; msgtype=response")
    else:
        body = b"HTTP/1.1 200 OK\r\n\r\n"
        head += [
            f"WARC-Refers-To: <urn:page:{refers}>",
            "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest",
            "Content-Type: application/http; msgtype=response",
        ]
    head.append(f"Content-Length: {len(body)}")
    return "\r\n".join(head).encode() + b"\r\n\r\n" + body + b"\r\n\r\n"


def parse(record: bytes) -> tuple[dict[str, str], bytes]:
    """Headers and payload of one record."""
    head, rest = record.split(b"\r\n\r\n", 1)
    fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
    body = rest[: int(fields["Content-Length"])]
    return fields, body.split(b"\r\n\r\n", 1)[1]


def _gzip(data: bytes) -> bytes:
    c = zlib.compressobj(LEVEL, zlib.DEFLATED, 31)
    return c.compress(data) + c.flush()


def write(pages: DataFrame, min_payload: int = MIN_PAYLOAD, segment: int = SEGMENT) -> DataFrame:
    """``segment string, data binary, lines array<...>``: archives with the index lines of their records.

    Of pages with equal payloads of at least ``min_payload`` bytes the one with the least
    page_id is the response, the others are revisits of it; rows that repeat that page_id are
    responses too. Null html is an empty payload. The role is found from digests alone; a
    large group of copies is summed before it is shuffled.
    """
    rows = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html"))
    rows = rows.withColumn("sha", F.unhex(F.sha1(F.col("html").cast("binary"))))
    first = (
        rows.where(F.octet_length("html") >= min_payload)
        .groupBy("sha")
        .agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n"))
        .where("n > 1")
        .select("sha", "first")
    )
    # only revisits need a mark; payloads stay where they were read unless the marks are many
    marks = (
        rows.where(F.octet_length("html") >= min_payload)
        .select("page_id", "sha")
        .join(first, "sha")
        .where("page_id <> first")
        .select("page_id", "sha", "first")
        .distinct()
    )
    marks = stage(marks, "marks")
    if marks.count() <= MAX_SENT:
        marks = F.broadcast(marks)
    dealt = rows.join(marks, ["page_id", "sha"], "left").select("page_id", "url", "html", "first")

    def run(batches):
        data, lines, at, n = [], [], 0, 0
        tag = None

        def close():
            nonlocal data, lines, at, n
            name = f"{tag}-{n:06d}"
            for x in lines:
                x["segment"] = name
            out = pa.RecordBatch.from_arrays(
                [pa.array([name]), pa.array([b"".join(data)], pa.binary()), pa.array([lines], _LINES)], ["segment", "data", "lines"]
            )
            data, lines, at, n = [], [], 0, n + 1
            return out

        for batch in batches:
            cols = [batch.column(c).to_pylist() for c in ("page_id", "url", "html", "first")]
            for page_id, url, html, refers in zip(*cols, strict=True):
                if tag is None:
                    tag = _partition()
                member = _gzip(_record(page_id, url, html.encode(), refers))
                kind = "response" if refers is None else "revisit"
                lines.append({"key": capture_key(url), "page_id": page_id, "segment": "", "at": at, "size": len(member), "type": kind})
                data.append(member)
                at += len(member)
                if at >= segment:
                    yield close()
        if data:
            yield close()

    return dealt.mapInArrow(run, f"segment string, data binary, lines array<{LINE.removeprefix('line ')}>")


_LINES = pa.list_(
    pa.struct(
        [("key", pa.string()), ("page_id", pa.int64()), ("segment", pa.string()), ("at", pa.int64()), ("size", pa.int64()), ("type", pa.string())]
    )
)


def _partition() -> str:
    from pyspark import TaskContext

    return f"part-{TaskContext.get().partitionId():06d}"


def build_index(archives: DataFrame, lines_per_block: int = BLOCK_LINES) -> DataFrame:
    """``part int, block int, first_key string, last_key string, n int, data binary``: both levels in one table.

    The table without ``data`` is the directory. Lines are range partitioned by key, page and
    place, so a host with a third of all captures is spread over many parts.
    """
    lines = archives.select(F.explode("lines").alias("line")).select("line.*")
    order = ["key", "page_id", "segment", "at"]

    def run(batches):
        held: list[str] = []
        part, number = None, 0

        def close(take: int):
            nonlocal held, number
            own, held = held[:take], held[take:]
            keys = [own[0].split("\t", 1)[0], own[-1].split("\t", 1)[0]]
            out = pa.RecordBatch.from_arrays(
                [
                    pa.array([part], pa.int32()),
                    pa.array([number], pa.int32()),
                    pa.array([keys[0]]),
                    pa.array([keys[1]]),
                    pa.array([len(own)], pa.int32()),
                    pa.array([zlib.compress("\n".join(own).encode())], pa.binary()),
                ],
                ["part", "block", "first_key", "last_key", "n", "data"],
            )
            number += 1
            return out

        for batch in batches:
            if part is None:
                part = int(_partition().split("-")[1])
            cols = [batch.column(c).to_pylist() for c in ("key", "page_id", "segment", "at", "size", "type")]
            for key, *rest in zip(*cols, strict=True):
                held.append("\t".join([key, *map(str, rest)]))
            while len(held) >= lines_per_block:
                yield close(lines_per_block)
        if held:
            yield close(len(held))

    return lines.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(
        run, "part int, block int, first_key string, last_key string, n int, data binary"
    )


def _unpack(data: bytes) -> list[list[str]]:
    return [x.split("\t") for x in zlib.decompress(data).decode().split("\n")]


def _spans(values: np.ndarray, first: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per value, by bisection, the range [a, b) of the sorted stretches [first, last] that hold it."""
    return np.searchsorted(last, values, "left"), np.searchsorted(first, values, "right")


def _pairs(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(value, stretch) of every non-empty range."""
    n = np.maximum(b - a, 0)
    value = np.repeat(np.arange(len(n)), n)
    return value, np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + a[value]


def _keys(urls: DataFrame) -> DataFrame:
    """``key``: the distinct capture keys of ``urls(url)``."""

    def run(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([capture_key(u) for u in batch.column("url").to_pylist()], pa.string())], ["key"])

    return urls.select("url").distinct().mapInArrow(run, "key string").distinct()


def locate(index: DataFrame, keys: DataFrame) -> DataFrame:
    """``part, block, keys``: for every block of the directory that can hold some of ``keys(key)``, those keys.

    The borders of the parts, at most ``MAX_PARTS`` rows, are sent; a key goes to the parts that
    can hold it and is bisected there among the blocks of the part. A key with captures in
    several blocks or parts goes to each of them.
    """
    borders = index.groupBy("part").agg(F.min("first_key").alias("a"), F.max("last_key").alias("b")).sort("part").limit(MAX_PARTS + 1).collect()
    if len(borders) > MAX_PARTS:
        raise ValueError(f"an index has at most {MAX_PARTS} parts")
    # parts are ranges of keys, so their borders rise with their numbers
    part, first, last = (np.array([r[c] for r in borders], object if c else np.int64) for c in range(3))

    def to_part(batches):
        for batch in batches:
            key = np.array(batch.column("key").to_pylist(), object)
            value, at = _pairs(*_spans(key, first, last)) if len(part) and len(key) else (np.zeros(0, np.int64),) * 2
            yield pa.RecordBatch.from_arrays([pa.array(part[at], pa.int32()), pa.array(key[value], pa.string())], ["part", "key"])

    asked = keys.mapInArrow(to_part, "part int, key string").select("part", F.lit(1).alias("kind"), "key", F.lit(None).cast("string").alias("last_key"), F.lit(None).cast("int").alias("block"))
    directory = index.select("part", F.lit(0).alias("kind"), F.col("first_key").alias("key"), "last_key", "block")

    def to_block(batches):
        for table in groups(batches, ["part"]):
            kind = table["kind"].to_numpy()
            key = np.array(table["key"].to_pylist(), object)
            blocks, wanted = np.flatnonzero(kind == 0), np.flatnonzero(kind == 1)
            last_key = np.array(table["last_key"].to_pylist(), object)
            value, at = _pairs(*_spans(key[wanted], key[blocks], last_key[blocks]))
            number = table["block"].to_pylist()
            own: dict[int, list] = {}
            for v, k in zip(value.tolist(), at.tolist(), strict=True):
                own.setdefault(k, []).append(key[wanted[v]])
            n = len(own)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([table["part"][0].as_py()] * n, pa.int32()),
                    pa.array([number[blocks[k]] for k in own], pa.int32()),
                    pa.array(list(own.values()), pa.list_(pa.string())),
                ],
                ["part", "block", "keys"],
            )

    merged = directory.unionByName(asked).repartition("part").sortWithinPartitions("part", "kind", "key", "block")
    return merged.mapInArrow(to_block, "part int, block int, keys array<string>")


def find(archives: DataFrame, index: DataFrame, urls: DataFrame) -> DataFrame:
    """Captures of ``urls(url)``: ``page_id, url, type, refers_to, digest, length, payload``, each once.

    Keys are bisected in the directory, then in their blocks; the places found are gathered per
    segment (bounded by its size), and ranges of the segments are read. A revisit has no payload
    of its own. A url without captures gives no row.
    """
    blocks = locate(index, _keys(urls)).join(index.select("part", "block", "data"), ["part", "block"])

    def unpack(batches):
        for batch in batches:
            for data, wanted in zip(batch.column("data").to_pylist(), batch.column("keys").to_pylist(), strict=True):
                lines = _unpack(data)
                keys = np.array([x[0] for x in lines], object)
                asked = np.array(wanted, object)
                _, at = _pairs(np.searchsorted(keys, asked, "left"), np.searchsorted(keys, asked, "right"))
                rows = [lines[k] for k in at.tolist()]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([r[2] for r in rows]), pa.array([int(r[3]) for r in rows]), pa.array([int(r[4]) for r in rows])],
                    schema=pa.schema([("segment", pa.string()), ("at", pa.int64()), ("size", pa.int64())]),
                )

    places = blocks.select("data", "keys").mapInArrow(unpack, "segment string, at long, size long")
    wanted = places.groupBy("segment").agg(F.sort_array(F.collect_list(F.struct("at", "size"))).alias("ranges"))

    def read(batches):
        for batch in batches:
            for data, ranges in zip(batch.column("data").to_pylist(), batch.column("ranges").to_pylist(), strict=True):
                for a in range(0, len(ranges), 200):
                    out = [parse(zlib.decompress(data[r["at"] : r["at"] + r["size"]], 31)) for r in ranges[a : a + 200]]
                    yield _captures(out)

    captures = index.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()["n"]
    if captures <= MAX_SENT:
        wanted = F.broadcast(wanted)
    return archives.select("segment", "data").join(wanted, "segment").select("data", "ranges").mapInArrow(read, CAPTURE)


CAPTURE = "page_id long, url string, type string, refers_to long, digest string, length long, payload binary"


def _number(uri: str | None) -> int | None:
    text = uri[10:-1] if uri else "None"
    return None if text == "None" else int(text)


def _captures(records: list) -> pa.RecordBatch:
    cols = [
        pa.array([_number(h["WARC-Record-ID"]) for h, _ in records], pa.int64()),
        pa.array([h["WARC-Target-URI"] for h, _ in records], pa.string()),
        pa.array([h["WARC-Type"] for h, _ in records], pa.string()),
        pa.array([_number(h.get("WARC-Refers-To")) for h, _ in records], pa.int64()),
        pa.array([h["WARC-Payload-Digest"].split(":", 1)[1] if h["WARC-Type"] == "revisit" else _sha1(p) for h, p in records]),
        pa.array([int(h["X-Payload-Length"]) if h["WARC-Type"] == "revisit" else len(p) for h, p in records], pa.int64()),
        pa.array([None if h["WARC-Type"] == "revisit" else p for h, p in records], pa.binary()),
    ]
    return pa.RecordBatch.from_arrays(cols, ["page_id", "url", "type", "refers_to", "digest", "length", "payload"])


def lookup(spark: SparkSession, archives: DataFrame, index: DataFrame, urls: list[str]) -> DataFrame:
    """:func:`find` for a few urls given as a list."""
    return find(archives, index, spark.createDataFrame([(u,) for u in urls], "url string"))


def export(archives: DataFrame, folder: str) -> list[str]:
    """Write segments as ``.warc.gz`` files into a mounted folder that all executors share."""

    def run(batches):
        import os

        for batch in batches:
            for name, data in zip(batch.column("segment").to_pylist(), batch.column("data").to_pylist(), strict=True):
                path = os.path.join(folder, f"{name}.warc.gz")
                with open(path + ".tmp", "wb") as f:
                    f.write(data)
                os.replace(path + ".tmp", path)
                yield pa.RecordBatch.from_arrays([pa.array([path])], ["path"])

    return [r.path for r in archives.select("segment", "data").mapInArrow(run, "path string").collect()]


def round_trip(pages: DataFrame, min_payload: int = MIN_PAYLOAD) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(archives, index, captures) of ``pages``; archives and index are written tables, captures are looked up by url."""
    archives = stage(write(pages, min_payload), "warc")
    index = stage(build_index(archives), "cdx")
    return archives, index, find(archives, index, pages)


def digest(pages: DataFrame) -> DataFrame:
    """The contract's columns, read back from the archives by looking every url up in the index."""
    _, _, captures = round_trip(pages)
    return captures.select(
        "page_id",
        F.col("length").alias("payload_bytes"),
        F.col("digest").alias("payload_digest"),
        F.col("type").alias("record_type"),
        "refers_to",
    )
