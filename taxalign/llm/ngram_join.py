"""N-gram Jaccard join: MinHash banding, then exact verification on full shingle sets.

Texts with equal words are one class, found by a hash of all words, so copies cost one sum.
Signatures of the class representatives are cut into bands; equal bands meet in a bucket,
and every pair of a bucket is a candidate. Candidates are checked in square blocks of
bounded size, each by one matrix product over the shingles of its texts. Pairs are never
written out: a block returns, per text, its number of links and the least text it is tied
to. So that a text is sent to as few blocks as can be:

* texts joined by buckets into a component no larger than a block side are one block;
* in larger components, buckets larger than a side are joined into groups, and a group is
  checked once, in as many blocks as its size asks for;
* the other buckets of larger components are a block each; a pair counts in the bucket of
  its first equal band, and not at all there if a group has both texts.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxalign.graph.components import components
from taxalign.llm.common import ALNUM, Words, blocks, groups, mix, prefix, ranges
from taxalign.session import stage

WORDS = 5
THRESHOLD = 0.8
#: Wanted chance that a pair at the threshold shares a band, and hashes in a band.
RECALL = 0.9999
ROWS = 5
#: Texts and bytes of text on one side of a block.
SIDE, SIDE_BYTES = 1024, 2 << 20


def bands_for(threshold: float = THRESHOLD, recall: float = RECALL, rows: int = ROWS) -> int:
    """Least number of bands of ``rows`` hashes that meets ``recall`` at ``threshold``."""
    return math.ceil(math.log(1 - recall) / math.log(1 - threshold**rows))


def shingle_hashes(words: Words, width: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """(document, hash) of every shingle; a text with fewer words, but not none, is one shingle."""
    at, wide = words.windows(width)
    sums = prefix(words.hash)
    short = np.flatnonzero((words.count > 0) & (words.count < width))
    first = words.first[:-1][short]
    docs = np.concatenate([words.doc[at], short])
    hashes = np.concatenate([wide, ranges(sums, first, first + words.count[short])])
    order = np.argsort(docs, kind="stable")
    return docs[order], hashes[order]


def _signatures(width: int, bands: int, rows: int):
    rng = np.random.default_rng(5_081)
    turn = rng.integers(1, 1 << 63, bands * rows, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    add = rng.integers(0, 1 << 63, bands * rows, dtype=np.uint64)

    def run(batches):
        for batch, data, off in blocks(batches, "text"):
            n = len(off) - 1
            words = Words(data, off, ALNUM)
            docs, hashes = shingle_hashes(words, width)
            whole = ranges(prefix(words.hash), words.first[:-1], words.first[1:])
            other = ranges(prefix(mix(words.hash)), words.first[:-1], words.first[1:])
            full = np.flatnonzero(words.count > 0)
            begin = np.searchsorted(docs, full)
            sign = np.zeros((len(full), bands), np.uint64)
            if len(full):
                for b in range(bands):
                    for r in range(b * rows, b * rows + rows):
                        least = np.minimum.reduceat(hashes * turn[r] + add[r], begin)
                        sign[:, b] = mix(sign[:, b] + least)
                    sign[:, b] = mix(sign[:, b] + np.uint64(b))
            at = np.zeros(n + 1, np.int32)
            at[1:] = np.cumsum(np.where(words.count > 0, bands, 0))
            col = {k: batch.column(batch.schema.get_field_index(k)) for k in ("doc_id", "text_key")}
            empty = words.count == 0
            key = np.where(empty, np.asarray(col["text_key"]), whole.view(np.int64))
            yield pa.RecordBatch.from_arrays(
                [
                    col["doc_id"],
                    pa.array(key, pa.int64()),
                    pa.array(np.where(empty, 0, other.view(np.int64)), pa.int64()),
                    pa.array(np.diff(off), pa.int64()),
                    col["text_key"],
                    pa.ListArray.from_arrays(pa.array(at), pa.array(sign.ravel().view(np.int64), pa.int64())),
                ],
                ["doc_id", "k1", "k2", "bytes", "text_key", "bands"],
            )

    return run


def _verify(width: int, threshold: float):
    """Blocks of texts to rows (node, root, links)."""

    def one(table: pa.Table):
        n = table.num_rows
        if n < 2:
            return None
        node, copies = table["node"].to_numpy(), table["copies"].to_numpy()
        side, group = table["side"].to_numpy(), table["group"].to_numpy()
        band = int(table["band"][0].as_py())
        across = table["bi"][0].as_py() != table["bj"][0].as_py()
        texts = table["text"].to_pylist()
        raw = [(t or "").encode() for t in texts]
        off = np.concatenate([[0], np.cumsum([len(r) for r in raw])]).astype(np.int64)
        docs, hashes = shingle_hashes(Words(np.frombuffer(b"".join(raw), np.uint8), off, ALNUM), width)
        _, ids = np.unique(hashes, return_inverse=True)
        pair = np.unique(docs * (len(hashes) + 1) + ids)
        docs, ids = pair // (len(hashes) + 1), pair % (len(hashes) + 1)
        size = np.bincount(docs, minlength=n)
        seen = np.bincount(ids)
        shared = seen[ids] > 1
        docs, ids = docs[shared], np.unique(ids[shared], return_inverse=True)[1]
        both = np.zeros((n, n), np.float32)
        wide = max(1, (4 << 20) // n)
        order = np.argsort(ids, kind="stable")
        docs, ids = docs[order], ids[order]
        for a in range(0, int(ids[-1]) + 1 if len(ids) else 0, wide):
            lo, hi = np.searchsorted(ids, [a, a + wide])
            part = np.zeros((n, min(wide, int(ids[-1]) + 1 - a)), np.float32)
            part[docs[lo:hi], ids[lo:hi] - a] = 1
            both += part @ part.T
        union = size[:, None] + size[None, :] - both
        near = (both >= threshold * union - 1e-6) & (union > 0)
        i, j = np.nonzero(np.triu(near, 1))
        if across:
            two = side[i] != side[j]
            i, j = i[two], j[two]
        if len(i) and band >= 0:
            apart = (group[i] != group[j]) | (group[i] < 0)
            i, j = i[apart], j[apart]
            bands = table["bands"].combine_chunks()
            sign = np.asarray(bands.flatten()).reshape(n, -1)
            first = np.empty(len(i), np.int64)
            for a in range(0, len(i), 20_000):
                first[a : a + 20_000] = np.argmax(sign[i[a : a + 20_000]] == sign[j[a : a + 20_000]], axis=1)
            own = first == band
            i, j = i[own], j[own]
        if not len(i):
            return None
        links = np.bincount(i, copies[j], n) + np.bincount(j, copies[i], n)
        root = np.arange(n)
        # pairs tie texts together: labels shrink to the least linked text until nothing moves
        rank = np.argsort(np.argsort(node, kind="stable"))
        least = rank.copy()
        while True:
            before = least.copy()
            np.minimum.at(least, i, before[j])
            np.minimum.at(least, j, before[i])
            least = np.minimum(least, least[np.argsort(rank)[least]])
            if (least == before).all():
                break
        root = node[np.argsort(rank)[least]]
        some = np.flatnonzero(links > 0)
        return pa.RecordBatch.from_arrays(
            [pa.array(node[some]), pa.array(root[some]), pa.array(links[some].astype(np.int64))], ["node", "root", "links"]
        )

    def run(batches):
        for table in groups(batches, ["bucket", "band", "bi", "bj"]):
            out = one(table)
            if out is not None:
                yield out

    return run


BLOCK_COLUMNS = ["bucket", "bi", "bj", "side", "band", "group", "node"]


def _parts(n, size):
    """Parts of a block key with ``n`` texts of ``size`` bytes, so that two of them make a block."""
    wanted = F.greatest(F.ceil(n / SIDE), F.ceil(size / SIDE_BYTES))
    return F.least(wanted, n).cast("int")


def _dealt(rows: DataFrame) -> DataFrame:
    """Rows with ``bucket, band, group, node, parts`` to the blocks that their part takes part in."""
    p = F.pmod(F.xxhash64("node", "bucket"), F.col("parts")).cast("int")
    spread = rows.withColumn("p", p).withColumn("q", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    return spread.select(
        "bucket",
        F.least("p", "q").alias("bi"),
        F.greatest("p", "q").alias("bj"),
        (F.col("p") > F.col("q")).cast("int").alias("side"),
        "band",
        "group",
        "node",
    )


def _tied(members: DataFrame) -> DataFrame:
    """``node, comp`` of the components that the buckets of ``members`` make."""
    least = members.groupBy("bucket", "band").agg(F.min("node").alias("v"))
    return components(members.join(least, ["bucket", "band"]).select(F.col("node").alias("u"), "v"))


def _blocks(reps: DataFrame) -> DataFrame:
    """Which representative goes to which block."""
    placed = reps.select("node", "bytes", F.posexplode("bands").alias("band", "bucket"))
    buckets = (
        placed.groupBy("bucket", "band")
        .agg(
            F.count(F.lit(1)).alias("n"),
            F.sum("bytes").alias("size"),
            F.expr("bit_xor(xxhash64(node))").alias("x"),
            F.expr("bit_xor(xxhash64(node, 1))").alias("y"),
        )
        .where("n > 1")
        # equal members: the bucket of the least band stands for all
        .groupBy("n", "size", "x", "y")
        .agg(F.min(F.struct("band", "bucket")).alias("b"))
        .select("b.band", "b.bucket", "n", "size")
    )
    members = stage(placed.join(buckets, ["bucket", "band"]).select("node", "bytes", "band", "bucket", "n", "size"), "members")
    comp = stage(_tied(members), "comp")
    sized = stage(
        comp.join(reps.select("node", "bytes"), "node")
        .groupBy("comp")
        .agg(F.count(F.lit(1)).alias("n"), F.sum("bytes").alias("size")),
        "sizes",
    )
    large = sized.where((F.col("n") > SIDE) | (F.col("size") > SIDE_BYTES)).select("comp")
    whole = comp.join(large, "comp", "left_anti").select(
        F.col("comp").alias("bucket"), F.lit(0).alias("bi"), F.lit(0).alias("bj"), F.lit(0).alias("side"),
        F.lit(-1).alias("band"), F.lit(-1).cast("long").alias("group"), "node",
    )
    if not large.take(1):
        return whole
    inner = stage(members.join(comp.join(large, "comp").select("node"), "node"), "inner")
    huge = (F.col("n") > SIDE) | (F.col("size") > SIDE_BYTES)
    group = stage(_tied(inner.where(huge)).withColumnRenamed("comp", "group"), "group")
    known = group.join(reps.select("node", "bytes"), "node")
    asked = known.groupBy("group").agg(F.count(F.lit(1)).alias("n"), F.sum("bytes").alias("size"))
    grouped = _dealt(
        known.select("node", "group")
        .join(asked.select("group", _parts(F.col("n"), F.col("size")).alias("parts")), "group")
        .select(F.col("group").alias("bucket"), F.lit(-1).alias("band"), "group", "node", "parts")
    )
    # a bucket inside one group has nothing to add
    rest = inner.where(~huge).join(group, "node", "left").withColumn("group", F.coalesce("group", F.lit(-1)))
    mixed = rest.groupBy("bucket", "band").agg(F.min("group").alias("a"), F.max("group").alias("b")).where("a <> b or a < 0")
    single = rest.join(mixed, ["bucket", "band"]).select(
        "bucket", F.lit(0).alias("bi"), F.lit(0).alias("bj"), F.lit(0).alias("side"), "band", "group", "node"
    )
    return whole.unionByName(grouped).unionByName(single)


def similar(
    docs: DataFrame, width: int = WORDS, threshold: float = THRESHOLD, recall: float = RECALL, rows: int = ROWS
) -> DataFrame:
    """``doc_id, class_id, n_links, n_copies``: one row per document.

    ``class_id`` is the least doc_id of the group that links join, ``n_links`` the number of
    other rows with a Jaccard similarity of ``threshold`` or more, ``n_copies`` the rows with
    the same words (the row included). Words are runs of letters, digits and characters
    beyond ASCII, A-Z lowered. A text with fewer than ``width`` words is one shingle; texts
    without words are linked to equal texts only (null and empty differ). Repeated rows are
    copies; several texts under one doc_id join its classes; a null doc_id is no document and
    gets its own row with a null class. An empty table gives no rows.
    """
    return _similar(docs, width, threshold, recall, rows).drop("text_key")


def _similar(docs: DataFrame, width: int = WORDS, threshold: float = THRESHOLD, recall: float = RECALL, rows: int = ROWS) -> DataFrame:
    """:func:`similar` with the ``text_key`` of every row."""
    bands = bands_for(threshold, recall, rows)
    given = docs.select("doc_id", "text")
    keyed = given.where("doc_id is not null").withColumn("text_key", F.xxhash64("text"))
    signed = stage(
        keyed.mapInArrow(_signatures(width, bands, rows), "doc_id long, k1 long, k2 long, bytes long, text_key long, bands array<long>"),
        "minhash",
    )
    classes = stage(
        signed.groupBy("k1", "k2").agg(F.min("doc_id").alias("node"), F.count(F.lit(1)).alias("copies")), "classes"
    )
    reps = (
        signed.join(classes, (signed.k1 == classes.k1) & (signed.k2 == classes.k2) & (signed.doc_id == classes.node))
        .select("node", "copies", "bytes", "text_key", "bands", signed.k1)
        .dropDuplicates(["node", "k1"])
    )
    reps = stage(reps, "reps")
    members = stage(_blocks(reps), "members")
    # texts of the representatives that share a bucket, fetched once, then dealt to their blocks
    wanted = members.select("node").distinct().join(reps.select("node", "copies", "bands", "k1", "text_key"), "node")
    texts = (
        keyed.withColumnRenamed("doc_id", "node")
        .join(wanted, ["node", "text_key"])
        .dropDuplicates(["node", "k1"])
        .select("node", "copies", "bands", "text")
    )
    work = members.join(texts, "node").select(*BLOCK_COLUMNS, "copies", "bands", "text")
    found = stage(
        work.repartition("bucket", "band", "bi", "bj")
        .sortWithinPartitions("bucket", "band", "bi", "bj", "node")
        .mapInArrow(_verify(width, threshold), "node long, root long, links long"),
        "links",
    )
    label = components(found.select(F.col("node").alias("u"), F.col("root").alias("v")))
    links = found.groupBy("node").agg(F.sum("links").alias("links"))
    known = (
        classes.join(label, "node", "left")
        .join(links, "node", "left")
        .select(
            "k1",
            "k2",
            F.coalesce("comp", "node").alias("class_id"),
            (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"),
            F.col("copies").alias("n_copies"),
        )
    )
    out = signed.select("doc_id", "k1", "k2", "text_key").join(known, ["k1", "k2"])
    out = out.select("doc_id", "class_id", "n_links", "n_copies", "text_key")
    none = given.where("doc_id is null").select(
        "doc_id",
        F.lit(None).cast("long").alias("class_id"),
        F.lit(0).cast("long").alias("n_links"),
        F.lit(1).cast("long").alias("n_copies"),
        F.xxhash64("text").alias("text_key"),
    )
    return out.unionByName(none)


def keep_one(docs: DataFrame) -> DataFrame:
    """``docs`` with the least doc_id of every group only; columns unchanged.

    Every row is judged by its own text: where one doc_id has unlike texts, each stays or
    goes with its own group. Rows equal in doc_id and text are one row; rows with a null doc_id stay.
    """
    names = docs.columns
    found = stage(_similar(docs).where("doc_id is not null").select("doc_id", "text_key", "class_id"), "found")
    gone = found.where("doc_id <> class_id").select(F.col("doc_id").alias("own_id"), F.col("text_key").alias("own_key")).distinct()
    rows = docs.select(F.struct(*names).alias("row"), F.col("doc_id").alias("own_id"), F.xxhash64("text").alias("own_key"))
    rest = rows.join(gone, ["own_id", "own_key"], "left_anti")
    twice = found.where("doc_id = class_id").groupBy("doc_id", "text_key").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    if twice.take(1):  # only then texts need a shuffle by key
        rest = rest.where("own_id is not null").dropDuplicates(["own_id", "own_key"]).unionByName(rest.where("own_id is null"))
    return rest.select(*[F.col("row")[c].alias(c) for c in names])


def digest(docs: DataFrame) -> DataFrame:
    """One row per document with its class and number of links."""
    return similar(docs)
