"""Exact repeated-substring removal by merging Burrows-Wheeler transforms of text shards.

A text is read in strides: its symbols are the strings of ``gram`` bytes, and a suffix is
preceded by the symbol that ends where it begins. Shards are sorted on their own; then their
transforms are merged by refining an interleave: going through it in order, every entry is
put, stably, under its preceding symbol. After h rounds entries stand in order of their
first h symbols, borders that appear in round h give common prefixes of h-1 symbols, and
stretches without a border are repeated intervals. No suffix is sorted again.

To keep a merge bounded at any size of corpus, texts are first routed. Every string of
``width`` bytes names an anchor, the least hash of its grams, so equal strings meet at equal
anchors. Anchors that occur once end there. Of the rest the distinct contexts (the bytes of
an anchor's strings in one place) are gathered, in buckets of ``BUCKET`` bytes, with the
number of times each stands in the corpus; every bucket is cut into shards, transformed and
merged, and a repeated interval is one whose entries stand for two places or more. Symbols
are named by their bytes there: a hash only proposes the names.

An anchor whose contexts exceed a bucket is dealt to several, each merged like any other. Then
the intervals of its buckets are merged: every interval sends one entry, known by the anchor
and two symbols of half a string, and a string alone in its bucket repeats if another bucket
has its interval too. So of a hot anchor one entry per interval and bucket is shuffled.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxalign.llm.common import blocks, byte_values, groups, prefix, ranges, ring_ranges
from taxalign.session import drop_staged, stage

WIDTH = 400
GRAM = 50
#: Bytes of context merged in one task, and of one shard of it.
BUCKET, SHARD = 512 << 10, 128 << 10
#: Shards of a merge up to which each is looked for by itself.
FEW_SHARDS = 6
#: Hot keys, 24 bytes each, that may be sent to every task.
SENT = 500_000
#: Bytes of text read at once for anchors; a longer text is read in pieces of that size.
PIECE = 256 << 10


def _order(symbols: np.ndarray) -> np.ndarray:
    """Stable order of non-negative 32-bit numbers, by two radix passes."""
    first = np.argsort(symbols.astype(np.uint16), kind="stable")  # the lower half of each
    if len(symbols) and symbols.max() >> 16:
        high = (symbols >> 16).astype(np.uint16)
        first = first[np.argsort(high[first], kind="stable")]
    return first


def _named(data: np.ndarray, at: np.ndarray, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """(kinds, name of each) of the strings of ``gram`` bytes at ``at``; equal names are equal bytes."""
    if not len(at):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    hashes = ring_ranges(prefix(byte_values(data)), at, at + gram)
    known, first, names = np.unique(hashes, return_index=True, return_inverse=True)
    like = at[first][names]
    wide = min(8, gram)
    word = np.lib.stride_tricks.sliding_window_view(data, wide)
    if wide == 8:
        word = np.ascontiguousarray(word).view(np.uint64).ravel()
    steps = [*range(0, gram - wide + 1, wide), gram - wide]
    if all((word[at + k] == word[like + k]).all() for k in steps):
        return known, names
    # two strings with one hash: the bytes themselves are sorted
    strings = np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(data, gram)[at]).view(f"S{gram}").ravel()
    return np.unique(strings, return_inverse=True)


class Strided:
    """Texts as symbols: name and predecessor of every place, one closing place per text."""

    def __init__(self, data: np.ndarray, off: np.ndarray, gram: int):
        length = np.diff(off)
        self.first = np.concatenate([[0], np.cumsum(length + 1)])
        n = int(self.first[-1])
        self.text = np.repeat(np.arange(len(length)), length + 1)
        inner = np.arange(n) - self.first[self.text]
        whole = inner + gram <= length[self.text]
        at = np.flatnonzero(whole)
        byte = at - self.text[at]
        known, names = _named(data, byte, gram)
        self.name = np.empty(n, np.int32)
        self.name[at] = names
        # places near the end are unlike any other, so nothing matches across texts
        closing = np.flatnonzero(~whole)
        self.name[closing] = len(known) + np.arange(len(closing))
        # stepping back by a gram; the first grams are preceded by the closing places
        size = length[self.text] + 1
        step = np.minimum(gram, size)
        back = np.where(inner >= step, inner - step, size - step + inner)
        self.before = self.first[self.text] + back


class Transform:
    """Sorted places of one shard and the symbol before each: its Burrows-Wheeler transform."""

    def __init__(self, strided: Strided, low: int, high: int):
        name, after = strided.name[low:high], np.empty(high - low, np.int64)
        after[strided.before[low:high] - low] = np.arange(high - low)
        order = _order(name)
        rank = _ranks(order, name)
        # rank pairs of neighbours twice as far apart each time, until all places differ
        while len(order) and rank[order[-1]] < len(order) - 1:
            ahead = rank[after]
            order = _order(ahead)
            order = order[_order(rank[order])]
            rank = _ranks(order, rank, ahead)
            after = after[after]
        self.places = order + low
        self.symbols = strided.name[strided.before[self.places]]


def _ranks(order: np.ndarray, *keys: np.ndarray) -> np.ndarray:
    """Dense ranks of places sorted by equal-or-rising keys."""
    fresh = np.zeros(len(order), bool)
    for k in keys:
        k = k[order]
        fresh[1:] |= k[1:] != k[:-1]
    rank = np.empty(len(order), np.int32)
    rank[order] = np.cumsum(fresh, dtype=np.int32)
    return rank


def merge(shards: list[Transform], rounds: int) -> tuple[np.ndarray, np.ndarray]:
    """(places, common) of all shards merged, in order of their first ``rounds`` symbols.

    ``common[j]`` is the number of symbols that entry j shares with entry j-1, ``rounds`` at most.
    """
    n = sum(len(s.places) for s in shards)
    symbols = np.concatenate([s.symbols for s in shards])
    places = np.concatenate([s.places for s in shards])
    shard = np.repeat(np.arange(len(shards), dtype=np.uint16), [len(s.places) for s in shards])
    rank = np.arange(n)  # the entry's place in its shard's list, lists end to end
    common = np.full(n, rounds, np.int64)
    border = np.zeros(n, bool)
    if n:
        border[0], common[0] = True, 0
    for h in range(rounds):
        here = symbols[rank]
        order = _order(here)
        block = np.cumsum(border, dtype=np.int32)[order]
        here = here[order]
        fresh = np.ones(n, bool)
        fresh[1:] = (here[1:] != here[:-1]) | (block[1:] != block[:-1])
        common[fresh & ~border & (common == rounds)] = h
        border = fresh
        shard = shard[order]
        if not 0 < len(shards) <= FEW_SHARDS:
            rank[np.argsort(shard, kind="stable")] = np.arange(n)
        else:  # a pass for each is quicker than a sort
            rank[np.concatenate([np.flatnonzero(shard == k) for k in range(len(shards))])] = np.arange(n)
    return places[rank], np.where(border, np.minimum(common, rounds - 1), rounds) if n else common


def repeated_places(data: np.ndarray, off: np.ndarray, gram: int, steps: int, shard: int, times: np.ndarray | None = None):
    """Per text, masks of the starts of strings of ``gram * steps`` bytes: (those that occur twice or more, one of each interval).

    ``times`` says how often each text stands in the corpus, once if it is not given.
    """
    strided = Strided(data, off, gram)
    n = len(off) - 1
    cuts = [0]
    for k in range(1, n):
        if strided.first[k] - strided.first[cuts[-1]] >= shard:
            cuts.append(k)
    cuts.append(n)
    parts = [Transform(strided, int(strided.first[a]), int(strided.first[b])) for a, b in zip(cuts, cuts[1:], strict=False)]
    places, common = merge(parts, steps)
    interval = np.cumsum(common < steps)
    held = np.ones(len(places)) if times is None else times[strided.text[places]]
    twice = np.bincount(interval, held)[interval] > 1 if len(places) else np.zeros(0, bool)
    again, lead = np.zeros(int(strided.first[-1]), bool), np.zeros(int(strided.first[-1]), bool)
    again[places[twice]] = True
    lead[places[common < steps]] = True

    def of_text(mask: np.ndarray, k: int) -> np.ndarray:
        own = mask[strided.first[k] : strided.first[k + 1] - 1]
        # strings end with their text: what begins later is none
        return own & (np.arange(len(own)) + gram * steps <= len(own))

    return [of_text(again, k) for k in range(n)], [of_text(lead, k) for k in range(n)]


def _sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    span, out = 1, x
    while span * 2 <= width:
        out = np.minimum(out[:-span], out[span:])
        span *= 2
    rest = width - span
    return np.minimum(out[: len(out) - rest], out[rest:]) if rest else out


def _contexts(data: np.ndarray, off: np.ndarray, width: int, gram: int) -> list[np.ndarray]:
    """``text, anchor, context, a, b, tie, left, right, place`` of the contexts of a block, places in the block."""
    low = np.uint64(511)
    if len(data) < width:
        return [np.zeros(0, np.int64)] * 9
    sums = prefix(byte_values(data))
    at = np.arange(len(data) - gram + 1)
    keys = (ring_ranges(sums, at, at + gram) & ~low) | (at.astype(np.uint64) & low)
    least = _sliding_least(keys, width - gram + 1)
    start = np.arange(len(least))
    doc = np.searchsorted(off, start, "right") - 1
    fits = start + width <= off[doc + 1]
    start, doc, least = start[fits], doc[fits], least[fits]
    place = start + ((least & low).astype(np.int64) - start) % 512
    # a second place with the same gram in a string: it may repeat inside one context
    other = _sliding_least(keys ^ low, width - gram + 1)[start]
    tie = (other ^ low) != least
    new = np.ones(len(start), bool)
    new[1:] = (place[1:] != place[:-1]) | (doc[1:] != doc[:-1]) | (start[1:] != start[:-1] + 1)
    first = np.flatnonzero(new)
    last = np.concatenate([first[1:], [len(start)]]) - 1 if len(first) else first
    a, b = start[first], start[last]
    anchor = (least[first] >> np.uint64(9)).astype(np.int64)
    context = ranges(sums, a, b + width).view(np.int64)
    tied = np.add.reduceat(tie.astype(np.int64), first) if len(first) else first
    # every string holds the anchor with half of the rest before it, or behind it
    x, half = place[first], (width - gram) // 2
    left = np.where(x - a >= half, ranges(sums, np.maximum(x - half, 0), x + gram).view(np.int64), 0)
    end = np.minimum(x + width - half, len(data))
    right = np.where(x - b < half, ranges(sums, x, end).view(np.int64), 0)
    return [doc[first], anchor, context, a, b, (tied > 0).astype(np.int64), left, right, x]


def _pieces(data: np.ndarray, width: int, gram: int, piece: int) -> list[np.ndarray]:
    """:func:`_contexts` of one long text, in overlapping pieces; a context across a border becomes two."""
    found = []
    for at in range(0, len(data), piece):
        part = data[at : at + piece + width - 1]
        one = _contexts(part, np.array([0, len(part)]), width, gram)
        found.append([c + at if k in (3, 4, 8) else c for k, c in enumerate(one)])
    return [np.concatenate(c) for c in zip(*found, strict=True)]


def _anchors(width: int, gram: int, piece: int):
    def run(batches):
        for batch, data, off in blocks(batches, "text", piece):
            n = len(off) - 1
            long = n == 1 and len(data) > piece
            owner, *cols = _pieces(data, width, gram, piece) if long else _contexts(data, off, width, gram)
            anchor, context, a, b, tie, left, right, place = cols
            begin = pa.array(np.searchsorted(owner, np.arange(n + 1)), pa.int32())
            shift = off[:-1][owner] if len(owner) else owner
            whole = [hashlib.sha256(data[off[i] : off[i + 1]]).hexdigest() for i in range(n)]
            col = {k: batch.column(batch.schema.get_field_index(k)) for k in ("doc_id", "t1", "t2")}
            lists = [
                pa.ListArray.from_arrays(begin, pa.array(x, pa.int64())) for x in (anchor, context, a - shift, b - shift, tie, left, right, place - a)
            ]
            yield pa.RecordBatch.from_arrays(
                [*col.values(), pa.array(np.diff(off)), pa.array(whole), *lists],
                ["doc_id", "t1", "t2", "n_bytes", "whole_sha", "anchor", "context", "a", "b", "tie", "left", "right", "place"],
            )

    return run


def _keyed(docs: DataFrame) -> DataFrame:
    raw = F.coalesce("text", F.lit(""))
    return docs.select(
        "doc_id",
        raw.alias("text"),
        F.xxhash64(raw).alias("t1"),
        F.shiftleft(F.crc32(raw.cast("binary")), 31).bitwiseXOR(F.octet_length(raw).cast("long")).alias("t2"),
    )


def _renamed(classes: DataFrame, rep: str, *rest: str) -> DataFrame:
    return classes.select(F.col("t1").alias("c1"), F.col("t2").alias("c2"), F.col(rep).alias("c3"), *rest)


def _same(doc: str):
    """Condition that a row is the representative of its text."""
    return (F.col("t1") == F.col("c1")) & (F.col("t2") == F.col("c2")) & F.col(doc).eqNullSafe(F.col("c3"))


def _cut(width: int):
    """Texts with the places of their contexts to one row per context."""

    def run(batches):
        for batch in batches:
            for row in range(batch.num_rows):
                one = batch.slice(row, 1)
                raw, own = one.column("text")[0].as_py().encode(), one.column("wanted")[0].as_py()
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([w["bucket"] for w in own], pa.int64()),
                        pa.array([w["anchor"] for w in own], pa.int64()),
                        pa.array([w["context"] for w in own], pa.int64()),
                        pa.array([w["shift"] for w in own], pa.int64()),
                        pa.array([w["times"] for w in own], pa.int64()),
                        pa.array([raw[w["a"] : w["b"] + width] for w in own], pa.binary()),
                    ],
                    ["bucket", "anchor", "context", "shift", "times", "bytes"],
                )

    return run


def _runs(mask: np.ndarray) -> list[int]:
    edge = np.flatnonzero(np.diff(np.concatenate([[0], mask.astype(np.int8), [0]])))
    return edge.tolist()


def _merged(gram: int, steps: int, shard: int):
    """Buckets of contexts to rows with the runs of repeated string starts of a context, and, in buckets
    of hot anchors (below 0), rows with one string of each interval and whether it is alone."""
    width = gram * steps

    def run(batches):
        for table in groups(batches, ["bucket"]):
            raw = table["bytes"].to_pylist()
            off = np.concatenate([[0], np.cumsum([len(r) for r in raw])]).astype(np.int64)
            times, shift = table["times"].to_numpy(), table["shift"].to_pylist()
            data = np.frombuffer(b"".join(raw), np.uint8)
            masks, leads = repeated_places(data, off, gram, steps, shard, times)
            anchor, context = table["anchor"].combine_chunks(), table["context"].combine_chunks()
            some = [i for i, m in enumerate(masks) if m.any()]
            keep = pa.array(some, pa.int64())
            runs = pa.array([[x + shift[i] for x in _runs(masks[i])] for i in some], pa.list_(pa.int64()))
            none = lambda kind: pa.nulls(len(some), kind)
            yield pa.RecordBatch.from_arrays(
                [anchor.take(keep), context.take(keep), runs, none(pa.int64()), none(pa.bool_()), none(pa.int64()), none(pa.int64())], _ROWS
            )
            if table["bucket"][0].as_py() < 0:
                own = [np.flatnonzero(m) for m in leads]
                of = np.repeat(np.arange(len(own)), [len(x) for x in own])
                at = np.concatenate(own) if own else np.zeros(0, np.int64)
                byte = at + off[of]
                sums = prefix(byte_values(data))
                one = ranges(sums, byte, byte + width // 2).view(np.int64)
                two = ranges(sums, byte + width // 2, byte + width).view(np.int64)
                alone = ~np.concatenate([m[x] for m, x in zip(masks, own, strict=True)]) if own else np.zeros(0, bool)
                keep = pa.array(of)
                yield pa.RecordBatch.from_arrays(
                    [anchor.take(keep), context.take(keep), pa.nulls(len(at), runs.type), pa.array(at + np.array(shift)[of]), pa.array(alone), pa.array(one), pa.array(two)],
                    _ROWS,
                )

    return run


_ROWS = ["anchor", "context", "runs", "at", "alone", "one", "two"]


def _hot(rows: DataFrame) -> int:
    """Rows of a key beyond which it is hot; at most ``SENT`` keys can be."""
    return max(1000, rows.count() // SENT)


def _flagged(rows: DataFrame, keys: list[str], found: DataFrame, limit: int, flag: str, asks) -> DataFrame:
    """``rows`` with ``flag`` true where their keys are among ``found(keys, n)``, else null; only rows that ask are looked up.

    Keys of more than ``limit`` rows are sent to them, the others are joined, and rows that are
    flagged already, or do not ask, are dealt apart, so that no key is gathered in one task.
    """
    wide = F.broadcast(found.where(F.col("n") > limit).select(*keys, F.lit(True).alias("sent")))
    usual = found.where(F.col("n") <= limit).select(*keys, F.lit(True).alias("asks"), F.lit(True).alias("met"))
    first, *rest = keys
    rows = rows.join(wide, keys, "left").withColumn("asks", asks & F.col("sent").isNull()).withColumn("kept_key", F.col(first))
    rows = rows.withColumn(first, F.when(F.col("asks"), F.col(first)).otherwise(F.xxhash64("context", *keys)))
    rows = rows.join(usual, [first, *rest, "asks"], "left").withColumn(first, F.col("kept_key"))
    return rows.withColumn(flag, F.when(asks, F.coalesce("sent", "met"))).drop("sent", "met", "asks", "kept_key")


def _across(merged: DataFrame) -> DataFrame:
    """``anchor, context, runs`` of the strings alone in their bucket that other buckets of a hot anchor have too."""
    keys = ["anchor", "one", "two"]
    leads = merged.where("one is not null")
    shared = leads.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(*keys)
    found = leads.where("alone").join(shared, keys, "left_semi")
    return found.groupBy("anchor", "context").agg(
        F.flatten(F.transform(F.sort_array(F.collect_list("at")), lambda x: F.array(x, x + 1))).alias("runs")
    )


def repeated_spans(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, bucket: int = BUCKET, shard: int = SHARD):
    """(texts, keyed, spans): every row's keys and sizes, its text, and the repeats of a text.

    ``spans(t1, t2, windows, whole)`` holds flat [start, end) runs of starts of repeated strings
    for every distinct text that has some; ``whole`` says that they cover the text, as they do
    where several rows share it.
    """
    if width % gram:
        raise ValueError("width must be a multiple of gram")
    schema = "doc_id long, t1 long, t2 long, n_bytes long, whole_sha string, anchor array<long>, context array<long>, a array<long>, b array<long>, tie array<long>, left array<long>, right array<long>, place array<long>"
    keyed = _keyed(docs)
    texts = stage(keyed.mapInArrow(_anchors(width, gram, PIECE), schema), "anchors")
    classes = texts.groupBy("t1", "t2").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies"))
    reps = texts.join(_renamed(classes, "rep", "copies"), _same("doc_id")).drop("c1", "c2", "c3")
    reps = reps.dropDuplicates(["t1", "t2"])
    # a text that several rows share is read once and counts as often as it stands
    found = reps.select("t1", "t2", F.col("doc_id").alias("rep"), "copies", "n_bytes", F.explode(F.arrays_zip("anchor", "context", "a", "b", "tie", "left", "right", "place")).alias("x"))
    found = stage(found.select("t1", "t2", "rep", "copies", "n_bytes", "x.*"), "found", 30 * texts.count())
    size = found.count()
    distinct = found.groupBy("anchor", "context").agg(
        F.sum("copies").alias("n"), F.min(F.struct("t1", "t2", "rep", "a", "b", "place")).alias("owner"), F.max("tie").alias("tie"),
        F.min("left").alias("left"), F.min("right").alias("right"),
    )
    distinct = stage(distinct, "contexts", size)
    anchors = distinct.groupBy("anchor").agg(F.sum("n").alias("all"), F.max("tie").alias("tie")).where("all > 1 or tie > 0")
    # a context is merged only if a string of it can repeat: it stands twice, or half of it before or behind the anchor does
    near = stage(distinct.join(anchors.select("anchor"), "anchor"), "near", size)
    drop_staged(distinct)

    limit, given = _hot(near), near
    for side in ("left", "right"):
        met = given.where(F.col(side) != 0).groupBy("anchor", side).agg(F.sum("n").alias("k"), F.count(F.lit(1)).alias("n")).where("k > 1")
        near = _flagged(near, ["anchor", side], met, limit, f"{side}_again", F.col(side) != 0)
    near = near.where("n > 1 or left_again or right_again or tie > 0")
    # where only one half occurs again, only the strings that hold it can repeat
    a, b, half = F.col("owner.a"), F.col("owner.b"), (width - gram) // 2
    border = a + F.col("owner.place") - half
    every = (F.col("tie") > 0) | (F.col("n") > 1)
    whole_left = F.coalesce("left_again", F.lit(False)) | every
    whole_right = F.coalesce("right_again", F.lit(False)) | every
    near = near.withColumns(
        {
            "from": F.when(whole_left, a).otherwise(F.greatest(a, border + 1)),
            "to": F.when(whole_right, b).otherwise(F.least(b, border)),
        }
    )
    near = stage(near, "near", size)
    drop_staged(given)
    sized = near.groupBy("anchor").agg(F.sum(F.col("to") - F.col("from") + width).alias("all_bytes"))
    usual = F.col("all_bytes") <= bucket
    total = sized.agg(F.coalesce(F.sum(F.when(usual, F.col("all_bytes"))), F.lit(0)).alias("usual"), F.coalesce(F.sum("all_bytes"), F.lit(0)).alias("all")).first()
    parts = max(1, -(-int(total["usual"]) // bucket))
    # a hot anchor is dealt to as many buckets below 0 as its bytes ask for
    slot = F.pmod(F.xxhash64("context"), F.ceil(F.col("all_bytes") / bucket))
    spread = -1 - F.pmod(F.xxhash64("anchor", slot), F.lit(1 << 40))
    owned = (
        near.join(sized, "anchor")
        .select(
            F.col("owner.t1").alias("t1"),
            F.col("owner.t2").alias("t2"),
            F.col("owner.rep").alias("rep"),
            F.struct(
                F.when(usual, F.pmod(F.xxhash64("anchor"), F.lit(parts))).otherwise(spread).alias("bucket"),
                "anchor",
                "context",
                F.col("from").alias("a"),
                F.col("to").alias("b"),
                (F.col("from") - F.col("owner.a")).alias("shift"),
                F.col("n").alias("times"),
            ).alias("w"),
        )
        .groupBy("t1", "t2", "rep")
        .agg(F.collect_list("w").alias("wanted"))
    )
    cut = keyed.join(_renamed(owned, "rep", "wanted"), _same("doc_id")).select("text", "wanted")
    contexts = cut.mapInArrow(_cut(width), "bucket long, anchor long, context long, shift long, times long, bytes binary")
    contexts = stage(contexts, "bytes")
    dealt = contexts.repartition(max(1, -(-int(total["all"]) // bucket)), "bucket").sortWithinPartitions("bucket", "anchor", "context")
    schema = "anchor long, context long, runs array<long>, at long, alone boolean, one long, two long"
    merged = stage(dealt.mapInArrow(_merged(gram, width // gram, shard), schema), "merged")
    runs = merged.where("runs is not null").select("anchor", "context", "runs").unionByName(_across(merged))
    hits = found.select("t1", "t2", "n_bytes", "anchor", "context", "a").join(runs, ["anchor", "context"]).select(
        "t1", "t2", "n_bytes", F.transform("runs", lambda x: x + F.col("a")).alias("w")
    )
    spans = hits.groupBy("t1", "t2", "n_bytes").agg(F.flatten(F.collect_list("w")).alias("windows"))
    runs = F.transform(
        F.sequence(F.lit(0), F.size("windows") - 2, F.lit(2)), lambda i: F.struct(F.get("windows", i).alias("s"), F.get("windows", i + 1).alias("e"))
    )
    reached = F.aggregate(
        F.array_sort(runs),
        F.lit(0).cast("long"),
        lambda at, x: F.when(x["s"] <= at, F.greatest(at, x["e"] - 1 + width)).otherwise(at),
    )
    spans = spans.select("t1", "t2", "windows", (reached == F.col("n_bytes")).alias("whole"))
    return texts, keyed, stage(spans, "spans")


def _removed(width: int):
    def run(batches):
        for batch in batches:
            texts, windows = batch.column("text").to_pylist(), batch.column("windows").to_pylist()
            out = []
            for text, own in zip(texts, windows, strict=True):
                raw = text.encode()
                merged: list[list[int]] = []
                for s, e in sorted(zip(own[::2], own[1::2], strict=True)):
                    e = e - 1 + width
                    if merged and s <= merged[-1][1]:
                        merged[-1][1] = max(merged[-1][1], e)
                    else:
                        merged.append([s, e])
                kept, at = [], 0
                for s, e in merged:
                    kept.append(raw[at:s])
                    at = e
                kept.append(raw[at:])
                left = b"".join(kept)
                out.append((len(raw), len(raw) - len(left), len(merged), hashlib.sha256(left).hexdigest(), left))
            cols = list(zip(*out, strict=True)) if out else [[]] * 5
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id"),
                    *[pa.array(c, pa.int64()) for c in cols[:3]],
                    pa.array(cols[3], pa.string()),
                    pa.array([x.decode("utf-8", "replace") for x in cols[4]], pa.string()),
                ],
                ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept_text"],
            )

    return run


def remove_repeats(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, bucket: int = BUCKET, shard: int = SHARD, texts: bool = True):
    """``doc_id, n_bytes, n_removed, n_spans, kept_sha256[, kept_text]``: one row per document.

    Removed is every byte inside a string of ``width`` bytes that starts anywhere else too;
    strings never cross texts and are judged on the input. Null and empty texts have no bytes;
    texts shorter than ``width`` stay whole, copies included; other copies go whole. Repeated
    rows are copies. Cut characters in ``kept_text`` show as U+FFFD; the digest is of bytes.
    """
    sized, keyed, spans = repeated_spans(docs, width, gram, bucket, shard)
    gone = spans.where("whole").select("t1", "t2")
    partly = spans.where("not whole").select("t1", "t2", "windows")
    columns = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"] + ["kept_text"] * texts
    # rows without a cut need no text: sizes and digests are known
    marks = gone.select("t1", "t2", F.lit(True).alias("covered")).unionByName(partly.select("t1", "t2", F.lit(False).alias("covered")))
    plain = sized.select("doc_id", "t1", "t2", "n_bytes", "whole_sha").join(marks, ["t1", "t2"], "left").where("covered is null or covered")
    all_gone = F.coalesce("covered", F.lit(False))
    rest = plain.select(
        "doc_id",
        "n_bytes",
        F.when(all_gone, F.col("n_bytes")).otherwise(F.lit(0)).alias("n_removed"),
        F.when(all_gone, F.lit(1)).otherwise(F.lit(0)).cast("long").alias("n_spans"),
        F.when(all_gone, F.sha2(F.lit("").cast("binary"), 256)).otherwise(F.col("whole_sha")).alias("kept_sha256"),
        *([F.when(all_gone, F.lit("")).alias("kept_text")] if texts else []),
    )
    cut = keyed.join(partly, ["t1", "t2"]).select("doc_id", "text", "windows")
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept_text string"
    return cut.mapInArrow(_removed(width), schema).select(*columns).unionByName(rest.select(*columns))


def digest(docs: DataFrame) -> DataFrame:
    """The contract's columns."""
    return remove_repeats(docs, texts=False)
