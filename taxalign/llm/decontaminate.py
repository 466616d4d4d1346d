"""Benchmark decontamination with suffix arrays of the training text.

Every block of training documents is a shard with its own word-level suffix array. Each
benchmark suffix is searched in it by bisection on its first words, a window; the interval
found holds all places where it goes on in the training text. From there a match is read on
word by word to its end, on both sides, which gives the longest verbatim matches with
their places. Hit words, items and verdicts all come from these matches.

A shard's array holds only suffixes that can match: their first words must all be words of
the benchmark, which is an exact filter. Nothing is shuffled: a document lies whole in one
shard.

The benchmark is sent to every task, in parts of at most ``MAX_PART`` bytes of text, one
after the other; the answers of several parts are united per document.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxalign.llm.common import ALNUM, Words, blocks, covered, per_doc
from taxalign.session import stage

#: Words of a window.
WINDOW = 10
#: Bytes of benchmark text searched at once; the size is checked before anything is sent.
#: As numbers a part takes about ten times as much, on the driver and in every task.
MAX_PART = 8 << 20
#: Training text of one shard, in bytes.
SHARD = 2 << 20
#: Pairs of a training and a benchmark place that are read on together.
PAIRS = 500_000


class Probe:
    """Benchmark suffixes ready for search: words by number, first windows as byte keys, ids of each text."""

    def __init__(self, items: list[tuple[int, str]], window: int):
        self.window = window
        owners: dict[str, list[int]] = {}
        for item, text in items:
            owners.setdefault(text or "", []).append(item)
        self.item = [sorted(set(ids)) for ids in owners.values()]
        texts = [t.encode("utf-8", "replace") for t in owners]
        data = np.frombuffer(b"".join(texts), np.uint8)
        off = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
        words = Words(data, off, ALNUM)
        self.vocabulary, ids = np.unique(words.hash, return_inverse=True)
        # a closing zero is like no word
        self.words = np.append(ids.astype(np.int64) + 1, 0)
        self.text, self.first = words.doc, words.first
        n = len(words.start)
        left = words.first[1:][words.doc] - np.arange(n)
        width = np.minimum(window, words.count[words.doc])
        suffix = np.flatnonzero(left >= width)
        deep = np.arange(window)
        rows = np.where(deep < width[suffix][:, None], self.words[np.minimum(suffix[:, None] + deep, n)], 0).astype(">u4")
        keys = np.ascontiguousarray(rows).view(f"S{4 * window}").ravel()
        order = np.argsort(keys, kind="stable")
        self.keys, at = np.unique(keys[order], return_index=True)
        # suffixes by key: those of key k are suffix[begin[k] : begin[k + 1]]
        self.suffix, self.begin = suffix[order], np.append(at, len(suffix))
        self.width = width[self.suffix[at]] if len(at) else np.zeros(0, np.int64)
        self.high = np.array([k + b"\xff" * (4 * window - 4 * w) for k, w in zip(_padded(self.keys, window), self.width.tolist(), strict=True)], f"S{4 * window}")
        self.shortest = int(self.width.min()) if len(self.width) else 0


def _padded(keys: np.ndarray, window: int) -> list[bytes]:
    """Keys without the zeros behind a short window: the words are four bytes each, so the rest is cut at a word."""
    return [bytes(k) + b"\0" * (-len(k) % 4) for k in keys]


class SuffixArray:
    """Word-level suffix array of one shard, over the suffixes that can match a probe."""

    def __init__(self, words: Words, probe: Probe):
        n = len(words.start)
        at = np.searchsorted(probe.vocabulary, words.hash)
        at[at == len(probe.vocabulary)] = 0
        known = probe.vocabulary[at] == words.hash if len(probe.vocabulary) else np.zeros(n, bool)
        self.ids = np.where(known, at + 1, 0)
        left = words.first[1:][words.doc] - np.arange(n)  # words to the end of the document
        unknown = np.concatenate([np.flatnonzero(~known), [n]])
        run = unknown[np.searchsorted(unknown, np.arange(n))] - np.arange(n)
        place = np.flatnonzero(np.minimum(run, left) >= max(1, probe.shortest))
        deep = np.arange(probe.window)
        rows = np.where(
            deep < np.minimum(run, left)[place][:, None], self.ids[np.minimum(place[:, None] + deep, max(0, n - 1))], 0
        ).astype(">u4")
        keys = np.ascontiguousarray(rows).view(f"S{4 * probe.window}").ravel()
        order = np.argsort(keys, kind="stable")
        self.suffix, self.keys = place[order], keys[order]

    def search(self, probe: Probe) -> tuple[np.ndarray, np.ndarray]:
        """(first, end) of the interval of the array that begins with each window, by bisection."""
        if not len(self.suffix) or not len(probe.keys):
            return np.zeros(len(probe.keys), np.int64), np.zeros(len(probe.keys), np.int64)
        return np.searchsorted(self.keys, probe.keys, "left"), np.searchsorted(self.keys, probe.high, "right")

    def matches(self, words: Words, probe: Probe):
        """Longest matches in chunks: (training word, benchmark word, words), none inside another of the same places."""
        a, b = self.search(probe)
        ids = np.append(self.ids, 0)
        own, theirs = words.first[1:], probe.first[1:]
        # every suffix of the benchmark meets every place of its window's interval
        places, suffixes = b - a, np.diff(probe.begin)
        load = np.concatenate([[0], np.cumsum(places * suffixes)])
        k = 0
        while k < len(places):
            to = max(k + 1, int(np.searchsorted(load, load[k] + PAIRS, "right")) - 1)
            n = (places * suffixes)[k:to]
            key = np.repeat(np.arange(k, to), n)
            inner = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            k = to
            i = self.suffix[a[key] + inner % places[key]]
            j = probe.suffix[probe.begin[key] + inner // places[key]]
            # what goes on from one word before belongs to the match that begins there
            before = (i > words.first[:-1][words.doc[i]]) & (j > probe.first[:-1][probe.text[j]])
            inside = before & (ids[i - 1] == probe.words[j - 1])
            i, j, key = i[~inside], j[~inside], key[~inside]
            size = probe.width[key]
            limit = np.minimum(own[words.doc[i]] - i, theirs[probe.text[j]] - j)
            open_ = np.flatnonzero(size < limit)
            while len(open_):
                same = ids[i[open_] + size[open_]] == probe.words[j[open_] + size[open_]]
                open_ = open_[same]
                size[open_] += 1
                open_ = open_[size[open_] < limit[open_]]
            yield i, j, size


class _Parts:
    """The benchmark in parts of at most ``limit`` bytes of text, each collected when it is asked for."""

    def __init__(self, benchmark: DataFrame, limit: int):
        rows = benchmark.select("item_id", "text").where("item_id is not null and text is not null").distinct()
        total = rows.agg(F.coalesce(F.sum(F.octet_length("text") + 16), F.lit(0)).alias("b")).first()["b"]
        self.n = max(1, -(-int(total) // limit))
        self.rows = rows if self.n == 1 else stage(rows.withColumn("part", F.pmod(F.xxhash64("item_id", "text"), F.lit(self.n))), "bench")

    def __len__(self) -> int:
        return self.n

    def __getitem__(self, k: int) -> list[tuple[int, str]]:
        if k >= self.n:
            raise IndexError(k)
        own = self.rows if self.n == 1 else self.rows.where(F.col("part") == k)
        return [(r.item_id, r.text) for r in own.select("item_id", "text").collect()]


def _items(benchmark: DataFrame, limit: int) -> _Parts:
    """Items ready to be sent; rows with a null id or text are left out, repeated rows are one."""
    return _Parts(benchmark, limit)


def _found(shared, shard: int):
    """Documents to their number of words, runs of hit words, items, and longest match."""

    def run(batches):
        probe = shared.value
        for batch, data, off in blocks(batches, "text", shard):
            n = len(off) - 1
            words = Words(data, off, ALNUM)
            hit = np.zeros(len(words.start), bool)
            longest = np.zeros(n, np.int64)
            found: list[set] = [set() for _ in range(n)]
            for i, j, size in SuffixArray(words, probe).matches(words, probe):
                hit |= covered(len(hit), i, i + size)
                np.maximum.at(longest, words.doc[i], size)
                for d, t in np.unique(np.stack([words.doc[i], probe.text[j]]), axis=1).T.tolist():
                    found[d].update(probe.item[t])
            begins, stops = hit.copy(), hit.copy()
            border = words.doc[1:] != words.doc[:-1]
            begins[1:] &= ~hit[:-1] | border
            stops[:-1] &= ~hit[1:] | border
            start, end = np.flatnonzero(begins), np.flatnonzero(stops) + 1
            doc = words.doc[start]
            shift = words.first[:-1][doc]
            first = np.searchsorted(doc, np.arange(n + 1))
            flat = np.stack([start - shift, end - shift], axis=1).ravel()
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(batch.schema.get_field_index("doc_id")),
                    pa.array(words.count, pa.int64()),
                    pa.array(per_doc(hit, words.first), pa.int64()),
                    pa.ListArray.from_arrays(pa.array(2 * first, pa.int32()), pa.array(flat, pa.int64())),
                    pa.array([sorted(f) for f in found], pa.list_(pa.int64())),
                    pa.array(longest),
                ],
                ["doc_id", "n_words", "n_hit", "runs", "items", "longest"],
            )

    return run


def _clean(shared, shard: int):
    """Batches without the documents that hold a window: those with a place in the interval of one."""

    def run(batches):
        probe = shared.value
        for batch, data, off in blocks(batches, "text", shard):
            words = Words(data, off, ALNUM)
            array = SuffixArray(words, probe)
            clean = np.ones(len(off) - 1, bool)
            clean[words.doc[array.suffix[covered(len(array.suffix), *array.search(probe))]]] = False
            yield batch.filter(pa.array(clean))

    return run


FOUND = "doc_id long, n_words long, n_hit long, runs array<long>, items array<long>, longest long"


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, part: int = MAX_PART, shard: int = SHARD):
    """One row per document: ``doc_id, n_words, n_hit, items, longest``.

    ``items`` are the ids of the items found, ascending; ``longest`` is the number of words of
    the longest verbatim match. Words are runs of letters, digits and characters beyond ASCII,
    A-Z lowered. A window is ``window`` words in a row of one item; an item with fewer words,
    but not none, is one window. Null, empty and wordless texts have no words and no hits; an
    empty benchmark hits nothing; repeated items count once, repeated documents get a row each.
    When the benchmark needs several parts, ``n_hit`` is found from the union of the hits.
    """
    spark = docs.sparkSession
    rows = docs.select("doc_id", "text")
    parts = _items(benchmark, part)
    if len(parts) == 1:
        shared = spark.sparkContext.broadcast(Probe(parts[0], window))
        return rows.mapInArrow(_found(shared, shard), FOUND).drop("runs")
    return _in_parts(rows, parts, window, shard)


def _in_parts(rows: DataFrame, parts, window: int, shard: int) -> DataFrame:
    spark = rows.sparkSession
    keyed = stage(rows.withColumn("row", F.monotonically_increasing_id()), "decon")
    out = None
    for items in parts:
        shared = spark.sparkContext.broadcast(Probe(items, window))
        one = keyed.select(F.col("row").alias("doc_id"), "text").mapInArrow(_found(shared, shard), FOUND)
        one = stage(one.select(F.col("doc_id").alias("row"), "n_words", "runs", "items", "longest"), "decon")
        shared.unpersist()  # one part is held at a time
        out = one if out is None else out.unionByName(one)

    def unite(batches):
        for batch in batches:
            hits = []
            for lists in batch.column("runs").to_pylist():
                reached = total = 0
                for s, e in sorted((r[i], r[i + 1]) for r in lists for i in range(0, len(r), 2)):
                    total += max(0, e - max(s, reached))
                    reached = max(reached, e)
                hits.append(total)
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in ("row", "n_words", "items", "longest")), pa.array(hits, pa.int64())],
                ["row", "n_words", "items", "longest", "n_hit"],
            )

    merged = (
        out.groupBy("row")
        .agg(
            F.max("n_words").alias("n_words"),
            F.collect_list("runs").alias("runs"),
            F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"),
            F.max("longest").alias("longest"),
        )
        .mapInArrow(unite, "row long, n_words long, items array<long>, longest long, n_hit long")
    )
    return keyed.select("row", "doc_id").join(merged, "row").select("doc_id", "n_words", "n_hit", "items", "longest")


def longest_matches(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, part: int = MAX_PART, shard: int = SHARD):
    """Longest verbatim matches: ``doc_id, item_id, doc_word, item_word, n_words``; none can be made longer on either side."""
    spark = docs.sparkSession
    out = None
    for items in _items(benchmark, part):
        shared = spark.sparkContext.broadcast(Probe(items, window))

        def run(batches, shared=shared):
            probe = shared.value
            for batch, data, off in blocks(batches, "text", shard):
                words = Words(data, off, ALNUM)
                ids = batch.column(batch.schema.get_field_index("doc_id")).to_pylist()
                for i, j, size in SuffixArray(words, probe).matches(words, probe):
                    doc, text = words.doc[i], probe.text[j]
                    rows = zip(doc.tolist(), text.tolist(), (i - words.first[doc]).tolist(), (j - probe.first[text]).tolist(), size.tolist(), strict=True)
                    all_ = [(ids[d], item, x, y, z) for d, t, x, y, z in rows for item in probe.item[t]]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([r[c] for r in all_], pa.int64()) for c in range(5)], ["doc_id", "item_id", "doc_word", "item_word", "n_words"]
                    )

        one = docs.select("doc_id", "text").mapInArrow(run, "doc_id long, item_id long, doc_word long, item_word long, n_words long")
        out = one if out is None else out.unionByName(one)
    return out


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """``docs`` without the documents that hold a window of the benchmark; columns unchanged.

    Rows are judged where they are, each by its own text, so nothing is shuffled. When the
    benchmark needs several parts, what one leaves is staged for the next.
    """
    spark = docs.sparkSession
    parts = _items(benchmark, MAX_PART)
    for k, items in enumerate(parts):
        shared = spark.sparkContext.broadcast(Probe(items, window))
        docs = docs.mapInArrow(_clean(shared, SHARD), docs.schema)
        if k < len(parts) - 1:
            docs = stage(docs, "decon")
            shared.unpersist()  # one part is held at a time
    return docs


def digest(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """The contract's columns from :func:`contamination`."""
    found = contamination(docs, benchmark, window)
    names = F.array_join(F.array_sort(F.transform("items", lambda x: x.cast("string"))), ",")
    return found.select(
        "doc_id",
        "n_words",
        "n_hit",
        F.size("items").cast("long").alias("n_items"),
        F.sha2(names, 256).alias("items_sha256"),
        (F.col("n_hit") > 0).alias("contaminated"),
        F.col("longest").alias("longest_match"),
    )
