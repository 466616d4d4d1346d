"""Quality rules: text statistics, and cross-document line frequency.

A line is its words, A-Z lowered, joined by single spaces. Per host, documents holding a
line are counted; a line above the limits is removed wherever it stands, and a document
that keeps too few words is rejected.

Copies are no boilerplate, so a host's documents are told apart by their texts: exact copies
count once. Texts that differ at all, near copies among them, count each.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from taxalign.llm.common import SOLID, SOLID_LOWER, Words, blocks, byte_values, covered, mix, per_doc, prefix, ranges
from taxalign.session import stage

#: A document needs so many words; so many, and this share of them, must be left when lines are removed.
MIN_WORDS = 20
LEFT_WORDS = 5
LEFT_SHARE = 0.25
#: Percent of words in repeated windows beyond which a document fails.
MAX_REPEAT = 30
WINDOW = 8
#: A line goes when so many distinct documents of its host hold it, and this share of them.
LINE_DOCS = 20
LINE_SHARE = 0.05
#: Flagged lines that may be sent to every task as 8-byte keys; more are joined.
MAX_SENT = 2_000_000

_SYMBOL = np.isin(np.arange(256), [ord(c) for c in "#*$%&|<>"])
_COLUMNS = [
    ("row_key", "long", pa.int64()),
    ("doc_id", "long", pa.int64()),
    ("host_key", "long", pa.int64()),
    ("text_key", "long", pa.int64()),
    ("n_words", "long", pa.int64()),
    ("word_chars", "long", pa.int64()),
    ("n_symbols", "long", pa.int64()),
    ("n_dup_lines", "long", pa.int64()),
    ("n_repeat_words", "long", pa.int64()),
    ("lines", "array<long>", pa.list_(pa.int64())),
    ("line_words", "array<long>", pa.list_(pa.int64())),
]


def _keyed(docs: DataFrame) -> DataFrame:
    return docs.select(
        "doc_id",
        "text",
        F.xxhash64("doc_id", "text").alias("row_key"),
        F.xxhash64(F.coalesce("source", F.lit(""))).alias("host_key"),
        F.xxhash64("text").alias("text_key"),
    )


class Lines:
    """Lines with a word of a block: document, raw hash, host-bound key, words."""

    def __init__(self, data: np.ndarray, off: np.ndarray, host: np.ndarray):
        self.low = Words(data, off, SOLID_LOWER)
        w = self.low
        feeds = np.flatnonzero(data == 10)
        starts = np.union1d(off[:-1], feeds + 1)
        of_word = np.searchsorted(starts, w.start, "right") - 1
        line, at, self.words = np.unique(of_word, return_index=True, return_counts=True)
        self.start = starts[line]
        self.doc = w.doc[at]
        next_feed = np.concatenate([feeds, [len(data)]])[np.searchsorted(feeds, self.start)]
        self.end = np.minimum(next_feed, off[self.doc + 1])
        self.key = ranges(prefix(w.hash), at, at + self.words) ^ mix(host.view(np.uint64)[self.doc])


def _apart(values: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """Hashes that differ between documents."""
    return mix(values ^ (doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)))


def _same_bytes(data: np.ndarray, a: np.ndarray, b: np.ndarray, size: np.ndarray, chunk: int = 1 << 20) -> bool:
    """Whether all strings of ``size`` bytes at ``a`` equal those at ``b``."""
    at = 0
    upto = np.cumsum(size)
    while at < len(a):
        to = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + chunk, "right")))
        n = size[at:to]
        inner = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        if (data[np.repeat(a[at:to], n) + inner] != data[np.repeat(b[at:to], n) + inner]).any():
            return False
        at = to
    return True


def _again(data: np.ndarray, lines: Lines) -> np.ndarray:
    """Mask of the lines equal to an earlier one of their document; hashes propose, bytes decide."""
    raw = _apart(ranges(prefix(byte_values(data)), lines.start, lines.end), lines.doc)
    _, first, back = np.unique(raw, return_index=True, return_inverse=True)
    like = first[back]
    again = like != np.arange(len(raw))
    size = lines.end - lines.start
    same = (lines.doc[like] == lines.doc) & (size[like] == size)
    if same.all() and _same_bytes(data, lines.start[again], lines.start[like][again], size[again]):
        return again
    seen: set[tuple[int, bytes]] = set()
    for k, (d, s, e) in enumerate(zip(lines.doc.tolist(), lines.start.tolist(), lines.end.tolist(), strict=True)):
        line = (d, data[s:e].tobytes())
        again[k] = line in seen
        seen.add(line)
    return again


def _stats(batches):
    for batch, data, off in blocks(batches, "text"):
        n = len(off) - 1
        col = {k: batch.column(batch.schema.get_field_index(k)) for k in ("row_key", "doc_id", "host_key", "text_key")}
        lines = Lines(data, off, np.asarray(col["host_key"]))
        words = Words(data, off, SOLID)
        solid = words.inside & ((data & 0xC0) != 0x80)

        again = _again(data, lines)
        at, hashes = words.windows(WINDOW)
        _, back, times = np.unique(_apart(hashes, words.doc[at]), return_inverse=True, return_counts=True)
        twice = at[times[back] > 1]

        _, first, back = np.unique(_apart(lines.key, lines.doc), return_index=True, return_inverse=True)
        total = np.bincount(back, lines.words, len(first)).astype(np.int64)
        order = np.lexsort((lines.key[first], lines.doc[first]))
        first, total = first[order], total[order]
        doc, key = lines.doc[first], lines.key[first].view(np.int64)
        begin = np.searchsorted(doc, np.arange(n + 1))
        offsets = pa.array(begin, pa.int32())
        yield pa.RecordBatch.from_arrays(
            [
                *col.values(),
                pa.array(words.count, pa.int64()),
                pa.array(per_doc(solid, off), pa.int64()),
                pa.array(per_doc(_SYMBOL[data], off), pa.int64()),
                pa.array(np.bincount(lines.doc[again], minlength=n), pa.int64()),
                pa.array(per_doc(covered(len(words.start), twice, twice + WINDOW), words.first), pa.int64()),
                pa.ListArray.from_arrays(offsets, pa.array(key, pa.int64())),
                pa.ListArray.from_arrays(offsets, pa.array(total, pa.int64())),
            ],
            [c for c, _, _ in _COLUMNS],
        )


def _frequent(stats: DataFrame, line_docs: int, share: float) -> DataFrame:
    """``line``: keys of the lines above both limits of their host."""
    hosts = stats.groupBy("host_key").agg(F.countDistinct("text_key").alias("docs"))
    held = stats.select("host_key", "text_key", F.explode("lines").alias("line")).distinct()
    counts = held.groupBy("host_key", "line").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= line_docs)
    return counts.join(hosts, "host_key").where(F.col("n") > F.col("docs") * share).select("line")


def _enough(words, removed):
    """Whether a document without its frequent lines is still one."""
    return (words - removed >= LEFT_WORDS) & (words - removed >= LEFT_SHARE * words)


def evaluate(
    docs: DataFrame,
    min_words: int = MIN_WORDS,
    line_docs: int = LINE_DOCS,
    share: float = LINE_SHARE,
) -> DataFrame:
    """One row per document with its statistics, ``base_failed``, ``removed_words`` and ``kept``.

    A null or empty text has no words and fails. Repeated rows get a row each. A null host
    is the empty host. An empty table gives no rows; other columns are not looked at.
    """
    stats, frequent = _judge(docs, line_docs, share)
    held = stats.select("row_key", F.explode(F.arrays_zip("lines", "line_words")).alias("l")).select(
        "row_key", F.col("l.lines").alias("line"), F.col("l.line_words").alias("words")
    )
    gone = held.distinct().join(frequent, "line").groupBy("row_key").agg(F.sum("words").alias("removed_words"))
    failed = (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > MAX_REPEAT * F.col("n_words"))
    removed = F.coalesce("removed_words", F.lit(0))
    return stats.drop("lines", "line_words").join(gone, "row_key", "left").select(
        "row_key",
        "doc_id",
        "n_words",
        "word_chars",
        "n_symbols",
        "n_dup_lines",
        "n_repeat_words",
        removed.alias("removed_words"),
        failed.alias("base_failed"),
        (~failed & _enough(F.col("n_words"), removed)).alias("kept"),
    )


def _judge(docs: DataFrame, line_docs: int, share: float) -> tuple[DataFrame, DataFrame]:
    schema = ", ".join(f"{c} {t}" for c, t, _ in _COLUMNS)
    stats = stage(_keyed(docs).mapInArrow(_stats, schema), "quality")
    return stats, stage(_frequent(stats, line_docs, share), "lines")


def _fresh(rows: DataFrame) -> T.StructType:
    return T.StructType([rows.schema["row"], T.StructField("fresh", T.StringType(), True)])


def clean(docs: DataFrame, min_words: int = MIN_WORDS, line_docs: int = LINE_DOCS, share: float = LINE_SHARE) -> DataFrame:
    """The kept documents, frequent lines removed from their texts; other columns unchanged.

    The keys of frequent lines are counted, and sent to every task up to ``MAX_SENT``; then
    texts are not shuffled. Beyond that the affected documents are found by a join.
    """
    stats, frequent = _judge(docs, line_docs, share)
    failed = (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > MAX_REPEAT * F.col("n_words"))
    spark = docs.sparkSession
    names = docs.columns
    host = F.xxhash64(F.coalesce("source", F.lit("")))
    if frequent.count() <= MAX_SENT:
        shared = spark.sparkContext.broadcast(np.sort(np.array([r.line for r in frequent.collect()], np.int64)))
        rows = docs.select(F.struct(*names).alias("row"), F.coalesce("text", F.lit("")).alias("text"), host.alias("host_key"))

        def run(batches):
            flagged = shared.value
            for batch, data, off in blocks(batches, "text"):
                n = len(off) - 1
                words = Words(data, off, SOLID)
                lines = Lines(data, off, np.asarray(batch.column("host_key")))
                bad = np.isin(lines.key.view(np.int64), flagged)
                at, hashes = words.windows(WINDOW)
                _, back, times = np.unique(_apart(hashes, words.doc[at]), return_inverse=True, return_counts=True)
                twice = at[times[back] > 1]
                repeat = per_doc(covered(len(words.start), twice, twice + WINDOW), words.first)
                left = words.count - np.bincount(lines.doc[bad], lines.words[bad], n).astype(np.int64)
                enough = (left >= LEFT_WORDS) & (left >= LEFT_SHARE * words.count)
                keep = (words.count >= min_words) & enough & (100 * repeat <= MAX_REPEAT * words.count)
                texts = batch.column("text").to_pylist()
                cut: dict[int, list] = {}
                for d, s, e in zip(lines.doc[bad].tolist(), lines.start[bad].tolist(), lines.end[bad].tolist(), strict=True):
                    if keep[d]:
                        cut.setdefault(d, []).append((s - int(off[d]), e - int(off[d])))
                for d, spans in cut.items():
                    raw, out, at_ = texts[d].encode(), [], 0
                    for s, e in spans:
                        out.append(raw[at_:s])
                        at_ = min(len(raw), e + 1)
                    texts[d] = b"".join([*out, raw[at_:]]).decode()
                chosen = pa.array(np.flatnonzero(keep))
                # a row without a cut line keeps the text it had, null included
                fresh = pa.array([texts[i] if i in cut else None for i in chosen.to_pylist()], pa.string())
                yield pa.RecordBatch.from_arrays([batch.column("row").take(chosen), fresh], ["row", "fresh"])

        made = rows.mapInArrow(run, _fresh(rows))
        return made.select(
            *[F.coalesce("fresh", "row.text").alias(c) if c == "text" else F.col("row")[c].alias(c) for c in names]
        )
    held = stats.select("row_key", F.explode(F.arrays_zip("lines", "line_words")).alias("l")).distinct()
    gone = held.join(frequent, F.col("l.lines") == F.col("line")).groupBy("row_key").agg(
        F.sum("l.line_words").alias("removed"), F.collect_set("line").alias("cut")
    )
    verdict = stats.drop("lines", "line_words").dropDuplicates(["row_key"]).join(gone, "row_key", "left").where(
        ~failed & _enough(F.col("n_words"), F.coalesce("removed", F.lit(0)))
    )
    rows = docs.select(
        F.struct(*names).alias("row"), F.col("text").alias("text"), host.alias("host_key"), F.xxhash64("doc_id", "text").alias("own_key")
    )
    packed = rows.join(
        verdict.select(F.col("row_key").alias("own_key"), F.col("cut").alias("cut_lines")), "own_key"
    ).select("row", "text", "host_key", "cut_lines")

    def strip(batches):
        for batch, data, off in blocks(batches, "text"):
            lines = Lines(data, off, np.asarray(batch.column("host_key")))
            texts, cuts = batch.column("text").to_pylist(), batch.column("cut_lines").to_pylist()
            spans: dict[int, list] = {}
            for d, k, s, e in zip(lines.doc.tolist(), lines.key.view(np.int64).tolist(), lines.start.tolist(), lines.end.tolist(), strict=True):
                if cuts[d] and k in cuts[d]:
                    spans.setdefault(d, []).append((s - int(off[d]), e - int(off[d])))
            for d, own in spans.items():
                raw, out, at = texts[d].encode(), [], 0
                for s, e in own:
                    out.append(raw[at:s])
                    at = min(len(raw), e + 1)
                texts[d] = b"".join([*out, raw[at:]]).decode()
            yield pa.RecordBatch.from_arrays([batch.column("row"), pa.array(texts, pa.string())], ["row", "fresh"])

    made = packed.mapInArrow(strip, _fresh(packed))
    return made.select(*[F.col("fresh").alias(c) if c == "text" else F.col("row")[c].alias(c) for c in names])


def digest(docs: DataFrame) -> DataFrame:
    """The contract's columns."""
    return evaluate(docs).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "removed_words"
    )
