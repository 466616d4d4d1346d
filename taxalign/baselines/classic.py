"""Earlier families: by attributes, by attributes of related things, and collectively."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxalign.graph.components import components
from taxalign.session import stage, tidy


def _scored(df: DataFrame, id_col: str, block: list[str], cols: list[str]) -> DataFrame:
    """``a, b, attr``: share of agreeing attributes of the pairs inside a block, a < b."""
    keep = df.select(id_col, *block, *cols).distinct()
    left = keep.select(*block, F.col(id_col).alias("a"), *[F.col(c).alias(f"l_{c}") for c in cols])
    right = keep.select(*block, F.col(id_col).alias("b"), *[F.col(c).alias(f"r_{c}") for c in cols])
    same = reduce(lambda x, y: x + y, [F.when(F.col(f"l_{c}").eqNullSafe(F.col(f"r_{c}")), 1.0).otherwise(0.0) for c in cols])
    return left.join(right, block).where("a < b").select("a", "b", (same / len(cols)).alias("attr"))


def attribute_er(df: DataFrame, id_col: str, block: list[str], cols: list[str], t: float) -> DataFrame:
    """``a, b, score`` of pairs in a block whose attributes agree to a share of at least t."""
    return _scored(df, id_col, block, cols).where(F.round("attr", 9) >= t).select("a", "b", F.col("attr").alias("score"))


def _hopeful(scored: DataFrame, alpha: float, t: float) -> DataFrame:
    """Pairs that reach t if all their related things are shared; no other can."""
    return scored.where(F.round((1 - alpha) * F.col("attr") + alpha, 9) >= t)


def _lists(relation: DataFrame, by: str = "id", what: str = "other") -> DataFrame:
    """``id, things, n``: what is related to every id, each thing once; ``n`` counts an unnamed one, too."""
    rows = relation.select(F.col(by).alias("id"), F.col(what).alias("other")).where("id is not null").distinct()
    return rows.groupBy("id").agg(F.collect_list("other").alias("things"), F.count(F.lit(1)).alias("n"))


#: Cells of a tile of pairs, and shared things counted at once, in a block.
TILE = 4_000_000


def _codes(x: pa.ChunkedArray) -> np.ndarray:
    """Numbers that are equal where values are, nulls among them."""
    return pc.dictionary_encode(x.combine_chunks(), null_encoding="encode").indices.to_numpy(zero_copy_only=False)


class _Block:
    """The rows ``id, col.., things, n`` of a block, in order of id, and what pairs of them have in common.

    Pairs are made in tiles, things they share are counted by postings: no row is written per pair and thing.
    """

    def __init__(self, rows: pa.Table):
        rows = rows.take(pc.sort_indices(rows["id"]))
        self.n, self.ids = rows.num_rows, rows["id"].combine_chunks()
        self.rank, self.cols = _codes(rows["id"]), [_codes(rows[c]) for c in rows.column_names if c.startswith("col")]
        self.number = pc.fill_null(rows["n"].combine_chunks(), 0).to_numpy(zero_copy_only=False)
        lists = rows["things"].combine_chunks()
        sizes = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        self.starts = np.concatenate([[0], np.cumsum(sizes)])
        self.things = pc.dictionary_encode(lists.flatten()).indices.to_numpy(zero_copy_only=False).astype(np.int64)
        self.post = np.concatenate([[0], np.cumsum(np.bincount(self.things, minlength=1))])
        self.holders = np.repeat(np.arange(self.n), sizes)[np.argsort(self.things, kind="stable")]

    def tiles(self) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        """``lo, hi, later, attr``: pairs of rows lo to hi with every row, whether the second id is later, agreeing attributes."""
        step = max(1, TILE // self.n)
        for lo in range(0, self.n, step):
            hi = min(self.n, lo + step)
            same = sum((c[lo:hi, None] == c[None, :]).astype(np.float64) for c in self.cols)
            yield lo, hi, self.rank[lo:hi, None] < self.rank[None, :], same / len(self.cols)

    def shared(self, lo: int, hi: int) -> tuple[np.ndarray, np.ndarray]:
        """How many things rows lo to hi share with every row, and how many both have together."""
        out = np.zeros((hi - lo) * self.n, dtype=np.int64)
        mine = self.things[self.starts[lo] : self.starts[hi]]
        row = np.repeat(np.arange(hi - lo), np.diff(self.starts[lo : hi + 1]))
        sizes = self.post[mine + 1] - self.post[mine]
        ends, at = np.cumsum(sizes), 0
        while at < len(mine):
            to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + TILE, "right")))
            size = sizes[at:to]
            first = np.repeat(self.post[mine[at:to]] - (np.cumsum(size) - size), size)
            hit = self.holders[first + np.arange(len(first))]
            out += np.bincount(np.repeat(row[at:to], size) * self.n + hit, minlength=len(out))
            at = to
        k = out.reshape(hi - lo, self.n)
        return k, self.number[lo:hi, None] + self.number[None, :] - k


def _in_blocks(df: DataFrame, id_col: str, block: list[str], cols: list[str], lists: DataFrame, found: Callable[[_Block], Iterable[dict]], schema: str) -> DataFrame:
    """What ``found`` makes of each block of two rows or more."""
    names = [f"block{i}" for i in range(len(block))]
    keep = df.select(
        F.col(id_col).alias("id"), *[F.col(c).alias(n) for n, c in zip(names, block)], *[F.col(c).alias(f"col{i}") for i, c in enumerate(cols)]
    )
    keep = keep.dropna(subset=["id", *names]).distinct().join(lists, "id", "left")

    def run(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(list(batches))
        if rows.num_rows > 1:
            for out in found(_Block(rows)):
                yield pa.RecordBatch.from_pydict(out)

    return keep.groupBy(*names).applyInArrow(run, schema)


def _kind(df: DataFrame, col: str) -> str:
    return df.schema[col].dataType.simpleString()


def _hopeful_shares(df: DataFrame, id_col: str, block: list[str], cols: list[str], relation: DataFrame, alpha: float, t: float) -> DataFrame:
    """``a, b, attr, k, both``: :func:`_hopeful` pairs of :func:`_scored`, how many related things they share and have together."""

    def found(x: _Block) -> Iterator[dict]:
        for lo, hi, later, attr in x.tiles():
            i, j = np.nonzero(later & ((1 - alpha) * attr + alpha >= t - 1e-8))
            if len(i):
                k, both = x.shared(lo, hi)
                yield {"a": x.ids.take(pa.array(i + lo)), "b": x.ids.take(pa.array(j)), "attr": attr[i, j], "k": k[i, j], "both": both[i, j]}

    schema = f"a {_kind(df, id_col)}, b {_kind(df, id_col)}, attr double, k long, both long"
    return _hopeful(_in_blocks(df, id_col, block, cols, _lists(relation), found, schema), alpha, t)


def _related(pairs: DataFrame, of: tuple[str, str]) -> DataFrame:
    """``pairs`` and ``rel``: Jaccard of the things related to both ends, from the columns of shared and of all things."""
    shared, both = of
    return pairs.withColumn("rel", F.coalesce(F.try_divide(F.col(shared), F.col(both)), F.lit(0.0)))


def relational_er(df: DataFrame, id_col: str, block: list[str], cols: list[str], relation: DataFrame, alpha: float, t: float) -> DataFrame:
    """``a, b, score`` with ``(1 - alpha) * attributes + alpha * related things`` of at least t."""
    scored = _related(_hopeful_shares(df, id_col, block, cols, relation, alpha, t), ("k", "both"))
    total = ((1 - alpha) * F.col("attr") + alpha * F.col("rel")).alias("score")
    return scored.select("a", "b", total).where(F.round("score", 9) >= t)


def _forest(x: _Block, alpha: float, t: float) -> Iterator[dict]:
    """``u, v``: links that join the same rows of a block as all its pairs with a score of at least t do.

    ``t`` is met as by a score rounded to nine digits. Things are counted in tiles with a pair they can decide.
    """
    label, least = np.arange(x.n), t - 5e-10
    for lo, hi, later, attr in x.tiles():
        mine = (1 - alpha) * attr
        linked = later & (mine >= least)
        if (later & ~linked & (mine + alpha >= least)).any():
            k, both = x.shared(lo, hi)
            linked = later & (mine + alpha * np.divide(k, both, out=np.zeros(k.shape), where=both > 0) >= least)
        for i in np.flatnonzero(linked.any(axis=1)):
            met = label[linked[i]]
            if (met != label[lo + i]).any():
                met = np.unique(np.append(met, label[lo + i]))
                label[np.isin(label, met)] = met[0]
    moved = np.flatnonzero(label != np.arange(x.n))
    yield {"u": x.ids.take(pa.array(moved)), "v": x.ids.take(pa.array(label[moved]))}


def collective_er(
    df: DataFrame, id_col: str, block: list[str], cols: list[str], relation: DataFrame, alpha: float, t: float, rounds: int | None = None, most: int = 50
) -> DataFrame:
    """``id, comp``: related things count as equal once they are resolved; repeated until nothing changes.

    ``relation(id, other)`` relates things of one kind (others are ids too, or never resolved).
    ``rounds`` asks for that many rounds only; without it, changes after ``most`` are an error.
    """
    ids = df.select(F.col(id_col).alias("node")).distinct()
    # every thing with what is related to it: a round renames things, a row each
    holders = stage(_lists(relation.where("other is not null"), "other", "id").select(F.col("id").alias("other"), F.col("things").alias("ids")), "collective")
    unnamed = relation.where("other is null").select("id", "other")
    tidy(df.sparkSession, always=True)
    label, before = ids.select("node", F.col("node").alias("comp")), None
    for _ in range(most if rounds is None else rounds):
        # a thing that is still itself keeps its name
        moved = label.where("node <> comp").select(F.col("node").alias("other"), "comp")
        named = holders if before is None else holders.join(moved, "other", "left").select(F.coalesce("comp", "other").alias("other"), "ids")
        known = named.select(F.explode("ids").alias("id"), "other").unionByName(unnamed)
        lists = _lists(known.repartition("id"))
        linked = _in_blocks(df, id_col, block, cols, lists, lambda x: _forest(x, alpha, t), f"u {_kind(df, id_col)}, v {_kind(df, id_col)}")
        linked = stage(linked, "collective")
        tidy(df.sparkSession, always=True)
        label = stage(components(linked, ids), "collective")
        now = label.where("node <> comp").count()
        if now == before:
            return label.select(F.col("node").alias("id"), "comp")
        before = now
    if rounds is None:
        raise RuntimeError(f"resolutions still change after {most} rounds")
    return label.select(F.col("node").alias("id"), "comp")
