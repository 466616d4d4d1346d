"""Byte-balanced contiguous sharding by global prefix sums of sizes, in DataFrame operations only."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from taxalign.session import stage

SHARDS = 8


def shard(docs: DataFrame, shards: int = SHARDS, partitions: int | None = None) -> DataFrame:
    """``doc_id, size, text_crc32, shard, slot`` with shards that are runs of the id order.

    ``size`` is the text's UTF-8 bytes (null: none) plus 1. Rows are range partitioned by id
    and written, so the totals and the sums see one and the same partitioning. Totals per
    partition give each partition's start; a row's own start is that plus a running sum inside
    its partition. The shard is the eighth of all bytes in which the row's middle lies, so two
    shards differ by less than the two largest rows. Slots count from 0 in each shard. Null ids
    come first; equal ids are ordered by checksum and size; an empty table gives no rows.
    """
    text = F.coalesce("text", F.lit(""))
    narrow = docs.select(
        "doc_id",
        (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
    )
    order = ["doc_id", "text_crc32", "size"]
    ranged = narrow.repartitionByRange(partitions, *order) if partitions else narrow.repartitionByRange(*order)
    ranged = stage(ranged.withColumn("part", F.spark_partition_id()), "shard")

    total = ranged.groupBy("part").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("rows"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    # one row per partition, so this single-task window is small whatever the input
    start = total.select(
        "part",
        F.coalesce(F.sum("bytes").over(before), F.lit(0)).alias("bytes_before"),
        F.coalesce(F.sum("rows").over(before), F.lit(0)).alias("rows_before"),
        F.sum("bytes").over(everything).alias("bytes_all"),
    )
    inside = Window.partitionBy("part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    placed = (
        ranged.select(
            *order,
            "part",
            F.sum("size").over(inside).alias("upto"),
            F.row_number().over(Window.partitionBy("part").orderBy(*order)).alias("nth"),
        )
        .join(F.broadcast(start), "part")
        .select(
            "doc_id",
            "size",
            "text_crc32",
            # twice the middle of the row's bytes, against twice the total: whole numbers only
            F.expr(f"cast(((2 * (bytes_before + upto) - size) * {shards}) div (2 * bytes_all) as int)").alias("shard"),
            (F.col("rows_before") + F.col("nth") - 1).alias("place"),
        )
    )
    placed = stage(placed, "shard")
    first = placed.groupBy("shard").agg(F.min("place").alias("first"))  # at most one row per shard
    return placed.join(F.broadcast(first), "shard").select(
        "doc_id", "size", "text_crc32", "shard", (F.col("place") - F.col("first")).alias("slot")
    )


def digest(docs: DataFrame, shards: int = SHARDS) -> DataFrame:
    """The contract's columns: law ``bytes``, no grown shard."""
    return shard(docs, shards).select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit("bytes").alias("law"),
        "shard",
        "slot",
        F.lit(None).cast("int").alias("grown_shard"),
    )
