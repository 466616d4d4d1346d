"""Readers and writers: declared schemas in, partitioned or bucketed tables out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "csv", "json", "text")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """A table of one of ``FORMATS``; only Parquet may go without a declared schema."""
    if kind not in FORMATS:
        raise ValueError(f"kind must be one of {FORMATS}")
    if schema is None and kind in ("csv", "json"):
        raise ValueError(f"{kind} needs a declared schema; nothing is inferred")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema else reader).format(kind).load(path)


def in_memory(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """Hand-made rows under a declared schema."""
    return spark.createDataFrame(rows, schema)


def save(df: DataFrame, path: str, kind: str = "parquet", by: list[str] | None = None, sort: list[str] | None = None) -> None:
    """Write rows partitioned by ``by`` (source, category) and sorted inside files by ``sort``."""
    if kind not in FORMATS:
        raise ValueError(f"kind must be one of {FORMATS}")
    out = df.repartition(*by) if by else df
    out = out.sortWithinPartitions(*[*(by or []), *sort]) if sort else out
    writer = out.write.mode("overwrite").format(kind)
    (writer.partitionBy(*by) if by else writer).save(path)


def save_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A table whose later joins on ``key`` need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
