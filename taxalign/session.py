"""Session helpers: table access and cutting of lineage into the shared folder."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """One of the given Parquet tables; column pruning and filters reach the scan."""
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def unsent(df: DataFrame) -> DataFrame:
    """``df`` for joins that shuffle both sides, whatever the size of its files.

    A dictionary holds a million repeated names in a few megabytes of Parquet. Spark takes the
    size of the files for that of the rows, and would gather all of them in the driver to send
    them to every task. The hint reaches joins of what is selected from ``df``, too.
    """
    return df.hint("merge")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share.

    A cluster names it in ``spark.checkpoint.dir``. Only on one machine (a local master) may
    that be unset; then a temporary folder of this process is chosen.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    known = spark.sparkContext._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise RuntimeError("executors share no folder: name one in spark.checkpoint.dir")
    folder = "file://" + tempfile.mkdtemp(prefix="taxalign-")
    spark.sparkContext.setCheckpointDir(folder)
    atexit.register(_remove, spark, folder)
    return folder


def _remove(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        if jvm is not None:
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # the session is gone; nothing is left to tidy with
        return


#: Rows of a staged file aimed at where the number of rows is known, and files written at least.
FILE_ROWS, FILES = 200_000, 8


def stage(df: DataFrame, name: str = "step", rows: int | None = None) -> DataFrame:
    """Write ``df`` as a Parquet table in the shared folder and return a scan of it.

    With ``rows``, about how many there are, narrow tables of few rows are written in few files.

    The scan has no lineage, so a lost executor costs a re-read, and a plan that uses
    the table twice does not compute it twice. The table goes when the process ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/taxalign-{name}-{uuid.uuid4().hex}"
    out = df if rows is None else df.coalesce(max(FILES, rows // FILE_ROWS))
    out.write.parquet(path)
    atexit.register(_remove, spark, path)
    tidy(spark)
    return spark.read.schema(df.schema).parquet(path)


#: Part of the driver's heap from which :func:`tidy` collects.
TIDY = 1 / 3


def tidy(spark: SparkSession, always: bool = False) -> bool:
    """Let the driver's JVM give back what ended steps left, where its heap has grown or ``always``; says whether it did.

    Plans, metrics, broadcasts and shuffles of a step are garbage once its table is written. A heap
    of many short steps grows to its bound before the JVM collects them, and Spark removes
    broadcasts and shuffle files only when their handles are collected.
    """
    jvm = spark.sparkContext._jvm
    heap = jvm.java.lang.Runtime.getRuntime()
    if not always and heap.totalMemory() <= TIDY * heap.maxMemory():
        return False
    jvm.java.lang.System.gc()
    return True


def stage_each(tables: Iterable[DataFrame], name: str = "part", rows: int | None = None) -> DataFrame:
    """The union by name of ``tables``, each staged before the next is made.

    A union of many long plans is one plan: its stages run at once, all their shuffles stay on
    disk to its end, and the driver plans the whole again whenever one of them ends. Here only
    one table's plan and shuffles are there at a time. Give a generator.
    """
    out = None
    for table in tables:
        one = stage(table, name, rows)
        table = None
        tidy(one.sparkSession, always=True)
        out = one if out is None else out.unionByName(one)
    if out is None:
        raise ValueError("no tables")
    return out


def drop_staged(df: DataFrame) -> None:
    """Delete the files behind a staged table that no later step reads."""
    for f in {p.rsplit("/", 1)[0] for p in df.inputFiles()}:
        if "/taxalign-" in f:
            _remove(df.sparkSession, f)
