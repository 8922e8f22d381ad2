"""Shared helpers: reading tables, cutting lineage into the shared folder, byte-level words."""

from __future__ import annotations

import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, through Spark's reader only (the path may be in any store)."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share (``spark.checkpoint.dir``).

    Where none is configured, a local master gets one below its warehouse; a cluster has to name one.
    """
    sc = spark.sparkContext
    folder = sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not folder:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        folder = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/ctxrank-shared-{uuid.uuid4().hex}"
        sc.setCheckpointDir(folder)
    return folder


#: Runtime settings of an execution that writes a table: Spark removes its shuffle files at once when it is done, and
#: batches for Python are small, whatever the length of the rows.
WHILE_WRITING = {
    "spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true",
    "spark.sql.execution.arrow.maxRecordsPerBatch": "1024",
    "spark.sql.execution.arrow.maxBytesPerBatch": str(1 << 24),
}


@contextmanager
def settings(spark: SparkSession, values: dict[str, str]):
    """Runtime settings for a while; what was set before is set again."""
    before = {k: spark.conf.get(k, None) for k in values}
    try:
        for k, v in values.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage is cut and survives lost executors.

    The written table replaces the shuffles behind it, so their files are removed when it is complete.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark).rstrip('/')}/tables/{label}-{uuid.uuid4().hex}"
    with settings(spark, WHILE_WRITING):
        df.write.mode("error").option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def materialise_by(df: DataFrame, label: str, column: str) -> DataFrame:
    """``materialise`` in buckets of ``column``: what is grouped by that column later needs no shuffle of the table."""
    spark = df.sparkSession
    name = f"{label.replace('-', '_')}_{uuid.uuid4().hex}"
    path = f"{shared_folder(spark).rstrip('/')}/tables/{name}"
    buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
    with settings(spark, WHILE_WRITING):
        df.write.bucketBy(buckets, column).option("path", path).option("compression", "zstd").saveAsTable(name)
    return spark.table(name)


def small(df: DataFrame, rows: int, most: int = 1_000_000) -> DataFrame:
    """``df`` of so many (thin) rows, broadcast unless there are too many; the optimiser then chooses."""
    return F.broadcast(df) if rows <= most else df


def ascii_lower(text):
    """Lower-case A-Z only; every other code point stays."""
    return F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER)


def words_of(raw: bytes | None) -> list[bytes]:
    """Words ``[^\\x20\\x09-\\x0D]+`` of the text with A-Z lower-cased (bytes.lower and bytes.split are ASCII-only)."""
    return raw.lower().split() if raw else []


def discard(df: DataFrame) -> None:
    """Delete a table written by ``materialise`` that is no longer needed; other tables' files are left alone."""
    spark = df.sparkSession
    jvm = spark.sparkContext._jvm
    for name in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(name)
        own = jvm.org.apache.hadoop.fs.Path(f"{shared_folder(spark).rstrip('/')}/tables")
        if path.getParent().toUri().getPath() != own.toUri().getPath():
            raise ValueError(f"{name} is not a table of the shared folder")
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
