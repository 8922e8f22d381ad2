"""Reading and writing tables, and the shared folder in which iterative plans cut their lineage."""

from __future__ import annotations

import uuid
from collections.abc import Iterable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

from ..schemas import TABLES


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table with its declared schema; columns are pruned and filters pushed by the scan."""
    return spark.read.schema(TABLES[name]).parquet(f"{sf_dir}/{name}.parquet")


def read_as(spark: SparkSession, path: str, fmt: str, schema: str, **options) -> DataFrame:
    """CSV, JSON, text or ORC files with a declared schema."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def save(df: DataFrame, path: str, fmt: str = "parquet", partition: list[str] | None = None, sort: list[str] | None = None, mode: str = "overwrite", **options) -> None:
    """Write files, partitioned by directory and sorted within partitions where asked."""
    if sort:
        df = df.sortWithinPartitions(*(partition or []), *sort)
    writer = df.write.format(fmt).mode(mode).options(**options)
    (writer.partitionBy(*partition) if partition else writer).save(path)


def save_bucketed(df: DataFrame, name: str, buckets: int, by: list[str], sort: list[str]) -> None:
    """A bucketed, sorted warehouse table: later joins and aggregates on ``by`` need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, *by).sortBy(*sort).saveAsTable(name)


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a local master without one gets a folder below its warehouse."""
    sc = spark.sparkContext
    folder = sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not folder:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        folder = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/ctxrank-shared-{uuid.uuid4().hex}"
        sc.setCheckpointDir(folder)
    return folder


#: While a table is written, or a plan runs once: Spark removes its shuffle files as soon as it is done.
ONCE = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true"}
_SCOPES: list[list[DataFrame]] = []


@contextmanager
def settings(spark: SparkSession, values: dict[str, str]) -> Iterator[None]:
    """Runtime settings for a while; what was set before is set again."""
    before = {k: spark.conf.get(k, None) for k in values}
    try:
        for k, v in values.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


@contextmanager
def scratch() -> Iterator[None]:
    """Tables that are written without partitions meanwhile are deleted at the end."""
    _SCOPES.append(written := [])
    try:
        yield
    finally:
        _SCOPES.remove(written)
        for df in written:
            discard(df)


def materialise(df: DataFrame, label: str, partition: list[str] | None = None) -> DataFrame:
    """Write to the shared folder and read back: the plan stays small and survives lost executors."""
    path = f"{shared_folder(df.sparkSession).rstrip('/')}/rounds/{label}-{uuid.uuid4().hex}"
    with settings(df.sparkSession, ONCE):
        (df.write.partitionBy(*partition) if partition else df.write).parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path).select(*df.columns)
    if _SCOPES and not partition:
        _SCOPES[-1].append(back)
    return back


def materialise_by(df: DataFrame, label: str, by: str, buckets: int, dealt: bool = False, more: Iterable[DataFrame] = ()) -> DataFrame:
    """``materialise`` in buckets of ``by``: what is grouped by that column later needs no shuffle. ``dealt``: the rows are
    in ``buckets`` partitions of ``by`` already. ``more``: tables appended one after the other, so that only one of them is
    in shuffle files."""
    spark = df.sparkSession
    name = f"{label.replace('-', '_')}_{uuid.uuid4().hex}"
    path = f"{shared_folder(spark).rstrip('/')}/rounds/{name}"
    for part in (df, *more):
        with settings(spark, ONCE):
            rows = part if dealt else part.repartition(buckets, by)
            rows.write.mode("append").bucketBy(buckets, by).option("path", path).option("compression", "zstd").saveAsTable(name)
    back = spark.table(name)
    if _SCOPES:
        _SCOPES[-1].append(back)
    return back


def discard(df: DataFrame) -> None:
    """Delete a table that ``materialise`` wrote without partitions; other tables' files are left alone."""
    spark = df.sparkSession
    path_of = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
    own = path_of(f"{shared_folder(spark).rstrip('/')}/rounds").toUri().getPath()
    for name in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = path_of(name)
        if path.getParent().toUri().getPath() != own:
            raise ValueError(f"{name} is not a table of the shared folder")
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
