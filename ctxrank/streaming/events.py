"""Structured Streaming over events and documents: sources and sinks, windows, lateness, state, joins, index upkeep."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.joins import small
from ..schemas import TABLES
from ..sources.tables import shared_folder


def read(spark: SparkSession, folder: str, name: str, glob: str | None = None, files_per_batch: int | None = 1) -> DataFrame:
    """A table's files as a stream; event times become instants, as watermarks need. Without ``files_per_batch`` all files
    that are there are one batch."""
    reader = spark.readStream.schema(TABLES[name])
    reader = reader.option("maxFilesPerTrigger", files_per_batch) if files_per_batch else reader
    df = (reader.option("pathGlobFilter", glob) if glob else reader).parquet(folder)
    return df.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in df.columns else df


def given(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table as a stream, be it one file or a folder of files, in one batch: its files follow no order of time.

    The bracket makes the path a pattern: a plain path has to be a folder here, and a pattern may name a file as well.
    """
    return read(spark, f"{sf_dir.rstrip('/')}/{name}.parque[t]", name, files_per_batch=None)


def run(df: DataFrame, mode: str = "append", sink: str = "parquet", **options) -> DataFrame:
    """Run a stream over all that is there, to files of the shared folder or to a memory table (which the driver holds), and
    return what it wrote. File sinks only append, so other modes write a folder per batch; of complete results the last stays."""
    spark = df.sparkSession
    name = f"stream_{uuid.uuid4().hex[:12]}"
    base = f"{shared_folder(spark).rstrip('/')}/streams/{name}"
    if sink != "memory" and mode != "append":
        return _run_whole(df, mode, sink, base, **options)
    writer = df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{base}/state").options(**options)
    if sink == "memory":
        query = writer.format("memory").queryName(name).start()
    else:
        query = writer.format(sink).option("path", f"{base}/out").start()
    query.awaitTermination()
    return spark.table(name) if sink == "memory" else spark.read.schema(df.schema).format(sink).load(f"{base}/out")


def _run_whole(df: DataFrame, mode: str, sink: str, base: str, **options) -> DataFrame:
    """``run`` in complete or update mode: every batch's rows go to a folder of its number, so a repeated batch replaces itself."""
    spark, written = df.sparkSession, []

    def each(batch: DataFrame, number: int) -> None:
        batch.write.format(sink).mode("overwrite").options(**options).save(f"{base}/out/{number}")
        written.append(f"{base}/out/{number}")

    run_batches(df, each, mode, f"{base}/state")
    paths = written[-1:] if mode == "complete" else written
    return spark.read.schema(df.schema).format(sink).load(paths) if paths else spark.createDataFrame([], df.schema)


def run_batches(df: DataFrame, each, mode: str = "append", state: str | None = None) -> None:
    """Run a stream with ``each(batch, number)``, for sinks and upkeep that Spark doesn't have."""
    state = state or f"{shared_folder(df.sparkSession).rstrip('/')}/streams/{uuid.uuid4().hex[:12]}"
    df.writeStream.foreachBatch(each).outputMode(mode).trigger(availableNow=True).option("checkpointLocation", state).start().awaitTermination()


def with_lateness(df: DataFrame, delay: str, col: str = "ts") -> DataFrame:
    return df.withWatermark(col, delay)


def windowed(df: DataFrame, kind: str, size: str, slide: str | None = None, keys: tuple[str, ...] = ()) -> DataFrame:
    """Counts and sums per tumbling, sliding or session window."""
    w = F.session_window("ts", size) if kind == "session" else F.window("ts", size, slide or size)
    return df.groupBy(w.alias("w"), *keys).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), *keys, "n", "total")


def dedup(df: DataFrame, keys: list[str], delay: str) -> DataFrame:
    return df.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys)


def join_static(df: DataFrame, static: DataFrame, on: str) -> DataFrame:
    return small(df, static, [on])


def join_interval(a: DataFrame, b: DataFrame, key: str, within: str, delay: str) -> DataFrame:
    """Pairs of one key where b follows a within an interval; watermarks bound the state of both sides."""
    left = a.withWatermark("ts", delay).select(F.col(key).alias("k"), F.col("event_id").alias("first"), F.col("ts").alias("t1"))
    right = b.withWatermark("ts", delay).select(F.col(key).alias("k2"), F.col("event_id").alias("second"), F.col("ts").alias("t2"))
    return left.join(right, (F.col("k") == F.col("k2")) & (F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"interval {within}"))).select(F.col("k").alias(key), "first", "second")


def decay_interest(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """A user's interest per concept, halved every HALF_LIFE seconds; emitted after each batch, dropped when it times out."""
    half_life = 86_400.0
    if state.hasTimedOut:
        state.remove()
        return
    weights, last = state.get if state.exists else ("", 0.0)
    table = {int(h): float(x) for h, x in (p.split("=") for p in weights.split(",") if p)}
    for pdf in batches:
        for row in pdf.sort_values("ts").itertuples():
            now = row.ts.timestamp()
            factor = 0.5 ** (max(0.0, now - last) / half_life) if last else 1.0
            table = {h: x * factor for h, x in table.items()}
            table[int(row.concept)] = table.get(int(row.concept), 0.0) + float(row.value)
            last = max(last, now)
    state.update((",".join(f"{h}={x!r}" for h, x in sorted(table.items())), last))
    yield pd.DataFrame({"user_id": [key[0]] * len(table), "concept": list(table), "weight": [round(x, 6) for x in table.values()]})


def user_context(df: DataFrame, c: int, delay: str = "1 hour") -> DataFrame:
    """(user_id, concept, weight) updates of every user's decayed interest; props.k names the concept."""
    events = df.withWatermark("ts", delay).select("user_id", "ts", F.pmod(F.get_json_object("props", "$.k").cast("int"), F.lit(c)).alias("concept"), F.coalesce("value", F.lit(0.0)).alias("value")).where("concept is not null")
    return events.groupBy("user_id").applyInPandasWithState(decay_interest, "user_id long, concept int, weight double", "weights string, last double", "update", GroupStateTimeout.NoTimeout)
