"""Event streams as rasters: counts by hour and user, late data, sessions, running ledgers, and upserts of touched tiles."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import store as st
from ..shared import fresh_path

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
HOUR = "timestampdiff(HOUR, timestamp'2024-01-01 00:00:00', window.start)"


def stream_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of files, with a zoned event time for watermarks (session time zone)."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("at", F.col("ts").cast("timestamp"))


def finished(stream: DataFrame, mode: str) -> DataFrame:
    """The table that a query gives once all available input is read; batches are written to files, none is held by the driver.

    complete: what the last batch says. append and update: the rows of all batches.
    """
    spark = stream.sparkSession
    folder, numbers = fresh_path(spark, "stream"), [-1]

    def keep(batch: DataFrame, number: int) -> None:
        numbers.append(number)
        batch.write.mode("overwrite").parquet(f"{folder}/out/batch={number}")

    query = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    out = spark.read.schema(stream.schema.add("batch", "long")).parquet(f"{folder}/out")
    if mode == "complete":
        out = out.where(F.col("batch") == F.lit(numbers[-1]))
    return out.drop("batch")


def hourly_counts(stream: DataFrame) -> DataFrame:
    """row (hour), col (user), value (events): a raster's cells."""
    counted = stream.withWatermark("at", "1 hour").groupBy(F.window("at", "1 hour"), "user_id").agg(F.count(F.lit(1)).alias("value"))
    return counted.select(F.expr(HOUR).alias("row"), F.col("user_id").alias("col"), "value")


def sliding_counts(stream: DataFrame) -> DataFrame:
    """row (first hour), n: events of six hours, each hour anew."""
    counted = stream.withWatermark("at", "1 hour").groupBy(F.window("at", "6 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    return counted.select(F.expr(HOUR).alias("row"), "n")


def sessions(stream: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """user_id, begin, n of each session."""
    found = stream.withWatermark("at", "1 hour").groupBy(F.session_window("at", gap).alias("s"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return found.select("user_id", F.unix_micros("s.start").alias("begin"), "n")


def distinct_events(stream: DataFrame) -> DataFrame:
    return stream.withWatermark("at", "1 hour").dropDuplicatesWithinWatermark(["event_id"])


def with_names(stream: DataFrame, customer: DataFrame) -> DataFrame:
    """event_id, user_id, nation: events with a static table's columns."""
    return stream.join(F.broadcast(customer), stream["user_id"] == customer["c_custkey"]).select("event_id", "user_id", F.col("c_nationkey").cast("long").alias("nation"))


def running_totals(stream: DataFrame) -> DataFrame:
    """user_id, total: events of each user so far, held as state from batch to batch; the last row of a user counts."""
    def add(key: tuple, frames: Iterator, state) -> Iterator:
        import pandas as pd

        total = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((total,))
        yield pd.DataFrame({"user_id": [key[0]], "total": [total]})

    return stream.select("user_id").groupBy("user_id").applyInPandasWithState(add, "user_id long, total long", "total long", "update", "NoTimeout")


def closed_hours(spark: SparkSession, batches: list[DataFrame], columns: str = "at timestamp, user_id long") -> DataFrame:
    """hourly_counts() of batches that arrive one after the other, hours closed by the watermark only.

    Rows of an hour that was closed before they came are dropped. Each batch is one run of
    the same query, so that watermark and counts go on from its checkpoint.
    """
    folder = fresh_path(spark, "hours")
    for batch in batches:
        batch.write.mode("append").parquet(f"{folder}/in")
        counted = hourly_counts(spark.readStream.schema(columns).parquet(f"{folder}/in"))
        query = counted.writeStream.outputMode("append").format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
        query.awaitTermination()
    return spark.read.parquet(f"{folder}/out")


VERSIONED = st.TILE + ", version long"


def start_versions(store: st.Store, path: str) -> None:
    """The first version of a store that streams change."""
    store.tiles.sortWithinPartitions("tile_path").write.mode("overwrite").parquet(f"{path}/version=0")


def latest(spark: SparkSession, path: str, spec: st.Spec, below: int | None = None) -> st.Store:
    """The store of the newest version of each tile (older than `below`, if given)."""
    tiles = spark.read.schema(VERSIONED).parquet(path)
    tiles = tiles if below is None else tiles.where(F.col("version") < below)
    newest = tiles.groupBy("tile_path").agg(F.max("version").alias("version"))
    return st.Store(spec, tiles.join(newest, ["tile_path", "version"], "left_semi").drop("version"))


def upsert_stream(stream: DataFrame, path: str, spec: st.Spec, checkpoint: str) -> None:
    """Keep a versioned store at `path` (start_versions()) up to date with cells (row, col, value) that a stream brings.

    A batch decodes, changes and writes only the tiles that it touches, as the next version. Batches are numbered by
    the checkpoint, so that a restart goes on where it ended, and a batch that runs again writes the same version anew.
    """
    spark = stream.sparkSession

    def apply(batch: DataFrame, number: int) -> None:
        _, again = st.reencoded(latest(spark, path, spec, number + 1), batch)
        again.sortWithinPartitions("tile_path").write.mode("overwrite").parquet(f"{path}/version={number + 1}")

    query = stream.writeStream.outputMode("update").foreachBatch(apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()


def upserted_hours(spark: SparkSession, batches: list[DataFrame], spec: st.Spec, columns: str = "at timestamp, user_id long") -> st.Store:
    """The raster of hourly counts, kept by upserts of what each batch changes."""
    folder = fresh_path(spark, "upserts")
    empty = spark.createDataFrame([], "row long, col long, value long")
    start_versions(st.encode_tiles(empty, spec), f"{folder}/tiles")
    for batch in batches:
        batch.write.mode("append").parquet(f"{folder}/in")
        counted = hourly_counts(spark.readStream.schema(columns).parquet(f"{folder}/in"))
        upsert_stream(counted, f"{folder}/tiles", spec, f"{folder}/state")
    return latest(spark, f"{folder}/tiles", spec)
