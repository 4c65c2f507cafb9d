"""Changes as a stream.

The exact path has no watermark: differences add up in any order, so late rows are simply added.  Watermarks bound
the state of reports and of replay detection only.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cuberange.sources.store import CubeStore
from cuberange.sources.tables import shared_path
from cuberange.spec import CubeSpec, encode_rows

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str, files_per_batch: int = 1) -> DataFrame:
    """The events table as a file stream, with ts as a timestamp, which watermarks need."""
    stream = (spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).option("pathGlobFilter", "events*.parquet")
              .option("recursiveFileLookup", "true").parquet(sf_dir))
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, name: str, mode: str, keys: list[str] = (), checkpoint: str | None = None) -> DataFrame:
    """Runs all that is there now into files of the shared folder and gives them as a DataFrame, so that no row is held by
    the driver.  In update mode the last row of each of `keys` counts.  A run over the same checkpoint goes on in the
    same files."""
    spark = stream.sparkSession
    at = checkpoint.rstrip("/") if checkpoint else shared_path(spark, name)
    rows = f"{at}-rows"
    if mode == "append":
        writer = stream.writeStream.format("parquet").option("path", rows)
    else:
        # Complete answers replace each other; updates lie side by side, and a replayed batch replaces itself.
        place = (lambda k: rows) if mode == "complete" else (lambda k: f"{rows}/batch={k}")
        spark.createDataFrame([], stream.schema).write.mode("ignore").parquet(place(-1))
        writer = stream.writeStream.foreachBatch(lambda df, k: df.write.mode("overwrite").parquet(place(k)))
    writer.outputMode(mode).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()
    if mode != "update":
        return spark.read.schema(stream.schema).parquet(rows)
    rest = [c for c in stream.columns if c not in keys]
    found = spark.read.schema(T.StructType([*stream.schema, T.StructField("batch", T.LongType())])).parquet(rows)
    return found.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("_last")).select(*keys, "_last.*")


def ingest(stream: DataFrame, store: CubeStore, checkpoint: str):
    """Each micro-batch becomes a run under its batch id; a replayed batch replaces itself."""
    return (stream.writeStream.foreachBatch(lambda df, batch_id: store.append(df, batch_id)).option("checkpointLocation", checkpoint)
            .trigger(availableNow=True).start())


def stream_overlay(stream: DataFrame, spec: CubeSpec) -> DataFrame:
    """Running net change per position (update or complete mode)."""
    rows = encode_rows(stream, spec)
    return rows.groupBy(*spec.coords).agg(F.sum("m").alias("delta"), F.count("*").alias("n_upd"))


def once(stream: DataFrame, delay: str = "2 days") -> DataFrame:
    """Each event id once, replays within the delay left out."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def windowed(stream: DataFrame, length: str, slide: str | None = None, delay: str | None = None) -> DataFrame:
    """Sum per tumbling or sliding window."""
    if delay:
        stream = stream.withWatermark("ts", delay)
    return (stream.groupBy(F.window("ts", length, slide) if slide else F.window("ts", length))
            .agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))
            .select(F.col("window.start").alias("start"), "n", "cents"))


def sessions(stream: DataFrame, gap: str = "6 hours") -> DataFrame:
    return (stream.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("n"))
            .select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n"))


def running_totals(stream: DataFrame) -> DataFrame:
    """Running sum per user, kept as state by an arbitrary stateful operator; one row per user and micro-batch."""
    def step(key, parts, state):
        total = state.get[0] if state.exists else 0
        n = 0
        for pdf in parts:
            total += int(pdf["cents"].sum())
            n += len(pdf)
        state.update((total,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})

    rows = stream.select("user_id", F.round(F.col("value") * 100).cast("long").alias("cents"))
    return rows.groupBy("user_id").applyInPandasWithState(step, "user_id long, n long, total long", "total long", "append", "NoTimeout")
