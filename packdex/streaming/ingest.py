"""Streams of changes: into a live index, and statistics of them by event time.

All run until what is there has been read (``availableNow``), or for as long as they are wanted with another trigger.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import StructType

from packdex.sources.live_index import LiveIndex
from packdex.sources.storage import fresh_path


def files_of(spark: SparkSession, path: str, schema: StructType, per_trigger: int = 1, pattern: str | None = None) -> DataFrame:
    """A stream of the Parquet files that come to a folder, so many to a batch."""
    source = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger)
    return (source.option("pathGlobFilter", pattern) if pattern else source).parquet(path)


def ingest(changes: DataFrame, path: str, checkpoint: str) -> LiveIndex:
    """Applies a stream of (op, rec, text) to the index at ``path``: 'insert' with a number above all before, or 'delete'.

    A batch that is run again after a failure is known by its number and changes nothing.
    """
    spark = changes.sparkSession

    def apply(batch: DataFrame, batch_id: int) -> None:
        held = batch.persist()
        live = LiveIndex.open(batch.sparkSession, path) if batch_id else LiveIndex(batch.sparkSession, path)
        added, gone = held.filter("op = 'insert'").select("rec", "text"), held.filter("op = 'delete'").select("rec")
        live.apply(None if added.isEmpty() else added, None if gone.isEmpty() else gone, batch_id)
        held.unpersist()

    changes.writeStream.foreachBatch(apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return LiveIndex.open(spark, path)


def collected(stream: DataFrame, what: str, mode: str = "append") -> DataFrame:
    """What a stream gives until its sources are read, written to a Parquet folder; of a stream in complete mode, its last state."""
    spark, path = stream.sparkSession, fresh_path(stream.sparkSession, what)
    checkpoint = fresh_path(spark, f"{what}-state")
    if mode == "append":
        stream.writeStream.format("parquet").outputMode("append").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.withColumn("__batch", F.lit(batch_id)).write.mode("overwrite").parquet(f"{path}/{batch_id}")

    stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    every = spark.read.parquet(f"{path}/*")
    last = every.agg(F.max("__batch").alias("__last"))
    return every.join(F.broadcast(last), F.col("__batch") == F.col("__last")).select(*stream.columns)


def running_counts(tokens: DataFrame) -> DataFrame:
    """(term, f_t): after each batch, the records seen so far of each word in it, held as state."""

    def add(key: tuple[str], rows: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        total = (state.get[0] if state.exists else 0) + sum(len(r) for r in rows)
        state.update((total,))
        yield pd.DataFrame({"term": [key[0]], "f_t": [total]})

    return tokens.groupBy("term").applyInPandasWithState(add, "term string, f_t bigint", "total bigint", "update", GroupStateTimeout.NoTimeout)


def windowed(events: DataFrame, window: Callable, late: str = "10 minutes") -> DataFrame:
    """(start, event_type, n): events by windows of their time, given out when the watermark has passed."""
    return events.withWatermark("ts", late).groupBy(window("ts").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")
