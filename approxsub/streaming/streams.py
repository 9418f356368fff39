"""Structured Streaming operators over text events. Counts are sums over strings, so they can be kept up to date.

Events: ``event_id, ts, user_id, event_type, value, props``; the text of an event is ``event_type`` and ``props``.
Each operator takes a batch or a stream and gives the same rows on either.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.kernel import Strings, walk
from ..operators.counting import Keys
from ..operators.trie import build

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
LATE = "10 minutes"


def event_text(events: DataFrame) -> DataFrame:
    return events.withColumn("s", F.concat_ws(" ", "event_type", "props"))


def source(spark: SparkSession, folder: str, files_per_trigger: int = 1, pattern: str | None = None) -> DataFrame:
    """The events of a folder's files (those that ``pattern`` names), a number of files for each micro-batch."""
    reader = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_per_trigger)
    return (reader.option("pathGlobFilter", pattern) if pattern else reader).parquet(folder)


def result(stream: DataFrame, folder: str, mode: str) -> DataFrame:
    """Runs a stream over all that its source holds and reads the result. Each batch is written under its number:
    ``append`` reads all batches, ``complete`` the last one, which holds everything."""
    path = f"{folder}/stream-{uuid.uuid4().hex}"

    def each(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows/batch={number}")

    started = stream.writeStream.foreachBatch(each).outputMode(mode).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start()
    started.awaitTermination()
    if not started.lastProgress:
        return stream.sparkSession.createDataFrame([], stream.schema)
    rows = stream.sparkSession.read.option("basePath", f"{path}/rows").schema(f"{_ddl(stream)}, batch long").parquet(f"{path}/rows")
    if mode == "complete":
        rows = rows.where(F.col("batch") == rows.agg(F.max("batch")).first()[0])
    return rows.drop("batch")


def _ddl(df: DataFrame) -> str:
    return ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema)


def matches(events: DataFrame, keys: list[str], cap: int) -> DataFrame:
    """``event_id, ts, key, d`` of each event and key within ``cap``; ``weight`` (default 1) goes along."""
    trie = build(sorted(keys))
    listed = sorted(keys)
    rows = event_text(events)
    rows = rows if "weight" in rows.columns else rows.withColumn("weight", F.lit(1).cast("long"))

    def run(batches: Iterator[pa.RecordBatch]):
        for b in batches:
            tally = walk(trie, Strings.of([s or "" for s in b.column(3).to_pylist()]), cap, len(listed), pairs=True)
            found = np.concatenate(tally.pairs) if tally.pairs else np.empty((0, 3), np.int64)
            take = pa.array(found[:, 1])
            yield pa.RecordBatch.from_arrays(
                [b.column(0).take(take), b.column(1).take(take), b.column(2).take(take), pa.array([listed[k] for k in found[:, 0]], pa.string()), pa.array(found[:, 2].astype(np.int32))],
                names=["event_id", "ts", "weight", "key", "d"],
            )

    return rows.select("event_id", "ts", "weight", "s").mapInArrow(run, "event_id long, ts timestamp, weight long, key string, d int")


def thresholds(found: DataFrame, cap: int) -> DataFrame:
    """A match at distance d counts for every delta from d to the cap."""
    return found.withColumn("delta", F.explode(F.sequence(F.col("d"), F.lit(cap))))


def running_counts(events: DataFrame, keys: list[str], cap: int) -> DataFrame:
    """``key, delta, c`` so far; a negative weight takes a deleted string back out."""
    return thresholds(matches(events, keys, cap), cap).groupBy("key", "delta").agg(F.sum("weight").alias("c"))


def windowed_counts(events: DataFrame, keys: list[str], cap: int, kind: str = "tumbling") -> DataFrame:
    """Matches in tumbling hours, hours sliding by 15 minutes, or sessions of 30 minutes, behind a watermark."""
    found = matches(events, keys, cap).withWatermark("ts", LATE)
    if kind == "session":
        when = F.session_window("ts", "30 minutes")
    else:
        when = F.window("ts", "1 hour", "15 minutes" if kind == "sliding" else "1 hour")
    made = found.groupBy(when.alias("w"), "key").agg(F.count("*").alias("n"))
    return made.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "key", "n")


def deduplicated(events: DataFrame) -> DataFrame:
    if events.isStreaming:
        return events.withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"])
    return events.dropDuplicates(["event_id"])


def with_keys(found: DataFrame, static: DataFrame) -> DataFrame:
    """Stream-static join with a table that has a row for each key."""
    return found.join(F.broadcast(static), "key")


def interval_join(left: DataFrame, right: DataFrame, minutes: int = 30) -> DataFrame:
    """Events of two types of one user, the right one up to ``minutes`` later."""
    a = left.select(F.col("event_id").alias("first_id"), F.col("ts").alias("first_ts"), "user_id").withWatermark("first_ts", LATE)
    b = right.select(F.col("event_id").alias("second_id"), F.col("ts").alias("second_ts"), F.col("user_id").alias("other")).withWatermark("second_ts", LATE)
    near = (F.col("user_id") == F.col("other")) & (F.col("second_ts") >= F.col("first_ts")) & (F.col("second_ts") <= F.col("first_ts") + F.expr(f"INTERVAL {minutes} MINUTES"))
    return a.join(b, near).select("user_id", "first_id", "second_id", "first_ts", "second_ts")


def drift(errors: DataFrame, limit: float = 3.0) -> DataFrame:
    """``key, n, avg_qerr, drifted`` after each batch: the mean q-error of a key's checked estimates, kept as state."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0.0)
        for f in frames:
            n, total = n + len(f), total + float(f["qerr"].sum())
        state.update((n, total))
        mean = total / max(n, 1)
        yield pd.DataFrame({"key": [key[0]], "n": [n], "avg_qerr": [mean], "drifted": [mean > limit]})

    return errors.groupBy("key").applyInPandasWithState(update, "key string, n long, avg_qerr double, drifted boolean", "n long, total double", "update", GroupStateTimeout.NoTimeout)


def drift_batch(errors: DataFrame, limit: float = 3.0) -> DataFrame:
    made = errors.groupBy("key").agg(F.count("*").alias("n"), F.avg("qerr").alias("avg_qerr"))
    return made.withColumn("drifted", F.col("avg_qerr") > limit)


class LabelTable:
    """A table of ``key, delta, c`` grown by the batches of a stream. A batch's sums are written under its number, so one
    that runs again replaces itself; reading adds the batches up."""

    def __init__(self, path: str):
        self.path = path

    def write(self, counts: DataFrame, batch: int) -> None:
        counts.write.mode("overwrite").parquet(f"{self.path}/batch={batch}")

    def read(self, spark: SparkSession) -> DataFrame:
        rows = spark.read.option("basePath", self.path).parquet(self.path)
        return rows.groupBy("key", "delta").agg(F.sum("c").alias("c"))


def keep_labels(events: DataFrame, keys: list[str], cap: int, table: LabelTable, checkpoint: str):
    """Starts a query that adds each batch's counts to ``table``."""

    def each(batch: DataFrame, number: int) -> None:
        table.write(running_counts(batch, keys, cap), number)

    return events.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def keys_of(keys: list[str]) -> Keys:
    return Keys(sorted(keys), sorted(keys), "base")
