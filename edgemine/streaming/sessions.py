"""Streams of events as growing graph databases: windowed edge types, session graphs, stateful edges, scoring, re-mining."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, files: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(folder)


def vertex(hours: int = 6) -> Column:
    return F.concat(F.col("event_type"), F.lit("/"), F.floor(F.hour("ts") / hours).cast("string"))


def type_counts(events: DataFrame, length: str = "7 days", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Events of each vertex label by window; rows later than the watermark are dropped by a stream, a batch keeps all."""
    windowed = events.withWatermark("ts", late) if events.isStreaming else events
    window = F.window("ts", length, slide) if slide else F.window("ts", length)
    return windowed.groupBy(window.alias("w"), vertex().alias("label")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "label", "n")


def session_graphs(events: DataFrame, gap: str = "12 hours", late: str = "1 day") -> DataFrame:
    """One graph a user and session: its labels, and how many events it has."""
    windowed = events.withWatermark("ts", late) if events.isStreaming else events
    grouped = windowed.groupBy("user_id", F.session_window("ts", gap).alias("w"))
    return grouped.agg(F.array_sort(F.collect_set(vertex())).alias("labels"), F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "labels", "n")


EDGE = "user_id long, a string, b string, elabel string"


def _edges(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    """Edges between a user's successive events; the state is the last one's label and instant. Events of a batch are put in order."""
    last, at = state.get if state.exists else (None, None)
    rows = []
    events = pd.concat(list(batches), ignore_index=True).sort_values(["ts", "event_id"])
    for label, us in zip(events["label"], events["ts"].astype("int64") // 1000 if str(events["ts"].dtype).endswith("[ns]") else events["ts"].astype("datetime64[us]").astype("int64"), strict=True):
        if last is not None and last != label:
            rows.append((key[0], min(last, label), max(last, label), "1" if us - at <= 6 * 3600 * 1_000_000 else "2"))
        last, at = label, int(us)
    state.update((last, at))
    yield pd.DataFrame(rows, columns=["user_id", "a", "b", "elabel"])


def stateful_edges(events: DataFrame) -> DataFrame:
    """A stream of session edges, kept by a state of one event a user."""
    labelled = events.select("user_id", "event_id", "ts", vertex().alias("label"))
    return labelled.groupBy("user_id").applyInPandasWithState(_edges, EDGE, "label string, us long", "append", "NoTimeout")


def without_replays(events: DataFrame, late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def score_sessions(graphs: DataFrame, patterns: DataFrame) -> DataFrame:
    """Arriving session graphs (user_id, start, labels) and the label sets of a static table (pattern, labels) that they hold.

    A set is met by its first label, an equi-join; the others are looked up in the graph's own labels.
    """
    needed = patterns.where(F.size("labels") > 0).select("pattern", F.col("labels").alias("needed"), F.col("labels")[0].alias("label"))
    held = graphs.withColumn("label", F.explode("labels")).join(needed, "label").where(F.size(F.array_except("needed", "labels")) == 0)
    return held.select("user_id", "start", "pattern")


def on_each_batch(stream: DataFrame, act: Callable[[DataFrame, int], None], checkpoint: str):
    """Runs `act`, such as a new mining run over the closed windows, on each batch."""
    return stream.writeStream.foreachBatch(act).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def to_memory(stream: DataFrame, name: str, mode: str = "append"):
    return stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
