"""Streams of queries, objects and events, with Structured Streaming."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subrange.config import RangeConfig
from subrange.functions.scores import add_scores
from subrange.operators.search import multipivot_join


def replay(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """A table's files as a stream, ``files`` a batch. The path may name a folder or one file:
    as a pattern it is taken either way."""
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(f"{path[:-1]}[{path[-1]}]")


def drain(stream: DataFrame, name: str, mode: str = "complete", checkpoint: str | None = None) -> DataFrame:
    """All that a bounded replay yields, as a table in memory (for tests and small results)."""
    writer = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    writer.start().awaitTermination()
    return stream.sparkSession.table(name)


def drain_files(stream: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """All that a bounded replay yields by appending, as files that executors write: for results of
    any size. Both folders must be ones that all machines share."""
    stream.writeStream.format("parquet").option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start(path).awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(path)


def tumbling(events: DataFrame, length: str = "1 day", late: str = "2 days") -> DataFrame:
    """Count and sum by window and type."""
    w = events.withWatermark("ts", late).groupBy(F.window("ts", length), "event_type")
    return w.agg(F.count("*").alias("n"), F.sum("cents").alias("cents")).select(F.col("window.start").alias("start"), "event_type", "n", "cents")


def sliding(events: DataFrame, length: str = "2 days", step: str = "1 day", late: str = "2 days") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.window("ts", length, step))
    return w.agg(F.count("*").alias("n"), F.sum("cents").alias("cents")).select(F.col("window.start").alias("start"), "n", "cents")


def sessions(events: DataFrame, gap: str = "12 hours", late: str = "2 days") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id")
    return w.agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def deduplicated(events: DataFrame, key: str = "event_id", late: str | None = "2 days") -> DataFrame:
    """First rows of each key. With a watermark, state is bounded, but rows that come later than
    that are lost and repeats further apart stay; without one (None) all keys are kept as state."""
    if late is None:
        return events.dropDuplicates([key])
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def answer_queries(queries: DataFrame, scored: DataFrame, pivots: list[list[float]], cfg: RangeConfig, path: str, checkpoint: str, bounds: list[float] | None = None):
    """A stream of queries against a stored index: each batch is one batch search."""

    def one(batch: DataFrame, batch_id: int) -> None:
        multipivot_join(scored, pivots, batch, cfg, bounds).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return queries.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def score_objects(objects: DataFrame, pivots: list[list[float]], cfg: RangeConfig) -> DataFrame:
    """A stream of new objects, scored without state; append it to the index's data."""
    return add_scores(objects, pivots, cfg)


def pruning_drift(counts: DataFrame, length: str = "1 hour", late: str = "2 hours", least: float = 0.2) -> DataFrame:
    """Share pruned by window from (ts, pruned, n_others); ``low`` calls for new pivots."""
    w = counts.withWatermark("ts", late).groupBy(F.window("ts", length))
    share = F.sum("pruned") / F.sum("n_others")
    return w.agg(share.alias("share")).select(F.col("window.start").alias("start"), "share", (F.col("share") < least).alias("low"))


def last_values(events: DataFrame, size: int = 8) -> DataFrame:
    """The last ``size`` values of each user as a vector, kept as state between batches."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held = list(state.get[0]) if state.exists else []
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        held = (held + rows["value"].tolist())[-size:]
        state.update((held,))
        yield pd.DataFrame({"user_id": [key[0]], "v": [held]})

    return events.groupBy("user_id").applyInPandasWithState(step, "user_id long, v array<double>", "held array<double>", "update", "NoTimeout")
