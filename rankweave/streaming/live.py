"""Measurements as they arrive: windows of events as matrix epochs, and mining of closed windows."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from rankweave.operators.miner import MiningResult, mine
from rankweave.operators.support import Threshold


def clean_events(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """Event time as a timestamp with a watermark, and each event once within it."""
    timed = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", delay)
    return timed.dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else timed.dropDuplicates(["event_id"])


def windowed_counts(events: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    """Events, their sum and distinct windows by type: tumbling, or sliding with ``slide``."""
    window = F.window("at", length, slide) if slide else F.window("at", length)
    return clean_events(events).groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n", "total")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    grouped = clean_events(events).groupBy(F.session_window("at", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return grouped.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def stream_cells(events: DataFrame, length: str = "1 day") -> DataFrame:
    """row_id, col_id, epoch, rep order and value of each measurement; the epoch is the window's start."""
    return clean_events(events).select(F.col("user_id").cast("string").alias("row_id"), F.col("event_type").alias("col_id"), F.window("at", length)["start"].alias("epoch"), "event_id", "value").filter(F.col("value").isNotNull())


def pair_support_of_epoch(cells: DataFrame) -> DataFrame:
    """epoch, a, b, hits, combos: replicate pairs of each row that ascend from a to b, per closed window."""
    x = cells.select("row_id", "epoch", F.col("col_id").alias("a"), F.col("value").alias("x"))
    y = cells.select("row_id", "epoch", F.col("col_id").alias("b"), F.col("value").alias("y"))
    return x.join(y, ["row_id", "epoch"]).filter("a <> b").groupBy("epoch", "a", "b").agg(F.sum(F.when(F.col("x") < F.col("y"), 1).otherwise(0)).alias("hits"), F.count("*").alias("combos"))


def mine_stream(events: DataFrame, checkpoint: str, threshold: Threshold, sink: Callable[[MiningResult, int], None], replicates: int | None = None, max_len: int | None = None) -> StreamingQuery:
    """Each micro-batch's cells are mined when it closes. A replayed batch has the same cells and so the same patterns.

    All measurements and lengths count unless ``replicates`` or ``max_len`` limits them.
    """
    from pyspark.sql import Window

    def close(batch: DataFrame, number: int) -> None:
        order = Window.partitionBy("row_id", "col_id").orderBy("event_id")
        cells = batch.withColumn("rep", F.row_number().over(order)).select("row_id", "col_id", "rep", "value")
        sink(mine(cells, threshold, max_len=max_len, ragged="row", replicates=replicates), number)

    return stream_cells(events).writeStream.foreachBatch(close).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


ROW_PAIRS = "row_id string, a string, b string, hits long, combos long, version long"
_ROW_STATE = "col_id array<string>, event_id array<long>, value array<double>, version long"


def row_pairs(events: DataFrame, replicates: int, keep: str = "30 days", delay: str = "10 minutes") -> DataFrame:
    """For every row with new measurements, the matches of all its pairs of columns, as a new version.

    The state of a row is the first ``replicates`` measurements of each column by event id, in whatever order they come;
    it is dropped when the row had no event for ``keep`` of event time.
    """
    kept_ms = int(pd.Timedelta(keep).total_seconds() * 1000)

    def update(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        held = [pd.DataFrame(dict(zip(("col_id", "event_id", "value"), state.get[:3], strict=True)))] if state.exists else []
        version, latest = (state.get[3] if state.exists else 0) + 1, 0
        for frame in frames:
            latest = max(latest, int(frame["at"].max().timestamp() * 1000))
            held = [pd.concat([*held, frame[["col_id", "event_id", "value"]]]).drop_duplicates(["col_id", "event_id"]).sort_values(["col_id", "event_id"]).groupby("col_id").head(replicates)]
        own = held[0]
        state.update((own["col_id"].tolist(), own["event_id"].tolist(), own["value"].tolist(), version))
        state.setTimeoutTimestamp(max(latest, state.getCurrentWatermarkMs()) + kept_ms)
        values = {c: g["value"].to_numpy() for c, g in own.groupby("col_id")}
        rows = [(key[0], a, b, int((x[:, None] < y[None, :]).sum()), len(x) * len(y), version) for a, x in values.items() for b, y in values.items() if a != b]
        yield pd.DataFrame(rows, columns=["row_id", "a", "b", "hits", "combos", "version"])

    cells = clean_events(events, delay).filter(F.col("value").isNotNull()).select(F.col("user_id").cast("string").alias("row_id"), F.col("event_type").alias("col_id"), "event_id", "value", "at")
    return cells.groupBy("row_id").applyInPandasWithState(update, ROW_PAIRS, _ROW_STATE, "append", "EventTimeTimeout")


def latest_row_pairs(versions: DataFrame) -> DataFrame:
    """row_id, a, b, hits, combos of the last version of each."""
    last = versions.groupBy("row_id", "a", "b").agg(F.max_by(F.struct("hits", "combos"), "version").alias("s"))
    return last.select("row_id", "a", "b", "s.hits", "s.combos")
