"""Counts of parts over event time, and splitter sets kept up to date by a stream."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..model import SplitterSet
from ..operators import maintain
from ..operators.assign import partition_id
from ..sources import store


def _timed(events: DataFrame, time: str) -> DataFrame:
    """Watermarks need a time with a zone; wall-clock times are taken in the session's zone, and results are turned back."""
    return events.withColumn(time, F.col(time).cast("timestamp"))


def _placed(events: DataFrame, key: str, splitters: SplitterSet, time: str, late: str) -> DataFrame:
    return _timed(events, time).withColumn("pid", partition_id(F.col(key), splitters)).withWatermark(time, late)


def windowed(events: DataFrame, key: str, splitters: SplitterSet, width: str, slide: str | None = None, time: str = "ts", late: str = "1 hour") -> DataFrame:
    """(start, pid, cnt) of tumbling or sliding windows, for batches and streams alike."""
    window: Column = F.window(time, width, slide) if slide else F.window(time, width)
    out = _placed(events, key, splitters, time, late).groupBy(window.alias("w"), "pid").agg(F.count("*").alias("cnt"))
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "pid", "cnt")


def sessions(events: DataFrame, key: str, splitters: SplitterSet, gap: str, time: str = "ts", late: str = "1 hour") -> DataFrame:
    """(start, stop, pid, cnt) of sessions of each part."""
    out = _placed(events, key, splitters, time, late).groupBy(F.session_window(time, gap).alias("w"), "pid").agg(F.count("*").alias("cnt"))
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("stop"), "pid", "cnt")


def deduplicated(events: DataFrame, by: list[str], time: str = "ts", late: str = "1 hour") -> DataFrame:
    """First event of each key within the watermark."""
    return _timed(events, time).withWatermark(time, late).dropDuplicatesWithinWatermark(by)


def running_counts(events: DataFrame, key: str, splitters: SplitterSet, time: str = "ts", late: str = "1 hour") -> DataFrame:
    """(pid, cnt) after each batch, from one long of state for each part."""

    def add(pid: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        total = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((total,))
        yield pd.DataFrame({"pid": [int(pid[0])], "cnt": [total]})

    placed = events.select(partition_id(F.col(key), splitters).alias("pid"), F.col(time))
    return placed.groupBy("pid").applyInPandasWithState(add, "pid int, cnt long", "cnt long", "update", "NoTimeout")


class Maintained:
    """A splitter set whose counts follow a stream; ``alarm`` is called when it is due for a new search.

    With a ``path``, the set is stored there after every batch, with the batch's number, in one of two folders by turns, so
    that one of them is whole at any time. A process that starts again goes on from what is stored there.
    """

    def __init__(self, splitters: SplitterSet, key: str, op: str | None = None, eps: float = 0.2, alarm: Callable[[SplitterSet], None] | None = None, path: str | None = None):
        self.splitters, self.key, self.op, self.eps, self.alarm, self.path = splitters, key, op, eps, alarm, path
        self.last = -1

    def resume(self, spark: SparkSession) -> None:
        """Takes over the newest stored set, if there is one."""
        for turn in (0, 1) if self.path else ():
            try:
                found, head = store.load_with_head(spark, f"{self.path}/{turn}")
            except AnalysisException:  # nothing stored yet
                continue
            if head.get("batch", -1) > self.last:
                self.splitters, self.last = found, head["batch"]

    def batch(self, delta: DataFrame, number: int) -> None:
        if number <= self.last:  # a batch that is delivered again changes nothing; they come in order
            return
        self.splitters = maintain.apply(self.splitters, delta, self.key, self.op)
        if self.path:
            store.save(delta.sparkSession, self.splitters, f"{self.path}/{number % 2}", batch=number)
        self.last = number
        if self.alarm and maintain.needs_rebuild(self.splitters, self.eps):
            self.alarm(self.splitters)

    def follow(self, events: DataFrame, checkpoint: str) -> StreamingQuery:
        """Counts the stream's batches; without a path of its own, the set is kept next to the checkpoint."""
        self.path = self.path or f"{checkpoint}-counts"
        self.resume(events.sparkSession)
        return events.writeStream.foreachBatch(self.batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
