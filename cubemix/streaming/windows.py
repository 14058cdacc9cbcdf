"""Cubes over windows of a stream: tumbling, sliding and session windows, late rows, state."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def windowed_cells(events: DataFrame, dims: Sequence[str], *, time: str = "ts", size: str = "1 day", slide: str | None = None, late: str | None = "1 hour") -> DataFrame:
    """Cells per window; works on a stream and on a table alike.  ``late`` is the stream's watermark; None
    where it has one already."""
    source = events.withWatermark(time, late) if events.isStreaming and late else events
    win = F.window(time, size, slide) if slide else F.window(time, size)
    out = source.groupBy(win.alias("w"), *dims).agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *dims, "n")


def sessions(events: DataFrame, by: Sequence[str], *, time: str = "ts", gap: str = "30 minutes", late: str | None = "1 hour") -> DataFrame:
    """Rows per session; a row that comes ``gap`` or more behind the last one starts another session, and a session
    ends, exclusively, ``gap`` behind its last row."""
    source = events.withWatermark(time, late) if events.isStreaming and late else events
    window = F.session_window(time, f"{gap} -1 microseconds")  # sessions that only touch are joined by Spark
    out = source.groupBy(window.alias("w"), *by).agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").alias("start"), F.expr("w.end + INTERVAL 1 microsecond").alias("end"), *by, "n")


def deduplicated(events: DataFrame, key: str, *, time: str = "ts", late: str | None = "1 hour") -> DataFrame:
    """One row per key; on a stream, keys are remembered for the watermark's delay."""
    if events.isStreaming:
        return events.withWatermark(time, late).dropDuplicatesWithinWatermark([key])
    return events.dropDuplicates([key])


def running_cells(events: DataFrame, dim: str) -> DataFrame:
    """A stateful count per member, updated batch by batch (stream only)."""
    import pandas as pd

    def step(key, batches, state):
        n = state.get[0] if state.exists else 0
        n += sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({dim: [key[0]], "n": [n]})

    return events.groupBy(dim).applyInPandasWithState(
        step, f"{dim} string, n long", "n long", "update", "NoTimeout"
    )
