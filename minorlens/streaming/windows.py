"""Base cells and summaries of event-time windows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from minorlens.functions.threshold import Threshold
from minorlens.operators.model import GroupSpec
from minorlens.operators.summary import succinct_summary


def with_event_time(events: DataFrame, ts: str = "ts") -> DataFrame:
    """Watermarks need timestamps with a zone; columns without one are read in the session's zone."""
    return events.withColumn(ts, F.col(ts).cast("timestamp"))


def once(events: DataFrame, key: str, ts: str = "ts", late: str = "1 hour") -> DataFrame:
    """Events without repeated keys within the watermark (batch: without repeated keys)."""
    if events.isStreaming:
        return with_event_time(events, ts).withWatermark(ts, late).dropDuplicatesWithinWatermark([key])
    return events.dropDuplicates([key])


def base_cells_by_window(events: DataFrame, spec: GroupSpec, window: Column, ts: str = "ts", late: str | None = "1 hour") -> DataFrame:
    """window_start, window_end, dims, n, pos; on a stream, late rows beyond the watermark are dropped.

    window: F.window (tumbling or sliding) or F.session_window over ts.
    """
    spec.bind(events)
    n, pos = spec.measures()
    rows = with_event_time(events, ts)
    if events.isStreaming and late:
        rows = rows.withWatermark(ts, late)
    out = rows.groupBy(window.alias("w"), *spec.dims).agg(F.sum(n).alias("n"), F.sum(pos).alias("pos"))
    return out.select(F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), *spec.dims, "n", "pos")


def running_base_cells(events: DataFrame, spec: GroupSpec) -> DataFrame:
    """Base cells of all time so far, for complete or update mode."""
    spec.bind(events)
    n, pos = spec.measures()
    return events.groupBy(*spec.dims).agg(F.sum(n).alias("n"), F.sum(pos).alias("pos"))


def summarise_windows(cells: DataFrame, dims: tuple[str, ...], threshold: Threshold, sink: Callable[[DataFrame, int], None],
                      checkpoint: str, method: str = "dynamic") -> StreamingQuery:
    """Summarise each closed window of a stream of base cells; relative bars use the window's own rate.

    sink gets (summary with window_start, batch id). A batch holds the windows that the
    watermark has closed, a handful; each is one search.
    """

    def batch(df: DataFrame, batch_id: int) -> None:
        df = df.persist()
        for r in df.select("window_start").distinct().orderBy("window_start").collect():
            own = df.where(F.col("window_start") == F.lit(r[0])).select(*dims, "n", "pos")
            sink(succinct_summary(own, dims, threshold, method).withColumn("window_start", F.lit(r[0])), batch_id)
        df.unpersist()

    return cells.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(batch).trigger(availableNow=True).start()
