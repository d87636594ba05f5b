"""Daily deltas as a stream: each micro-batch becomes a delta of stored units under the frozen index."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import DataStreamWriter

from ..sources.storage import Stored


def append_stream(stream: DataFrame, store: Stored, checkpoint: str, name: str) -> DataStreamWriter:
    """Each micro-batch becomes a delta that is called by the stream and the batch, so a batch that is run again replaces itself.

    ``name`` is the stream's own in the store: streams of other names never touch its deltas. A stream that begins anew with an empty
    checkpoint numbers its batches from 0 again; under the same name it replaces what it wrote, under a new one it adds to it.
    """
    if not name or not name.replace("-", "").replace("_", "").isalnum():
        raise ValueError(f"a stream's name has letters, digits, - and _ only: {name!r}")
    return stream.writeStream.foreachBatch(lambda df, batch: store.append_delta(df, f"{name}-batch-{batch}")).option("checkpointLocation", checkpoint)


def windowed_counts(events: DataFrame, time: str, key: str, window: str, slide: str | None = None, late: str | None = None) -> DataFrame:
    """Rows per window and key; the same on a batch and, with ``late``, on a stream."""
    src = events.withWatermark(time, late) if late else events
    w = F.window(time, window, slide) if slide else F.window(time, window)
    out = src.groupBy(w.alias("w"), key).agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").alias("w_start"), F.col("w.end").alias("w_end"), key, "n")


def sessions(events: DataFrame, time: str, key: str, gap: str, late: str | None = None) -> DataFrame:
    src = events.withWatermark(time, late) if late else events
    out = src.groupBy(F.session_window(time, gap).alias("w"), key).agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").alias("s_start"), F.col("w.end").alias("s_end"), key, "n")


def first_seen(events: DataFrame, time: str, keys: list[str], late: str) -> DataFrame:
    """Each key once while it is within the watermark."""
    return events.withWatermark(time, late).dropDuplicatesWithinWatermark(keys)
