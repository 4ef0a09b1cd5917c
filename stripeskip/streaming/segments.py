"""Streams of rows become immutable segments, each with an index of its own; and what can be told of a stream of lookups."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.keys import canonical
from ..operators import index, layout


#: Rows of a segment that a stream writes at most.
SEGMENT_ROWS = 1 << 20


def append_segment(batch: DataFrame, batch_id: int, columns: list[str], path: str, stripe_rows: int, config: index.Config, order: str | None = None) -> None:
    """Writes a batch as files of stripes under its number, and their indexes to the catalogue. A batch that is done again replaces what it left before.

    Each task writes files of its own, of ``SEGMENT_ROWS`` rows at most; a file is a segment. ``order`` deals the rows out by ranges and sorts them in their files.
    """
    rows = f"{path}/rows/batch={batch_id}"
    own = batch.drop("stripe_id", "segment_id")
    if order:
        own = own.repartitionByRange(order).sortWithinPartitions(order)
    place = F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))
    most = max(stripe_rows, SEGMENT_ROWS // stripe_rows * stripe_rows)
    own = own.withColumn("stripe_id", F.floor(place % most / stripe_rows).cast("int"))
    own.write.mode("overwrite").option("maxRecordsPerFile", most).option("parquet.block.row.count.limit", stripe_rows).parquet(rows)
    index.build(layout.read_striped(batch.sparkSession, rows), columns, config).write.mode("overwrite").parquet(f"{path}/catalog/batch={batch_id}")


def index_stream(stream: DataFrame, columns: list[str], path: str, stripe_rows: int = layout.STRIPE_ROWS, config: index.Config = index.Config(), order: str | None = None, **trigger) -> StreamingQuery:
    """Starts it. Late rows are in a later segment, as segments don't change."""
    write = stream.writeStream.foreachBatch(lambda b, i: append_segment(b, i, columns, path, stripe_rows, config, order)).option("checkpointLocation", f"{path}/checkpoint")
    return (write.trigger(**trigger) if trigger else write).start()


def segments(spark: SparkSession, path: str) -> DataFrame:
    return layout.read_striped(spark, f"{path}/rows").drop("batch")


def catalog(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(f"{path}/catalog").drop("batch")


def timed(stream: DataFrame) -> DataFrame:
    """Event times without a zone count as the session's zone, as watermarks need a zone."""
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def lookup_telemetry(lookups: DataFrame, width: str = "5 minutes", late: str = "10 minutes", slide: str | None = None) -> DataFrame:
    """(window, column_name, lookups, mean scan rate) of a stream of (ts, column_name, scan_rate); tumbling windows, sliding with ``slide``."""
    return timed(lookups).withWatermark("ts", late).groupBy(F.window("ts", width, slide) if slide else F.window("ts", width), "column_name").agg(F.count("*").alias("lookups"), F.avg("scan_rate").alias("scan_rate"))


def sessions(events: DataFrame, key: str, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return timed(events).withWatermark("ts", late).groupBy(F.session_window("ts", gap), key).agg(F.count("*").alias("n"))


def first_seen(stream: DataFrame, column: str, late: str = "1 hour") -> DataFrame:
    """Each key of a stream once, within the watermark."""
    keyed = stream.withColumn("key_repr", canonical(F.col(column), stream.schema[column].dataType))
    return timed(keyed).withWatermark("ts", late).dropDuplicatesWithinWatermark(["key_repr"]).select("key_repr", "ts")


def open_key_stripes(stream: DataFrame, key: str, stripe: str = "stripe_id", segment: str = "segment_id", late: str | None = None) -> DataFrame:
    """(segment_id, key_repr, stripes) as they grow: the stripe set of each key of each open segment, kept in state.

    Stripes of a key in a segment are bounded by the segment. With ``late``, rows have an event time ``ts``, and a key's state goes once the watermark, ``late`` behind the
    latest time, has passed the key's last row; without it state stays for as long as the stream runs.
    """

    def grow(k: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        known, last = set(state.get[0]) if state.exists else set(), 0
        for p in parts:
            known |= set(p[stripe].tolist())
            if late:
                last = max(last, int(p["ts"].max().timestamp() * 1000))
        state.update((sorted(known),))
        if late:
            state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + 1)
        yield pd.DataFrame({"segment_id": [k[0]], "key_repr": [k[1]], "stripes": [sorted(known)]})

    keyed = stream.withColumn("_key", canonical(F.col(key), stream.schema[key].dataType))
    if late:
        keyed = timed(keyed).withWatermark("ts", late)
    timeout = GroupStateTimeout.EventTimeTimeout if late else GroupStateTimeout.NoTimeout
    return keyed.groupBy(segment, "_key").applyInPandasWithState(grow, "segment_id long, key_repr string, stripes array<int>", "stripes array<int>", "update", timeout)
