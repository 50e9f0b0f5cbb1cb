"""Streams of points: routing to the cells of a grid, standing range queries, windowed counts, appending to a layout."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planar.frame import SpatialFrame
from planar.functions import geometry as g
from planar.operators.range import literal
from planar.plans.index import SpatialIndex, append
from planar.plans.partitioners import Grid
from planar.storage import small


def timed_points(stream: DataFrame, time_column: str = "ts", delay: str = "1 hour") -> DataFrame:
    """A watermark on event time; the zone-free type is taken as UTC, which the session's zone must be."""
    return stream.withColumn(time_column, F.col(time_column).cast("timestamp")).withWatermark(time_column, delay)


def route(stream: DataFrame, grid: Grid, x: str = "x", y: str = "y") -> DataFrame:
    """Every point with the cell that owns it."""
    return stream.withColumn("cell", grid.row(F.col(y)) * grid.nx + grid.column(F.col(x)))


def standing_range(stream: DataFrame, area, x: str = "x", y: str = "y") -> DataFrame:
    """The points of the stream in a fixed area: a filter, no state."""
    return stream.where(g.overlaps(g.rectangle(F.col(x), F.col(y), F.col(x), F.col(y)), literal(area)))


def window_counts(stream: DataFrame, grid: Grid, window: str = "1 day", slide: str | None = None, time_column: str = "ts") -> DataFrame:
    """Counts by cell in tumbling or sliding windows. State is one number per open window and cell."""
    frame = F.window(time_column, window, slide) if slide else F.window(time_column, window)
    return route(stream, grid).groupBy(frame.alias("w"), "cell").agg(F.count("*").alias("n")).select(
        F.col("w.start").alias("start"),
        F.col("w.end").alias("end"),
        "cell",
        "n",
    )


def session_counts(stream: DataFrame, grid: Grid, key: str, gap: str = "1 hour", time_column: str = "ts") -> DataFrame:
    """Counts by key and cell in sessions that end after a gap."""
    return route(stream, grid).groupBy(F.session_window(time_column, gap).alias("w"), key, "cell").agg(F.count("*").alias("n")).select(
        F.col("w.start").alias("start"),
        F.col("w.end").alias("end"),
        key,
        "cell",
        "n",
    )


def with_block(stream: DataFrame, index: SpatialIndex, x: str = "x", y: str = "y") -> DataFrame:
    """The stream beside the static catalog: the block whose cell owns each point."""
    catalog = small(index.catalog().select("pid", "cell"), len(index.blocks))
    at = F.struct(F.col(x).alias("x"), F.col(y).alias("y"))
    return stream.join(catalog, g.owns(F.col("cell"), at)).drop("cell")


def append_stream(stream: DataFrame, index: SpatialIndex, kind: str, checkpoint: str):
    """Write the stream into the blocks of a layout, batch by batch; the returned holder has the grown layout.

    A batch is a generation of the layout named by the checkpoint and the batch's number, so a batch that is replayed
    after a failure replaces itself. After a restart, open_index gives the layout to go on with.
    """
    holder = {"index": index}
    name = hashlib.md5(checkpoint.encode()).hexdigest()[:12]

    def take(batch: DataFrame, number: int) -> None:
        if not batch.isEmpty():
            holder["index"] = append(holder["index"], SpatialFrame.of(batch, kind), gen=f"stream-{name}-{number}")

    query = stream.writeStream.foreachBatch(take).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    return query, holder
