"""Streams: density files that follow their data, and continuous counts of windows.

Cell counts add up, so a micro-batch only merges its own counts; cumulative arrays are derived from them when they are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from operator import and_

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import LongType, StructField, StructType

from ..functions.grid import cell
from ..operators.model import overlaps
from ..operators.scan import densify, prefix_2d

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_a_batch: int = 8) -> DataFrame:
    """Events of a folder (or one file) of Parquet, with event time ``at``."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_a_batch).option("recursiveFileLookup", "true").parquet(path)
    return raw.withColumn("at", F.col("ts").cast("timestamp"))


def unit_points(events: DataFrame, start: str, days: int, top: float) -> DataFrame:
    """Points (time, value) in a fixed extent: a stream cannot be asked for its smallest and largest values."""
    x = (F.unix_micros("at") - F.unix_micros(F.lit(start).cast("timestamp"))) / F.lit(days * 86_400e6)
    return events.withColumns({"xl": x, "yl": F.col("value") / top}).withColumns({"xh": F.col("xl"), "yh": F.col("yl")})


def grid_counts(points: DataFrame, h: int, *by) -> DataFrame:
    """``[by, ci, cj, bs]``: running cell counts (output mode update or complete)."""
    return points.groupBy(*by, cell("xl", h).alias("ci"), cell("yl", h).alias("cj")).agg(F.count("*").alias("bs"))


def hourly_counts(events: DataFrame, watermark: str = "1 hour", width: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Counts by event-time window and type; rows later than the watermark change nothing."""
    late = events.withWatermark("at", watermark)
    return late.groupBy(F.window("at", width, slide) if slide else F.window("at", width), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("window.start").alias("start"), "event_type", "n", F.round("total", 6).alias("total"))


def user_sessions(events: DataFrame, gap: str = "12 hours", watermark: str = "1 hour") -> DataFrame:
    late = events.withWatermark("at", watermark)
    return late.groupBy(F.session_window("at", gap), "user_id").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), "user_id", "n")


def distinct_events(events: DataFrame, path: str, checkpoint: str, keys: tuple[str, ...] = ("event_type", "event_id")):
    """Keep ``path/batch=<n>`` tables of ``keys``: each combination once, with the batch that had it first, however late it is met again.

    What earlier batches had is read from their tables, not kept in memory, and no row is late; a batch that is run again replaces its table.
    """

    def merge(batch: DataFrame, epoch: int) -> None:
        rows = batch.select(*keys)
        new = rows.distinct()
        if epoch:
            earlier = distinct_table(batch.sparkSession, path, rows.schema).where(F.col("batch") < epoch).select(*[F.col(k).alias(f"_{k}") for k in keys])
            same = reduce(and_, (F.col(k).eqNullSafe(F.col(f"_{k}")) for k in keys))
            new = new.join(earlier, same, "left_anti")
        new.write.mode("overwrite").parquet(f"{path}/batch={epoch}")

    return events.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def distinct_table(spark: SparkSession, path: str, schema: StructType) -> DataFrame:
    """All that :func:`distinct_events` has kept so far."""
    return spark.read.schema(StructType([*schema.fields, StructField("batch", LongType())])).parquet(path)


def window_hits(points: DataFrame, windows: DataFrame) -> DataFrame:
    """Continuous exact counts: a stream joined with a static (small, broadcast) table of windows."""
    return points.join(F.broadcast(windows), F.expr(overlaps())).groupBy("qid").agg(F.count("*").alias("act"))


def maintain(points: DataFrame, path: str, h: int, checkpoint: str):
    """Keep ``path/<batch>`` tables of cell counts, one a micro-batch: writing a batch again replaces it, so a restart counts nothing twice."""

    def merge(batch: DataFrame, epoch: int) -> None:
        grid_counts(batch, h).write.mode("overwrite").parquet(f"{path}/batch={epoch}")

    return points.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def maintained_file(spark: SparkSession, path: str, h: int) -> DataFrame:
    """The cumulative file of all batches so far."""
    counts = spark.read.parquet(path).groupBy("ci", "cj").agg(F.sum("bs").alias("bs"))
    return prefix_2d(densify(counts, h, ["bs"]), ["bs"])


def decaying_counts(points: DataFrame, h: int, half_life_s: float = 86_400.0) -> DataFrame:
    """``[ci, cj, weight]`` on every touch of a cell: a counter that halves with every ``half_life_s`` of event time.

    A counter that is not touched for ten half-lives of processing time is dropped.
    """

    def touch(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        weight, last = state.get if state.exists else (0.0, 0.0)
        for at in sorted(x for part in parts for x in part["seconds"].tolist()):
            weight = weight * 0.5 ** (max(0.0, at - last) / half_life_s) + 1
            last = max(at, last)
        state.update((weight, last))
        state.setTimeoutDuration(int(half_life_s * 10_000))
        yield pd.DataFrame({"ci": [key[0]], "cj": [key[1]], "weight": [weight]})

    cells = points.select(cell("xl", h).alias("ci"), cell("yl", h).alias("cj"), (F.unix_micros("at") / 1e6).alias("seconds"))
    return cells.groupBy("ci", "cj").applyInPandasWithState(touch, "ci int, cj int, weight double", "weight double, at double", "update", GroupStateTimeout.ProcessingTimeTimeout)


def drain(stream: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Run a stream over what is there and return its result table (tests and small results)."""
    spark = stream.sparkSession
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)
