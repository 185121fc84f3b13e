"""Prefix sums, ranks, and grids, without a window over a whole table."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def densify(grid: DataFrame, h: int, values: list[str]) -> DataFrame:
    """All 4^h cells of ``grid[ci, cj, values]``, empty ones with 0."""
    n = grid.sparkSession.range(1 << (2 * h))
    cells = n.select(F.expr(f"cast(id & {(1 << h) - 1} as int)").alias("ci"), F.expr(f"cast(shiftright(id, {h}) as int)").alias("cj"))
    return cells.join(grid, ["ci", "cj"], "left").select("ci", "cj", *[F.coalesce(v, F.lit(0)).cast("long").alias(v) for v in values])


def prefix_2d(grid: DataFrame, values: list[str]) -> DataFrame:
    """Sums over columns 0..ci and rows 0..cj: one pass along each axis, each with as many tasks as the other axis has cells."""
    along = W.partitionBy("cj").orderBy("ci").rowsBetween(W.unboundedPreceding, 0)
    up = W.partitionBy("ci").orderBy("cj").rowsBetween(W.unboundedPreceding, 0)
    once = grid.select("ci", "cj", *[F.sum(v).over(along).alias(v) for v in values])
    return once.select("ci", "cj", *[F.sum(v).over(up).alias(v) for v in values])


def prefix_1d(cells: DataFrame, key: str, value: str, bits: int, name: str = "cum") -> DataFrame:
    """Running sum of ``value`` in order of ``key``, in two levels: totals of 2^(bits/2) buckets at most, then inside each bucket."""
    low = bits // 2
    bucketed = cells.withColumn("_bucket", F.expr(f"shiftright({key}, {low})"))
    totals = bucketed.groupBy("_bucket").agg(F.sum(value).alias("_total"))
    before = W.orderBy("_bucket").rowsBetween(W.unboundedPreceding, -1)
    bases = totals.select("_bucket", F.coalesce(F.sum("_total").over(before), F.lit(0)).alias("_base"))
    inside = W.partitionBy("_bucket").orderBy(key).rowsBetween(W.unboundedPreceding, 0)
    both = bucketed.join(bases, "_bucket")
    return both.withColumn(name, (F.col("_base") + F.sum(value).over(inside)).cast("long")).drop("_bucket", "_base")


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new path in the folder that all executors share; in a temporary one where the session has none."""
    return f"{spark.sparkContext.getCheckpointDir() or tempfile.mkdtemp(prefix='shared')}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame) -> DataFrame:
    """``df`` computed once: checkpointed in the session's shared folder, or persisted where the session has none."""
    return df.checkpoint() if df.sparkSession.sparkContext.getCheckpointDir() else df.persist()


def global_rank(rows: DataFrame, order: list[str], name: str = "rank") -> DataFrame:
    """Position of each row in order of ``order``, from 0: one range shuffle, then the sizes of the partitions before each one.

    Ties are split by the place in the input, so that no value, however common, makes a large partition. The ranges are
    sampled, so the sorted rows are stored before their partitions are counted.
    """
    tied = rows.withColumn("_tie", F.monotonically_increasing_id())
    dealt = tied.repartitionByRange(*order, "_tie").sortWithinPartitions(*order, "_tie").drop("_tie")
    # partition in the upper bits, place in it in the lower 33
    placed = stored(dealt.withColumn("_at", F.monotonically_increasing_id()).withColumn("_part", F.expr("cast(shiftright(_at, 33) as int)")))
    sizes = placed.groupBy("_part").agg(F.count("*").alias("_n"))
    before = W.orderBy("_part").rowsBetween(W.unboundedPreceding, -1)  # a row for each partition
    bases = sizes.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_base"))
    return placed.join(F.broadcast(bases), "_part").withColumn(name, F.expr("_base + (_at & 8589934591L)")).drop("_part", "_base", "_at")


def coarsen(grid: DataFrame, levels: int, values: list[str]) -> DataFrame:
    """A grid ``levels`` coarser: four cells become one at each level, so one scan of the data serves all of them."""
    up = [F.expr(f"shiftright({c}, {levels})").alias(c) for c in ("ci", "cj")]
    return grid.groupBy(*up).agg(*[F.sum(v).alias(v) for v in values])
