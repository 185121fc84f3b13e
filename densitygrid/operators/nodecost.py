"""From leaf intervals to the pages of a packed tree that a window touches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.grid import align, for_all
from ..functions.curve import hilbert_ranges
from .dh import bins_for, dh_leaves, dhc_leaves, ndh_leaves


def levels_of(n_leaves: int, fanout: int) -> int:
    """Levels of a tree over ``n_leaves`` leaves, the leaves included."""
    levels = 1
    while n_leaves > 1:
        n_leaves, levels = -(-n_leaves // fanout), levels + 1
    return levels


def climb(leaves: DataFrame, fanout: int, n_leaves: int) -> DataFrame:
    """``leaves[qid, lo, hi]`` -> ``[qid, level, nodes]``: overlapping intervals are merged, counted, and divided, level by level.

    The number of levels is known beforehand, so this is one plan. Every interval list stays within its window.
    """
    order = W.partitionBy("qid").orderBy("lo", "hi")
    now, parts = leaves.select("qid", "lo", "hi"), []
    for level in range(levels_of(n_leaves, fanout)):
        seen = F.max("hi").over(order.rowsBetween(W.unboundedPreceding, -1))
        marked = now.withColumn("_new", (F.coalesce(seen, F.lit(-1)) < F.col("lo")).cast("int"))
        run = marked.withColumn("_run", F.sum("_new").over(order.rowsBetween(W.unboundedPreceding, 0)))
        now = run.groupBy("qid", "_run").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).select("qid", "lo", "hi")
        parts.append(now.groupBy("qid").agg(F.sum(F.col("hi") - F.col("lo") + 1).cast("long").alias("nodes")).select("qid", F.lit(level).alias("level"), "nodes"))
        now = now.select("qid", F.expr(f"lo div {fanout}").alias("lo"), F.expr(f"hi div {fanout}").alias("hi"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def nodes_accessed(windows: DataFrame, leaves: DataFrame, fanout: int, n_leaves: int, count_root: bool = True) -> DataFrame:
    """``[qid, est]``: nodes over all levels; a window without leaves still reads the root."""
    total = climb(leaves, fanout, n_leaves).groupBy("qid").agg(F.sum("nodes").alias("est"))
    return for_all(windows, total, est=int(count_root))


def dh_nodes(windows: DataFrame, file: DataFrame, h: int, fanout: int, n_leaves: int, policy: str = "cover", inner: int | None = None, count_root: bool = True) -> DataFrame:
    ranges = hilbert_ranges(align(windows, h, policy), h)
    return nodes_accessed(windows, dh_leaves(ranges, file, h, fanout), inner or fanout, n_leaves, count_root)


def dhc_nodes(windows: DataFrame, blocks: DataFrame, h: int, fanout: int, n_leaves: int, policy: str = "cover") -> DataFrame:
    ranges = hilbert_ranges(align(windows, h, policy), h)
    return nodes_accessed(windows, dhc_leaves(ranges, blocks, h, fanout), fanout, n_leaves)


def ndh_nodes(windows: DataFrame, buckets: DataFrame, h: int, fanout: int, n_leaves: int, policy: str = "cover") -> DataFrame:
    ranges = hilbert_ranges(align(windows, h, policy), h)
    return nodes_accessed(windows, ndh_leaves(ranges, buckets, h, bins_for(n_leaves)), fanout, n_leaves)
