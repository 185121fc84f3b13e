"""Density histogram in curve order (points): cell counts, their running sum, and estimates from both."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.curve import hilbert_key, hilbert_ranges
from ..functions.grid import align, cell, for_all
from .scan import prefix_1d


def build_dh(points: DataFrame, h: int, dense: bool = True) -> DataFrame:
    """``[key, cnt, cum]``. ``dense`` has all 4^h cells, so a lookup is an equi-join; otherwise only occupied ones."""
    cells = points.select(cell("xl", h).alias("ci"), cell("yl", h).alias("cj")).groupBy("ci", "cj").agg(F.count("*").alias("cnt"))
    cells = hilbert_key(cells, "ci", "cj", h).select("key", "cnt")
    if dense:
        every = points.sparkSession.range(1 << (2 * h)).withColumnRenamed("id", "key")
        cells = every.join(cells, "key", "left").select("key", F.coalesce("cnt", F.lit(0)).cast("long").alias("cnt"))
    return prefix_1d(cells, "key", "cnt", 2 * h)


def cumulative_at(keys: DataFrame, file: DataFrame, h: int, dense: bool = True) -> DataFrame:
    """``keys[key, ...]`` with ``cum`` up to and including each key; keys below 0 have 0.

    On a sparse file the entry at or before the key is needed: the predecessor is found by merging both
    in key order inside buckets, with the buckets' first totals as the default.
    """
    if dense:
        return keys.join(file.select("key", "cum"), "key", "left").withColumn("cum", F.coalesce("cum", F.lit(0)))
    low = h
    entries = file.select(F.expr(f"shiftright(key, {low})").alias("_bucket"), "key", "cum")
    ends = entries.groupBy("_bucket").agg(F.max(F.struct("key", "cum"))["cum"].alias("_end"))
    bucket = F.expr(f"shiftright(key, {low})")
    # last total of any earlier bucket: one row a bucket, at most 2^h
    every = keys.sparkSession.range(1 << h).select(F.col("id").alias("_bucket")).join(ends, "_bucket", "left")
    from pyspark.sql import Window as W

    before = every.select("_bucket", F.coalesce(F.last("_end", True).over(W.orderBy("_bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    inside = keys.withColumn("_bucket", bucket).join(entries.select("_bucket", F.col("key").alias("_key"), "cum"), ["_bucket"], "left")
    names = keys.columns
    best = inside.groupBy("_bucket", *names).agg(F.max(F.when(F.col("_key") <= F.col("key"), F.struct("_key", "cum")))["cum"].alias("cum"))
    return best.join(before, "_bucket", "left").select(*names, F.coalesce("cum", "_before", F.lit(0)).alias("cum"))


def endpoints(ranges: DataFrame, file: DataFrame, h: int, dense: bool = True) -> DataFrame:
    """``[qid, h_lo, h_hi, before, upto]``: items before each range and up to its end."""
    signed = ranges.select("qid", "h_lo", "h_hi", F.explode(F.array(F.col("h_lo") - 1, F.col("h_hi"))).alias("key"))
    found = cumulative_at(signed.select("key").distinct(), file, h, dense)
    both = signed.join(found, "key")
    at = lambda k: F.sum(F.when(F.col("key") == F.col(k[0]) + k[1], F.col("cum")).otherwise(0))
    return both.groupBy("qid", "h_lo", "h_hi").agg(at(("h_lo", -1)).alias("before"), at(("h_hi", 0)).alias("upto"))


def dh_selectivity(windows: DataFrame, file: DataFrame, h: int, policy: str = "cover", cumulative: bool = True, method: str = "descent", dense: bool = True) -> DataFrame:
    """``[qid, est]``: two lookups a range, or with ``cumulative=False`` the sum over the window's cells."""
    ranges = hilbert_ranges(align(windows, h, policy), h, method)
    if cumulative:
        est = endpoints(ranges, file, h, dense).groupBy("qid").agg(F.sum(F.col("upto") - F.col("before")).alias("est"))
    else:
        keys = ranges.select("qid", F.explode(F.sequence("h_lo", "h_hi")).alias("key"))
        est = keys.join(file.select("key", "cnt"), "key").groupBy("qid").agg(F.sum("cnt").alias("est"))
    return for_all(windows, est, est=0)


def dh_leaves(ranges: DataFrame, file: DataFrame, h: int, fanout: int, dense: bool = True) -> DataFrame:
    """``[qid, lo, hi]``: first and last leaf of each range that holds items, by their rank."""
    found = endpoints(ranges, file, h, dense).where("upto > before")
    return found.select("qid", F.expr(f"before div {fanout}").alias("lo"), F.expr(f"(upto - 1) div {fanout}").alias("hi"))


def similar(count: Column, total: Column, squares: Column, threshold: float, ddof: int = 1) -> Column:
    """Four cells whose standard deviation is below ``threshold`` times their mean; four empty cells always.

    Both sides are squared and multiplied out, so that the counts' side is exact: a ratio right at the threshold is not below it.
    """
    return (count == 4) & ((total == 0) | (4 * (4 * squares - total * total) < F.lit(threshold * threshold * (4 - ddof)) * (total * total)))


def build_dhc(file: DataFrame, h: int, threshold: float = 0.6, ddof: int = 1) -> DataFrame:
    """``[r, block_id, key_lo, cnt, cum_before]`` from a dense file: similar groups of four become one entry, level by level.

    Merging bottom-up means: a node is one entry if all groups below it are similar, and the file is the largest such
    nodes. So the groups of all levels are judged at once, each dissimilar one marks its ancestors, and a
    node is an entry if it is not marked and its parent is: a few shuffles, whatever the number of levels.
    """
    up = F.expr("shiftright(key, 2 * r)").alias("block_id")
    nodes = file.select("cnt", "key", F.explode(F.sequence(F.lit(0), F.lit(h))).alias("r")).groupBy("r", up).agg(F.sum("cnt").alias("cnt"))
    below = nodes.where(F.col("r") < h).groupBy((F.col("r") + 1).alias("r"), F.expr("shiftright(block_id, 2)").alias("block_id"))
    judged = below.agg(F.count("*").alias("n"), F.sum("cnt").alias("total"), F.sum(F.col("cnt") * F.col("cnt")).alias("squares"))
    unlike = judged.where(~similar(F.col("n"), F.col("total"), F.col("squares"), threshold, ddof))
    marked = unlike.select(F.explode(F.sequence("r", F.lit(h))).alias("mr"), "r", "block_id").select("mr", F.expr("shiftright(block_id, 2 * (mr - r))").alias("mid")).distinct()
    single = nodes.join(marked, (F.col("r") == F.col("mr")) & (F.col("block_id") == F.col("mid")), "left_anti")
    parent = (F.col("r") + 1 == F.col("mr")) & (F.expr("shiftright(block_id, 2)") == F.col("mid"))
    blocks = single.where(F.col("r") < h).join(marked, parent, "left_semi").unionByName(single.where(F.col("r") == h))
    blocks = blocks.select("r", "block_id", "cnt", F.expr("shiftleft(block_id, 2 * r)").alias("key_lo"))
    return prefix_1d(blocks, "key_lo", "cnt", 2 * h, "_upto").select("r", "block_id", "key_lo", "cnt", (F.col("_upto") - F.col("cnt")).alias("cum_before"))


def dhc_cumulative_at(keys: DataFrame, blocks: DataFrame, h: int) -> DataFrame:
    """``keys[key]`` with ``cum``: exactly one of a key's ancestors is a block, found by an equi-join over all of them."""
    tries = keys.select("key", F.explode(F.sequence(F.lit(0), F.lit(h))).alias("r")).withColumn("block_id", F.expr("shiftright(key, 2 * r)")).where("key >= 0")
    hit = tries.join(blocks, ["r", "block_id"])
    return hit.select("key", (F.col("cum_before") + F.col("cnt") * (F.col("key") - F.col("key_lo") + 1) / F.pow(F.lit(4.0), "r")).alias("cum"))


def dhc_endpoints(ranges: DataFrame, blocks: DataFrame, h: int) -> DataFrame:
    keys = ranges.select(F.explode(F.array(F.col("h_lo") - 1, F.col("h_hi"))).alias("key")).distinct()
    cum = dhc_cumulative_at(keys, blocks, h)
    before, upto = (cum.select(F.col("key").alias(f"_{n}"), F.col("cum").alias(n)) for n in ("before", "upto"))
    both = ranges.join(before, F.col("h_lo") - 1 == F.col("_before"), "left").join(upto, F.col("h_hi") == F.col("_upto"), "left")
    return both.select("qid", "h_lo", "h_hi", F.coalesce("before", F.lit(0.0)).alias("before"), F.coalesce("upto", F.lit(0.0)).alias("upto"))


def dhc_selectivity(windows: DataFrame, blocks: DataFrame, h: int, policy: str = "cover") -> DataFrame:
    found = dhc_endpoints(hilbert_ranges(align(windows, h, policy), h), blocks, h)
    return for_all(windows, found.groupBy("qid").agg(F.sum(F.col("upto") - F.col("before")).alias("est")), est=0.0)


def dhc_leaves(ranges: DataFrame, blocks: DataFrame, h: int, fanout: int) -> DataFrame:
    """As :func:`dh_leaves`, with interpolated ranks."""
    found = dhc_endpoints(ranges, blocks, h).where("upto > before")
    return found.select("qid", F.floor(F.col("before") / fanout).alias("lo"), F.floor((F.ceil("upto") - 1) / fanout).alias("hi"))


def build_ndh(items: DataFrame, h: int, h_pack: int = 16) -> DataFrame:
    """``[leaf, h_lo, h_hi, cnt]`` from packed items ``[leaf, key]``: the curve range and the count of each leaf."""
    key = F.expr(f"shiftright(key, {2 * (h_pack - h)})")
    return items.groupBy("leaf").agg(F.min(key).alias("h_lo"), F.max(key).alias("h_hi"), F.count("*").alias("cnt"))


def equi_depth_buckets(ranked: DataFrame, depth: int, h: int, h_pack: int = 16) -> DataFrame:
    """The same file for any depth: ``ranked[rank, key]``."""
    return build_ndh(ranked.select(F.expr(f"rank div {depth}").alias("leaf"), "key"), h, h_pack)


def bins_for(n_leaves: int) -> int:
    """Bits of the curve bins: about a leaf a bin, and 2^16 bins at most, as a window is listed in each one that it meets."""
    return min(16, max(4, (n_leaves - 1).bit_length()))


def ndh_matches(ranges: DataFrame, buckets: DataFrame, h: int, bins: int | None = None) -> DataFrame:
    """``[qid, leaf, cnt, h_lo, h_hi, shared]``: each bucket that a range meets, with the shared curve cells.

    An interval join by bins of the curve: both sides are listed in the bins that they touch, and a pair counts in
    the one bin that holds the start of its overlap.
    """
    shift = max(0, 2 * h - (bins or bins_for(buckets.count())))
    listed = lambda df: df.withColumn("bin", F.explode(F.sequence(F.expr(f"shiftright(h_lo, {shift})"), F.expr(f"shiftright(h_hi, {shift})"))))
    left = listed(ranges).select("qid", "bin", F.col("h_lo").alias("u"), F.col("h_hi").alias("v"))
    both = left.join(listed(buckets), "bin").where("h_lo <= v AND h_hi >= u").where(F.expr(f"bin = shiftright(greatest(h_lo, u), {shift})"))
    return both.select("qid", "leaf", "cnt", "h_lo", "h_hi", (F.least("h_hi", "v") - F.greatest("h_lo", "u") + 1).alias("shared"))


def ndh_selectivity(windows: DataFrame, buckets: DataFrame, h: int, policy: str = "cover", bins: int | None = None) -> DataFrame:
    """A bucket adds its count times the share of its curve range inside the window."""
    found = ndh_matches(hilbert_ranges(align(windows, h, policy), h), buckets, h, bins)
    share = F.col("cnt") * F.col("shared") / (F.col("h_hi") - F.col("h_lo") + 1)
    return for_all(windows, found.groupBy("qid").agg(F.sum(share).alias("est")), est=0.0)


def ndh_leaves(ranges: DataFrame, buckets: DataFrame, h: int, bins: int | None = None) -> DataFrame:
    return ndh_matches(ranges, buckets, h, bins).select("qid", F.col("leaf").alias("lo"), F.col("leaf").alias("hi")).distinct()
