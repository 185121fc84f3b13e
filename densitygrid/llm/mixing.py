"""Mixing sources to target weights by entropy balancing.

Tokens are the base measure: among all document rates that give each source its target number of
words, the one closest in relative entropy to the corpus as it is minimises a convex dual
with one multiplier for each constraint, and its rates are exponential tilts of the base
rate, here capped. A source's words are the sufficient statistic of its constraint, so the
Hessian is diagonal and every source takes its own Newton steps, as an expression over the
table of sources: distributed, and without a round trip to the driver.

Rates are rounded into copies: everyone gets the whole part, and the fractional part goes to
documents in a pseudo-random but fixed order until the words it stands for are used up. The
order is dealt into hash buckets with a prefix of bucket totals: buckets before the one in which
the words run out need no sorting, and no task sees a whole source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .base import materialise, n_words, read

BUCKETS = 4096


def source_targets(sizes: DataFrame, cap: float = 3.0, weights: tuple[float, ...] = (1.0, 2.0, 3.0)) -> DataFrame:
    """``sizes[source, source_size]`` -> with ``weight`` and ``target``; targets add up to all words.

    Weights go round over the sources by code point, null last. A target above ``cap`` times its source
    stops there and the excess is shared again by weight: the fixed point is a common level
    of words per unit of weight, found by ordering the sources by the level at which they stop.
    The windows run over one row for each source.
    """
    by_name = W.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1).cast("int"))
    stop = sizes.withColumn("weight", weight).withColumn("stops_at", cap * F.col("source_size") / F.col("weight"))
    order = W.orderBy("stops_at", F.col("source").asc_nulls_last())
    before, all_rows = order.rowsBetween(W.unboundedPreceding, -1), order.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    left = F.sum("source_size").over(all_rows) - cap * F.coalesce(F.sum("source_size").over(before), F.lit(0))
    weight_left = F.sum("weight").over(all_rows) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    level = stop.withColumn("level", left / weight_left)
    # the first source that does not stop has the level of all later ones
    level = level.withColumn("level", F.min(F.when(F.col("stops_at") >= F.col("level"), F.struct("stops_at", "level"))).over(all_rows)["level"])
    return level.select("source", "source_size", "weight", F.least(cap * F.col("source_size"), F.col("weight") * F.col("level")).alias("target"))


def dual_multiplier(size: Column, target: Column, cap: float, steps: int = 40) -> Column:
    """Newton on ``size * min(cap, e^x) - target``, the gradient of one constraint's dual; steps of at most 1."""
    top = F.log(F.lit(float(cap)))

    def step(x: Column, _: Column) -> Column:
        held = F.least(x, top)
        return held - F.greatest(F.lit(-1.0), F.least(F.lit(1.0), 1 - target / (size * F.exp(held))))

    solved = F.aggregate(F.sequence(F.lit(1), F.lit(steps)), F.lit(0.0), step)
    return F.when((size > 0) & (target > 0), F.least(solved, top))


def mix(docs: DataFrame, cap: float = 3.0, weights: tuple[float, ...] = (1.0, 2.0, 3.0), steps: int = 40, source: str = "source", text: str = "text", id_col: str = "doc_id") -> DataFrame:
    """``docs`` with ``size``, ``source_size``, ``target``, ``rate``, ``copies`` and ``taken`` (= copies * size).

    Null sources are one source, the last; null and empty texts have size 0 and one copy,
    which costs no words; repeated rows are documents of their own; an empty table gives no rows.
    Columns of those names in the input are replaced. The same rows give the same copies in every run.
    """
    own = ("size", "source_size", "target", "rate", "copies", "taken", "_source", "_bucket", "_order", "_last", "_base")
    docs = docs.drop(*own)
    order = F.xxhash64(id_col, text)
    bucket = F.pmod(F.shiftright(order, 20), F.lit(BUCKETS)).cast("int")
    cells = materialise(docs.select(F.col(source).alias("source"), bucket.alias("bucket"), n_words(text).alias("size")).groupBy("source", "bucket").agg(F.sum("size").alias("cell_size")), "mix-cells")
    table = materialise(_rates(cells, cap, weights, steps), "mix-rates").withColumnsRenamed({"source": "_source", "last": "_last", "base": "_base"})
    sized = docs.withColumns({"size": n_words(text), "_order": order, "_bucket": bucket})
    both = sized.join(table, sized[source].eqNullSafe(table["_source"]))
    # only the bucket in which the fractional part runs out needs its documents in order
    out = F.coalesce(F.col("_bucket") == F.col("_last"), F.lit(False))
    within = W.partitionBy("_source").orderBy("_order", id_col, "size").rowsBetween(W.unboundedPreceding, 0)
    upto = F.col("_base") + F.sum("size").over(within) - F.col("size") / 2
    share = (F.col("rate") - F.floor("rate")) * F.col("source_size")
    clear = both.where(~out).withColumn("copies", F.floor("rate") + F.coalesce(F.col("_bucket") < F.col("_last"), F.lit(False)).cast("int"))
    edge = both.where(out).withColumn("copies", F.floor("rate") + (upto <= share).cast("int"))
    copies = F.when(F.col("size") == 0, 1).otherwise(F.col("copies")).cast("long")
    return clear.unionByName(edge).withColumn("copies", copies).withColumn("taken", F.col("copies") * F.col("size")).drop("_source", "_last", "_base", "_bucket", "_order")


def _rates(cells: DataFrame, cap: float, weights: tuple[float, ...], steps: int) -> DataFrame:
    """One row for each source: its target and rate, and the bucket (with the words before it) in which the fraction ends."""
    sources = source_targets(cells.groupBy("source").agg(F.sum("cell_size").alias("source_size")), cap, weights)
    rate = F.coalesce(F.exp(dual_multiplier(F.col("source_size").cast("double"), F.col("target"), cap, steps)), F.lit(1.0))
    # within rounding of a whole number it is that number
    rate = F.when(F.abs(rate - F.round(rate)) < 1e-9, F.round(rate)).otherwise(rate)
    sources = sources.withColumn("rate", rate).withColumnRenamed("source", "_source")
    running = W.partitionBy("source").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)
    based = cells.withColumn("base", F.coalesce(F.sum("cell_size").over(running), F.lit(0)))
    share = (F.col("rate") - F.floor("rate")) * F.col("source_size")
    both = based.join(sources, based["source"].eqNullSafe(sources["_source"]))
    last = F.max(F.when(F.col("base") < share, F.struct("bucket", "base")))
    return both.groupBy("source", "source_size", "target", "rate").agg(last.alias("end")).select("source", "source_size", "target", "rate", F.col("end.bucket").alias("last"), F.col("end.base").alias("base"))


def repeat_copies(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus itself: each row as often as it has copies, with the columns of ``docs``."""
    return mix(docs, **options).withColumn("_copy", F.explode(F.array_repeat(F.lit(1), F.col("copies").cast("int")))).select(*docs.columns)


def op8_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(read(spark, sf_dir, "documents").select("doc_id", "source", "text")).select("doc_id", "size", "source_size", "target", "taken", "rate", "copies")
