"""The evaluation datasets, as projections of the given tables, in raw and in unit coordinates."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.model import Extent, SpatialSpec, as_spatial, fit_extent, to_unit

SESSION_GAP = 12 * 3600 * 1_000_000


def _day(c: str) -> str:
    return f"datediff(to_date({c}), DATE'1970-01-01')"


_TS = "unix_micros(cast(ts as timestamp))"


@dataclass(frozen=True)
class Dataset:
    table: str
    spec: SpatialSpec
    prepare: str | None = None
    extent: Extent | None = None


DATASETS = {
    "P_ROWS": Dataset("lineitem", SpatialSpec("l_extendedprice", "l_quantity")),
    "P_ROWS_GRID": Dataset("lineitem", SpatialSpec("l_extendedprice", "l_quantity"), extent=Extent(0.0, 0.0, 131072.0, 64.0)),
    "P_CLUST": Dataset("events", SpatialSpec(_TS, "value")),
    "P_UNI": Dataset("orders", SpatialSpec(_day("o_orderdate"), "o_totalprice")),
    "P_DIAG": Dataset("documents", SpatialSpec("n_chars", "size(split(text, ' '))")),
    "P_VEC": Dataset("embeddings", SpatialSpec("embedding[0]", "embedding[1]")),
    "P_CUST": Dataset("customer", SpatialSpec("c_nationkey", "c_acctbal")),
    "P_PART": Dataset("part", SpatialSpec("p_size", "p_retailprice")),
    "R_LINE": Dataset("lineitem", SpatialSpec(_day("l_shipdate"), "l_extendedprice * (1 - l_discount)", f"{_day('l_shipdate')} + l_quantity", "l_extendedprice")),
    "R_ORDER": Dataset("lineitem", SpatialSpec("x0", "y0", "x1", "y1"), "orders"),
    "R_SESS": Dataset("events", SpatialSpec("x0", "y0", "x1", "y1"), "sessions"),
    "R_CONV": Dataset("conversations", SpatialSpec("x0", "y0", "x1", "y1"), "conversations"),
}


def _prepare(df: DataFrame, how: str | None) -> DataFrame:
    box = lambda x, y: [F.min(x).alias("x0"), F.max(x).alias("x1"), F.min(y).alias("y0"), F.max(y).alias("y1")]
    if how == "orders":
        return df.groupBy("l_orderkey").agg(*box(F.expr(_day("l_shipdate")), "l_extendedprice"))
    if how == "sessions":
        timed = df.select("user_id", "value", F.expr(_TS).alias("us"), F.expr("cast(ts as timestamp)").alias("at"))
        # the gap is closed below: an event exactly 12 hours later starts a session of its own
        return timed.groupBy("user_id", F.session_window("at", "12 hours")).agg(*box("us", "value"))
    if how == "conversations":
        return df.groupBy("conv_id").agg(*box("turn", F.length("text")))
    return df


def load_raw(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    d = DATASETS[name]
    return as_spatial(_prepare(spark.read.parquet(f"{sf_dir}/{d.table}.parquet"), d.prepare), d.spec)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """``[xl, yl, xh, yh]`` in the unit square of the dataset's extent."""
    raw = load_raw(spark, sf_dir, name)
    return to_unit(raw, DATASETS[name].extent or fit_extent(raw))
