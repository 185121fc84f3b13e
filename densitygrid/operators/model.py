"""Points and boxes as one canonical table, and their extent."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CORNERS = ("xl", "yl", "xh", "yh")


@dataclass(frozen=True)
class SpatialSpec:
    """SQL expressions of the user's coordinates; without upper ones the objects are points."""

    xl: str
    yl: str
    xh: str | None = None
    yh: str | None = None
    oid: str | None = None

    @property
    def points(self) -> bool:
        return self.xh is None and self.yh is None


@dataclass(frozen=True)
class Extent:
    """The universe; it travels in plans as literals."""

    xl: float = 0.0
    yl: float = 0.0
    xh: float = 1.0
    yh: float = 1.0


def as_spatial(df: DataFrame, spec: SpatialSpec) -> DataFrame:
    """``[oid?, xl, yl, xh, yh]``: closed boxes. Rows with a null or NaN coordinate are dropped, reversed corners are put right."""
    raw = [F.expr(e).cast("double").alias(n) for n, e in zip(CORNERS, (spec.xl, spec.yl, spec.xh or spec.xl, spec.yh or spec.yl), strict=True)]
    oid = [F.expr(spec.oid).cast("long").alias("oid")] if spec.oid else []
    rows = df.select(*oid, *raw)
    for c in CORNERS:
        rows = rows.where(F.col(c).isNotNull() & ~F.isnan(c))
    return rows.select(*(["oid"] if oid else []), F.least("xl", "xh").alias("xl"), F.least("yl", "yh").alias("yl"), F.greatest("xl", "xh").alias("xh"), F.greatest("yl", "yh").alias("yh"))


def fit_extent(boxes: DataFrame) -> Extent:
    """Smallest box around all objects: one aggregate, one row to the driver; the unit square for no objects."""
    row = boxes.agg(F.min("xl"), F.min("yl"), F.max("xh"), F.max("yh")).first()
    return Extent(*row) if row[0] is not None else Extent()


def to_unit(boxes: DataFrame, extent: Extent) -> DataFrame:
    """Coordinates as shares of the extent; an axis without width maps to 0. Objects outside stay outside."""

    def unit(c: str) -> F.Column:
        lo, hi = (extent.xl, extent.xh) if c[0] == "x" else (extent.yl, extent.yh)
        return ((F.col(c) - F.lit(lo)) / F.lit(hi - lo) if hi > lo else F.lit(0.0)).alias(c)

    return boxes.select(*[c for c in boxes.columns if c not in CORNERS], *map(unit, CORNERS))


def overlaps(box: str = "", window: str = "") -> str:
    """Closed overlap of a box and a window, as plain comparisons so that scans can use their statistics."""
    b, w = (f"{x}." if x else "" for x in (box, window))
    return f"{b}xl <= {w}qxh AND {b}xh >= {w}qxl AND {b}yl <= {w}qyh AND {b}yh >= {w}qyl"
