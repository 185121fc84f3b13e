"""SQL surface: functions and table functions for ad-hoc use, and Python twins used as checks."""

from __future__ import annotations

import sys

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .curve import AFTER, DIGIT, QUADRANT


def key_of(i: int, j: int, h: int) -> int:
    key = state = 0
    for bit in range(h - 1, -1, -1):
        at = state * 4 + 2 * (i >> bit & 1) + (j >> bit & 1)
        key, state = key * 4 + DIGIT[at], AFTER[at]
    return key


def hilbert_key_udf(h: int):
    """The curve number as a pandas UDF: a check of the column form."""

    @F.pandas_udf(T.LongType())
    def key(i: pd.Series, j: pd.Series) -> pd.Series:
        return pd.Series([key_of(int(a), int(b), h) for a, b in zip(i, j, strict=True)], dtype="int64")

    return key


@F.udtf(returnType="h_lo bigint, h_hi bigint")
class HilbertRanges:
    """``hilbert_ranges(a, b, c, d, h)``: the curve ranges of cells a..c by b..d."""

    def eval(self, a: int, b: int, c: int, d: int, h: int):
        spans: list[list[int]] = []

        def down(prefix: int, state: int, qi: int, qj: int, left: int) -> None:
            lo_i, lo_j, side = qi << left, qj << left, (1 << left) - 1
            if lo_i > c or lo_i + side < a or lo_j > d or lo_j + side < b:
                return
            if lo_i >= a and lo_i + side <= c and lo_j >= b and lo_j + side <= d:
                lo, hi = prefix << (2 * left), ((prefix + 1) << (2 * left)) - 1
                if spans and spans[-1][1] + 1 == lo:
                    spans[-1][1] = hi
                else:
                    spans.append([lo, hi])
                return
            for digit in range(4):
                q = QUADRANT[state * 4 + digit]
                down(prefix * 4 + digit, AFTER[state * 4 + q], qi * 2 + (q >> 1), qj * 2 + (q & 1), left - 1)

        down(0, 0, 0, 0, h)
        yield from (tuple(s) for s in spans)


def register(spark: SparkSession) -> None:
    """``hilbert_ranges`` as a table function; ``grid_cell`` and ``boxes_overlap`` as SQL functions of the session."""
    spark.udtf.register("hilbert_ranges", HilbertRanges)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION grid_cell(v DOUBLE, h INT) RETURNS INT RETURN cast(greatest(0, least(shiftleft(1, h) - 1, floor(v * shiftleft(1, h)))) as int)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION boxes_overlap(al DOUBLE, bl DOUBLE, ah DOUBLE, bh DOUBLE, cl DOUBLE, dl DOUBLE, ch DOUBLE, dh DOUBLE) RETURNS BOOLEAN RETURN al <= ch AND ah >= cl AND bl <= dh AND bh >= dl")


def sketch_by_key(points: DataFrame, key: str, h: int = 3) -> DataFrame:
    """``[key, cells]``: one small density file for each key as an array of counts in row order; a grouped aggregate in Arrow."""

    @F.pandas_udf("array<long>")
    def counts(x: pd.Series, y: pd.Series) -> list:
        import numpy as np

        g = 1 << h
        i, j = (np.clip(np.floor(c.to_numpy() * g), 0, g - 1).astype(int) for c in (x, y))
        return np.bincount(j * g + i, minlength=g * g).tolist()

    return points.groupBy(key).agg(counts("xl", "yl").alias("cells"))


# executors need not be able to import this package
cloudpickle.register_pickle_by_value(sys.modules[__name__])
