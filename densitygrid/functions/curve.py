"""The Hilbert curve as column expressions.

A cell's number is read off digit by digit from the highest bits of its column and row, with one of four
orientations as the state. Both tables (digit and next state, for each state and quadrant) fit
in one integer, so that a step is shifts and masks. A cell's number takes four levels at a step, from a table of 1,024 entries: a
nested expression repeats every step's input and doubles with each one, so up to four steps are nested (and compiled), and
more are a fold over the bits with one integer as the state, as is the inverse. A chain of projections
would grow in the same way as soon as a filter on the result is pushed through it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def _tables() -> tuple[list[int], list[int]]:
    """By state * 4 + 2 * column bit + row bit: the digit and the next state. State bit 0 swaps the axes, bit 1 flips them."""
    digit, after = [], []
    for state in range(4):
        for bits in range(4):
            x, y = bits >> 1, bits & 1
            if state & 2:
                x, y = 1 - x, 1 - y
            if state & 1:
                x, y = y, x
            digit.append((3 * x) ^ y)
            turn = 0 if y else (3 if x else 1)
            after.append(state ^ turn)
    return digit, after


DIGIT, AFTER = _tables()
DIGITS, STATES = (sum(v << (2 * i) for i, v in enumerate(t)) for t in (DIGIT, AFTER))
#: By state * 4 + digit: the quadrant's bits, and the next state.
QUADRANT = [next(b for b in range(4) if DIGIT[s * 4 + b] == d) for s in range(4) for d in range(4)]


def _entry(packed: int, at: str) -> Column:
    return F.expr(f"cast(shiftright({packed}L, cast(2 * ({at}) as int)) & 3 as int)")


def _four_levels() -> list[int]:
    """By state * 256 + 16 * four column bits + four row bits: the four digits, then the state after them."""
    out = []
    for n in range(1024):
        key, state = 0, n >> 8
        for b in (3, 2, 1, 0):
            at = state * 4 + 2 * (n >> (4 + b) & 1) + (n >> b & 1)
            key, state = key * 4 + DIGIT[at], AFTER[at]
        out.append(key << 2 | state)
    return out


#: The entries as a literal; the optimizer makes it one array.
FOUR_LEVELS = f"cast(split('{','.join(map(str, _four_levels()))}', ',') as array<int>)"


def hilbert_key(df: DataFrame, i: str, j: str, h: int, name: str = "key") -> DataFrame:
    """``df`` with the curve number of cell (i, j) of the level-h grid."""

    def step(acc: str, b: int | str) -> str:
        return f"(shiftleft(shiftright({acc}, 2), 10) | {FOUR_LEVELS}[shiftleft(cast({acc} & 3 as int), 8) | shiftleft(shiftright({i}, {b}) & 15, 4) | (shiftright({j}, {b}) & 15)])"

    # levels above the grid's are zero, and each of them swaps the axes
    start, top = f"{h % 2}L", -(-h // 4)
    if top > 4:
        return df.withColumn(name, F.expr(f"aggregate(sequence({4 * top - 4}, 0, -4), {start}, (acc, b) -> {step('acc', 'b')}, acc -> shiftright(acc, 2))"))
    for n in range(top - 1, -1, -1):
        start = step(start, 4 * n)
    return df.withColumn(name, F.expr(f"shiftright({start}, 2)"))


def hilbert_cell(df: DataFrame, key: str, h: int, i: str = "ci", j: str = "cj") -> DataFrame:
    """``df`` with the column and row of a curve number: the inverse of :func:`hilbert_key`. The state holds column, row (32 bits) and orientation (2 bits)."""
    quads = sum(v << (2 * n) for n, v in enumerate(QUADRANT))
    at = f"(shiftleft(cast(acc & 3 as int), 2) | cast(shiftright({key}, 2 * b) & 3 as int))"
    q = f"(shiftright({quads}L, shiftleft({at}, 1)) & 3L)"
    turn = f"(shiftleft(cast(acc & 3 as int), 2) | cast({q} as int))"
    step = f"shiftleft(shiftleft(shiftright(acc, 34), 1) | shiftright({q}, 1), 34) | shiftleft((shiftleft(shiftright(acc, 2) & 4294967295L, 1) | ({q} & 1L)), 2) | (shiftright({STATES}L, shiftleft({turn}, 1)) & 3L)"
    both = F.expr(f"aggregate(sequence({h - 1}, 0, -1), 0L, (acc, b) -> {step})") if h else F.lit(0).cast("long")
    spread = df.withColumn("_both", both)
    return spread.withColumns({i: F.expr("cast(shiftright(_both, 34) as int)"), j: F.expr("cast(shiftright(_both, 2) & 4294967295L as int)")}).drop("_both")


def _merge(parts: DataFrame) -> DataFrame:
    """Touching intervals of a window become one."""
    order = W.partitionBy("qid").orderBy("h_lo")
    starts = parts.withColumn("_new", (F.coalesce(F.lag("h_hi").over(order) + 1, F.lit(-1)) != F.col("h_lo")).cast("int"))
    runs = starts.withColumn("_run", F.sum("_new").over(order.rowsBetween(W.unboundedPreceding, 0)))
    return runs.groupBy("qid", "_run").agg(F.min("h_lo").alias("h_lo"), F.max("h_hi").alias("h_hi")).select("qid", "h_lo", "h_hi")


def ranges_by_cells(aligned: DataFrame, h: int) -> DataFrame:
    """Every cell of the window, numbered and merged: work in proportion to the window's area."""
    cells = aligned.select("qid", F.explode(F.sequence("a", "c")).alias("ci"), "b", "d").select("qid", "ci", F.explode(F.sequence("b", "d")).alias("cj"))
    return _merge(hilbert_key(cells, "ci", "cj", h).select("qid", F.col("key").alias("h_lo"), F.col("key").alias("h_hi")))


def ranges_by_descent(aligned: DataFrame, h: int) -> DataFrame:
    """Quadrants from the top: inside ones stay whole, partly covered ones are split: work in proportion to the window's edge."""
    front = aligned.selectExpr("qid", "a", "b", "c", "d", "0L as prefix", "0 as state", "0 as qi", "0 as qj", f"{h} as size", f"(a = 0 AND b = 0 AND c = {(1 << h) - 1} AND d = {(1 << h) - 1}) as inside")
    quads = sum(v << (2 * n) for n, v in enumerate(QUADRANT))
    for left in range(h - 1, -1, -1):
        side = (1 << left) - 1
        kids = F.when(F.col("inside"), F.array(F.lit(-1))).otherwise(F.array(*[F.lit(n) for n in range(4)]))
        front = front.withColumn("digit", F.explode(kids)).withColumn("_q", _entry(quads, "state * 4 + greatest(digit, 0)"))
        front = front.selectExpr(
            "qid", "a", "b", "c", "d", "if(digit < 0, prefix, prefix * 4 + digit) as prefix",
            f"if(digit < 0, 0, cast(shiftright({STATES}L, 2 * (state * 4 + _q)) & 3 as int)) as state",
            "if(digit < 0, qi, qi * 2 + shiftright(_q, 1)) as qi", "if(digit < 0, qj, qj * 2 + (_q & 1)) as qj",
            f"if(digit < 0, size, {left}) as size", "inside",
        )
        lo_i, lo_j = f"shiftleft(qi, {left})", f"shiftleft(qj, {left})"
        front = front.where(f"inside OR ({lo_i} <= c AND {lo_i} + {side} >= a AND {lo_j} <= d AND {lo_j} + {side} >= b)")
        front = front.withColumn("inside", F.expr(f"inside OR ({lo_i} >= a AND {lo_i} + {side} <= c AND {lo_j} >= b AND {lo_j} + {side} <= d)"))
    return _merge(front.selectExpr("qid", "shiftleft(prefix, 2 * size) as h_lo", "shiftleft(prefix + 1, 2 * size) - 1 as h_hi"))


def hilbert_ranges(aligned: DataFrame, h: int, method: str = "descent") -> DataFrame:
    """``aligned[qid, a, b, c, d]`` -> ``[qid, h_lo, h_hi]``: disjoint, maximal, in curve order."""
    return {"descent": ranges_by_descent, "cells": ranges_by_cells}[method](aligned, h)
