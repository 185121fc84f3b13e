"""Connected components of a link table by contractions within tasks and alternating star contractions between them.

A task replaces each block of at most ``BLOCK`` links by the stars of their components, which links the same
vertices with fewer links. A table of one block is done then. A larger one is contracted while that shrinks it; what is left takes
rounds that rewire every vertex to the smallest vertex it can see, first among larger
neighbours and then among smaller ones, until the table is a set of stars. Vertices
and links stay distributed; the driver only learns how many links there are and whether all are stars.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .base import by_value, materialise

#: Links that a task contracts at once; a larger table is cut into blocks of as many, so a task's memory does not grow with the table.
BLOCK = 1 << 15


def block_stars(v: np.ndarray, u: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Stars of the components of some links: every vertex above the smallest of its component, with that one."""
    names, ends = np.unique(np.concatenate((v, u)), return_inverse=True)
    root = list(range(len(names)))

    def top(x: int) -> int:
        while root[x] != x:
            root[x] = x = root[root[x]]
        return x

    for a, b in zip(*(e.tolist() for e in np.split(ends, 2)), strict=True):
        a, b = top(a), top(b)
        if a != b:
            root[max(a, b)] = min(a, b)
    tops = np.array([top(x) for x in range(len(names))], np.int64)
    above = tops != np.arange(len(names))
    return names[above], names[tops[above]]


def _contracted(links: DataFrame, n: int, block: int) -> DataFrame:
    """The ``n`` links, with each block of a task replaced by its stars; no more tasks than blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, many = [], 0
        for b in batches:
            for at in range(0, b.num_rows, block):
                part = b.slice(at, block)
                if many + part.num_rows > block:
                    yield stars(held)
                    held, many = [], 0
                held.append(part)
                many += part.num_rows
        if held:
            yield stars(held)

    def stars(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        ends = (np.concatenate([h.column(i).to_numpy() for h in held]) for i in (0, 1))
        return pa.RecordBatch.from_arrays([pa.array(x) for x in block_stars(*ends)], ["v", "u"])

    return links.coalesce(-(-n // block)).mapInArrow(run, "v long, u long")


def _are_stars(links: DataFrame) -> bool:
    """Whether each vertex has one link downwards and no vertex with one is linked to; then u is the smallest of its component."""
    ends = links.select(F.col("v").alias("x"), F.lit(1).alias("down"), F.lit(0).alias("up"))
    ends = ends.unionByName(links.select(F.col("u").alias("x"), F.lit(0).alias("down"), F.lit(1).alias("up")))
    return ends.groupBy("x").agg(F.sum("down").alias("down"), F.max("up").alias("up")).where("down > 1 or down > 0 and up > 0").isEmpty()


def _outward(links: DataFrame) -> DataFrame:
    """Larger neighbours of each vertex move to the smallest vertex near it."""
    both = links.select("v", "u").unionByName(links.select(F.col("u").alias("v"), F.col("v").alias("u")))
    least = both.groupBy("v").agg(F.least(F.min("u"), F.col("v")).alias("low"))
    return both.join(least, "v").where("u > v").select(F.col("u").alias("v"), F.col("low").alias("u"))


def _inward(links: DataFrame) -> DataFrame:
    """Each vertex and its smaller neighbours move to the smallest of them (here v > u holds)."""
    least = links.groupBy("v").agg(F.min("u").alias("low"))
    moved = links.join(least, "v").where("u > low").select(F.col("u").alias("v"), F.col("low").alias("u"))
    return moved.unionByName(least.select("v", F.col("low").alias("u")))


def components(links: DataFrame, most_rounds: int = 60, block: int = BLOCK) -> DataFrame:
    """``links[v, u]`` -> ``stars[v, u]``: u is the smallest vertex reachable from v, for every v above it.

    Vertices without links do not appear. An empty table gives an empty table.
    """
    now = materialise(links.select(F.greatest("v", "u").alias("v"), F.least("v", "u").alias("u")).where("v <> u"), "links")
    n, shrinks = now.count(), True
    for _ in range(most_rounds):
        if n <= block:
            return materialise(_contracted(now, n, block), "links") if n else now
        if shrinks:
            now = materialise(_contracted(now, n, block), "links")
        elif _are_stars(now):
            return now
        else:
            now = materialise(_inward(_outward(now).where("v <> u").distinct()).where("v <> u").distinct(), "links")
        n, before = now.count(), n
        shrinks = 4 * n <= 3 * before
    if _are_stars(now):
        return now
    raise RuntimeError(f"no stars after {most_rounds} rounds")


def row_mark(docs: DataFrame) -> Column:
    """A hash of all columns of a row; null columns, which the hash skips, are told apart by flags."""
    return F.xxhash64(*docs.columns, *[F.col(f"`{c}`").isNull() for c in docs.columns])


def keep_least(docs: DataFrame, known: DataFrame, stars: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """One row of ``docs`` for each component of ``known[id, row, v]`` under ``stars[v, u]``: the one with the smallest id, then row mark.

    A null id is kept only where the component has no other. Rows that repeat an id stay if their components differ.
    """
    counted = known.groupBy("id", "row", "v").agg(F.count("*").alias("n"))
    rooted = counted.join(stars.withColumnRenamed("u", "root"), "v", "left").withColumn("root", F.coalesce("root", "v"))
    least = rooted.groupBy("root").agg(F.min(F.struct(F.col("id").isNull(), "id", "row", "n")).alias("m"))
    least = materialise(least.select(F.col("m.id").alias("_id"), F.col("m.row").alias("_row"), F.col("m.n").alias("_n")), "kept-rows")
    mine = (row_mark(docs) == F.col("_row")) & docs[id_col].cast("long").eqNullSafe(F.col("_id"))
    once = docs.join(least.where("_n = 1"), mine, "left_semi")
    again = docs.join(least.where("_n > 1"), mine, "left_semi")
    return once.unionByName(again.dropDuplicates())


by_value(__name__)
