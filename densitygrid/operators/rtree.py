"""Curve-packed tree: bulk load, and the real range search that estimates are compared with."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.curve import hilbert_key
from ..functions.grid import cell, for_all
from .exact import hits, overlapping
from .model import CORNERS, overlaps
from .nodecost import levels_of
from .scan import global_rank, stored


@dataclass(frozen=True)
class Tree:
    items: DataFrame  # [oid?, xl, yl, xh, yh, key, rank, leaf]
    nodes: DataFrame  # [level, node, parent, n_items, xl, yl, xh, yh]
    n_leaves: int
    fanout: int
    inner: int

    @property
    def levels(self) -> int:
        return levels_of(self.n_leaves, self.inner)


def ranked_items(boxes: DataFrame, h_pack: int = 16) -> DataFrame:
    """``boxes`` with ``key`` (curve number of the centre) and ``rank`` in that order; ties by the corners."""
    centre = boxes.withColumns({"_i": cell((F.col("xl") + F.col("xh")) / 2, h_pack), "_j": cell((F.col("yl") + F.col("yh")) / 2, h_pack)})
    return global_rank(hilbert_key(centre, "_i", "_j", h_pack).drop("_i", "_j"), ["key", *CORNERS])


def pack_tree(boxes: DataFrame, fanout: int = 64, inner: int | None = None, h_pack: int = 16) -> Tree:
    """Leaves of ``fanout`` items in curve order, and ``inner`` nodes to a parent above.

    A node's number at any level is its items' rank divided by what the node holds, so one aggregate over
    (level, node) makes all levels. One count goes to the driver, for the height. Ranked items and nodes are stored: the boxes are read once.
    """
    inner = inner or fanout
    items = ranked_items(boxes, h_pack).withColumn("leaf", F.expr(f"rank div {fanout}"))
    n = items.count()
    n_leaves = -(-n // fanout)
    levels = F.array(*[F.struct(F.lit(t).alias("level"), F.expr(f"rank div {fanout * inner**t}L").alias("node")) for t in range(levels_of(n_leaves, inner))])
    leaves = items.groupBy("leaf").agg(F.min("rank").alias("rank"), F.count("*").alias("n_items"), F.min("xl").alias("xl"), F.min("yl").alias("yl"), F.max("xh").alias("xh"), F.max("yh").alias("yh"))
    nodes = leaves.select(F.inline(levels), "n_items", *CORNERS).groupBy("level", "node").agg(F.sum("n_items").alias("n_items"), F.min("xl").alias("xl"), F.min("yl").alias("yl"), F.max("xh").alias("xh"), F.max("yh").alias("yh"))
    return Tree(items, stored(nodes.select("level", "node", F.expr(f"node div {inner}").alias("parent"), "n_items", *CORNERS)), n_leaves, fanout, inner)


def tree_nodes(windows: DataFrame, tree: Tree, count_root: bool = True) -> DataFrame:
    """``[qid, act]``: nodes a search reads. A child lies in its parent, so the nodes that meet the window are those of the descent."""
    return for_all(windows, hits(windows, tree.nodes), act=int(count_root))


def tree_nodes_by_descent(windows: DataFrame, tree: Tree, count_root: bool = True) -> DataFrame:
    """The literal search: a level's nodes are tested only below nodes that were hit. Equal to :func:`tree_nodes`."""
    top = tree.levels - 1
    now = windows.join(F.broadcast(tree.nodes.where(F.col("level") == top)), F.expr(overlaps())).select("qid", "node")  # the root
    parts = [now]
    for level in range(top - 1, -1, -1):
        below = tree.nodes.where(F.col("level") == level).join(now.select(F.col("qid").alias("_q"), F.col("node").alias("parent")), "parent")
        now = below.join(windows, F.expr("_q = qid AND " + overlaps())).select("qid", "node")
        parts.append(now)
    every = parts[0]
    for p in parts[1:]:
        every = every.unionByName(p)
    return for_all(windows, every.groupBy("qid").agg(F.count("*").alias("act")), act=int(count_root))


def tree_search(windows: DataFrame, tree: Tree) -> DataFrame:
    """``[qid, item columns]``: items of the leaves that the window meets, tested exactly."""
    leaves = overlapping(windows, tree.nodes.where("level = 0")).select("qid", F.col("node").alias("leaf"))
    asked = leaves.join(windows, "qid")
    return tree.items.join(asked, "leaf").where(F.expr(overlaps())).select("qid", *[c for c in tree.items.columns])
