"""The experiments: level sweeps, scheme comparisons, the table of averages, sizes and times."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import baselines, cd, dh, incremental, metrics, nodecost
from ..operators.exact import exact_counts
from ..operators.rtree import Tree, pack_tree, tree_nodes
from ..operators.scan import stored
from ..sources import datasets, workload

POINT_SCHEMES = ("dh", "dhc", "ndh", "cd")
BOX_SCHEMES = ("id", "cd")


def estimate(windows: DataFrame, boxes: DataFrame, scheme: str, h: int, tree: Tree | None = None, policy: str = "cover", threshold: float = 0.6) -> DataFrame:
    """``[qid, est]``: selectivity by one scheme."""
    if scheme == "cd":
        return cd.cd_selectivity(windows, cd.build_cd(boxes, h), h, policy)
    if scheme == "id":
        return incremental.id_selectivity(windows, incremental.build_id(boxes, h), h, policy)
    if scheme == "ndh":
        return dh.ndh_selectivity(windows, dh.build_ndh((tree or pack_tree(boxes)).items, h), h, policy)
    file = dh.build_dh(boxes, h)
    if scheme == "dhc":
        return dh.dhc_selectivity(windows, dh.build_dhc(file, h, threshold), h, policy)
    return dh.dh_selectivity(windows, file, h, policy)


def estimate_nodes(windows: DataFrame, boxes: DataFrame, scheme: str, h: int, tree: Tree, policy: str = "cover", threshold: float = 0.6) -> DataFrame:
    """``[qid, est]``: nodes accessed by one scheme."""
    if scheme == "cd":
        return cd.cd_nodes(windows, cd.build_cd(tree.nodes, h), h, policy)
    if scheme == "id":
        return incremental.id_selectivity(windows, incremental.build_id(tree.nodes, h), h, policy).select("qid", F.greatest("est", F.lit(1)).alias("est"))
    if scheme == "ndh":
        return nodecost.ndh_nodes(windows, dh.build_ndh(tree.items, h), h, tree.inner, tree.n_leaves, policy)
    file = dh.build_dh(boxes, h)
    if scheme == "dhc":
        return nodecost.dhc_nodes(windows, dh.build_dhc(file, h, threshold), h, tree.fanout, tree.n_leaves, policy)
    return nodecost.dh_nodes(windows, file, h, tree.fanout, tree.n_leaves, policy)


def thresholds(windows: DataFrame, points: DataFrame, levels: tuple[int, ...], values: tuple[float, ...] = (0.6, 1.2, 1.8), policy: str = "cover") -> DataFrame:
    """The long report of the compressed file at each threshold; ``scheme`` names it."""
    parts = []
    for h in levels:
        file = stored(dh.build_dh(points, h))
        parts += [tagged(dh.dhc_selectivity(windows, dh.build_dhc(file, h, t), h, policy).select("qid", F.col("est").cast("double").alias("est")), scheme=f"dhc {t}", h=h) for t in values]
    return metrics.error_report(union_all(parts), exact_counts(windows, points))


def level_by_window(report: DataFrame, target: float = 5.0, fallback: int = 9) -> DataFrame:
    """For each scheme and window the lowest level whose error is below ``target`` percent, with the error there; ``fallback`` where none is."""
    good = F.coalesce(F.col("pct_err"), F.when(F.col("abs_err") == 0, 0.0).otherwise(float("inf"))) < target
    best = F.min(F.when(good, F.struct("h", "abs_err", "est", "act")))
    last = F.max(F.when(F.col("h") == fallback, F.struct("h", "abs_err", "est", "act")))
    picked = report.groupBy("scheme", "qid").agg(F.coalesce(best, last).alias("at"), F.max(good).alias("met"))
    return picked.select("scheme", "qid", "at.h", F.round("at.est", 4).alias("est"), "at.act", "met")


def model_errors(windows: DataFrame, boxes: DataFrame, h: int = 8, policy: str = "nearest") -> DataFrame:
    """``[model, ...summary]``: CD beside the earlier models, over the same windows."""
    models = {
        "cd": lambda: cd.cd_selectivity(windows, cd.build_cd(boxes, h), h, policy),
        "uniform": lambda: baselines.uniform_model(windows, boxes),
        "extents": lambda: baselines.extent_formula(windows, boxes),
        "density": lambda: baselines.density_model(windows, boxes),
        "equi-area": lambda: baselines.bucket_estimate(windows, baselines.bucket_histogram(boxes, "equi_area", 32)),
        "equi-count": lambda: baselines.bucket_estimate(windows, baselines.bucket_histogram(boxes, "equi_count", 32)),
        "min-skew": lambda: baselines.bucket_estimate(windows, baselines.bucket_histogram(boxes, "min_skew", 32)),
        "centres": lambda: baselines.center_histogram(windows, boxes, h, policy),
        "fractal": lambda: baselines.fractal_model(windows, boxes),
        "independent": lambda: baselines.independent_histograms(windows, boxes),
        "sample": lambda: baselines.sampled_counts(windows, boxes),
    }
    parts = [tagged(make().select("qid", F.col("est").cast("double").alias("est")), model=name) for name, make in models.items()]
    return metrics.error_summary(metrics.error_report(union_all(parts), exact_counts(windows, boxes)), "model")


def size_effect(boxes: DataFrame, shares: tuple[int, ...] = (8, 4, 2, 1), h: int = 8, fanout: int = 64) -> DataFrame:
    """``[one_in, n_items, scheme, bytes, pct_of_tree]``: file sizes against the tree's for one in 8, 4, 2 and 1 objects, by hash."""
    sizes = boxes.agg(*[F.count_if(F.pmod(F.xxhash64("xl", "yl", "xh", "yh"), F.lit(k)) == 0).alias(f"n{k}") for k in shares]).first()
    rows = []
    for k in shares:
        n, leaves = sizes[f"n{k}"], -(-sizes[f"n{k}"] // fanout)
        nodes, level = leaves, leaves
        while level > 1:
            level = -(-level // fanout)
            nodes += level
        rows += [(k, n, s, metrics.file_bytes(s, h, n_leaves=leaves), round(metrics.file_bytes(s, h, n_leaves=leaves) / max(1, metrics.tree_bytes(n, nodes)) * 100, 6)) for s in ("dh", "ndh", "id", "cd")]
    return boxes.sparkSession.createDataFrame(rows, "one_in int, n_items long, scheme string, bytes long, pct_of_tree double")


def union_all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def tagged(df: DataFrame, **tags) -> DataFrame:
    return df.select(*[F.lit(v).alias(k) for k, v in tags.items()], *df.columns)


def kept_tree(boxes: DataFrame, fanout: int) -> Tree:
    """A packed tree whose nodes and item keys are cached, as every scheme and level of a report reads them."""
    tree = pack_tree(boxes, fanout)
    return Tree(tree.items.select("leaf", "key").persist(), tree.nodes.persist(), tree.n_leaves, tree.fanout, tree.inner)


def compare_schemes(windows: DataFrame, boxes: DataFrame, schemes: tuple[str, ...], levels: tuple[int, ...], policy: str = "cover", fanout: int = 64) -> DataFrame:
    """The long report: ``[scheme, h, qid, est, act, abs_err, pct_err]`` for selectivity."""
    tree = kept_tree(boxes, fanout) if "ndh" in schemes else None
    parts = [tagged(estimate(windows, boxes, s, h, tree, policy).select("qid", F.col("est").cast("double").alias("est")), scheme=s, h=h) for s in schemes for h in levels]
    return metrics.error_report(union_all(parts), exact_counts(windows, boxes))


def compare_nodes(windows: DataFrame, boxes: DataFrame, schemes: tuple[str, ...], levels: tuple[int, ...], policy: str = "cover", fanout: int = 64) -> DataFrame:
    """The same for nodes accessed."""
    tree = kept_tree(boxes, fanout)
    parts = [tagged(estimate_nodes(windows, boxes, s, h, tree, policy).select("qid", F.col("est").cast("double").alias("est")), scheme=s, h=h) for s in schemes for h in levels]
    return metrics.error_report(union_all(parts), tree_nodes(windows, tree))


def averages(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = ("P_ROWS", "P_CLUST", "R_ORDER", "R_LINE"), n: int = 1000, h: int = 9, policy: str = "nearest") -> DataFrame:
    """Least, greatest and average errors of CD for selectivity and nodes, over uniform and data-driven windows."""
    parts = []
    for name in names:
        boxes = datasets.load(spark, sf_dir, name)
        centres = boxes.select(((F.col("xl") + F.col("xh")) / 2).alias("xl"), ((F.col("yl") + F.col("yh")) / 2).alias("yl"))
        # both workloads in one table: numbers from n on are data-driven
        skew = workload.skew_windows(dh.build_dh(centres, 6), 6, n).withColumn("qid", F.col("qid") + n)
        windows = workload.uniform_windows(spark, n).unionByName(skew).persist()
        kind = F.when(F.col("qid") < n, "uni").otherwise("skew").alias("workload")
        for measure, rep in (("selectivity", compare_schemes(windows, boxes, ("cd",), (h,), policy)), ("nodes", compare_nodes(windows, boxes, ("cd",), (h,), policy))):
            parts.append(tagged(rep.select(kind, *rep.columns), dataset=name, measure=measure))
    return metrics.error_summary(union_all(parts), "dataset", "workload", "measure")


def average_table(summary: DataFrame) -> DataFrame:
    """The averages in the published layout: one row a dataset and workload, a column a measure."""
    return summary.groupBy("dataset", "workload").pivot("measure", ["selectivity", "nodes"]).agg(F.first("avg_pct"))


def storage_report(boxes: DataFrame, levels: tuple[int, ...] = (5, 6, 7, 8, 9), fanout: int = 64, threshold: float = 0.6) -> DataFrame:
    """``[scheme, h, entries, bytes, pct_of_tree]`` of each scheme's file."""
    tree = pack_tree(boxes, fanout)
    sizes = tree.nodes.agg(F.count("*").alias("n_nodes"), F.sum(F.when(F.col("level") == 0, F.col("n_items"))).alias("n_items"))
    parts = []
    for h in levels:
        cells = 1 << (2 * h)
        for s, entries in (("dh", cells), ("id", 2 * cells), ("cd", 8 * cells)):
            parts.append(boxes.sparkSession.range(1).select(F.lit(s).alias("scheme"), F.lit(h).alias("h"), F.lit(entries).cast("long").alias("entries"), F.lit(metrics.file_bytes(s, h)).cast("long").alias("bytes")))
        blocks = dh.build_dhc(dh.build_dh(boxes, h), h, threshold).agg(F.count("*").alias("entries"))
        parts.append(blocks.select(F.lit("dhc").alias("scheme"), F.lit(h).alias("h"), "entries", (F.col("entries") * metrics.file_bytes("dhc", h, 1)).cast("long").alias("bytes")))
        parts.append(boxes.sparkSession.range(1).select(F.lit("ndh").alias("scheme"), F.lit(h).alias("h"), F.lit(tree.n_leaves).cast("long").alias("entries"), F.lit(metrics.file_bytes("ndh", h, n_leaves=tree.n_leaves)).cast("long").alias("bytes")))
    share = F.col("bytes") / ((F.col("n_items") + F.col("n_nodes")) * metrics.tree_bytes(1, 0)) * 100
    return union_all(parts).join(F.broadcast(sizes)).select("scheme", "h", "entries", "bytes", F.round(share, 6).alias("pct_of_tree"))


def time_report(spark: SparkSession, boxes: DataFrame, windows: DataFrame, h: int = 8, fanout: int = 64, schemes: tuple[str, ...] = POINT_SCHEMES, runs: int = 3) -> DataFrame:
    """``[scheme, build_s, estimate_s, nodes_s, pct_of_query, nodes_pct_of_query, pct_of_build]``, estimates of items and of nodes: medians of wall clocks against the tree's; each action is run ``runs`` times."""

    def clock(make) -> float:
        took = []
        for _ in range(runs):
            t = time.perf_counter()
            make().write.format("noop").mode("overwrite").save()
            took.append(time.perf_counter() - t)
        return sorted(took)[len(took) // 2]

    tree = pack_tree(boxes, fanout)
    build_tree = clock(lambda: pack_tree(boxes, fanout).nodes)
    kept = Tree(tree.items.cache(), tree.nodes.cache(), tree.n_leaves, tree.fanout, tree.inner)
    kept.items.count(), kept.nodes.count()
    query = clock(lambda: tree_nodes(windows, kept))
    rows = []
    for s in schemes:
        make = {"cd": lambda: cd.build_cd(boxes, h), "id": lambda: incremental.build_id(boxes, h), "ndh": lambda: dh.build_ndh(kept.items, h)}.get(s, lambda: dh.build_dh(boxes, h))
        if s == "dhc":
            make = lambda: dh.build_dhc(dh.build_dh(boxes, h), h)
        file = make().cache()
        file.count()
        ask = {"cd": lambda f: cd.cd_selectivity(windows, f, h), "id": lambda f: incremental.id_selectivity(windows, f, h), "ndh": lambda f: dh.ndh_selectivity(windows, f, h), "dhc": lambda f: dh.dhc_selectivity(windows, f, h), "dh": lambda f: dh.dh_selectivity(windows, f, h)}[s]
        build, est = clock(make), clock(lambda ask=ask, file=file: ask(file))
        file.unpersist()
        nodes = clock(lambda s=s: estimate_nodes(windows, boxes, s, h, kept))
        rows.append((s, build, est, nodes, est / query * 100, nodes / query * 100, build / build_tree * 100))
    kept.items.unpersist(), kept.nodes.unpersist()
    return spark.createDataFrame(rows, "scheme string, build_s double, estimate_s double, nodes_s double, pct_of_query double, nodes_pct_of_query double, pct_of_build double")
