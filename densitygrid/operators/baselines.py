"""Estimators that the density schemes are compared with; all formulas are published ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.grid import align, cell, for_all, with_cells
from .cd import cd_selectivity
from .exact import are_few, exact_counts, overlapping
from .scan import densify, prefix_2d


def _width(lo: str, hi: str) -> Column:
    return F.col(hi) - F.col(lo)


def _facts(boxes: DataFrame) -> DataFrame:
    return boxes.agg(F.count("*").alias("n"), F.avg(_width("xl", "xh")).alias("mw"), F.avg(_width("yl", "yh")).alias("mh"))


def uniform_model(windows: DataFrame, boxes: DataFrame) -> DataFrame:
    """Objects spread evenly: a box hits if its centre is in the window grown by the mean extents."""
    both = windows.join(F.broadcast(_facts(boxes)))
    grown = F.least(F.lit(1.0), _width("qxl", "qxh") + F.col("mw")) * F.least(F.lit(1.0), _width("qyl", "qyh") + F.col("mh"))
    return both.select("qid", (F.col("n") * grown).alias("est"))


def extent_formula(windows: DataFrame, boxes: DataFrame) -> DataFrame:
    """Each box (of data, or of a tree's nodes) hits with the area that it has when grown by the window. Few windows are broadcast."""
    grown = F.least(F.lit(1.0), _width("xl", "xh") + _width("qxl", "qxh")) * F.least(F.lit(1.0), _width("yl", "yh") + _width("qyl", "qyh"))
    sizes = boxes.groupBy("xl", "yl", "xh", "yh").agg(F.count("*").alias("n"))
    both = sizes.join(F.broadcast(windows) if are_few(windows) else windows)
    return for_all(windows, both.groupBy("qid").agg(F.sum(F.col("n") * grown).alias("est")), est=0.0)


def density_model(windows: DataFrame, boxes: DataFrame, h: int = 5) -> DataFrame:
    """A grid of local counts and mean extents (by centre); inside a cell objects are even, so a cell adds its share of the grown window."""
    g = float(1 << h)
    cells = boxes.select(cell((F.col("xl") + F.col("xh")) / 2, h).alias("ci"), cell((F.col("yl") + F.col("yh")) / 2, h).alias("cj"), _width("xl", "xh").alias("w"), _width("yl", "yh").alias("t"))
    cells = cells.groupBy("ci", "cj").agg(F.count("*").alias("n"), F.avg("w").alias("mw"), F.avg("t").alias("mh"))

    def share(i: str, lo: str, hi: str, m: str) -> Column:
        over = F.least((F.col(i) + 1) / g, F.col(hi) + F.col(m) / 2) - F.greatest(F.col(i) / g, F.col(lo) - F.col(m) / 2)
        return F.greatest(F.lit(0.0), over) * g

    part = F.col("n") * share("ci", "qxl", "qxh", "mw") * share("cj", "qyl", "qyh", "mh")
    return for_all(windows, windows.join(F.broadcast(cells)).groupBy("qid").agg(F.sum(part).alias("est")), est=0.0)  # at most 4^h cells


def size_power_law(windows: DataFrame, boxes: DataFrame, quantiles: int = 64) -> DataFrame:
    """Box areas by rank fall on a line of logarithms; sizes drawn from that line stand in for the data's, with even centres."""
    area = boxes.select((_width("xl", "xh") * _width("yl", "yh")).alias("area"), _width("xl", "xh").alias("w"), _width("yl", "yh").alias("t"))
    # ranks at fixed quantiles, so nothing is sorted as a whole
    shares = [(k + 0.5) / quantiles for k in range(quantiles)]
    marks = area.where("area > 0").agg(F.percentile_approx("area", F.array(*map(F.lit, shares)), 10_000).alias("areas"))
    points = marks.select(F.posexplode("areas").alias("k", "a")).select(F.log("a").alias("x"), F.log(1 - (F.col("k") + 0.5) / quantiles).alias("y"))
    line = points.agg(F.regr_slope("y", "x").alias("slope"), F.regr_intercept("y", "x").alias("base"))
    facts = area.agg(F.count("*").alias("n"), F.coalesce(F.sqrt(F.sum("w") / F.sum("t")), F.lit(1.0)).alias("shape"))
    sizes = line.join(F.broadcast(facts)).select("n", "shape", F.explode(F.array(*map(F.lit, shares))).alias("p"), "slope", "base")
    side = F.coalesce(F.sqrt(F.exp((F.log(1 - F.col("p")) - F.col("base")) / F.col("slope"))), F.lit(0.0))
    sizes = sizes.select("n", (side * F.col("shape")).alias("w"), (side / F.col("shape")).alias("t"))
    grown = F.least(F.lit(1.0), _width("qxl", "qxh") + F.col("w")) * F.least(F.lit(1.0), _width("qyl", "qyh") + F.col("t"))
    return windows.join(F.broadcast(sizes)).groupBy("qid").agg((F.avg(F.col("n") * grown)).alias("est"))


def bucket_estimate(windows: DataFrame, buckets: DataFrame) -> DataFrame:
    """``buckets[xl, yl, xh, yh, n, mw, mh]``: inside a bucket objects are even. Only those that a window meets, grown by the mean extents, count."""
    sides = (("xl", "-", "mw"), ("yl", "-", "mh"), ("xh", "+", "mw"), ("yh", "+", "mh"))
    grown = buckets.select("n", "mw", "mh", *[F.col(c).alias(f"_{c}") for c, _, _ in sides], *[F.expr(f"{c} {sign} {m} / 2").alias(c) for c, sign, m in sides])

    def share(lo: str, hi: str, ql: str, qh: str, m: str) -> Column:
        over = F.least(F.col(hi), F.col(qh) + F.col(m) / 2) - F.greatest(F.col(lo), F.col(ql) - F.col(m) / 2)
        wide = F.col(hi) - F.col(lo)
        return F.when(wide > 0, F.greatest(F.lit(0.0), over) / wide).otherwise((over >= 0).cast("double"))

    part = F.col("n") * share("_xl", "_xh", "qxl", "qxh", "mw") * share("_yl", "_yh", "qyl", "qyh", "mh")
    return for_all(windows, overlapping(windows, grown).groupBy("qid").agg(F.sum(part).alias("est")), est=0.0)


def bucket_histogram(boxes: DataFrame, kind: str = "equi_area", n_buckets: int = 64, h: int = 6) -> DataFrame:
    """Buckets ``[xl, yl, xh, yh, n, mw, mh]`` of box centres.

    ``uniform``: one bucket; ``equi_area``: the longest side is halved; ``equi_count``: the bucket with most objects is split at its median;
    ``min_skew``: the split that lowers count times variance most. Splits are searched on the driver over the 4^h cells of a coarse grid.
    """
    import numpy as np

    centre = {"ci": cell((F.col("xl") + F.col("xh")) / 2, h), "cj": cell((F.col("yl") + F.col("yh")) / 2, h)}
    cells = boxes.withColumns(centre).groupBy("ci", "cj").agg(F.count("*").alias("n"), F.sum(_width("xl", "xh")).alias("w"), F.sum(_width("yl", "yh")).alias("t"))
    g = 1 << h
    grid = {c: np.zeros((g, g)) for c in ("n", "w", "t")}
    for r in cells.collect():  # at most 4^h rows
        for c in grid:
            grid[c][r["ci"], r["cj"]] = r[c]
    n = grid["n"]

    def skew(b: tuple) -> float:
        part = n[b[0] : b[1], b[2] : b[3]]
        return float(part.size * part.var())

    def cuts(b: tuple) -> list[tuple[tuple, tuple]]:
        a, c, d, e = b
        return [((a, k, d, e), (k, c, d, e)) for k in range(a + 1, c)] + [((a, c, d, k), (a, c, k, e)) for k in range(d + 1, e)]

    def split(b: tuple) -> tuple[float, tuple, tuple] | None:
        options = cuts(b)
        if not options:
            return None
        part = n[b[0] : b[1], b[2] : b[3]]
        if kind == "min_skew":
            p, q = min(options, key=lambda o: skew(o[0]) + skew(o[1]))
            return skew(b) - skew(p) - skew(q), p, q
        wide = b[1] - b[0] >= b[3] - b[2]
        axis = [o for o in options if (o[0][1] != b[1]) == wide]
        if kind == "equi_area":
            return float(part.size), *axis[len(axis) // 2]
        half = min(axis, key=lambda o: abs(n[o[0][0] : o[0][1], o[0][2] : o[0][3]].sum() - part.sum() / 2))
        return float(part.sum()), *half

    buckets = [(0, g, 0, g)]
    while kind != "uniform" and len(buckets) < n_buckets:
        best = max(((s, b) for b in buckets if (s := split(b))), key=lambda x: (x[0][0], x[1]), default=None)
        if best is None or best[0][0] <= 0:
            break
        buckets.remove(best[1])
        buckets += best[0][1:]
    rows = []
    for a, c, d, e in sorted(buckets):
        k, w, t = (float(grid[x][a:c, d:e].sum()) for x in ("n", "w", "t"))
        rows.append((a / g, d / g, c / g, e / g, int(k), w / k if k else 0.0, t / k if k else 0.0))
    return boxes.sparkSession.createDataFrame(rows, "xl double, yl double, xh double, yh double, n long, mw double, mh double")


def leaf_buckets(nodes: DataFrame) -> DataFrame:
    """The tree's leaves as buckets."""
    return nodes.where("level = 0").select("xl", "yl", "xh", "yh", F.col("n_items").alias("n"), F.lit(0.0).alias("mw"), F.lit(0.0).alias("mh"))


def sampled_counts(windows: DataFrame, boxes: DataFrame, every: int = 10) -> DataFrame:
    """Counts on a sample by hash of the coordinates (one in ``every``), scaled up."""
    sample = boxes.where(F.pmod(F.xxhash64("xl", "yl", "xh", "yh"), F.lit(every)) == 0)
    return exact_counts(windows, sample).select("qid", (F.col("act") * float(every)).alias("est"))


def equi_depth_grid(boxes: DataFrame, bx: int = 16, by: int = 16) -> DataFrame:
    """Equal counts along x by quantiles, then along y inside each strip: ``[xl, yl, xh, yh, n, mw, mh]``."""
    mid = boxes.select(((F.col("xl") + F.col("xh")) / 2).alias("x"), ((F.col("yl") + F.col("yh")) / 2).alias("y"), _width("xl", "xh").alias("w"), _width("yl", "yh").alias("t"))
    cut = lambda c, n: F.percentile_approx(c, F.array(*[F.lit(k / n) for k in range(1, n)]), 10_000)
    place = lambda c, cuts: F.aggregate(cuts, F.lit(0), lambda acc, v: acc + (v < c).cast("int"))
    strips = mid.join(F.broadcast(mid.agg(cut("x", bx).alias("xs")))).withColumn("sx", place(F.col("x"), F.col("xs"))).drop("xs")
    rows = strips.join(F.broadcast(strips.groupBy("sx").agg(cut("y", by).alias("ys"))), "sx").withColumn("sy", place(F.col("y"), F.col("ys")))
    return rows.groupBy("sx", "sy").agg(F.min("x").alias("xl"), F.min("y").alias("yl"), F.max("x").alias("xh"), F.max("y").alias("yh"), F.count("*").alias("n"), F.avg("w").alias("mw"), F.avg("t").alias("mh")).drop("sx", "sy")


def box_counts(points: DataFrame, levels: range = range(2, 10)) -> DataFrame:
    """``[h, s2]``: the sum of squared cell shares at each level, all from one grid of the finest."""
    top = max(levels)
    fine = points.select(cell("xl", top).alias("ci"), cell("yl", top).alias("cj")).groupBy("ci", "cj").agg(F.count("*").alias("n"))
    spread = fine.select(F.explode(F.array(*map(F.lit, levels))).alias("h"), "ci", "cj", "n")
    up = spread.groupBy("h", F.expr(f"shiftright(ci, {top} - h)").alias("ci"), F.expr(f"shiftright(cj, {top} - h)").alias("cj")).agg(F.sum("n").alias("n"))
    shares = up.groupBy("h").agg(F.sum(F.col("n") * F.col("n")).alias("sq"), F.sum("n").alias("n"))
    return shares.select("h", (F.col("sq") / (F.col("n").cast("double") * F.col("n"))).alias("s2"))


def correlation_dimension(points: DataFrame, levels: range = range(2, 10)) -> DataFrame:
    """``[slope, base]`` of log S2 against log cell side."""
    x = -F.col("h") * F.log(F.lit(2.0))
    return box_counts(points, levels).agg(F.regr_slope(F.log("s2"), x).alias("slope"), F.regr_intercept(F.log("s2"), x).alias("base"))


def fractal_model(windows: DataFrame, points: DataFrame) -> DataFrame:
    """Neighbours of a data point within a square of the window's area: (n - 1) times the side to the correlation dimension."""
    facts = correlation_dimension(points).join(points.agg(F.count("*").alias("n")))
    side = F.sqrt(_width("qxl", "qxh") * _width("qyl", "qyh"))
    est = (F.col("n") - 1) * F.least(F.lit(1.0), F.pow(side, F.col("slope")))
    return windows.join(F.broadcast(facts)).select("qid", est.alias("est"))


def independent_histograms(windows: DataFrame, points: DataFrame, buckets: int = 64) -> DataFrame:
    """The product of two one-dimensional histograms of equal width: what statistics by column can say."""

    def one(c: str) -> DataFrame:
        b = F.greatest(F.lit(0), F.least(F.lit(buckets - 1), F.floor(F.col(c) * float(buckets)))).cast("int")
        return points.groupBy(b.alias("k")).agg(F.count("*").alias("n"))

    def side(c: str, lo: str, hi: str) -> DataFrame:
        over = F.greatest(F.lit(0.0), F.least((F.col("k") + 1) / float(buckets), F.col(hi)) - F.greatest(F.col("k") / float(buckets), F.col(lo))) * float(buckets)
        return windows.join(F.broadcast(one(c))).groupBy("qid").agg(F.sum(F.col("n") * over).alias(f"_{c}"))

    n = points.agg(F.count("*").alias("n"))
    both = side("xl", "qxl", "qxh").join(side("yl", "qyl", "qyh"), "qid").join(F.broadcast(n))
    return for_all(windows, both.select("qid", (F.col("_xl") * F.col("_yl") / F.col("n")).alias("est")), est=0.0)


def center_histogram(windows: DataFrame, boxes: DataFrame, h: int, policy: str = "cover") -> DataFrame:
    """Each box counted in the cell of its centre only; the size is lost, so boxes that reach in are missed."""
    mid = boxes.select(cell((F.col("xl") + F.col("xh")) / 2, h).alias("ci"), cell((F.col("yl") + F.col("yh")) / 2, h).alias("cj"))
    file = prefix_2d(densify(mid.groupBy("ci", "cj").agg(F.count("*").alias("bs")), h, ["bs"]), ["bs"])
    return cd_selectivity(windows, file, h, policy)


def cell_hit_histogram(windows: DataFrame, boxes: DataFrame, h: int, policy: str = "cover") -> DataFrame:
    """Each box counted in every cell that it meets (by a difference array); sums over a window count it many times."""
    four = F.array(*[F.struct(i.alias("ci"), j.alias("cj"), F.lit(s).cast("long").alias("bs")) for i, j, s in ((F.col("il"), F.col("jl"), 1), (F.col("ih") + 1, F.col("jl"), -1), (F.col("il"), F.col("jh") + 1, -1), (F.col("ih") + 1, F.col("jh") + 1, 1))])
    steps = with_cells(boxes, h).select(F.inline(four)).where(f"ci < {1 << h} AND cj < {1 << h}").groupBy("ci", "cj").agg(F.sum("bs").alias("bs"))
    hits = prefix_2d(densify(steps, h, ["bs"]), ["bs"])
    return cd_selectivity(windows, prefix_2d(hits, ["bs"]), h, policy)


def boundary_points(points: DataFrame, levels: list[int]) -> DataFrame:
    """``[h, n]``: points that lie on an inner grid line of each level; they explain undercounts of windows that end there."""
    on = lambda c, h: (F.col(c) * float(1 << h) == F.floor(F.col(c) * float(1 << h))) & (F.col(c) > 0) & (F.col(c) < 1)
    sums = points.agg(*[F.count_if(on("xl", h) | on("yl", h)).alias(str(h)) for h in levels])
    return sums.select(F.inline(F.array(*[F.struct(F.lit(h).alias("h"), F.col(str(h)).alias("n")) for h in levels])))


def window_lookups(windows: DataFrame, h: int, scheme: str, policy: str = "cover") -> DataFrame:
    """``[qid, lookups]``: reads of a density file an estimate needs; the part of a scheme's cost that no machine changes."""
    from ..functions.curve import hilbert_ranges
    from .cd import probes

    cells = align(windows, h, policy)
    if scheme == "cd":
        rows = probes(cells).groupBy("qid").agg(F.count("*").alias("lookups"))
    elif scheme == "id":
        rows = cells.select("qid", ((F.col("c") - F.col("a") + 1).cast("long") * (F.col("d") + 1 + F.col("b"))).alias("lookups"))
    else:
        rows = hilbert_ranges(cells, h).groupBy("qid").agg((2 * F.count("*")).alias("lookups"))
    return for_all(windows, rows, lookups=0)
