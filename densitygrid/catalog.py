"""Every method, baseline, measure, workload and surrounding operator as a query, with its reference SQL where it has one."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import oracle as o
from .functions import udx
from .functions.curve import hilbert_cell, hilbert_key, hilbert_ranges
from .functions.grid import align, with_cells
from .operators import baselines, cd, dh, incremental, metrics, nodecost
from .operators.exact import exact_counts, spatial_join
from .operators.model import Extent, overlaps
from .operators.rtree import pack_tree, tree_nodes, tree_nodes_by_descent, tree_search
from .operators.scan import coarsen, shared_folder
from .plans import advisor, report
from .sources import workload
from .sources.datasets import DATASETS, load
from .streaming import density

Query = Callable[[SparkSession, str], DataFrame]
FANOUT = 64
GRID = DATASETS["P_ROWS_GRID"].extent or Extent()
GRID_BOX = (GRID.xl, GRID.yl, GRID.xh, GRID.yh)
POINTS = {"rows": "P_ROWS", "clust": "P_CLUST", "uni": "P_UNI", "diag": "P_DIAG", "cust": "P_CUST", "part": "P_PART"}
BOXES = {"line": "R_LINE", "order": "R_ORDER", "sess": "R_SESS", "conv": "R_CONV"}

_queries: dict[str, Query] = {}
_oracles: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    _queries[name] = query
    if sql is not None:
        _oracles[name] = " ".join(sql.split())


def rounded(df: DataFrame, *names: str, places: int = 6) -> DataFrame:
    return df.withColumns({n: F.round(n, places) for n in names})


def _windows(boxes: DataFrame) -> DataFrame:
    return workload.fixed_windows(boxes)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fixed windows over small boxes: the cumulative scheme's estimate, the exact count, and the error."""
    boxes = load(spark, sf_dir, "R_LINE")
    windows = _windows(boxes)
    est = cd.cd_selectivity(windows, cd.build_cd(boxes, 8), 8)
    return rounded(metrics.error_report(est, exact_counts(windows, boxes)), "pct_err")


# --- cumulative density -----------------------------------------------------------------


def cd_est(name: str, h: int, policy: str, spark: SparkSession, d: str) -> DataFrame:
    boxes = load(spark, d, name)
    return cd.cd_selectivity(_windows(boxes), cd.build_cd(boxes, h), h, policy)


for short, name in {**POINTS, **BOXES}.items():
    add(f"cd_est_{short}", partial(cd_est, name, 8, "cover"), o.query(o.boxes(name), o.fixed(), o.cells(8), o.aligned(8), select=o.every("count(*)", o.CELL_HIT)))
for policy in ("cover_open", "nearest"):
    add(f"cd_est_{policy}", partial(cd_est, "R_LINE", 6, policy), o.query(o.boxes("R_LINE"), o.fixed(), o.cells(6), o.aligned(6, policy), select=o.every("count(*)", o.CELL_HIT)))


def cd_single(spark: SparkSession, d: str) -> DataFrame:
    points = load(spark, d, "P_ROWS")
    return cd.cd_selectivity(_windows(points), cd.build_cd(points, 7, "single"), 7)


add("cd_point_single", cd_single, o.query(o.boxes("P_ROWS"), o.fixed(), o.cells(7), o.aligned(7), select=o.every("count(*)", o.CELL_HIT)))
add("cd_corners", lambda s, d: cd.corner_histogram(load(s, d, "R_LINE"), 4), o.query(o.boxes("R_LINE"), o.cells(4), select="SELECT ci, cj, CAST(sum(bs) AS BIGINT) AS bs, CAST(sum(be) AS BIGINT) AS be, CAST(sum(us) AS BIGINT) AS us, CAST(sum(ue) AS BIGINT) AS ue FROM (SELECT il AS ci, jl AS cj, 1 AS bs, 0 AS be, 0 AS us, 0 AS ue FROM boxcell UNION ALL SELECT ih, jl, 0, 1, 0, 0 FROM boxcell UNION ALL SELECT il, jh, 0, 0, 1, 0 FROM boxcell UNION ALL SELECT ih, jh, 0, 0, 0, 1 FROM boxcell) GROUP BY ci, cj"))
add("cd_file", lambda s, d: cd.build_cd(load(s, d, "R_LINE"), 4), o.query(o.boxes("R_LINE"), o.cells(4), select="SELECT g.ci, g.cj, count_if(il <= g.ci AND jl <= g.cj) AS bs, count_if(ih <= g.ci AND jl <= g.cj) AS be, count_if(il <= g.ci AND jh <= g.cj) AS us, count_if(ih <= g.ci AND jh <= g.cj) AS ue FROM (SELECT a.range AS ci, b.range AS cj FROM range(16) a, range(16) b) g, boxcell GROUP BY g.ci, g.cj"))


def cd_node_est(name: str, h: int, spark: SparkSession, d: str) -> DataFrame:
    boxes = load(spark, d, name)
    return cd.cd_nodes(_windows(boxes), cd.build_cd(pack_tree(boxes, FANOUT).nodes, h), h)


def cd_level_est(spark: SparkSession, d: str) -> DataFrame:
    boxes = load(spark, d, "R_LINE")
    return cd.cd_nodes_by_level(_windows(boxes), cd.build_cd_levels(pack_tree(boxes, FANOUT).nodes, 6), 6).where("est <> 0")


for short in ("line", "order", "rows", "clust"):
    name = {**POINTS, **BOXES}[short]
    add(f"cd_nodes_{short}", partial(cd_node_est, name, 8), o.query(o.boxes(name), o.fixed(), o.ranked(), o.tree(), o.cells(8, "node"), o.aligned(8), select="SELECT qid, CAST(greatest(est, 1) AS BIGINT) AS est FROM (" + o.every("count(*)", o.CELL_HIT) + ")"))
add("cd_nodes_by_level", cd_level_est, o.query(o.boxes("R_LINE"), o.fixed(), o.ranked(), o.tree(), o.cells(6, "node"), o.aligned(6), select=f"SELECT qid, level, count(*) AS est FROM {o.CELL_HIT} GROUP BY qid, level"))


def cd_nd3(spark: SparkSession, d: str) -> DataFrame:
    raw = spark.read.parquet(f"{d}/embeddings.parquet").selectExpr(*[f"(cast(embedding[{k}] as double) + 1) / 2 as x{k}" for k in range(3)])
    cols = [f"x{k}" for k in range(3)]
    windows = spark.range(20).select(F.col("id").alias("qid"), *[(workload.draw("id", 2 * k + b, 5) * 0.5 + (0.0 if b == 0 else 0.5)).alias(f"q{k}{'lh'[b]}") for k in range(3) for b in range(2)])
    return cd.cd_selectivity_nd(windows, cd.build_cd_nd(raw, cols, cols, 4), 4, 3)


add("cd_nd3_vec", cd_nd3, "WITH p AS (SELECT " + ", ".join(o.cell(f"(CAST(embedding[{k + 1}] AS DOUBLE) + 1) / 2", 4) + f" AS c{k}" for k in range(3)) + " FROM embeddings), w AS (SELECT qid, " + ", ".join(o.cell(f"{o._draw(2 * k + b, 5)} * 0.5e0 + {0.0 if b == 0 else 0.5}e0", 4) + f" AS q{k}{'lh'[b]}" for k in range(3) for b in range(2)) + " FROM (SELECT range AS qid FROM range(20))) SELECT qid, count(c0) AS est FROM w LEFT JOIN p ON " + " AND ".join(f"c{k} BETWEEN q{k}l AND q{k}h" for k in range(3)) + " GROUP BY qid")

# --- curve-ordered histograms ------------------------------------------------------------


def dh_est(name: str, h: int, cumulative: bool, dense: bool, spark: SparkSession, d: str) -> DataFrame:
    points = load(spark, d, name)
    return dh.dh_selectivity(_windows(points), dh.build_dh(points, h, dense), h, cumulative=cumulative, dense=dense)


for short in ("rows", "clust", "uni", "diag"):
    sql = o.query(o.boxes(POINTS[short]), o.fixed(), o.cells(7), o.aligned(7), select=o.every("count(*)", o.CELL_HIT))
    add(f"dh_est_{short}", partial(dh_est, POINTS[short], 7, True, True), sql)
sql = o.query(o.boxes("P_CLUST"), o.fixed(), o.cells(6), o.aligned(6), select=o.every("count(*)", o.CELL_HIT))
add("dh_est_plain_counts", partial(dh_est, "P_CLUST", 6, False, True), sql)
add("dh_est_sparse_file", partial(dh_est, "P_CLUST", 6, True, False), sql)
add("dh_file", lambda s, d: dh.build_dh(load(s, d, "P_CLUST"), 5), o.query(o.boxes("P_CLUST"), o.cum_file(5), select="SELECT key, cnt, cum FROM file"))
add("dh_hist_sparse", lambda s, d: dh.build_dh(load(s, d, "P_ROWS"), 6, False), o.query(o.boxes("P_ROWS"), o.cum_file(6), select="SELECT key, cnt, cum FROM file WHERE cnt > 0"))


def supplier_windows(spark: SparkSession, d: str) -> DataFrame:
    """A uniform window for each supplier."""
    return workload.table_windows(spark.read.parquet(f"{d}/supplier.parquet"), "s_suppkey")


SUPPLIERS = "SELECT DISTINCT s_suppkey AS qid FROM supplier WHERE s_suppkey IS NOT NULL"


def dh_ranges(method: str, spark: SparkSession, d: str) -> DataFrame:
    return hilbert_ranges(align(supplier_windows(spark, d), 5), 5, method)


_ranges_sql = o.query(o.uniform(SUPPLIERS), o.aligned(5), o.grid_keys(5), "hit AS (SELECT qid, key, key - row_number() OVER (PARTITION BY qid ORDER BY key) AS run FROM al JOIN cellkey ON ci BETWEEN a AND c AND cj BETWEEN b AND d)", select="SELECT qid, min(key) AS h_lo, max(key) AS h_hi FROM hit GROUP BY qid, run")
for method in ("descent", "cells"):
    add(f"dh_ranges_{method}", partial(dh_ranges, method), _ranges_sql)


def dh_leaves(spark: SparkSession, d: str) -> DataFrame:
    points = load(spark, d, "P_CLUST")
    return dh.dh_leaves(hilbert_ranges(align(_windows(points), 6), 6), dh.build_dh(points, 6), 6, FANOUT)


add("dh_leaves", dh_leaves, o.query(o.boxes("P_CLUST"), o.fixed(), o.aligned(6), o.cum_file(6), "hit AS (SELECT qid, key, cnt, cum, key - row_number() OVER (PARTITION BY qid ORDER BY key) AS run FROM al JOIN file ON ci BETWEEN a AND c AND cj BETWEEN b AND d)", select=f"SELECT qid, CAST(min(cum - cnt) // {FANOUT} AS BIGINT) AS lo, CAST((max(cum) - 1) // {FANOUT} AS BIGINT) AS hi FROM hit GROUP BY qid, run HAVING sum(cnt) > 0"))


def dh_node_est(name: str, h: int, spark: SparkSession, d: str) -> DataFrame:
    points = load(spark, d, name)
    n = points.count()
    return nodecost.dh_nodes(_windows(points), dh.build_dh(points, h), h, FANOUT, -(-n // FANOUT))


for short in ("rows", "clust", "uni"):
    # nodes that hold an item whose cell lies in the cell window
    hit = "SELECT DISTINCT qid, level, node FROM al JOIN (SELECT DISTINCT level, node, " + f"{o.cell('xl', 7)} AS i, {o.cell('yl', 7)} AS j FROM above) ON i BETWEEN a AND c AND j BETWEEN b AND d"
    add(f"dh_nodes_{short}", partial(dh_node_est, POINTS[short], 7), o.query(o.boxes(POINTS[short]), o.fixed(), o.ranked(), o.item_nodes(), o.aligned(7), select=o.every("count(*)", f"({hit})", default="1")))


def dhc_blocks(threshold: float, spark: SparkSession, d: str) -> DataFrame:
    return dh.build_dhc(dh.build_dh(load(spark, d, "P_CLUST"), 6), 6, threshold)


def dhc_est(threshold: float, spark: SparkSession, d: str) -> DataFrame:
    points = load(spark, d, "P_CLUST")
    return rounded(dh.dhc_selectivity(_windows(points), dh.build_dhc(dh.build_dh(points, 6), 6, threshold), 6), "est")


def dhc_node_est(spark: SparkSession, d: str) -> DataFrame:
    points = load(spark, d, "P_CLUST")
    return nodecost.dhc_nodes(_windows(points), dh.build_dhc(dh.build_dh(points, 6), 6), 6, FANOUT, -(-points.count() // FANOUT))


for t in (0.6, 1.2, 1.8):
    tag = str(t).replace(".", "")
    add(f"dhc_blocks_{tag}", partial(dhc_blocks, t), o.query(o.boxes("P_CLUST"), o.cum_file(6), o.blocks(6, t), select="SELECT r, block_id, key_lo, cnt, cum_before FROM block"))
    share = "sum(cnt * CAST(n AS DOUBLE) / pow(4e0, r))"
    shared = "(SELECT qid, block.r, block_id, any_value(block.cnt) AS cnt, count(*) AS n FROM al JOIN cellkey ON ci BETWEEN a AND c AND cj BETWEEN b AND d JOIN block ON cellkey.key >> (2 * block.r) = block_id GROUP BY 1, 2, 3)"
    add(f"dhc_est_{tag}", partial(dhc_est, t), o.query(o.boxes("P_CLUST"), o.fixed(), o.aligned(6), o.cum_file(6), o.blocks(6, t), select="SELECT qid, round(est, 6) AS est FROM (" + o.every(share, shared, default="0e0", kind="DOUBLE") + ")"))
add("dhc_nodes", dhc_node_est)


def ndh_buckets(spark: SparkSession, d: str) -> DataFrame:
    return dh.build_ndh(pack_tree(load(spark, d, "P_CLUST"), FANOUT).items, 6)


def ndh_est(name: str, h: int, spark: SparkSession, d: str) -> DataFrame:
    points = load(spark, d, name)
    return rounded(dh.ndh_selectivity(_windows(points), dh.build_ndh(pack_tree(points, FANOUT).items, h), h), "est", places=4)


def ndh_node_est(name: str, h: int, spark: SparkSession, d: str) -> DataFrame:
    points = load(spark, d, name)
    tree = pack_tree(points, FANOUT)
    return nodecost.ndh_nodes(_windows(points), dh.build_ndh(tree.items, h), h, FANOUT, tree.n_leaves)


def _bucket_cte(h: int) -> str:
    return f"bucket AS (SELECT rank // {FANOUT} AS leaf, min(key >> {2 * (16 - h)}) AS h_lo, max(key >> {2 * (16 - h)}) AS h_hi, count(*) AS cnt FROM item GROUP BY 1)"


_ndh_hit = "al JOIN cellkey ON ci BETWEEN a AND c AND cj BETWEEN b AND d JOIN bucket ON cellkey.key BETWEEN h_lo AND h_hi"
add("ndh_buckets", ndh_buckets, o.query(o.boxes("P_CLUST"), o.ranked(), _bucket_cte(6), select="SELECT leaf, h_lo, h_hi, cnt FROM bucket"))
for short in ("rows", "clust"):
    base = (o.boxes(POINTS[short]), o.fixed(), o.aligned(5), o.ranked(), _bucket_cte(5), o.grid_keys(5))
    add(f"ndh_est_{short}", partial(ndh_est, POINTS[short], 5), o.query(*base, select="SELECT qid, round(est, 4) AS est FROM (" + o.every("sum(CAST(cnt AS DOUBLE) / (h_hi - h_lo + 1))", _ndh_hit, default="0e0", kind="DOUBLE") + ")"))
    ups = " UNION ALL ".join(f"SELECT DISTINCT qid, {t} AS level, leaf // {FANOUT**t} AS node FROM {_ndh_hit}" + (f" WHERE (SELECT count(*) FROM bucket) > {FANOUT ** (t - 1)}" if t else "") for t in range(5))
    add(f"ndh_nodes_{short}", partial(ndh_node_est, POINTS[short], 5), o.query(*base, select=o.every("count(*)", f"({ups})", default="1")))


def equi_depth(spark: SparkSession, d: str) -> DataFrame:
    return dh.equi_depth_buckets(pack_tree(load(spark, d, "P_CLUST"), FANOUT).items, 100, 5)


add("equi_depth_buckets", equi_depth, o.query(o.boxes("P_CLUST"), o.ranked(), _bucket_cte(5).replace(f"// {FANOUT}", "// 100"), select="SELECT leaf, h_lo, h_hi, cnt FROM bucket"))

# --- incremental density -------------------------------------------------------------------

_edges = "SELECT ci, cj, CAST(sum(s) AS BIGINT) AS ds, CAST(sum(e) AS BIGINT) AS de FROM (SELECT unnest(range(il, ih + 1)) AS ci, jl AS cj, 1 AS s, 0 AS e FROM boxcell UNION ALL SELECT unnest(range(il, ih + 1)), jh, 0, 1 FROM boxcell) GROUP BY ci, cj"


def _id_ctes(h: int) -> str:
    g = 1 << h
    return f"edge AS ({_edges}), idfile AS (SELECT a.range AS ci, b.range AS cj, coalesce(ds, 0) AS ds, coalesce(de, 0) AS de FROM range({g}) a CROSS JOIN range({g}) b LEFT JOIN edge ON edge.ci = a.range AND edge.cj = b.range)"


def id_est(name: str, h: int, spark: SparkSession, d: str) -> DataFrame:
    boxes = load(spark, d, name)
    return incremental.id_selectivity(_windows(boxes), incremental.build_id(boxes, h), h)


def id_node_est(spark: SparkSession, d: str) -> DataFrame:
    boxes = load(spark, d, "R_LINE")
    return incremental.id_selectivity(_windows(boxes), incremental.build_id(pack_tree(boxes, FANOUT).nodes, 5), 5)


_steps = "(SELECT qid, cj, b, greatest(ds - lag(ds, 1, 0) OVER w, 0) AS rs, greatest(de - lag(de, 1, 0) OVER w, 0) AS re FROM al JOIN idfile ON ci BETWEEN a AND c AND cj <= d WINDOW w AS (PARTITION BY qid, cj ORDER BY ci))"
add("id_file", lambda s, d: incremental.build_id(load(s, d, "R_ORDER"), 4), o.query(o.boxes("R_ORDER"), o.cells(4), _id_ctes(4), select="SELECT ci, cj, CAST(ds AS BIGINT) AS ds, CAST(de AS BIGINT) AS de FROM idfile"))
for short in ("line", "order", "sess"):
    add(f"id_est_{short}", partial(id_est, BOXES[short], 5), o.query(o.boxes(BOXES[short]), o.fixed(), o.cells(5), o.aligned(5), _id_ctes(5), select=o.every("sum(rs) - coalesce(sum(re) FILTER (WHERE cj < b), 0)", _steps)))
add("id_nodes_line", id_node_est, o.query(o.boxes("R_LINE"), o.fixed(), o.ranked(), o.tree(), o.cells(5, "node"), o.aligned(5), _id_ctes(5), select=o.every("sum(rs) - coalesce(sum(re) FILTER (WHERE cj < b), 0)", _steps)))
# what the rows of a window miss: boxes whose bottom edge meets its columns, less the increases along each row
_missed = f"(SELECT qid, n - s AS lost FROM (SELECT qid, count(*) AS n FROM al JOIN boxcell ON il <= c AND ih >= a AND jl <= d GROUP BY qid) JOIN (SELECT qid, sum(rs) AS s FROM {_steps} GROUP BY qid) USING (qid))"
add("id_loss", lambda s, d: incremental.abutting_loss(b := load(s, d, "R_LINE"), _windows(b), 6), o.query(o.boxes("R_LINE"), o.fixed(), o.cells(6), o.aligned(6), _id_ctes(6), select=o.every("sum(lost)", _missed, name="lost")))

# --- tree, exact counts -----------------------------------------------------------------------

for short in ("rows", "line", "order"):
    name = {**POINTS, **BOXES}[short]
    add(f"tree_leaves_{short}", lambda s, d, n=name: pack_tree(load(s, d, n), FANOUT).nodes.where("level < 2").select("level", "node", "n_items", *[F.round(c, 9).alias(c) for c in ("xl", "yl", "xh", "yh")]), o.query(o.boxes(name), o.ranked(), o.tree(), select="SELECT level, node, n_items, round(xl, 9) AS xl, round(yl, 9) AS yl, round(xh, 9) AS xh, round(yh, 9) AS yh FROM node WHERE level < 2"))
_touched = "win JOIN node ON xl <= qxh AND xh >= qxl AND yl <= qyh AND yh >= qyl"
for short in ("rows", "clust", "line", "order"):
    name = {**POINTS, **BOXES}[short]
    sql = o.query(o.boxes(name), o.fixed(), o.ranked(), o.tree(), select=o.every("count(*)", _touched, default="1", name="act"))
    add(f"tree_nodes_{short}", lambda s, d, n=name: tree_nodes(_windows(b := load(s, d, n)), pack_tree(b, FANOUT)), sql)
    if short in ("clust", "order"):
        add(f"tree_descent_{short}", lambda s, d, n=name: tree_nodes_by_descent(_windows(b := load(s, d, n)), pack_tree(b, FANOUT)), sql)
    exact = o.query(o.boxes(name), o.fixed(), select=o.every("count(*)", o.EXACT_HIT, name="act"))
    add(f"exact_{short}", lambda s, d, n=name: exact_counts(_windows(b := load(s, d, n)), b), exact)
    if short in ("rows", "line"):
        add(f"tree_search_{short}", lambda s, d, n=name: _windows(b := load(s, d, n)).select("qid").join(tree_search(_windows(b), pack_tree(b, FANOUT)).groupBy("qid").agg(F.count("*").alias("act")), "qid", "left").select("qid", F.coalesce("act", F.lit(0)).alias("act")), exact)
add("exact_by_grid", lambda s, d: exact_counts(_windows(b := load(s, d, "R_ORDER")), b, "grid", 4), o.query(o.boxes("R_ORDER"), o.fixed(), select=o.every("count(*)", o.EXACT_HIT, name="act")))
add("join_boxes", lambda s, d: spatial_join(_windows(b := load(s, d, "R_CONV")), b, 4).groupBy("qid").agg(F.count("*").alias("act"), F.round(F.max("xh"), 9).alias("far")), o.query(o.boxes("R_CONV"), o.fixed(), select=f"SELECT qid, count(*) AS act, round(max(xh), 9) AS far FROM {o.EXACT_HIT} GROUP BY qid"))


def join_size(spark: SparkSession, d: str) -> DataFrame:
    a, b = load(spark, d, "R_ORDER"), load(spark, d, "R_SESS")
    return cd.join_size(cd.build_cd(a, 5), cd.corner_histogram(b, 5), 5)


add("join_size", join_size, "WITH " + ", ".join(o.boxes(n).replace("raw AS", f"raw{k} AS").replace("ext AS", f"ext{k} AS").replace("box AS", f"box{k} AS").replace("FROM raw, ext", f"FROM raw{k}, ext{k}").replace("FROM raw)", f"FROM raw{k})") + ", " + o.cells(5, f"box{k}", f"cell{k}") for k, n in enumerate(("R_ORDER", "R_SESS"))) + ", ha AS (SELECT il, jl, ih, jh, count(*) AS n FROM cell0 GROUP BY ALL), hb AS (SELECT il, jl, ih, jh, count(*) AS n FROM cell1 GROUP BY ALL) SELECT CAST(coalesce(sum(a.n * b.n), 0) AS BIGINT) AS est FROM ha a JOIN hb b ON a.il <= b.ih AND a.ih >= b.il AND a.jl <= b.jh AND a.jh >= b.jl")

# --- baselines -----------------------------------------------------------------------------

_w, _t, _qw, _qt = "(xh - xl)", "(yh - yl)", "(qxh - qxl)", "(qyh - qyl)"


def model(f, name: str, spark: SparkSession, d: str) -> DataFrame:
    boxes = load(spark, d, name)
    return rounded(f(_windows(boxes), boxes), "est", places=4)


def _est4(inner: str) -> str:
    return f"SELECT qid, round(est, 4) AS est FROM ({inner})"


def _in_buckets(buckets: str) -> str:
    """Estimates from buckets inside which objects are even; a bucket without width is in or out."""

    def part(lo: str, hi: str, ql: str, qh: str, m: str) -> str:
        over = f"least({hi}, {qh} + {m} / 2) - greatest({lo}, {ql} - {m} / 2)"
        return f"CASE WHEN {hi} > {lo} THEN greatest(0, {over}) / ({hi} - {lo}) WHEN {over} >= 0 THEN 1 ELSE 0 END"

    return f"SELECT qid, sum(n * {part('xl', 'xh', 'qxl', 'qxh', 'mw')} * {part('yl', 'yh', 'qyl', 'qyh', 'mh')}) AS est FROM win, {buckets} GROUP BY qid"


for short in ("clust", "order"):
    name = {**POINTS, **BOXES}[short]
    base = (o.boxes(name), o.fixed())
    add(f"uniform_model_{short}", partial(model, baselines.uniform_model, name), o.query(*base, f"f AS (SELECT count(*) AS n, avg({_w}) AS mw, avg({_t}) AS mh FROM box)", select=_est4(f"SELECT qid, n * (least(1, {_qw} + mw) * least(1, {_qt} + mh)) AS est FROM win, f")))
    add(f"extent_formula_{short}", partial(model, baselines.extent_formula, name), o.query(*base, select=_est4(f"SELECT qid, sum(least(1, {_w} + {_qw}) * least(1, {_t} + {_qt})) AS est FROM win, box GROUP BY qid")))
    local = f"loc AS (SELECT {o.cell('(xl + xh) / 2e0', 5)} AS ci, {o.cell('(yl + yh) / 2e0', 5)} AS cj, count(*) AS n, avg({_w}) AS mw, avg({_t}) AS mh FROM box GROUP BY 1, 2)"
    side = lambda i, lo, hi, m: f"greatest(0, least(({i} + 1) / 32e0, {hi} + {m} / 2) - greatest({i} / 32e0, {lo} - {m} / 2)) * 32"
    add(f"density_model_{short}", partial(model, baselines.density_model, name), o.query(*base, local, select=_est4(f"SELECT qid, sum(n * {side('ci', 'qxl', 'qxh', 'mw')} * {side('cj', 'qyl', 'qyh', 'mh')}) AS est FROM win, loc GROUP BY qid")))
    # 32 buckets of equal area are 8 columns by 4 rows
    split = {"uniform": (1, 1), "equi_area": (8, 4)}
    for kind in ("uniform", "equi_area", "equi_count", "min_skew"):
        sql = None
        if kind in split:
            nx, ny = split[kind]
            at = lambda lo, hi, n: f"CAST(greatest(0, least({n - 1}, floor(({lo} + {hi}) / 2e0 * {n}e0))) AS BIGINT)"
            part = f"SELECT {at('xl', 'xh', nx)} AS i, {at('yl', 'yh', ny)} AS j, count(*) AS n, avg({_w}) AS mw, avg({_t}) AS mh FROM box GROUP BY 1, 2"
            sql = o.query(*base, f"part AS (SELECT i / {nx}e0 AS xl, (i + 1) / {nx}e0 AS xh, j / {ny}e0 AS yl, (j + 1) / {ny}e0 AS yh, n, mw, mh FROM ({part}))", select=_est4(_in_buckets("part")))
        add(f"bucket_{kind}_{short}", partial(model, lambda w, b, k=kind: baselines.bucket_estimate(w, baselines.bucket_histogram(b, k, 32)), name), sql)
    leaves = "leaf AS (SELECT xl, yl, xh, yh, n_items AS n, 0e0 AS mw, 0e0 AS mh FROM node WHERE level = 0)"
    add(f"bucket_leaves_{short}", partial(model, lambda w, b: baselines.bucket_estimate(w, baselines.leaf_buckets(pack_tree(b, FANOUT).nodes)), name), o.query(*base, o.ranked(), o.tree(), leaves, select=_est4(_in_buckets("leaf"))))
    add(f"sampled_{short}", partial(model, baselines.sampled_counts, name))
    add(f"equi_depth_grid_{short}", partial(model, lambda w, b: baselines.bucket_estimate(w, baselines.equi_depth_grid(b)), name))
add("power_law_order", partial(model, baselines.size_power_law, "R_ORDER"))
add("extent_formula_nodes", lambda s, d: rounded(baselines.extent_formula(_windows(b := load(s, d, "R_LINE")), pack_tree(b, FANOUT).nodes), "est", places=4), o.query(o.boxes("R_LINE"), o.fixed(), o.ranked(), o.tree(), select=_est4(f"SELECT qid, sum(least(1, {_w} + {_qw}) * least(1, {_t} + {_qt})) AS est FROM win, node GROUP BY qid")))
_one = lambda c, lo, hi: f"(SELECT qid, sum(n * greatest(0, least((k + 1) / 64e0, {hi}) - greatest(k / 64e0, {lo})) * 64) AS s FROM win, (SELECT greatest(0, least(63, floor({c} * 64e0))) AS k, count(*) AS n FROM box GROUP BY 1) GROUP BY qid)"
for short in ("clust", "diag"):
    add(f"independent_{short}", partial(model, baselines.independent_histograms, POINTS[short]), o.query(o.boxes(POINTS[short]), o.fixed(), select=_est4(f"SELECT qid, x.s * y.s / (SELECT count(*) FROM box) AS est FROM {_one('xl', 'qxl', 'qxh')} x JOIN {_one('yl', 'qyl', 'qyh')} y USING (qid)")))
_s2 = " UNION ALL ".join(f"SELECT {h} AS h, sum(n * n) / (CAST(sum(n) AS DOUBLE) * sum(n)) AS s2 FROM (SELECT {o.cell('xl', h)}, {o.cell('yl', h)}, count(*) AS n FROM box GROUP BY 1, 2)" for h in range(2, 10))
add("box_counts", lambda s, d: rounded(baselines.box_counts(load(s, d, "P_CLUST")), "s2", places=9), o.query(o.boxes("P_CLUST"), select=f"SELECT h, round(s2, 9) AS s2 FROM ({_s2})"))
add("fractal_slope", lambda s, d: rounded(baselines.correlation_dimension(load(s, d, "P_CLUST")), "slope", "base"), o.query(o.boxes("P_CLUST"), select=f"SELECT round(regr_slope(ln(s2), -h * ln(2e0)), 6) AS slope, round(regr_intercept(ln(s2), -h * ln(2e0)), 6) AS base FROM ({_s2})"))
add("fractal_model", partial(model, baselines.fractal_model, "P_CLUST"), o.query(o.boxes("P_CLUST"), o.fixed(), f"f AS (SELECT regr_slope(ln(s2), -h * ln(2e0)) AS slope, (SELECT count(*) FROM box) AS n FROM ({_s2}))", select=_est4(f"SELECT qid, (n - 1) * least(1, pow(sqrt({_qw} * {_qt}), slope)) AS est FROM win, f")))
add("center_hist", lambda s, d: baselines.center_histogram(_windows(b := load(s, d, "R_ORDER")), b, 6), o.query(o.boxes("R_ORDER"), o.fixed(), o.aligned(6), select=o.every("count(*)", f"al JOIN (SELECT {o.cell('(xl + xh) / 2e0', 6)} AS i, {o.cell('(yl + yh) / 2e0', 6)} AS j FROM box) ON i BETWEEN a AND c AND j BETWEEN b AND d")))
add("cell_hit_hist", lambda s, d: baselines.cell_hit_histogram(_windows(b := load(s, d, "R_ORDER")), b, 6), o.query(o.boxes("R_ORDER"), o.fixed(), o.cells(6), o.aligned(6), select=o.every("sum((least(ih, c) - greatest(il, a) + 1) * (least(jh, d) - greatest(jl, b) + 1))", o.CELL_HIT)))

# --- workloads and measures ----------------------------------------------------------------------

_win9 = "SELECT qid, round(qxl, 9) AS qxl, round(qyl, 9) AS qyl, round(qxh, 9) AS qxh, round(qyh, 9) AS qyh FROM win"
_edges4 = ("qxl", "qyl", "qxh", "qyh")
add("workload_fixed", lambda s, d: rounded(_windows(load(s, d, "P_CLUST")), *_edges4, places=9), o.query(o.boxes("P_CLUST"), o.fixed(), select=_win9))
add("workload_uniform", lambda s, d: rounded(supplier_windows(s, d), *_edges4, places=9), o.query(o.uniform(SUPPLIERS), select=_win9))
add("workload_skew", lambda s, d: rounded(workload.skew_windows(dh.build_dh(load(s, d, "P_CLUST"), 6), 6, 300), *_edges4, places=9), o.query(o.boxes("P_CLUST"), o.cum_file(6), o.skewed(6, 300), select=_win9))


def source_windows(spark: SparkSession, d: str) -> DataFrame:
    from .sources.window_source import SpatialWindows

    spark.dataSource.register(SpatialWindows)
    windows = spark.read.format("spatial_windows").option("n", 200).load()
    return rounded(windows.join(exact_counts(windows, load(spark, d, "P_CLUST")), "qid"), *_edges4, places=9)


add("workload_data_source", source_windows, o.query(o.boxes("P_CLUST"), o.uniform(200), select=f"SELECT * FROM ({_win9}) JOIN ({o.every('count(*)', o.EXACT_HIT, name='act')}) USING (qid)"))


def printed_window(spark: SparkSession, d: str) -> DataFrame:
    points = load(spark, d, "P_CLUST")
    windows = spark.range(1).select(F.col("id").alias("qid"), *[F.lit(v).alias(n) for n, v in zip(_edges4, workload.PRINTED, strict=True)])
    est = cd.cd_selectivity(windows, cd.build_cd(points, 9), 9)
    return est.join(exact_counts(windows, points), "qid")


_printed = "win AS (SELECT 0 AS qid, 0.10e0 AS qxl, 0.61e0 AS qyl, 0.96e0 AS qxh, 0.90e0 AS qyh)"
add("printed_window", printed_window, o.query(o.boxes("P_CLUST"), _printed, o.cells(9), o.aligned(9), select=f"SELECT CAST(0 AS BIGINT) AS qid, (SELECT count(*) FROM {o.CELL_HIT}) AS est, (SELECT count(*) FROM {o.EXACT_HIT}) AS act"))


def summary(name: str, h: int, n: int, policy: str, spark: SparkSession, d: str) -> DataFrame:
    boxes = load(spark, d, name)
    windows = workload.uniform_windows(spark, n)
    rep = metrics.error_report(cd.cd_selectivity(windows, cd.build_cd(boxes, h), h, policy), exact_counts(windows, boxes))
    return metrics.error_summary(rep)


_err = "SELECT count(*) AS windows, count_if(act = 0) AS no_hits, round(min(p), 6) AS min_pct, round(max(p), 6) AS max_pct, round(avg(p), 6) AS mean_pct, round(sum(abs(est - act)) / sum(act) * 100, 6) AS avg_pct FROM (SELECT *, CASE WHEN act <> 0 THEN abs(est - act) / act * 100 END AS p FROM both_)"
for short in ("rows", "clust", "order", "line"):
    name = {**POINTS, **BOXES}[short]
    both = f"both_ AS (SELECT * FROM ({o.every('count(*)', o.CELL_HIT)}) JOIN ({o.every('count(*)', o.EXACT_HIT, name='act')}) USING (qid))"
    add(f"err_summary_uni_{short}", partial(summary, name, 9, 1000, "nearest"), o.query(o.boxes(name), o.uniform(1000), o.cells(9), o.aligned(9, "nearest"), both, select=_err))


def summary_skew(spark: SparkSession, d: str) -> DataFrame:
    points = load(spark, d, "P_CLUST")
    windows = workload.skew_windows(dh.build_dh(points, 6), 6, 1000)
    return metrics.error_summary(metrics.error_report(cd.cd_selectivity(windows, cd.build_cd(points, 9), 9), exact_counts(windows, points)))


add("err_summary_skew_clust", summary_skew, o.query(o.boxes("P_CLUST"), o.cum_file(6), o.skewed(6, 1000), o.cells(9), o.aligned(9), f"both_ AS (SELECT * FROM ({o.every('count(*)', o.CELL_HIT)}) JOIN ({o.every('count(*)', o.EXACT_HIT, name='act')}) USING (qid))", select=_err))


LEVELS = (5, 6, 7, 8, 9)


def sweep(spark: SparkSession, d: str) -> DataFrame:
    points = load(spark, d, "P_CLUST")
    rep = report.compare_schemes(_windows(points), points, ("dh", "ndh", "cd"), LEVELS).unionByName(report.thresholds(_windows(points), points, LEVELS))
    return metrics.error_summary(rep, "scheme", "h")


def sweep_boxes(spark: SparkSession, d: str) -> DataFrame:
    parts = []
    for name in ("R_ORDER", "R_LINE"):
        boxes = load(spark, d, name)
        parts.append(report.tagged(report.compare_schemes(_windows(boxes), boxes, report.BOX_SCHEMES, LEVELS), dataset=name))
    return metrics.error_summary(report.union_all(parts), "dataset", "scheme", "h")


def level_pick(spark: SparkSession, d: str) -> DataFrame:
    boxes = load(spark, d, "R_LINE")
    rep = report.compare_schemes(workload.uniform_windows(spark, 60), boxes, ("cd",), (5, 6, 7, 8, 9))
    return metrics.pick_level(metrics.error_summary(rep, "scheme", "h"), ["scheme"])


add("level_sweep_points", sweep)
add("level_sweep_boxes", sweep_boxes)
add("level_pick", level_pick)
add("level_advice", lambda s, d: advisor.advise_level(load(s, d, "R_LINE"), workload.uniform_windows(s, 60)))
add("nodes_sweep", lambda s, d: metrics.error_summary(report.compare_nodes(_windows(b := load(s, d, "P_CLUST")), b, report.POINT_SCHEMES, (7,)), "scheme", "h"))
add("averages_table", lambda s, d: report.average_table(report.averages(s, d)))
add("averages", lambda s, d: report.averages(s, d))
add("storage", lambda s, d: report.union_all([report.tagged(report.storage_report(load(s, d, n), LEVELS), dataset=n) for n in ("P_CLUST", "R_ORDER")]))
add("id_fine_levels", lambda s, d: metrics.error_summary(report.compare_schemes(_windows(b := load(s, d, "R_ORDER")), b, ("id",), (10, 12)), "scheme", "h"))
add("level_by_window", lambda s, d: report.level_by_window(report.compare_schemes(_windows(b := load(s, d, "P_CLUST")), b, ("dh", "cd"), LEVELS)))
add("models_uniform_windows", lambda s, d: report.model_errors(workload.uniform_windows(s, 1000), load(s, d, "P_CLUST")))
add("models_data_windows", lambda s, d: report.model_errors(workload.skew_windows(dh.build_dh(b := load(s, d, "P_CLUST"), 6), 6, 1000), b))
add("size_effect", lambda s, d: report.size_effect(load(s, d, "R_LINE")))
add("time_report", lambda s, d: report.time_report(s, b := load(s, d, "P_CLUST"), _windows(b), 7, runs=1))
add("err_rollup", lambda s, d: metrics.error_rollup(report.compare_schemes(_windows(b := load(s, d, "R_ORDER")), b, ("cd", "id"), (5, 6)), "scheme", "h"))


def access_paths(spark: SparkSession, d: str) -> DataFrame:
    boxes = load(spark, d, "R_LINE")
    windows, tree = _windows(boxes), pack_tree(boxes, FANOUT)
    items = cd.cd_selectivity(windows, cd.build_cd(boxes, 8), 8).withColumnRenamed("est", "est_items")
    nodes = cd.cd_nodes(windows, cd.build_cd(tree.nodes, 8), 8).withColumnRenamed("est", "est_nodes")
    return advisor.access_path(items.join(nodes, "qid"), boxes.count(), tree.n_leaves)


_ai = o.every("count(*)", o.CELL_HIT).replace("est", "est_items")
_an = o.every("count(*)", o.CELL_HIT.replace("boxcell", "nodecell")).replace("est", "est_nodes")
add("access_path", access_paths, o.query(o.boxes("R_LINE"), o.fixed(), o.ranked(), o.tree(), o.cells(8), o.cells(8, "node", "nodecell"), o.aligned(8), select=f"SELECT *, CASE WHEN cost_index < cost_scan THEN 'index' ELSE 'scan' END AS path FROM (SELECT qid, est_items, greatest(est_nodes, 1) AS est_nodes, round(greatest(est_nodes, 1) * 4e0 + est_items * 0.01e0, 6) AS cost_index, round((SELECT ceil(count(*) / {FANOUT}e0) * 1e0 + count(*) * 0.01e0 FROM box), 6) AS cost_scan FROM ({_ai}) JOIN ({_an}) USING (qid))"))
add("boundary_points", lambda s, d: baselines.boundary_points(load(s, d, "P_ROWS_GRID"), [5, 6, 7]), o.query(o.boxes("P_ROWS_GRID", GRID_BOX), select=" UNION ALL ".join(f"SELECT {h} AS h, count(*) AS n FROM box WHERE (xl * {1 << h} = floor(xl * {1 << h}) AND xl > 0 AND xl < 1) OR (yl * {1 << h} = floor(yl * {1 << h}) AND yl > 0 AND yl < 1)" for h in (5, 6, 7))))
for scheme, value in (("cd", "1 + CAST(a > 0 AS INT) + CAST(b > 0 AS INT) + CAST(a > 0 AND b > 0 AS INT)"), ("id", "(c - a + 1) * (d + 1 + b)")):
    add(f"lookups_{scheme}", lambda s, d, k=scheme: baselines.window_lookups(supplier_windows(s, d), 7, k), o.query(o.uniform(SUPPLIERS), o.aligned(7), select=o.every(f"any_value({value})", "al", name="lookups")))
add("lookups_dh", lambda s, d: baselines.window_lookups(supplier_windows(s, d), 5, "dh"), o.query(o.uniform(SUPPLIERS), o.aligned(5), o.grid_keys(5), "hit AS (SELECT qid, key, key - row_number() OVER (PARTITION BY qid ORDER BY key) AS run FROM al JOIN cellkey ON ci BETWEEN a AND c AND cj BETWEEN b AND d)", select=o.every("2 * count(DISTINCT run)", "hit", name="lookups")))
for policy in ("cover", "cover_open"):
    grid_windows = "win AS (SELECT range AS qid, 0e0 AS qxl, (range % 4) / 8e0 AS qyl, 1e0 AS qxh, (range % 4 + 1 + range // 4) / 8e0 AS qyh FROM range(16))"

    def boundary_effect(p: str, spark: SparkSession, d: str) -> DataFrame:
        points = load(spark, d, "P_ROWS_GRID")
        w = spark.range(16).selectExpr("id as qid", "0D as qxl", "(id % 4) / 8D as qyl", "1D as qxh", "(id % 4 + 1 + id div 4) / 8D as qyh")
        return cd.cd_selectivity(w, cd.build_cd(points, 6), 6, p).join(exact_counts(w, points), "qid")

    add(f"boundary_effect_{policy}", partial(boundary_effect, policy), o.query(o.boxes("P_ROWS_GRID", GRID_BOX), grid_windows, o.cells(6), o.aligned(6, policy), select=f"SELECT * FROM ({o.every('count(*)', o.CELL_HIT)}) JOIN ({o.every('count(*)', o.EXACT_HIT, name='act')}) USING (qid)"))
_coarse = " UNION ALL ".join(f"SELECT {u} AS up, {o.cell('xl', 8 - u)} AS ci, {o.cell('yl', 8 - u)} AS cj, count(*) AS n FROM box GROUP BY 2, 3" for u in (1, 3))


def coarse_levels(spark: SparkSession, d: str) -> DataFrame:
    points = load(spark, d, "P_UNI")
    fine = points.groupBy(F.floor(F.least(F.lit(255.0), F.col("xl") * 256.0)).cast("int").alias("ci"), F.floor(F.least(F.lit(255.0), F.col("yl") * 256.0)).cast("int").alias("cj")).agg(F.count("*").alias("n"))
    return report.union_all([report.tagged(coarsen(fine, u, ["n"]), up=u) for u in (1, 3)])


add("coarsen_levels", coarse_levels, o.query(o.boxes("P_UNI"), select=_coarse))

# --- surrounding operators --------------------------------------------------------------------------


def _point_cells(spark: SparkSession, d: str, h: int) -> DataFrame:
    """The cell of every row of the largest table, as ``i`` and ``j``."""
    return with_cells(load(spark, d, "P_ROWS"), h).select(F.col("il").alias("i"), F.col("jl").alias("j"))


def _curve_check(spark: SparkSession, d: str) -> DataFrame:
    cells = _point_cells(spark, d, 5).groupBy("i", "j").agg(F.count("*").alias("n"))
    return hilbert_cell(hilbert_key(cells, "i", "j", 5), "key", 5)


def _curve_udf(spark: SparkSession, d: str) -> DataFrame:
    cells = _point_cells(spark, d, 4).groupBy("i", "j").agg(F.count("*").alias("n"))
    return cells.withColumn("key", udx.hilbert_key_udf(4)("i", "j"))


_point_keys = lambda h: o.query(o.boxes("P_ROWS"), o.cells(h), o.grid_keys(h), select="SELECT ci AS i, cj AS j, key, ci, cj, count(*) AS n FROM boxcell JOIN cellkey ON ci = il AND cj = jl GROUP BY ci, cj, key")
add("curve_round_trip", _curve_check, _point_keys(5))
add("curve_udf", _curve_udf, f"SELECT i, j, key, n FROM ({_point_keys(4)})")


def udtf_ranges(spark: SparkSession, d: str) -> DataFrame:
    udx.register(spark)
    align(supplier_windows(spark, d), 5).createOrReplaceTempView("aligned_windows")
    return spark.sql("SELECT qid, h_lo, h_hi FROM aligned_windows, LATERAL hilbert_ranges(a, b, c, d, 5)")


add("udtf_ranges", udtf_ranges, _ranges_sql)


def sql_functions(spark: SparkSession, d: str) -> DataFrame:
    udx.register(spark)
    load(spark, d, "R_CONV").createOrReplaceTempView("conv_boxes")
    return spark.sql("SELECT grid_cell(xl, 4) AS ci, count(*) AS n, count_if(boxes_overlap(xl, yl, xh, yh, 0.25D, 0.25D, 0.75D, 0.75D)) AS mid FROM conv_boxes GROUP BY 1")


add("sql_functions", sql_functions, o.query(o.boxes("R_CONV"), select=f"SELECT CAST({o.cell('xl', 4)} AS INTEGER) AS ci, count(*) AS n, count_if(xl <= 0.75 AND xh >= 0.25 AND yl <= 0.75 AND yh >= 0.25) AS mid FROM box GROUP BY 1"))


def per_key(spark: SparkSession, d: str) -> DataFrame:
    e = spark.read.parquet(f"{d}/events.parquet").select("event_type", ((F.dayofmonth("ts") - 1) / 31.0).alias("xl"), (F.col("value") / 1000.0).alias("yl"))
    return udx.sketch_by_key(e, "event_type", 3).select("event_type", F.posexplode("cells").alias("cell", "n")).where("n > 0")


add("sketch_by_key", per_key, f"SELECT event_type, CAST({o.cell('value / 1000.0', 3)} * 8 + {o.cell('(dayofmonth(ts) - 1) / 31.0', 3)} AS INTEGER) AS cell, count(*) AS n FROM events GROUP BY 1, 2")
_ev = lambda s, d: s.read.parquet(f"{d}/events.parquet")
add("json_slice", lambda s, d: _ev(s, d).select(F.get_json_object("props", "$.k").cast("int").alias("k"), "value").groupBy("k").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")), "SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1")
add("sessions", lambda s, d: _ev(s, d).groupBy("user_id", F.session_window(F.col("ts").cast("timestamp"), "12 hours")).agg(F.count("*").alias("n")).select("user_id", "n"), f"SELECT user_id, count(*) AS n FROM {o._SESSIONS} GROUP BY user_id, s")
add("hourly", lambda s, d: _ev(s, d).groupBy(F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour"), "event_type").agg(F.count("*").alias("n")), "SELECT date_trunc('hour', ts) AS hour, event_type, count(*) AS n FROM events GROUP BY 1, 2")
add("cube_events", lambda s, d: _ev(s, d).cube("event_type", (F.col("user_id") % 4).alias("u")).agg(F.count("*").alias("n"), F.grouping_id().alias("g")), "SELECT event_type, user_id % 4 AS u, count(*) AS n, CAST(grouping(event_type) * 2 + grouping(user_id % 4) AS BIGINT) AS g FROM events GROUP BY CUBE (event_type, user_id % 4)")
add("pivot_types", lambda s, d: _ev(s, d).groupBy((F.col("user_id") % 10).alias("u")).pivot("event_type", ["click", "view", "purchase"]).count().na.fill(0), "SELECT user_id % 10 AS u, count_if(event_type = 'click') AS click, count_if(event_type = 'view') AS \"view\", count_if(event_type = 'purchase') AS purchase FROM events GROUP BY 1")
add("density_neighbours", lambda s, d: dh.build_dh(load(s, d, "P_CLUST"), 5, False).select("key", F.sum("cnt").over(W.partitionBy(F.expr("key div 256")).orderBy("key").rangeBetween(-4, 4)).alias("near")), o.query(o.boxes("P_CLUST"), o.cum_file(5), select="SELECT key, CAST(sum(cnt) OVER (PARTITION BY key // 256 ORDER BY key RANGE BETWEEN 4 PRECEDING AND 4 FOLLOWING) AS BIGINT) AS near FROM file WHERE cnt > 0"))
add("rank_windows", lambda s, d: s.read.parquet(f"{d}/orders.parquet").select("o_orderkey", F.dense_rank().over(w := W.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")).alias("dense"), F.ntile(10).over(w).alias("tile"), F.round(F.percent_rank().over(w), 6).alias("pct"), F.round(F.cume_dist().over(w), 6).alias("cume"), F.lead("o_orderkey").over(w).alias("next"), F.first_value("o_orderkey").over(w).alias("first")), "SELECT o_orderkey, dense_rank() OVER w AS dense, ntile(10) OVER w AS tile, round(percent_rank() OVER w, 6) AS pct, round(cume_dist() OVER w, 6) AS cume, lead(o_orderkey) OVER w AS next, first_value(o_orderkey) OVER w AS first FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey)")
add("top_cells", lambda s, d: dh.build_dh(load(s, d, "P_CLUST"), 5).orderBy(F.desc("cnt"), "key").limit(20).select("key", "cnt"), o.query(o.boxes("P_CLUST"), o.cum_file(5), select="SELECT key, cnt FROM file ORDER BY cnt DESC, key LIMIT 20"))


def _occupied(spark: SparkSession, d: str, name: str) -> DataFrame:
    return dh.build_dh(load(spark, d, name), 5, False).select("key")


_two = o.query(*(o.boxes(n).replace("raw AS", f"raw{k} AS").replace("ext AS", f"ext{k} AS").replace("box AS", f"box{k} AS").replace("FROM raw, ext", f"FROM raw{k}, ext{k}").replace("FROM raw)", f"FROM raw{k})") for k, n in enumerate(("P_CLUST", "P_DIAG"))), o.grid_keys(5), *(f"k{k} AS (SELECT DISTINCT key FROM box{k} JOIN cellkey ON ci = {o.cell('xl', 5)} AND cj = {o.cell('yl', 5)})" for k in (0, 1)), select="{}")
for op, sql in (("subtract", "EXCEPT"), ("intersect", "INTERSECT"), ("union", "UNION")):
    add(f"cells_{op}", lambda s, d, op=op: getattr(_occupied(s, d, "P_CLUST"), op)(_occupied(s, d, "P_DIAG")).distinct(), _two.replace("{}", f"SELECT key FROM k0 {sql} SELECT key FROM k1"))
add("no_hit_windows", lambda s, d: (w := _windows(b := load(s, d, "P_CLUST"))).join(b, F.expr(overlaps()), "left_anti").select("qid"), o.query(o.boxes("P_CLUST"), o.fixed(), select="SELECT qid FROM win WHERE NOT EXISTS (SELECT 1 FROM box WHERE xl <= qxh AND xh >= qxl AND yl <= qyh AND yh >= qyl)"))
add("quantiles", lambda s, d: _ev(s, d).groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("p50"), F.round(F.percentile("value", 0.95), 6).alias("p95"), F.countDistinct("user_id").alias("users"), F.round(F.stddev_samp("value"), 6).alias("dev")), "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS p50, round(quantile_cont(value, 0.95), 6) AS p95, count(DISTINCT user_id) AS users, round(stddev_samp(value), 6) AS dev FROM events GROUP BY 1")
add("vector_arrays", lambda s, d: s.read.parquet(f"{d}/embeddings.parquet").select("vec_id", F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x), 4).alias("norm2"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive")), "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 4) AS norm2, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS positive FROM embeddings")


def asof_price(spark: SparkSession, d: str) -> DataFrame:
    """For each session event the latest earlier purchase of the same user: one ordered pass, no join."""
    e = _ev(spark, d)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), True).over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1))
    return e.select("event_id", last.alias("purchase"))


add("asof_purchase", asof_price, "SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS purchase FROM events")

# --- streams ----------------------------------------------------------------------------------------


def _stream(spark: SparkSession, d: str) -> DataFrame:
    return density.event_stream(spark, f"{d}/events.parquet")


def stream_grid(spark: SparkSession, d: str) -> DataFrame:
    points = density.unit_points(_stream(spark, d), "2024-01-01", 31, 512.0)
    return density.drain(density.grid_counts(points, 4), "stream_grid")


def stream_windows(spark: SparkSession, d: str) -> DataFrame:
    points = density.unit_points(_stream(spark, d), "2024-01-01", 31, 512.0)
    return density.drain(density.window_hits(points, workload.uniform_windows(spark, 50)), "stream_hits")


_unit_events = "ev AS (SELECT (epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')) / (31 * 86400e6) AS xl, value / 512e0 AS yl FROM events), box AS (SELECT xl, yl, xl AS xh, yl AS yh FROM ev)"
add("stream_grid_counts", stream_grid, o.query(_unit_events, select=f"SELECT CAST({o.cell('xl', 4)} AS INTEGER) AS ci, CAST({o.cell('yl', 4)} AS INTEGER) AS cj, count(*) AS bs FROM box GROUP BY 1, 2"))
add("stream_window_hits", stream_windows, o.query(_unit_events, o.uniform(50), select=f"SELECT qid, count(*) AS act FROM {o.EXACT_HIT} GROUP BY qid"))
add("stream_hourly", lambda s, d: density.drain(density.hourly_counts(_stream(s, d)), "stream_hourly").select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n", F.round("total", 4).alias("total")), "SELECT date_trunc('hour', ts) AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")
add("stream_sessions", lambda s, d: density.drain(density.user_sessions(_stream(s, d)), "stream_sessions").select("user_id", "n"), f"SELECT user_id, count(*) AS n FROM {o._SESSIONS} GROUP BY user_id, s")


def stream_distinct(spark: SparkSession, d: str) -> DataFrame:
    stream, path = _stream(spark, d), shared_folder(spark, "stream_distinct")
    density.distinct_events(stream, f"{path}/ids", f"{path}/checkpoint").awaitTermination()
    kept = density.distinct_table(spark, f"{path}/ids", stream.select("event_type", "event_id").schema)
    return kept.groupBy("event_type").agg(F.count("event_id").alias("n"))


add("stream_distinct", stream_distinct, "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1")


def queries() -> dict[str, Query]:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_oracles)
