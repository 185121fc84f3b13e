"""The fixtures' worked examples, and invariants of each scheme against brute force."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from densitygrid.functions.curve import hilbert_cell, hilbert_key, hilbert_ranges
from densitygrid.functions.grid import align
from densitygrid.operators import cd, dh, incremental, nodecost
from densitygrid.operators.exact import exact_counts
from densitygrid.operators.model import Extent, SpatialSpec, as_spatial, fit_extent, to_unit
from densitygrid.operators.rtree import pack_tree, tree_nodes, tree_nodes_by_descent, tree_search
from densitygrid.sources.workload import literal_windows, uniform_windows

ELEVEN = [(1, 0, 1, 0), (2, 0, 2, 1), (1, 1, 2, 1), (0, 0, 1, 1), (1, 0, 1, 2), (2, 1, 3, 3), (1, 2, 2, 2), (0, 2, 1, 3), (2, 3, 2, 3), (1, 1, 1, 3), (2, 2, 3, 2)]
KEYS = [[0, 1, 14, 15], [3, 2, 13, 12], [4, 7, 8, 11], [5, 6, 9, 10]]
COUNTS = [1, 0, 1, 2, 2, 2, 2, 2, 0, 0, 0, 0, 5, 1, 0, 0]


def boxes_of(spark, rows):
    return spark.createDataFrame(rows, "xl double, yl double, xh double, yh double")


@pytest.fixture(scope="module")
def eleven(spark):
    return boxes_of(spark, [((a + 0.25) / 4, (b + 0.25) / 4, (c + 0.75) / 4, (d + 0.75) / 4) for a, b, c, d in ELEVEN]).cache()


@pytest.fixture(scope="module")
def eighteen(spark):
    at = {KEYS[j][i]: (i, j) for i in range(4) for j in range(4)}
    rows = [((at[k][0] + 0.5) / 4, (at[k][1] + 0.5) / 4) * 2 for k, n in enumerate(COUNTS) for _ in range(n)]
    return boxes_of(spark, rows).cache()


def cell_window(spark, *windows):
    return literal_windows(spark, [(q, (a + 0.5) / 4, (b + 0.5) / 4, (c + 0.5) / 4, (d + 0.5) / 4) for q, (a, b, c, d) in enumerate(windows)])


def est(df, name="est"):
    return {r["qid"]: r[name] for r in df.collect()}


def test_eleven_boxes(spark, eleven):
    w = cell_window(spark, (1, 2, 2, 3))
    file = cd.build_cd(eleven, 2)
    value = {(r["ci"], r["cj"]): r for r in file.collect()}
    assert (value[2, 3]["bs"], value[0, 3]["be"], value[2, 1]["us"], value[0, 1]["ue"]) == (11, 0, 4, 0)
    assert [[value[i, j]["bs"] for i in range(4)] for j in range(4)] == [[1, 3, 4, 4], [1, 5, 7, 7], [2, 7, 10, 10], [2, 7, 11, 11]]
    assert est(cd.cd_selectivity(w, file, 2)) == {0: 7}
    rows = {(r["ci"], r["cj"]): (r["ds"], r["de"]) for r in incremental.build_id(eleven, 2).collect()}
    assert [[rows[i, j][0] for i in range(4)] for j in range(4)] == [[1, 3, 1, 0], [0, 2, 2, 1], [1, 2, 2, 1], [0, 0, 1, 0]]
    assert [[rows[i, j][1] for i in range(4)] for j in range(4)] == [[0, 1, 0, 0], [1, 2, 2, 0], [0, 2, 2, 1], [1, 2, 2, 1]]
    assert est(incremental.id_selectivity(w, incremental.build_id(eleven, 2), 2)) == {0: 5}
    assert est(incremental.abutting_loss(eleven, w, 2), "lost") == {0: 3}


def test_row_counts_keep_increases(spark):
    # a row of 3, 5, 5 over three cells holds 5 starts
    rows = [(0.1, 0.1, 0.9, 0.1)] * 3 + [(0.3, 0.1, 0.9, 0.1)] * 2
    w = literal_windows(spark, [(0, 0.0, 0.0, 0.74, 0.2)])
    assert est(incremental.id_selectivity(w, incremental.build_id(boxes_of(spark, rows), 2), 2)) == {0: 5}


def test_curve(spark):
    cells = spark.range(16).selectExpr("cast(id % 4 as int) i", "cast(id div 4 as int) j")
    assert {(r.i, r.j): r.key for r in hilbert_key(cells, "i", "j", 2).collect()} == {(i, j): KEYS[j][i] for i in range(4) for j in range(4)}
    for h in (3, 5):
        grid = spark.range(1 << 2 * h).selectExpr(f"cast(id & {(1 << h) - 1} as int) i", f"cast(shiftright(id, {h}) as int) j")
        keyed = hilbert_key(grid, "i", "j", h)
        rows = {r.key: (r.i, r.j) for r in keyed.collect()}
        assert sorted(rows) == list(range(1 << 2 * h))
        assert all(abs(rows[k][0] - rows[k + 1][0]) + abs(rows[k][1] - rows[k + 1][1]) == 1 for k in range(len(rows) - 1))
        back = hilbert_cell(keyed, "key", h).where("ci <> i OR cj <> j")
        assert back.isEmpty()
        up = hilbert_key(keyed.selectExpr("key", "shiftright(i, 1) i2", "shiftright(j, 1) j2"), "i2", "j2", h - 1, "coarse")
        assert up.where("coarse <> shiftright(key, 2)").isEmpty()


def test_curve_at_sixteen_bits_matches_udf(spark):
    from densitygrid.functions.udx import hilbert_key_udf

    cells = spark.range(500).selectExpr("cast((id * 7919) % 65536 as int) i", "cast((id * 104729) % 65536 as int) j")
    assert hilbert_key(cells, "i", "j", 16).withColumn("other", hilbert_key_udf(16)("i", "j")).where("other <> key").isEmpty()


@pytest.mark.parametrize("h", [0, 1, 4, 7, 12, 19])
def test_curve_at_any_level_matches_the_bits(spark, h):
    from densitygrid.functions.udx import key_of

    g = 1 << h
    cells = spark.range(200).selectExpr(f"cast((id * 7919) % {g} as int) i", f"cast((id * 104729) % {g} as int) j")
    assert all(r.key == key_of(r.i, r.j, h) for r in hilbert_key(cells, "i", "j", h).collect())


def test_ranges_agree(spark):
    w = align(uniform_windows(spark, 25), 4)
    a, b = (sorted(map(tuple, hilbert_ranges(w, 4, m).collect())) for m in ("descent", "cells"))
    assert a == b
    area = {r.qid: (r.c - r.a + 1) * (r.d - r.b + 1) for r in w.collect()}
    for q, n in area.items():
        own = [x for x in a if x[0] == q]
        assert sum(hi - lo + 1 for _, lo, hi in own) == n
        assert all(own[k][2] + 1 < own[k + 1][1] for k in range(len(own) - 1))


WINDOWS = [(0, 0, 1, 1), (1, 1, 2, 2), (1, 0, 2, 3), (0, 0, 3, 3)]


def test_eighteen_points(spark, eighteen):
    w = cell_window(spark, *WINDOWS)
    file = dh.build_dh(eighteen, 2)
    assert [r.cum for r in file.orderBy("key").collect()] == [1, 1, 2, 4, 6, 8, 10, 12, 12, 12, 12, 12, 17, 18, 18, 18]
    for kind in ({}, {"cumulative": False}, {"method": "cells"}):
        assert est(dh.dh_selectivity(w, file, 2, **kind)) == {0: 4, 1: 4, 2: 6, 3: 18}
    assert est(dh.dh_selectivity(w, dh.build_dh(eighteen, 2, False), 2, dense=False)) == {0: 4, 1: 4, 2: 6, 3: 18}
    assert est(cd.cd_selectivity(w, cd.build_cd(eighteen, 2, "single"), 2)) == {0: 4, 1: 4, 2: 6, 3: 18}
    tree = pack_tree(eighteen, 4)
    levels = nodecost.climb(dh.dh_leaves(hilbert_ranges(align(w, 2), 2), file, 2, 4), 4, tree.n_leaves)
    assert {(r.qid, r.level): r.nodes for r in levels.collect()} == {(q, t): n for q, ns in enumerate(((1, 1, 1), (3, 2, 1), (3, 2, 1), (5, 2, 1))) for t, n in enumerate(ns)}
    buckets = dh.build_ndh(tree.items, 2)
    assert [(r.h_lo, r.h_hi, r.cnt) for r in buckets.orderBy("leaf").collect()] == [(0, 3, 4), (4, 5, 4), (6, 7, 4), (12, 12, 4), (12, 13, 2)]
    assert est(dh.ndh_selectivity(w, buckets, 2)) == {0: 4.0, 1: 4.0, 2: 7.0, 3: 18.0}


@pytest.mark.parametrize(("threshold", "entries"), [(0.0, 16), (0.6, 10), (1.2, 7), (1.8, 1)])
def test_compressed_entries(spark, eighteen, threshold, entries):
    blocks = dh.build_dhc(dh.build_dh(eighteen, 2), 2, threshold)
    got = blocks.agg(F.count("*").alias("n"), F.sum("cnt").alias("total")).first()
    # at 0 only groups of four empty cells merge
    assert got.total == 18 and (got.n == entries if threshold else got.n == 13)


def brute(rows, windows, h, policy="cover"):
    g = 1 << h
    at = lambda v: np.clip(np.floor(v * g), 0, g - 1)
    b = np.array(rows)
    out = {}
    for q, *w in windows:
        a = at(np.array(w))
        c = at(b)
        out[q] = int(((c[:, 0] <= a[2]) & (c[:, 2] >= a[0]) & (c[:, 1] <= a[3]) & (c[:, 3] >= a[1])).sum())
    return out


def test_random_boxes(spark):
    r = np.random.default_rng(3)
    lo = r.random((400, 2)) * 0.9
    rows = [tuple(map(float, (*p, *np.minimum(1, p + r.random(2) * 0.2)))) for p in lo]
    b = boxes_of(spark, rows).cache()
    w = uniform_windows(spark, 40)
    win = [tuple(x) for x in w.collect()]
    assert est(cd.cd_selectivity(w, cd.build_cd(b, 5), 5)) == brute(rows, win, 5)
    truth = {q: sum(x[0] <= d and x[2] >= a and x[1] <= e and x[3] >= c for x in rows) for q, a, c, d, e in win}
    assert est(exact_counts(w, b), "act") == truth == est(exact_counts(w, b, "grid", 3), "act")
    tree = pack_tree(b, 16)
    found = tree_search(w, tree).groupBy("qid").count()
    assert {x.qid: x["count"] for x in found.collect()} == {q: n for q, n in truth.items() if n}
    assert est(tree_nodes(w, tree), "act") == est(tree_nodes_by_descent(w, tree), "act")
    real, guess = est(tree_nodes(w, tree), "act"), est(cd.cd_nodes(w, cd.build_cd(tree.nodes, 5), 5))
    assert all(real[q] <= guess[q] for q in real)
    # the edge counts miss exactly the abutting edges when nothing ends below the window
    floor = literal_windows(spark, [(0, 0.1, 0.0, 0.7, 0.5), (1, 0.0, 0.0, 1.0, 1.0)])
    lost = est(incremental.abutting_loss(b, floor, 4), "lost")
    assert {q: n + lost[q] for q, n in est(incremental.id_selectivity(floor, incremental.build_id(b, 4), 4)).items()} == est(cd.cd_selectivity(floor, cd.build_cd(b, 4), 4))


@pytest.mark.parametrize("chunk", [1 << 19, 700])
def test_tally_equals_every_pair(spark, monkeypatch, chunk):
    from densitygrid.operators import tally

    monkeypatch.setattr(tally, "CHUNK", chunk)
    r = np.random.default_rng(11)
    lo = np.round(r.random((3000, 2)), 2)  # many equal corners, and edges of windows on them
    rows = [tuple(map(float, (*p, *(p + np.round(r.random(2) * 0.2, 2))))) for p in lo]
    odd = [(0.5, 0.5, float("nan"), 0.5), (0.9, 0.2, 0.1, 0.3), (float("-inf"), 0.0, float("inf"), 1.0), (0.2, None, 0.3, 0.4)]
    b = boxes_of(spark, rows + odd).repartition(3).cache()
    q = np.round(r.random((150, 2)), 2)
    w = literal_windows(spark, [(k, *map(float, (*p, *(p + np.round(r.random(2) * 0.5, 2))))) for k, p in enumerate(q)] + [(150, -1.0, -1.0, 2.0, 2.0), (151, 3.0, 3.0, 4.0, 4.0)])
    assert est(exact_counts(w, b, "tally"), "act") == est(exact_counts(w, b, "nested"), "act") == est(exact_counts(w, b), "act")
    assert est(exact_counts(w, b.limit(0), "tally"), "act") == dict.fromkeys(range(152), 0)


def test_many_windows_are_not_compared_pair_by_pair(spark):
    b = boxes_of(spark, [(0.1, 0.1, 0.2, 0.2)])
    few, many = (exact_counts(uniform_windows(spark, n), b)._jdf.queryExecution().analyzed().toString() for n in (50, 200))
    assert "MapInArrow" in many and "MapInArrow" not in few


def test_node_order_of_schemes(spark):
    r = np.random.default_rng(5)
    rows = [tuple(map(float, (x, y, x, y))) for x, y in r.random((1500, 2)) ** 2]
    p = boxes_of(spark, rows).cache()
    w, h, f = uniform_windows(spark, 30), 4, 16
    tree = pack_tree(p, f)
    a = est(nodecost.dh_nodes(w, dh.build_dh(p, h), h, f, tree.n_leaves))
    b = est(nodecost.ndh_nodes(w, dh.build_ndh(tree.items, h), h, f, tree.n_leaves))
    c = est(cd.cd_nodes(w, cd.build_cd(tree.nodes, h), h))
    assert all(a[q] <= b[q] and a[q] <= c[q] for q in a)
    total = literal_windows(spark, [(0, 0.0, 0.0, 1.0, 1.0)])
    assert est(dh.ndh_selectivity(total, dh.build_ndh(tree.items, h), h))[0] == pytest.approx(1500)
    leaves = [x.n_items for x in tree.nodes.where("level = 0").orderBy("node").collect()]
    assert set(leaves[:-1]) == {f} and sum(leaves) == 1500


def test_any_number_of_dimensions(spark):
    r = np.random.default_rng(7)
    lo = r.random((200, 3)) * 0.8
    rows = [tuple(map(float, (*a, *(a + 0.1)))) for a in lo]
    df = spark.createDataFrame(rows, "a double, b double, c double, d double, e double, f double")
    w = spark.createDataFrame([(0, 0.1, 0.5, 0.2, 0.6, 0.0, 0.9), (1, 0.4, 0.45, 0.1, 0.9, 0.3, 0.8)], "qid long, q0l double, q0h double, q1l double, q1h double, q2l double, q2h double")
    got = est(cd.cd_selectivity_nd(w, cd.build_cd_nd(df, ["a", "b", "c"], ["d", "e", "f"], 3), 3, 3))
    for q, *e in map(tuple, w.collect()):
        c = np.floor(np.array(rows) * 8)
        k = np.floor(np.array(e) * 8)
        assert got[q] == int(np.all([(c[:, i] <= k[2 * i + 1]) & (c[:, i + 3] >= k[2 * i]) for i in range(3)], axis=0).sum())


@pytest.mark.parametrize("rows", [[], [(0.5, 0.5, 0.5, 0.5)], [(0.5, 0.5, 0.5, 0.5)] * 9, [(1.0, 1.0, 1.0, 1.0)]])
def test_edge_cases(spark, rows):
    b = boxes_of(spark, rows)
    w = literal_windows(spark, [(0, 0.0, 0.0, 1.0, 1.0), (1, 2.0, 2.0, 3.0, 3.0), (2, 0.5, 0.5, 0.5, 0.5), (3, 0.0, 0.0, 0.2, 0.2), (4, -1.0, -1.0, 0.4, 2.0)])
    n, hit = len(rows), sum(x[0] == 0.5 for x in rows)
    want = {0: n, 1: 0, 2: hit, 3: 0, 4: 0}
    assert est(exact_counts(w, b), "act") == want
    assert est(cd.cd_selectivity(w, cd.build_cd(b, 4), 4)) == want
    assert est(incremental.id_selectivity(w, incremental.build_id(b, 4), 4)) == want
    assert est(dh.dh_selectivity(w, dh.build_dh(b, 4), 4)) == want
    if rows:
        tree = pack_tree(b, 4)
        assert est(tree_nodes(w, tree), "act")[1] == 1


def test_canonical_rows(spark):
    raw = spark.createDataFrame([(1, 3.0, 1.0, 5.0), (2, None, 1.0, 1.0), (3, float("nan"), 1.0, 1.0), (4, 1.0, 2.0, 9.0)], "id long, a double, b double, c double")
    out = as_spatial(raw, SpatialSpec("a", "b", "c", "b", "id")).orderBy("oid").collect()
    assert [tuple(r) for r in out] == [(1, 3.0, 1.0, 5.0, 1.0), (4, 1.0, 2.0, 9.0, 2.0)]
    turned = as_spatial(raw.where("id = 1"), SpatialSpec("c", "b", "a", "b")).first()
    assert (turned.xl, turned.xh) == (3.0, 5.0)
    flat = as_spatial(raw.where("id = 1"), SpatialSpec("a", "b"))
    assert tuple(to_unit(flat, fit_extent(flat)).first()) == (0.0, 0.0, 0.0, 0.0)
    assert fit_extent(flat.limit(0)) == Extent()


def test_policies(spark):
    w = literal_windows(spark, [(0, 0.25, 0.25, 0.5, 0.5)])
    got = {p: tuple(align(w, 2, p).first())[1:] for p in ("cover", "cover_open", "nearest")}
    assert got == {"cover": (1, 1, 2, 2), "cover_open": (1, 1, 1, 1), "nearest": (1, 1, 1, 1)}


def test_probe_count_is_constant(spark):
    for h in (4, 7):
        rows = cd.probes(align(uniform_windows(spark, 30), h)).groupBy("qid").count()
        assert rows.where("count > 4").isEmpty()


def test_no_single_partition_over_data(spark, small):
    from densitygrid.sources.datasets import load

    plan = cd.build_cd(load(spark, small, "R_LINE"), 6)._jdf.queryExecution().executedPlan().toString()
    assert "SinglePartition" not in plan


def test_one_hot_cell_is_ranked_by_many_tasks(spark):
    from densitygrid.operators.scan import global_rank
    from pyspark.sql import functions as F

    rows = spark.range(0, 20_000, 1, 8).select(F.when(F.col("id") < 19_000, 5).otherwise(F.col("id")).alias("key"), F.lit(0.5).alias("xl"))
    name = "spark.sql.adaptive.coalescePartitions.enabled"  # which would join these few rows again
    before = spark.conf.get(name)
    spark.conf.set(name, "false")
    try:
        at = global_rank(rows, ["key", "xl"]).select("key", "rank", F.spark_partition_id().alias("p")).collect()
    finally:
        spark.conf.set(name, before)
    assert sorted(r["rank"] for r in at) == list(range(20_000))
    assert [r["key"] for r in sorted(at, key=lambda r: r["rank"])] == sorted(r["key"] for r in at)
    sizes = [sum(r["p"] == p for r in at) for p in {r["p"] for r in at}]
    assert len(sizes) > 1 and max(sizes) < 12_000
