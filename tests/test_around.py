"""Errors, levels, baselines, stored files, plan choice and streams."""

import pytest
from pyspark.sql import functions as F

from densitygrid.operators import baselines, cd, exact, metrics
from densitygrid.operators.exact import exact_counts
from densitygrid.operators.rtree import pack_tree, tree_nodes
from densitygrid.plans import advisor, report
from densitygrid.sources import store, workload
from densitygrid.sources.datasets import DATASETS, load
from densitygrid.streaming import density


@pytest.mark.parametrize("name", sorted(DATASETS))
def test_datasets_load(spark, small, name):
    rows = load(spark, small, name)
    ends = rows.agg(F.count("*").alias("n"), F.min("xl").alias("a"), F.max("xh").alias("b")).first()
    assert ends.n > 0 and ends.a >= 0 and ends.b <= 1


@pytest.mark.parametrize("name", ["P_ROWS", "P_CLUST", "R_LINE", "R_ORDER"])
def test_accuracy_gate(spark, small, name):
    boxes = load(spark, small, name)
    windows = workload.uniform_windows(spark, 60)
    rep = metrics.error_report(cd.cd_selectivity(windows, cd.build_cd(boxes, 9), 9, "nearest"), exact_counts(windows, boxes))
    assert metrics.error_summary(rep).first().avg_pct < 5


def test_cd_beats_id_on_boxes(spark, small):
    boxes = load(spark, small, "R_LINE")
    got = {r.scheme: r.avg_pct for r in metrics.error_summary(report.compare_schemes(workload.uniform_windows(spark, 30), boxes, ("cd", "id"), (7,)), "scheme").collect()}
    assert got["cd"] < got["id"]


def test_percent_of_nothing_is_null(spark):
    rep = metrics.error_report(spark.createDataFrame([(0, 3), (1, 5)], "qid long, est long"), spark.createDataFrame([(0, 0), (1, 10)], "qid long, act long"))
    got = {r.qid: (r.abs_err, r.pct_err) for r in rep.collect()}
    assert got == {0: (3, None), 1: (5, 50.0)}
    s = metrics.error_summary(rep).first()
    assert (s.no_hits, s.max_pct, s.avg_pct) == (1, 50.0, 80.0)


def test_pick_level(spark):
    rows = spark.createDataFrame([("a", 5, 9.0), ("a", 6, 4.0), ("a", 7, 1.0), ("b", 5, 9.0), ("b", 6, 8.0)], "s string, h int, avg_pct double")
    assert {r.s: (r.h, r.met) for r in metrics.pick_level(rows, ["s"]).collect()} == {"a": (6, True), "b": (9, False)}


def test_size_laws():
    sizes = [metrics.file_bytes("dh", h) for h in range(5, 10)]
    assert all(b == 4 * a for a, b in zip(sizes, sizes[1:], strict=False))
    assert metrics.file_bytes("cd", 7) == 8 * metrics.file_bytes("dh", 7)


def test_center_counts_miss_and_cell_hits_exceed(spark, small):
    boxes = load(spark, small, "R_ORDER")
    w = workload.uniform_windows(spark, 20)
    total = lambda df, c: df.agg(F.sum(c)).first()[0]
    act = total(exact_counts(w, boxes), "act")
    assert total(baselines.center_histogram(w, boxes, 7), "est") < act < total(baselines.cell_hit_histogram(w, boxes, 7), "est")


@pytest.mark.parametrize("kind", ["uniform", "equi_area", "equi_count", "min_skew"])
def test_buckets_keep_all(spark, small, kind):
    boxes = load(spark, small, "P_CLUST")
    b = baselines.bucket_histogram(boxes, kind, 16)
    assert b.agg(F.sum("n")).first()[0] == boxes.count()
    assert b.count() == (1 if kind == "uniform" else 16)


def test_stored_file_and_probe(spark, small, tmp_path):
    boxes = load(spark, small, "R_LINE")
    store.save_sketch(cd.build_cd(boxes, 5), str(tmp_path / "f"), "cd", 5, n=boxes.count())
    file, facts = store.load_sketch(spark, str(tmp_path / "f"))
    assert facts["scheme"] == "cd" and facts["h"] == 5
    w = workload.uniform_windows(spark, 15)
    probe = store.CDProbe.load(file, 5)
    want = {r.qid: r.est for r in cd.cd_selectivity(w, file, 5).collect()}
    assert {r.qid: probe(r.qxl, r.qyl, r.qxh, r.qyh) for r in w.collect()} == want


def test_laid_out_files_as_leaves(spark, small, tmp_path):
    tree = pack_tree(load(spark, small, "P_ROWS"), 64)
    store.write_by_curve(tree.items, str(tmp_path / "t"), 500)
    laid = spark.read.parquet(str(tmp_path / "t"))
    assert advisor.file_boxes(laid).agg(F.sum("n_items")).first()[0] == tree.items.count()
    ranges = spark.createDataFrame([(0, 0, 1 << 28), (0, 1 << 30, (1 << 30) + (1 << 28))], "qid long, h_lo long, h_hi long")
    assert advisor.range_filter(laid, ranges).count() == laid.where(f"key <= {1 << 28} OR key BETWEEN {1 << 30} AND {(1 << 30) + (1 << 28)}").count()


def test_join_size_is_exact_on_cells(spark, small):
    a, b = load(spark, small, "R_CONV"), load(spark, small, "R_ORDER")
    from densitygrid.functions.grid import with_cells

    x, y = (with_cells(df, 4).select("il", "jl", "ih", "jh").toPandas() for df in (a, b))
    want = sum(((y.il <= r.ih) & (y.ih >= r.il) & (y.jl <= r.jh) & (y.jh >= r.jl)).sum() for r in x.itertuples())
    assert cd.join_size(cd.build_cd(a, 4), cd.corner_histogram(b, 4), 4).first().est == want


def test_maintained_stream_equals_batch(spark, small, tmp_path):
    events = density.event_stream(spark, f"{small}/events.parquet")
    points = density.unit_points(events, "2024-01-01", 31, 512.0)
    density.maintain(points, str(tmp_path / "grid"), 4, str(tmp_path / "ck")).awaitTermination()
    kept = {(r.ci, r.cj): r.bs for r in density.maintained_file(spark, str(tmp_path / "grid"), 4).collect()}
    batch = density.unit_points(spark.read.schema(density.EVENTS).parquet(f"{small}/events.parquet").withColumn("at", F.col("ts").cast("timestamp")), "2024-01-01", 31, 512.0)
    assert kept == {(r.ci, r.cj): r.bs for r in cd.build_cd(batch, 4, "single").collect()}


def test_grid_join_does_not_broadcast_listed_boxes(spark, small):
    # by their size before they are listed in cells either side seems small
    pairs = exact.spatial_join(workload.uniform_windows(spark, 20), load(spark, small, "R_CONV"), 4)
    plan = pairs._jdf.queryExecution().sparkPlan().toString()
    assert "SortMergeJoin [ci" in plan and "BroadcastHashJoin [ci" not in plan


def test_distinct_events_over_batches_and_late_rows(spark, tmp_path):
    day = "timestamp_ntz'2024-01-{} 00:00:00'"
    rows = [("20", "(1, 'a'), (1, 'a'), (2, 'a'), (2, 'b'), (null, 'c')"), ("10", "(1, 'a'), (3, 'a'), (4, null), (null, 'c')"), ("01", "(5, 'b'), (4, null), (2, 'b')")]
    for n, (at, values) in enumerate(rows):  # each file is a batch, days before the one read first
        one = spark.sql(f"SELECT id AS event_id, {day.format(at)} AS ts, 1L AS user_id, kind AS event_type, 0D AS value, '' AS props FROM VALUES {values} AS t(id, kind)")
        one.withColumn("event_id", F.col("event_id").cast("long")).coalesce(1).write.parquet(str(tmp_path / f"in/{n}"))
    stream = density.event_stream(spark, str(tmp_path / "in"), 1)
    density.distinct_events(stream, str(tmp_path / "ids"), str(tmp_path / "ck")).awaitTermination()
    kept = density.distinct_table(spark, str(tmp_path / "ids"), stream.select("event_type", "event_id").schema)
    assert {r.batch for r in kept.collect()} == {0, 1, 2} and kept.count() == kept.select("event_type", "event_id").distinct().count()
    got = {r.event_type: r.n for r in kept.groupBy("event_type").agg(F.count("event_id").alias("n")).collect()}
    assert got == {"a": 3, "b": 2, "c": 0, None: 1}


def test_decaying_counts(spark, small, tmp_path):
    points = density.unit_points(density.event_stream(spark, f"{small}/events.parquet"), "2024-01-01", 31, 512.0)
    got = []

    def keep(batch, _):
        got.extend(batch.collect())

    query = density.decaying_counts(points, 2).writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", str(tmp_path / "ck")).trigger(once=True).start()
    query.awaitTermination(60)
    query.stop()
    assert got and all(r.weight >= 1 for r in got)


def test_window_source_equals_expression(spark):
    from densitygrid.sources.window_source import SpatialWindows

    spark.dataSource.register(SpatialWindows)
    a, b = (sorted(map(tuple, df.collect())) for df in (spark.read.format("spatial_windows").option("n", 30).load(), workload.uniform_windows(spark, 30)))
    assert a == b


def test_entry_and_catalog(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 30
    assert set(e.oracle_sql()) <= set(e.queries())


ON_TABLES = "curve_round_trip curve_udf dh_ranges_cells dh_ranges_descent lookups_cd lookups_dh lookups_id udtf_ranges workload_data_source workload_uniform".split()


@pytest.mark.parametrize("name", ON_TABLES)
def test_queries_read_a_given_table(spark, small, name):
    import __spark_entry__ as e

    df = e.queries()[name](spark, small)
    assert any("/testdata/" in f for f in df.inputFiles())
    duckdb = pytest.importorskip("duckdb").connect()
    for table in ("supplier", "lineitem", "events"):
        duckdb.execute(f"CREATE VIEW {table} AS SELECT * FROM '{small}/{table}.parquet'")
    want = duckdb.execute(e.oracle_sql()[name])
    names = [c[0] for c in want.description]
    got = sorted(tuple(r[c] for c in names) for r in df.collect())
    assert sorted(names) == sorted(df.columns) and got == sorted(want.fetchall())


def test_table_windows_take_each_number_once(spark):
    rows = spark.sql("SELECT * FROM VALUES (3), (1), (null), (3) AS t(k)")
    got, want = ({r.qid: tuple(r) for r in df.collect()} for df in (workload.table_windows(rows, "k"), workload.uniform_windows(spark, 4)))
    assert got == {k: want[k] for k in (1, 3)} and workload.table_windows(rows, "k").count() == 2


def test_many_windows_are_not_broadcast(spark, small, monkeypatch):
    boxes = load(spark, small, "R_ORDER")
    windows, tree = workload.uniform_windows(spark, 40), pack_tree(boxes, 64)

    def answers():
        frames = (tree_nodes(windows, tree), baselines.bucket_estimate(windows, baselines.leaf_buckets(tree.nodes)), baselines.extent_formula(windows, tree.nodes), exact.exact_counts(windows, boxes))
        return frames, [{r[0]: r[1] for r in f.collect()} for f in frames]

    _, few = answers()
    monkeypatch.setattr(exact, "MOST_BROADCAST", 0)
    frames, many = answers()
    assert all(a == pytest.approx(b) for a, b in zip(few, many, strict=True))
    assert not any("ResolvedHint (strategy=broadcast)" in f._jdf.queryExecution().analyzed().toString() for f in frames)
