"""Registry against DuckDB, SQL functions, storage, data source and streams."""

import datetime
import os

import duckdb
import pytest
from pyspark.sql import functions as F

from bitpyramid import queries as registry
from bitpyramid.functions import codec
from bitpyramid.functions import sql as bm
from bitpyramid.operators.build import build, pyramid_of
from bitpyramid.operators.execute import range_count
from bitpyramid.plans.workload import workload
from bitpyramid.sources import store
from bitpyramid.sources.datasource import PyramidSource
from bitpyramid.sources.tables import cells, read_points

QUERIES, SQL = registry.queries(), registry.oracle_sql()
CHECKED = [
    "occupancy_uniform", "box_counts_hotspot", "range_count_events_5pct", "range_count_zorder_uniform_25pct", "exclusive_hotspot_25pct", "hybrid_uniform_25pct", "rstar_events_5pct", "range_rows_orders",
    "range_refine_orders", "z_keys", "hilbert_keys", "node_labels", "z_ranges", "node_cards", "node_bits", "bitmap_sizes_hotspot", "relevant_nodes_hotspot", "node_costs_uniform", "cut_no_io_uniform",
    "block_packing_uniform", "op_rollup_quadrants", "op_cube_level1", "op_grouping_sets", "op_rank_cells", "op_lag_cells", "op_moving_cells", "op_topk_cells", "op_semi_labelled", "op_anti_labelled",
    "op_join_nation", "op_union_queries", "op_intersect_queries", "op_except_queries", "op_filter_events", "op_cell_join", "op_box_join", "op_asof_cell", "op_json_axis", "op_string_labels", "op_distinct_cells",
    "op_3d_counts", "op_3d_nodes", "op_approx_distinct_cells", "op_filter_bitmap", "op_bitmap_union", "op_bitmap_intersect", "op_bitmap_except", "op_topk_nearest", "hilbert_ranges", "cost_models_leaf_only_uniform",
    "working_set_level4_hotspot", "range_count_small_buffer_hotspot_25pct", "range_count_block_exact_uniform_25pct", "inclusive_hotspot_25pct", "rtree_hotspot_5pct", "hilbert_btree_uniform_5pct", "prefix_paths_events_5pct", "each_planned_alone_uniform",
    "stream_late_drop", "stream_tumbling_nodes", "stream_sliding_nodes", "stream_session_users", "stream_dedup", "stream_running_node_totals", "stream_static_workload", "stream_index_append",
]


def comparable(rows, columns):
    at = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(r[i].date() if isinstance(r[i], datetime.datetime) else r[i] for i in at) for r in rows), key=repr)


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for f in os.listdir(sf):
        c.sql(f"create view {f.removesuffix('.parquet')} as select * from '{sf}/{f}'")
    return c


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, sf, con, name):
    got, want = QUERIES[name](spark, sf), con.sql(SQL[name])
    assert sorted(got.columns) == sorted(want.columns)
    assert comparable([tuple(r) for r in got.collect()], got.columns) == comparable(want.fetchall(), want.columns)


def test_registry_is_whole():
    assert set(SQL) <= set(QUERIES) and len(QUERIES) > 100


def test_sql_functions(spark):
    bm.register(spark)
    a, b = codec.encode([1, 2, 70]), codec.encode([2, 3])
    spark.createDataFrame([(1, a, b), (1, b, None)], "k int, a binary, b binary").createOrReplaceTempView("bits")
    r = spark.sql("select bm_positions(bm_or(a, b)) o, bm_positions(bm_and(a, b)) n, bm_positions(bm_andnot(a, b)) d, bm_positions(bm_xor(a, b)) x, bm_card(a) c, bm_positions(bm_not(b, 5)) t from bits order by c desc").collect()
    assert (r[0].o, r[0].n, r[0].d, r[0].x, r[0].c, r[0].t) == ([1, 2, 3, 70], [2], [1, 70], [1, 3, 70], 3, [0, 1, 4]) and r[1].o is None
    g = spark.sql("select bm_positions(bm_or_agg(a)) o, bm_positions(bm_and_agg(a)) n from bits group by k").first()
    assert (g.o, g.n) == ([1, 2, 3, 70], [2])
    assert spark.sql("select bm_card(bm_encode(array(5L, 1L, 5L))) c").first().c == 2
    assert [tuple(r) for r in spark.sql("select * from z_ranges(1L, 0L, 3L, 1L, 3)").collect()] == [(2, 3), (8, 11)]


def test_store_append_and_source(spark, sf, tmp_path):
    points = cells(spark, sf, "events", 4).select("event_id", "px", "py", "z")
    path = f"{tmp_path}/index"
    store.save(build(points.where("event_id % 3 != 0"), 4, target=256, key=("event_id",)), path)
    p = store.append(spark, path, points.where("event_id % 3 = 0"), ("event_id",))
    q = workload(spark, 20, 0.25, 4)
    whole = build(points, 4, target=256, key=("event_id",))
    want = {r.qid: r.cnt for r in range_count(q, whole, strategy="catalog").collect()}
    assert {r.qid: r.cnt for r in range_count(q, p).collect()} == want
    compacted = store.compact(spark, path, f"{tmp_path}/compact", ("event_id",))
    assert compacted.points.agg(F.max("seg")).first()[0] == 0 and {r.qid: r.cnt for r in range_count(q, compacted).collect()} == want
    spark.dataSource.register(PyramidSource)
    got = spark.read.format("bitpyramid").option("path", path).option("level", 4).option("x0", 0).option("y0", 0).option("x1", 7).option("y1", 7).load()
    assert got.agg(F.sum("card")).first()[0] == points.where("px < 8 and py < 8").count()
    whole = spark.read.format("bitpyramid").option("path", path).load()
    assert whole.where("level = 2").agg(F.sum("card")).first()[0] == points.count() and whole.select("level").distinct().count() == 5


def test_points_from_csv(spark, tmp_path):
    spark.createDataFrame([(1, 0.5, 2.0)], "id long, x double, y double").write.csv(f"{tmp_path}/p")
    assert read_points(spark, f"{tmp_path}/p", "csv", "id long, x double, y double").first() == (1, 0.5, 2.0)


def test_results_do_not_depend_on_partitions(spark, sf):
    points = cells(spark, sf, "orders", 4)
    q = workload(spark, 10, 0.25, 4)
    seen = set()
    for n in (1, 7):
        p = build(points.repartition(n), 4, key=("o_orderkey",), order="z")
        seen.add(tuple(sorted((r.level, r.prefix, r.seg, bytes(r.bitmap)) for r in p.nodes.collect())))
        seen_counts = {r.qid: r.cnt for r in range_count(q, p).collect()}
        assert seen_counts
    assert len(seen) == 1


def test_sessions_stay_off_the_driver(spark, sf):
    assert QUERIES["stream_session_users"](spark, sf).inputFiles()


@pytest.mark.parametrize("seg_bits", [7, 10])
def test_segments_do_not_show(spark, sf, con, monkeypatch, seg_bits):
    """Sizes, blocks, costs and positions are those of whole bitmaps where the index has many segments."""
    monkeypatch.setattr(registry, "_p", lambda spark, sf, name, order="arrival": pyramid_of(spark, sf, name, registry.H, order, registry.K, seg_bits))
    names = ["node_bits", "node_bits_direct", "node_costs_hotspot", "cut_no_io_hotspot", "cut_no_io_uniform", "working_set_level4_hotspot"]
    names += [f"{kind}_{name}" for kind in ("bitmap_sizes", "bitmap_sizes_zorder", "block_packing", "cost_models_leaf_only") for name in ("uniform", "hotspot")]
    for name in names if seg_bits == 7 else names[:1] + names[-8:-4]:
        got, want = QUERIES[name](spark, sf), con.sql(SQL[name])
        assert comparable([tuple(r) for r in got.collect()], got.columns) == comparable(want.fetchall(), want.columns), name


def test_sizes_of_runs_across_segments(spark):
    """Points of one cell stand together, so that runs of ones go over segments' ends."""
    points = spark.range(5000).select("id", F.when(F.col("id").between(37, 2900), 1).otherwise(F.col("id") % 3).alias("px"), F.lit(2).cast("long").alias("py"))
    p, whole = (build(points, 2, order="arrival", target=64, seg_bits=b, key=("id",)) for b in (8, 22))
    assert p.points.agg(F.max("seg")).first()[0] == 19
    assert sorted(map(tuple, p.sizes().collect())) == sorted(map(tuple, whole.sizes().collect()))
    assert sorted(map(tuple, p.whole_blocks().collect())) == sorted(map(tuple, whole.whole_blocks().collect()))
    with pytest.raises(ValueError):
        build(points, 2, seg_bits=5, key=("id",))
