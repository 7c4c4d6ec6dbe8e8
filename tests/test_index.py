"""Curves, building, blocks, planning and execution on small grids, against plain Python."""

import random
from collections import Counter

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from bitpyramid.functions import codec
from bitpyramid.functions.curve import children_of, hilbert_key, hilbert_of, leaf_span, node_label, node_rect, parent_of, quadrants, z_cell, z_key, z_key_of
from bitpyramid.functions.grid import Axis, GridSpec, snap
from bitpyramid.operators import baselines, measures
from bitpyramid.operators.build import build, build_level_direct, catalog, pack_blocks, packed, unpacked
from bitpyramid.operators.execute import BlockBuffer, answer_counts, answer_counts_catalog, bitmap_positions, lru_replay, nearest, range_count, range_count_each, run_buffered, run_counts, run_incremental, trace, working_set
from bitpyramid.plans.costs import calibrate, memory_incremental, operation_cost, plan_costs, time_buffered, time_incremental
from bitpyramid.plans.planner import all_cuts, bottom_up_cut, check_cut, cut_no_io, leaf_hits, node_costs, plan, plan_from_cut, relevant_nodes, select_cut
from bitpyramid.plans.workload import normalise, workload


def z_of(x, y, h=8):
    return sum((x >> i & 1) << 2 * i + 1 | (y >> i & 1) << 2 * i for i in range(h))


def queries_of(spark, *rows):
    return spark.createDataFrame([(i + 1, *r) for i, r in enumerate(rows)], "qid long, x0 long, y0 long, x1 long, y1 long")


@pytest.fixture(scope="module")
def full(spark):
    """One point on each cell of an 8 x 8 grid."""
    rows = [(8 * y + x, x, y) for y in range(8) for x in range(8)]
    return build(spark.createDataFrame(rows, "id long, px long, py long"), 3, order="arrival", target=64, key=("id",))


@pytest.fixture(scope="module")
def cloud(spark):
    """Crowded and empty cells on a 16 x 16 grid."""
    r = random.Random(5)
    rows = [(i, min(15, int(r.expovariate(0.3))), r.randrange(16) if i % 3 else 7) for i in range(2000)]
    points = spark.createDataFrame(rows, "id long, px long, py long")
    return rows, {order: build(points, 4, order=order, target=128, seg_bits=9, key=("id",)) for order in ("arrival", "z")}


EDGES = [(0, 0, 15, 15), (3, 3, 3, 3), (0, 7, 15, 7), (2, 0, 2, 15), (14, 14, 15, 15), (1, 1, 9, 12), (1, 1, 9, 12), (2, 2, 5, 5), (7, 7, 8, 8), (0, 0, 7, 15)]


def test_curves(spark):
    df = spark.createDataFrame([(x, y) for x in range(16) for y in range(16)], "px long, py long").withColumn("z", z_key("px", "py"))
    x, y = z_cell("z")
    got = df.select("px", "py", "z", x.alias("x"), y.alias("y"), hilbert_key("px", "py", 4).alias("hk"), parent_of("z").alias("up"), children_of("z")[3].alias("c")).collect()
    assert sorted(r.z for r in got) == list(range(256)) and sorted(r.hk for r in got) == list(range(256))
    for r in got:
        assert r.z == z_of(r.px, r.py) and (r.x, r.y) == (r.px, r.py) and r.hk == hilbert_of(r.px, r.py, 4) and r.up == r.z >> 2 and r.c == 4 * r.z + 3
    by = sorted((r.hk, r.px, r.py) for r in got)
    assert all(abs(a[1] - b[1]) + abs(a[2] - b[2]) == 1 for a, b in zip(by, by[1:], strict=False))
    one = spark.range(1).select(z_key(F.lit((1 << 31) - 1), F.lit(0)).alias("z"), *[c.alias(n) for n, c in zip("abcd", node_rect(1, F.lit(2), 3), strict=True)], *[c.alias(n) for n, c in zip("ef", leaf_span(1, F.lit(2), 3), strict=True)], node_label(2, F.lit(2), 3).alias("label")).first()
    assert one.z == z_of((1 << 31) - 1, 0, 31) and (one.a, one.b, one.c, one.d) == (4, 0, 7, 3) and (one.e, one.f) == (32, 47) and one.label == "0010**"


def test_snap_drops_unknown_and_clamps(spark):
    df = spark.createDataFrame([(0.0, 0.0), (9.99, 10.0), (-5.0, 1e9), (float("nan"), 1.0), (None, 1.0)], "x double, y double")
    got = [(r.px, r.py) for r in snap(df, GridSpec(2, Axis("x", 0.0, 10.0), Axis("y", 0.0, 10.0))).collect()]
    assert got == [(0, 0), (3, 3), (0, 3)]
    with pytest.raises(ValueError):
        GridSpec(40, Axis("x", 0, 1), Axis("y", 0, 1))


def test_nodes_hold_their_points(cloud):
    rows, built = cloud
    for order, p in built.items():
        ids = {(r.seg, r.ord): (r.px, r.py, r.id) for r in p.points.collect()}
        assert len(ids) == len(rows) and (order == "z" or all(s * 512 + o == ids[s, o][2] for s, o in ids))
        seen: dict = {}
        for r in p.nodes.collect():
            own = {ids[r.seg, o] for o in codec.positions(r.bitmap).tolist()}
            assert r.card == len(own) and r.size_bytes == len(r.bitmap)
            assert all(z_of(x, y) >> 2 * (4 - r.level) == r.prefix for x, y, _ in own)
            seen[r.level] = seen.get(r.level, 0) + r.card
        assert seen == {level: len(rows) for level in range(5)}
        direct = {(r.prefix, r.seg): bytes(r.bitmap) for r in build_level_direct(p.points, 4, 2).collect()}
        assert direct == {(r.prefix, r.seg): bytes(r.bitmap) for r in p.nodes.where("level = 2").collect()}


def test_block_packing_of_the_small_example(spark):
    sizes = spark.createDataFrame([(1, i, 0, s) for i, s in enumerate((3, 4, 2, 15, 3))] + [(0, 0, 0, 3), (2, 0, 0, 3), (2, 1, 0, 15)], "level int, prefix long, seg int, size_bytes int")
    got = {}
    for r in pack_blocks(sizes, 10, "level").collect():
        got.setdefault((r.level, r.block_id), set()).add(r.prefix)
    assert sorted(map(sorted, got.values())) == sorted([[0, 1, 2, 4], [3], [0], [0], [1]])
    assert {tuple(sorted(v)) for (level, _), v in got.items() if level == 1} == {(0, 1, 2, 4), (3,)}


def test_blocks_round_trip_and_reach_the_target(cloud):
    _, built = cloud
    p = built["arrival"]
    blocks = p.payload
    assert {(r.level, r.prefix, r.seg): bytes(r.bitmap) for r in unpacked(blocks).collect()} == {(r.level, r.prefix, r.seg): bytes(r.bitmap) for r in p.nodes.collect()}
    whole = pack_blocks(p.catalog, 128, "level").join(p.catalog, ["level", "prefix", "seg"]).groupBy("level", "seg", "block_id").agg(F.sum("size_bytes").alias("n"))
    assert all(r["count"] == 1 for r in whole.where("n < 128").groupBy("level", "seg").count().collect())
    assert all(r["count"] == 1 for r in blocks.where((F.col("block_bytes") < 128) & (F.col("piece") >= 0)).groupBy("level", "seg", "piece").count().collect())
    alone = packed(p, 0)
    assert alone.payload.where(F.size("dir") != 1).count() == 0 and alone.payload.count() == p.nodes.count()
    ranged = pack_blocks(p.catalog, 128, "range", range_level=1)
    assert ranged.groupBy("level", "seg", "block_id").agg(F.count_distinct(F.expr("case when level > 1 then shiftright(prefix, cast(2*(level-1) as int)) else 0 end")).alias("n")).where("n > 1").count() == 0


def test_four_plans_of_the_small_example(spark, full):
    q = queries_of(spark, (1, 0, 3, 1))
    hits = {r.leaf for r in leaf_hits(q, full).collect()}
    assert hits == {0b000010, 0b000011, 0b001000, 0b001001, 0b001010, 0b001011}
    assert [(r.lo, r.hi) for r in baselines.z_ranges(q, 3).orderBy("lo").collect()] == [(2, 3), (8, 11)]
    assert [(r.lo, r.hi) for r in baselines.z_ranges(queries_of(spark, (4, 4, 6, 5)), 3).orderBy("lo").collect()] == [(48, 51), (56, 57)]
    shown = lambda kind, **o: {(r.op, r.level, r.prefix) for r in plan(q, full, kind=kind, **o).collect()}
    assert shown("leaf_only") == {("or", 3, z) for z in hits}
    assert shown("inclusive") == {("or", 3, 2), ("or", 3, 3), ("or", 2, 2)}
    assert shown("exclusive") == {("base", 0, 0)} | {("andnot", 3, z) for z in range(64) if z not in hits}
    cut = spark.createDataFrame([(1, 0)], "level int, prefix long")
    rows = {}
    for kind, more in (("leaf_only", {}), ("inclusive", {}), ("exclusive", {}), ("hybrid", {"hybrid_level": 1}), ("cut", {}), ("given_cut", {"cut": cut})):
        got = run_buffered(plan(q, full, kind=kind, **more), full)
        rows[kind] = {r.ord for r in bitmap_positions(got).collect()}
    assert all(v == {1, 2, 3, 9, 10, 11} for v in rows.values())
    assert len({r.label for level in range(4) for r in full.catalog.where(F.col("level") == level).select(node_label(level, "prefix", 3).alias("label")).collect()}) == 85


def test_every_way_counts_the_same(spark, cloud):
    rows, built = cloud
    q = queries_of(spark, *EDGES)
    truth = {i + 1: sum(a <= x <= c and b <= y <= d for _, x, y in rows) for i, (a, b, c, d) in enumerate(EDGES)}
    kinds = ({}, {"io_mode": "none"}, {"io_mode": "block_exact", "buffer": 1}, {"io_mode": "none", "strategy": "buffered"}, {"kind": "leaf_only", "buffer": 300}, {"kind": "exclusive"}, {"kind": "hybrid", "one_pass": False})
    for order, p in built.items():
        for options in kinds if order == "arrival" else ({"strategy": "catalog"}, {"io_mode": "none"}, {"kind": "inclusive", "strategy": "buffered"}):
            assert {r.qid: r.cnt for r in range_count(q, p, **options).collect()} == truth, options
    p = built["z"]
    points = p.points.select("id", "px", "py", "z")
    h = 4
    assert {r.qid: r.cnt for r in range_count_each(q.where('qid in (2, 6)'), p).collect()} == {k: truth[k] for k in (2, 6)}
    numbered = p.points.select("z", F.col("pid").alias("number"))
    for got in (
        baselines.scan_count(q, points), baselines.zrange_count(q, points, h), baselines.hilbert_btree_count(q, points, h), baselines.prefix_count(q, points, h), baselines.plain_bitmap_count(q, numbered, h),
        *(baselines.paged_count(q, f(points, h, 16)) for f in (baselines.rtree_pages, baselines.rstar_pages, baselines.hilbert_pages)),
    ):
        assert {r.qid: r.cnt for r in got.collect()} == truth
    crowded = baselines.rstar_pages(points, h, 16, rows_in_tile=20)
    assert {r.qid: r.cnt for r in baselines.paged_count(q, crowded).collect()} == truth
    assert baselines.page_stats(crowded).first().points == len(rows)


def test_one_pass_plans_what_joins_plan(spark, cloud):
    _, built = cloud
    q = queries_of(spark, *EDGES, (-3, 5, 2, 30), (40, 40, 50, 50))
    for p in built.values():
        for options in ({"kind": "leaf_only"}, {"kind": "inclusive"}, {"kind": "hybrid", "hybrid_level": 2}, {"io_mode": "none"}, {"io_mode": "published"}, {"io_mode": "block_exact"}):
            a, b = (Counter(tuple(r) for r in plan(q, p, one_pass=one, **options).collect()) for one in (True, False))
            assert a == b, options
        inside = q.where("qid <= 10")  # every pair that the descent knows of, by areas
        plan(inside, p, kind="leaf_only")
        stats = p.hierarchy().stats
        assert stats.border_pairs + stats.inside_pairs == relevant_nodes(inside, p).count() + leaf_hits(inside, p).count()
        assert stats.nodes == relevant_nodes(inside, p).select("level", "prefix").distinct().count() + leaf_hits(inside, p).select("leaf").distinct().count()
    for bad in ((3, 0, 1, 0), (None, 0, 1, 1)):
        for one in (True, False):
            with pytest.raises(ValueError):
                plan(queries_of(spark, bad), p, one_pass=one)


def test_subtrees_decide_as_the_whole(spark):
    """Cuts found subtree by subtree and above them equal those of one pass over everything."""
    r = random.Random(9)
    rows = [(i, min(31, int(r.expovariate(0.1))), r.randrange(32) if i % 3 else r.randrange(4)) for i in range(4000)]
    points = spark.createDataFrame(rows, "id long, px long, py long")
    q = queries_of(spark, *[(x, y, min(31, x + s), min(31, y + s)) for x, y, s in ((r.randrange(32), r.randrange(32), r.choice((3, 9, 20))) for _ in range(25))])
    kinds = set()
    for split in (1, 2):
        p = build(points, 5, order="z", target=64, key=("id",), split=split)
        pairs = node_costs(q, p)
        for mode in ("published", "block_exact"):
            for alpha in (0.0, 0.05, 1.0):
                whole, parts = ({tuple(x) for x in select_cut(pairs, p, mode, alpha, 1.0, on_driver=n).collect()} for n in (10**6, 0))
                assert whole == parts, (split, mode, alpha)
                kinds.add(len(whole))
                assert check_cut(spark.createDataFrame(sorted(whole), "level int, prefix long, kind string, cost long"), q, p) == (True, True)
    assert len(kinds) > 2


def test_buffer_decides_how_often_blocks_are_read(spark, cloud):
    _, built = cloud
    p = packed(built["arrival"], 128)
    rows = plan(queries_of(spark, *EDGES), p, io_mode="none")
    reads = {}
    for buffer in (1, 600, 1 << 30):
        total = run_counts(rows, p, buffer).agg(F.sum("cnt").alias("cnt"), F.sum("reads").alias("reads"), F.sum("read_bytes").alias("bytes")).first()
        reads[buffer] = total.reads
        assert total.cnt == sum(r.cnt for r in range_count(queries_of(spark, *EDGES), p, strategy="catalog").collect())
    assert reads[1] > reads[600] >= reads[1 << 30] == trace(rows, p).select("block").distinct().count()


def test_buffered_equals_incremental_and_any_cut_is_exact(spark, cloud):
    _, built = cloud
    p = built["arrival"]
    q = queries_of(spark, *EDGES)
    pairs = node_costs(q, p)
    r = random.Random(2)
    for _ in range(2):
        nodes = [(level, prefix) for level in (1, 2, 3) for prefix in range(4**level) if r.random() < 0.3]
        chosen = [n for n in nodes if not any(m[0] < n[0] and n[1] >> 2 * (n[0] - m[0]) == m[1] for m in nodes)]
        cut = spark.createDataFrame(chosen, "level int, prefix long")
        rows = plan_from_cut(q, p, cut, pairs)
        a, b = ({(x.qid, x.seg): bytes(x.bitmap) for x in run(rows, p).collect() if len(x.bitmap)} for run in (run_buffered, run_incremental))
        assert a == b
        assert {(x.qid, x.cnt) for x in answer_counts(q, run_buffered(rows, p)).collect()} == {(x.qid, x.cnt) for x in answer_counts_catalog(q, rows, p).collect()}
        assert check_cut(cut, q, p)[0]
    bad = spark.createDataFrame([(1, 0), (2, 1)], "level int, prefix long")
    assert check_cut(bad, q, p) == (False, False)


def test_costs_and_cuts(spark, cloud):
    _, built = cloud
    p = built["z"]
    q = queries_of(spark, *EDGES)
    sizes = {(r.level, r.prefix): r.size for r in p.sizes().collect()}
    pairs = {(r.qid, r.level, r.prefix): r for r in node_costs(q, p).collect()}
    rel = {(r.qid, r.level, r.prefix) for r in relevant_nodes(q, p).collect()}
    assert rel == set(pairs)
    corners = dict(enumerate(EDGES, 1))
    for (qid, level, prefix), r in pairs.items():
        a, b, c, d = corners[qid]
        under = [z for (lv, z) in sizes if lv == 4 and z >> 2 * (4 - level) == prefix]
        meets = lambda z: a <= sum((z >> 2 * i + 1 & 1) << i for i in range(4)) <= c and b <= sum((z >> 2 * i & 1) << i for i in range(4)) <= d  # noqa: B023, E731
        assert r.icost == sum(sizes[4, z] for z in under if meets(z))
        assert r.ecost == sizes[level, prefix] + sum(sizes[4, z] for z in under if not meets(z))
        assert r.exclusive == (r.ecost < r.icost)
    # The cheapest of all complete cuts, by a plain recursion over the tree.
    cost: dict = {}
    for (_, level, prefix), r in pairs.items():
        cost[level, prefix] = cost.get((level, prefix), 0) + min(r.icost, r.ecost)

    def best(n):
        below = [c for c in ((n[0] + 1, 4 * n[1] + k) for k in range(4)) if c in cost]
        return cost[n] if n[0] == 3 else min(cost[n], sum(best(c) for c in below))

    frame = node_costs(q, p)
    cut = cut_no_io(frame, 4).collect()
    assert {tuple(r) for r in select_cut(frame, p, "none").collect()} == {tuple(r) for r in cut}
    assert sum(r.cost for r in cut) == best((0, 0))
    nodes = {n: (c, any(r.exclusive for (_, lv, pre), r in pairs.items() if (lv, pre) == n)) for n, c in cost.items()}
    plain = bottom_up_cut(nodes, {}, 4, "none")
    assert {(r.level, r.prefix): r.kind for r in cut} == plain
    assert any(k == "E" for k in plain.values())
    for mode in ("published", "block_exact"):
        valid, complete = check_cut(select_cut(frame, p, mode), q, p)
        assert valid and complete
    with pytest.raises(ValueError):
        bottom_up_cut(nodes, {}, 4, "other")


def test_number_of_cuts_and_small_decisions():
    assert [len(all_cuts(h)) for h in (1, 2, 3)] == [1, 2, 17]
    # Leaves of 4 bytes: three cells of a node of 10 bytes are cheaper as leaves (12 < 14), four are not (16 > 10).
    for root, cells, exclusive in ((10, 3, False), (10, 4, True), (7, 3, True)):
        icost, ecost = 4 * cells, root + 16 - 4 * cells
        assert (ecost < icost) == exclusive
    nodes = {(0, 0): (100, True), (1, 0): (50, True), (1, 1): (50, True)}
    assert set(bottom_up_cut(nodes, {}, 2, "none")) == {(0, 0)}  # equal: the parent
    blocks = {(0, 0): (9, 30), (1, 0): (1, 5), (1, 1): (1, 5)}
    assert set(bottom_up_cut(nodes, blocks, 2, "published")) == {(1, 0), (1, 1)}
    assert set(bottom_up_cut(nodes, blocks, 2, "block_exact")) == {(1, 0), (1, 1)}


def test_cost_models_and_buffers(spark, cloud):
    _, built = cloud
    p = built["arrival"]
    q = queries_of(spark, EDGES[5])
    rows = plan(q, p, kind="leaf_only")
    c = plan_costs(rows, p).first()
    sizes = {(r.level, r.prefix): r.size for r in p.sizes().collect()}
    leaves = [r.prefix for r in rows.collect()]
    assert c.cpu_bytes == c.mem_bytes == sum(sizes[4, z] for z in leaves)
    one = operation_cost(rows.select("level", "prefix"), p).first()
    assert (one.io_bytes, one.cpu_bytes) == (c.io_bytes, c.cpu_bytes)
    assert time_buffered(rows, p, 2, 3) == 2 * c.io_bytes + 3 * c.cpu_bytes
    assert time_incremental(rows, p, 1 << 40) == c.io_bytes + c.cpu_bytes
    assert time_incremental(rows, p, 1) >= c.io_bytes + c.cpu_bytes
    many = trace(plan(queries_of(spark, *EDGES), p, io_mode="published"), p)
    misses = {r.capacity: r.misses for r in lru_replay(many, [1, 300, 1000, 10**9]).collect()}
    assert misses[1] >= misses[300] >= misses[1000] >= misses[10**9] == many.select("block").distinct().count()
    ws = working_set(many).first()
    assert 1 <= ws.least <= ws.total / ws.nodes <= ws.most
    b = BlockBuffer(10)
    assert [b.read(*x) for x in (("a", 6), ("b", 4), ("a", 6), ("c", 5), ("b", 4), ("big", 11), ("c", 5))] == [False, False, True, False, False, False, True]
    results = run_buffered(rows, p)
    size = sum(len(r.bitmap) for r in results.collect())
    largest = max(r.n for r in many.where("op != 'base'").select("cut_level", "cut_prefix", "block", "bytes").distinct().groupBy("cut_level", "cut_prefix").agg(F.sum("bytes").alias("n")).collect())
    assert memory_incremental(results, many, 1 << 40) == size + largest and memory_incremental(results, many, 1) == size + 1
    io, cpu = calibrate([(100, 10, 2.1), (10, 100, 1.2), (50, 50, 1.5)])
    assert io > cpu > 0


def test_workloads(spark):
    w = workload(spark, 50, 0.25, 4)
    assert all(r.x1 - r.x0 == r.y1 - r.y0 == 3 and 0 <= r.x0 and r.x1 <= 15 for r in w.collect())
    assert {tuple(r) for r in normalise(queries_of(spark, (-5, 2, 99, 3)), 4).collect()} == {(1, 0, 2, 15, 3)}
    for bad in ((3, 0, 1, 0), (None, 0, 1, 1)):
        with pytest.raises(ValueError):
            normalise(queries_of(spark, bad), 4)
    outside = normalise(queries_of(spark, (40, 40, 50, 50)), 4)
    assert baselines.z_ranges(outside, 4).count() == 0
    got = {}
    for r in quadrants(queries_of(spark, (1, 1, 9, 12), (0, 0, 15, 15)), 4).collect():
        s = 4 - r.level
        got.setdefault(r.qid, []).extend(range(r.prefix << 2 * s, (r.prefix + 1) << 2 * s))
    assert sorted(got[1]) == sorted(z_of(x, y) for x in range(1, 10) for y in range(1, 13)) and sorted(got[2]) == list(range(256))


def test_measures(spark, cloud):
    rows, built = cloud
    p = built["z"]
    o = measures.occupancy(p.points).first()
    per = pd.Series([(x, y) for _, x, y in rows]).value_counts()
    assert (o.cells, o.points, o.least, o.most) == (len(per), len(rows), per.min(), per.max())
    boxes = {r.level: r.boxes for r in measures.box_counts(p.points, 4).collect()}
    assert boxes == {k: len({z_of(x, y) >> 2 * (4 - k) for _, x, y in rows}) for k in range(5)}
    assert abs(measures.box_slope([(k, 4**k) for k in range(5)], 10**6) - 2) < 1e-9
    assert measures.index_size(p.catalog).agg(F.sum("bytes")).first()[0] == sum(r.size_bytes for r in p.nodes.collect())
    q = queries_of(spark, *EDGES)
    assert measures.same_counts(range_count(q, p), baselines.scan_count(q, p.points)) == 0
    leaf_sum = catalog(p.nodes, 4).where("level = 0").agg(F.sum("leaf_size_sum")).first()[0]
    assert leaf_sum == sum(r.size_bytes for r in p.nodes.where("level = 4").collect())


def test_top_k_nearest(spark, cloud):
    rows, built = cloud
    centres = [(1, 0, 0), (2, 15, 15), (3, 8, 7)]
    got = {}
    for r in nearest(spark.createDataFrame(centres, "qid long, qx long, qy long"), built["z"], 12, "id").collect():
        got.setdefault(r.qid, []).append((r.rk, r.d2, r.pid))
    for q, x, y in centres:
        want = sorted(((a - x) ** 2 + (b - y) ** 2, i) for i, a, b in rows)[:12]
        assert sorted(got[q]) == [(n + 1, d, i) for n, (d, i) in enumerate(want)]


def test_keys_of_several_axes(spark):
    got = spark.range(512).selectExpr("id div 64 a", "id div 8 % 8 b", "id % 8 c").select("a", "b", "c", z_key_of(["a", "b", "c"], 3).alias("z")).collect()
    assert all(r.z == sum((v >> i & 1) << 3 * i + 2 - k for k, v in enumerate((r.a, r.b, r.c)) for i in range(3)) for r in got) and len({r.z for r in got}) == 512


def test_no_points(spark):
    p = build(spark.createDataFrame([], "id long, px long, py long"), 3, key=("id",))
    assert {r.cnt for r in range_count(queries_of(spark, (0, 0, 7, 7)), p).collect()} == {0}


def test_buffered_counts_fold_few_operands_at_once(spark, cloud, monkeypatch):
    """Batches are bounded by their operands' bytes; bitmaps of queries aren't made to be counted, and equal operands are folded once."""
    from bitpyramid.operators import execute

    size = np.array([5, 5, 30, 5, 5, 5, 5])
    got = list(execute._batches_of(np.array([1, 1, 2, 3, 3, 3, 3]), np.arange(7), np.full(7, 5), 1 << 62, 100, size, 12))
    assert [(s.start, s.stop) for s in got] == [(0, 2), (2, 3), (3, 5), (5, 7)]
    assert [(s.start, s.stop) for s in execute._batches_of(np.zeros(5, int), np.arange(5), np.full(5, 5), 1 << 62, 2, np.ones(5, int), 99)] == [(0, 2), (2, 4), (4, 5)]
    own = pa.table({"qid": [4, 2, 2, 7, 4, 9], "op": [0, 0, 2, 0, 2, 0], "level": [1, 1, 1, 1, 1, 1], "prefix": [3, 3, 1, 3, 1, 2]})
    rows, qid, stands = execute._alike(own)
    assert rows.num_rows == 4 and (qid.tolist(), stands.tolist()) == ([2, 4, 7, 9], [2, 2, 7, 9])
    monkeypatch.setattr(execute, "_bitmaps", None)
    rows, built = cloud
    q = queries_of(spark, *EDGES)
    truth = {i + 1: sum(a <= x <= c and b <= y <= d for _, x, y in rows) for i, (a, b, c, d) in enumerate(EDGES)}
    for kind in ("exclusive", "hybrid", "leaf_only", "inclusive", "cut"):
        assert {r.qid: r.cnt for r in range_count(q, built["arrival"], kind=kind, strategy="buffered").collect()} == truth, kind


def test_pages_are_cells_and_are_not_broadcast(spark):
    """Files of a million equal points are small enough to be broadcast; their rows are not."""
    points = spark.range(3000).select((F.col("id") % 3).alias("px"), F.lit(5).cast("long").alias("py")).withColumn("z", z_key("px", "py"))
    for make in (baselines.rtree_pages, baselines.rstar_pages, baselines.hilbert_pages):
        tree = baselines.page_tree(make(points, 3, 16))
        assert tree.pages.select("page", "px", "py").distinct().count() == tree.pages.count() < 1000 and tree.pages.agg(F.sum("n")).first()[0] == 3000
    counted = baselines.paged_count(queries_of(spark, (1, 0, 2, 7)), tree)
    assert {r.cnt for r in counted.collect()} == {2000}
    plan_of = counted._jdf.queryExecution().executedPlan().toString()
    assert any("SortMergeJoin" in line and "page" in line for line in plan_of.splitlines())
