"""The registered queries of the engine itself, each with SQL that gives the same rows where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bitpyramid import oracles
from bitpyramid.functions.curve import hilbert_key, node_label, z_key_of
from bitpyramid.operators import baselines, measures
from bitpyramid.operators.build import SPLIT_LEVEL, build_level_direct, pack_blocks, pyramid_of, segmentless
from bitpyramid.operators.execute import (
    answer_rows, bitmap_cards, bitmap_of, bitmap_positions, filtered, lru_replay, nearest, range_count, refine, range_count_each, run_buffered, run_incremental, set_operation, trace, working_set,
)
from bitpyramid.plans.costs import plan_costs
from bitpyramid.plans.planner import node_costs, plan, relevant_nodes, select_cut
from bitpyramid.plans.workload import RANGES, workload
from bitpyramid.sources.tables import cells, numbered, point_set, read
from bitpyramid.streaming import node_counts

Query = Callable[[SparkSession, str], DataFrame]
#: Depth, queries, and block target of the registered workloads.
H, N, K = 6, 100, 1024
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}


def _add(name: str, query: Query, sql: str | None = None) -> None:
    _QUERIES[name] = query
    if sql:
        _SQL[name] = sql


def _w(spark: SparkSession, frac: float, n: int = N, h: int = H) -> DataFrame:
    return workload(spark, n, frac, h)


def _p(spark: SparkSession, sf: str, name: str, order: str = "arrival"):  # noqa: ANN202
    return pyramid_of(spark, sf, name, H, order, K)


def _count(name: str, frac: float, **how) -> Query:
    return lambda spark, sf: range_count(_w(spark, frac), _p(spark, sf, name, how.get("order", "arrival")), **{k: v for k, v in how.items() if k != "order"})


def _baseline(method: str, name: str, frac: float) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        q, points = _w(spark, frac), cells(spark, sf, name, H)
        if method == "scan":
            return baselines.scan_count(q, points)
        if method == "plain_bitmap":
            return baselines.plain_bitmap_count(q, numbered(points.select(*point_set(name).key, "z"), *point_set(name).key), H)
        direct = {"zrange": baselines.zrange_count, "hilbert_btree": baselines.hilbert_btree_count, "prefix_paths": baselines.prefix_count}
        if method in direct:
            return direct[method](q, points, H)
        pages = {"rtree": baselines.rtree_pages, "rstar": baselines.rstar_pages, "hilbert_rtree": baselines.hilbert_pages}[method]
        return baselines.paged_count(q, pages(points, H))

    return run


for _name in ("uniform", "orders", "events", "hotspot", "embed", "docs"):
    _add(f"occupancy_{_name}", lambda spark, sf, n=_name: measures.occupancy(cells(spark, sf, n, 10)), oracles.occupancy(_name, 10))
    _add(f"box_counts_{_name}", lambda spark, sf, n=_name: measures.box_counts(cells(spark, sf, n, 10), 10), oracles.box_counts(_name, 10))
    for _r in ("0p5", "1", "5"):
        _add(f"range_count_{_name}_{_r}pct", _count(_name, RANGES[_r]), oracles.range_count(_name, H, N, RANGES[_r]))
for _name in ("uniform", "hotspot"):
    for _r in ("5", "25"):
        _sql = oracles.range_count(_name, H, N, RANGES[_r])
        _add(f"range_count_buffered_{_name}_{_r}pct", _count(_name, RANGES[_r], strategy="buffered"), _sql)
        _add(f"range_count_zorder_{_name}_{_r}pct", _count(_name, RANGES[_r], order="z"), _sql)
        _add(f"range_count_catalog_{_name}_{_r}pct", _count(_name, RANGES[_r], strategy="catalog"), _sql)
        for _kind in ("leaf_only", "inclusive", "exclusive", "hybrid"):
            _add(f"{_kind}_{_name}_{_r}pct", _count(_name, RANGES[_r], kind=_kind, strategy="buffered"), _sql)
        _add(f"range_count_small_buffer_{_name}_{_r}pct", _count(_name, RANGES[_r], io_mode="block_exact", buffer=2 * K), _sql)
        for _mode in ("none", "published", "block_exact"):
            _add(f"range_count_{_mode}_{_name}_{_r}pct", _count(_name, RANGES[_r], io_mode=_mode), _sql)
for _name in ("uniform", "hotspot", "events"):
    for _method in ("scan", "zrange", "hilbert_btree", "prefix_paths", "rtree", "rstar", "hilbert_rtree", "plain_bitmap"):
        _add(f"{_method}_{_name}_5pct", _baseline(_method, _name, 0.05), oracles.range_count(_name, H, N, 0.05))
_add("each_planned_alone_uniform", lambda spark, sf: range_count_each(_w(spark, 0.25, 10), _p(spark, sf, "uniform")), oracles.range_count("uniform", H, 10, 0.25))


def range_rows(name: str, key: str, frac: float) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        q, p = _w(spark, frac, 20), _p(spark, sf, name)
        return answer_rows(run_buffered(plan(q, p), p), p).select("qid", F.col(key).alias("pid"))

    return run


_add("range_rows_orders", range_rows("orders", "o_orderkey", 0.05), oracles.range_rows("orders", "o_orderkey", H, 20, 0.05))
_add("range_rows_events", range_rows("events", "event_id", 0.05), oracles.range_rows("events", "event_id", H, 20, 0.05))


def range_refine_orders(spark: SparkSession, sf: str) -> DataFrame:
    """Exact corners in days and prices: cells find candidates, the columns decide."""
    q = spark.range(1, 21).select(F.col("id").alias("qid"), (F.col("id") * 97 % 2000).alias("lo_x"), (F.col("id") * 97 % 2000 + 150).alias("hi_x"), (F.col("id") * 20011 % 400000).cast("double").alias("lo_y"), (F.col("id") * 20011 % 400000 + 60000.5).cast("double").alias("hi_y"))
    s = point_set("orders")
    n = 1 << H
    cell = lambda c, a: F.least(F.lit(n - 1), F.greatest(F.lit(0), F.floor((F.col(c).cast("double") - a.low) * float(n) / a.width))).cast("long")
    boxes = q.withColumns({"x0": cell("lo_x", s.x), "y0": cell("lo_y", s.y), "x1": cell("hi_x", s.x), "y1": cell("hi_y", s.y)})
    p = _p(spark, sf, "orders")
    found = answer_rows(run_buffered(plan(boxes, p), p), p)
    orders = read(spark, sf, "orders").select("o_orderkey", F.expr(s.x.spark).alias("x"), F.col("o_totalprice").alias("y"))
    return refine(found, boxes, orders, "o_orderkey").withColumnRenamed("o_orderkey", "pid")


_add("range_refine_orders", range_refine_orders, oracles.RANGE_REFINE_ORDERS)
_add("z_keys", lambda spark, sf: cells(spark, sf, "orders", H).select("o_orderkey", "px", "py", "z"), oracles.z_keys("orders", "o_orderkey", H))
_add("hilbert_keys", lambda spark, sf: cells(spark, sf, "orders", H).select("o_orderkey", hilbert_key("px", "py", H).alias("hk")), oracles.hilbert_keys("orders", "o_orderkey", H))
_add("node_labels", lambda spark, sf: cells(spark, sf, "orders", H).select(node_label(3, F.shiftright("z", 2 * (H - 3)), H).alias("label")).groupBy("label").agg(F.count("*").alias("n")), oracles.node_labels("orders", H, 3))
_add("z_ranges", lambda spark, sf: baselines.z_ranges(_w(spark, 0.05, 50), H), oracles.z_ranges(H, 50, 0.05))
_add("hilbert_ranges", lambda spark, sf: baselines.hilbert_ranges(_w(spark, 0.05, 50), H), oracles.hilbert_ranges(H, 50, 0.05))
_add("node_cards", lambda spark, sf: _p(spark, sf, "uniform").catalog.groupBy("level", "prefix").agg(F.sum("card").alias("card")), oracles.node_cards("uniform", H))
_add("node_bits", lambda spark, sf: _node_bits(spark, sf), oracles.node_bits("orders", "o_orderkey", H, 2))
_add("node_bits_direct", lambda spark, sf: _numbers(build_level_direct(_p(spark, sf, "orders").points, H, 2), _p(spark, sf, "orders").seg_bits), oracles.node_bits("orders", "o_orderkey", H, 2))


def _node_bits(spark: SparkSession, sf: str) -> DataFrame:
    p = _p(spark, sf, "orders")
    return _numbers(p.nodes.where("level = 2"), p.seg_bits)


def _numbers(nodes: DataFrame, seg_bits: int) -> DataFrame:
    """``prefix, pos``: bits of nodes, as positions in the whole table."""
    bits = bitmap_positions(nodes.select(F.col("prefix").alias("qid"), "seg", "bitmap"))
    return bits.select(F.col("qid").alias("prefix"), (F.shiftleft(F.col("seg").cast("long"), seg_bits) + F.col("ord")).alias("pos"))


for _name in ("uniform", "hotspot"):
    _add(f"bitmap_sizes_{_name}", lambda spark, sf, n=_name: measures.index_size(segmentless(_p(spark, sf, n).sizes())), oracles.bitmap_sizes(_name, H))
    _add(f"bitmap_sizes_zorder_{_name}", lambda spark, sf, n=_name: measures.index_size(segmentless(_p(spark, sf, n, "z").sizes())), oracles.bitmap_sizes(_name, H, "z"))
    _add(f"relevant_nodes_{_name}", lambda spark, sf, n=_name: relevant_nodes(_w(spark, 0.05), _p(spark, sf, n)), oracles.relevant_nodes(_name, H, N, 0.05))
    _add(f"node_costs_{_name}", lambda spark, sf, n=_name: node_costs(_w(spark, 0.25, 20), _p(spark, sf, n)), oracles.node_costs(_name, H, 20, 0.25))
    _add(f"cut_no_io_{_name}", lambda spark, sf, n=_name: select_cut(node_costs(_w(spark, 0.25, 20), _p(spark, sf, n)), _p(spark, sf, n), "none"), oracles.cut_no_io(_name, H, 20, 0.25))
    for _mode in ("published", "block_exact"):
        _add(f"cut_{_mode}_{_name}", lambda spark, sf, n=_name, m=_mode: select_cut(node_costs(_w(spark, 0.25, 20), _p(spark, sf, n)), _p(spark, sf, n), m))
    _add(f"block_packing_{_name}", lambda spark, sf, n=_name: pack_blocks(segmentless(_p(spark, sf, n).sizes()), K, "level").select("level", "prefix", "block_id"), oracles.block_packing(_name, H, K))
    for _kind in ("leaf_only", "inclusive", "cut"):
        _costs = oracles.cost_models_leaf_only(_name, H, 20, 0.25, K, SPLIT_LEVEL) if _kind == "leaf_only" else None
        _add(f"cost_models_{_kind}_{_name}", lambda spark, sf, n=_name, k=_kind: plan_costs(plan(_w(spark, 0.25, 20), _p(spark, sf, n), kind=k), _p(spark, sf, n)), _costs)
    _add(f"working_set_level4_{_name}", lambda spark, sf, n=_name: working_set(trace(plan(_w(spark, 0.25, 20), _p(spark, sf, n), kind="hybrid", hybrid_level=4), _p(spark, sf, n), whole=True)), oracles.working_set_at(_name, H, 20, 0.25, K, SPLIT_LEVEL, 4))
    _add(f"working_set_{_name}", lambda spark, sf, n=_name: working_set(trace(plan(_w(spark, 0.05), _p(spark, sf, n), io_mode="published"), _p(spark, sf, n), whole=True)))
    _add(f"buffer_misses_{_name}", lambda spark, sf, n=_name: lru_replay(trace(plan(_w(spark, 0.05), _p(spark, sf, n), io_mode="published"), _p(spark, sf, n)), [K * c for c in (2, 3, 5, 10, 20, 100)]))
for _method in ("rtree", "rstar", "hilbert_rtree"):
    _add(f"page_stats_{_method}", lambda spark, sf, m=_method: baselines.page_stats({"rtree": baselines.rtree_pages, "rstar": baselines.rstar_pages, "hilbert_rtree": baselines.hilbert_pages}[m](cells(spark, sf, "hotspot", H), H)))


# Operators around the methods.
def _digits(points: DataFrame, n: int) -> DataFrame:
    return points.select(*[F.shiftright("z", 2 * (H - i - 1)).bitwiseAND(F.lit(3)).alias(f"d{i + 1}") for i in range(n)])


_add("op_rollup_quadrants", lambda spark, sf: _digits(cells(spark, sf, "uniform", H), 3).rollup("d1", "d2", "d3").agg(F.count("*").alias("n")), oracles.digits("uniform", H, 3, "rollup (d1, d2, d3)"))
_add("op_cube_level1", lambda spark, sf: _digits(cells(spark, sf, "uniform", H), 2).cube("d1", "d2").agg(F.count("*").alias("n")), oracles.digits("uniform", H, 2, "cube (d1, d2)"))
_add("op_grouping_sets", lambda spark, sf: _digits(cells(spark, sf, "uniform", H), 3).groupingSets([["d1"], ["d1", "d3"], []], "d1", "d3").agg(F.count("*").alias("n")), oracles.digits("uniform", H, 3, "grouping sets ((d1), (d1, d3), ())", "d1, d3"))


def _per_cell(spark: SparkSession, sf: str, name: str = "orders") -> DataFrame:
    return cells(spark, sf, name, H).groupBy("z").agg(F.count("*").alias("n"))


def _in_parent(*order):  # noqa: ANN002, ANN202
    return Window.partitionBy("up").orderBy(*order)


_add("op_rank_cells", lambda spark, sf: _per_cell(spark, sf).withColumn("up", F.shiftright("z", 4)).select("z", "n", F.dense_rank().over(_in_parent(F.desc("n"))).alias("rk")), oracles.cells_window("orders", H, "dense_rank() over (partition by z >> 4 order by n desc) as rk"))
_add("op_lag_cells", lambda spark, sf: _per_cell(spark, sf).withColumn("up", F.shiftright("z", 4)).select("z", "n", F.lag("n").over(_in_parent("z")).alias("before")), oracles.cells_window("orders", H, "lag(n) over (partition by z >> 4 order by z) as before"))
_add("op_moving_cells", lambda spark, sf: _per_cell(spark, sf).withColumn("up", F.shiftright("z", 8)).select("z", "n", F.sum("n").over(_in_parent("z").rowsBetween(-5, -1)).alias("s")), oracles.cells_window("orders", H, "cast(sum(n) over (partition by z >> 8 order by z rows between 5 preceding and 1 preceding) as bigint) as s"))
_add("op_topk_cells", lambda spark, sf: _per_cell(spark, sf, "hotspot").orderBy(F.desc("n"), "z").limit(10), oracles.cells_sql("hotspot", H) + " select z, n from c order by n desc, z limit 10")


def _labelled(how: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        d = cells(spark, sf, "docs", H).join(read(spark, sf, "labels").select("doc_id"), "doc_id", how)
        return d.groupBy(F.shiftright("z", 2 * (H - 3)).alias("node")).agg(F.count("*").alias("n"))

    return run


_add("op_semi_labelled", _labelled("left_semi"), oracles.labelled(H, 3, ""))
_add("op_anti_labelled", _labelled("left_anti"), oracles.labelled(H, 3, "not"))


def op_join_nation(spark: SparkSession, sf: str) -> DataFrame:
    """Orders in each query's range, by nation: bitmaps find the orders, joins name the nation."""
    q, p = _w(spark, 0.10, 10), _p(spark, sf, "orders")
    found = answer_rows(run_buffered(plan(q, p), p), p).select("qid", "o_orderkey")
    own = read(spark, sf, "orders").select("o_orderkey", "o_custkey").join(read(spark, sf, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    named = own.join(F.broadcast(read(spark, sf, "nation").select("n_nationkey", "n_name")), F.col("c_nationkey") == F.col("n_nationkey"))  # 25 nations
    return found.join(named, "o_orderkey").groupBy("qid", "n_name").agg(F.count("*").alias("n"))


_add("op_join_nation", op_join_nation, oracles.join_nation(H, 10, 0.10))


def _set_query(how: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        q, p = _w(spark, 0.25, 2), _p(spark, sf, "events")
        ids = answer_rows(run_buffered(plan(q, p), p), p).select("qid", "event_id")
        a, b = (ids.where(F.col("qid") == i).select("event_id") for i in (1, 2))
        return {"union": lambda: a.union(b).distinct(), "intersect": lambda: a.intersect(b), "except": lambda: a.exceptAll(b)}[how]()

    return run


for _how in ("union", "intersect", "except"):
    _add(f"op_{_how}_queries", _set_query(_how), oracles.set_query(_how, H))
_add("op_filter_events", lambda spark, sf: _purchases(spark, sf), oracles.filter_events(H, 20, 0.25))


def _purchases(spark: SparkSession, sf: str) -> DataFrame:
    q, p = _w(spark, 0.25, 20), _p(spark, sf, "events")
    ids = answer_rows(run_buffered(plan(q, p), p), p).select("qid", "event_id")
    kind = read(spark, sf, "events").select("event_id", "event_type").where("event_type = 'purchase'")
    return ids.join(kind, "event_id").groupBy("qid").agg(F.count("*").alias("cnt"))


def op_filter_bitmap(spark: SparkSession, sf: str) -> DataFrame:
    """The same by bitmaps alone: each result ANDed with the bitmap of all purchases."""
    p = _p(spark, sf, "events")
    kind = read(spark, sf, "events").select("event_id", "event_type").where("event_type = 'purchase'")
    purchases = bitmap_of(p.points.join(kind, "event_id"))
    found = bitmap_cards(filtered(run_incremental(plan(_w(spark, 0.25, 20), p), p), purchases))
    return found.groupBy("qid").agg(F.sum("cnt").alias("cnt")).where("cnt > 0")


_add("op_filter_bitmap", op_filter_bitmap, oracles.filter_events(H, 20, 0.25))


def _set_by_bitmaps(how: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        p = _p(spark, sf, "events")
        made = set_operation(run_buffered(plan(_w(spark, 0.25, 2), p), p), how, 1, 2)
        return answer_rows(made, p).select("event_id")

    return run


for _how in ("union", "intersect", "except"):
    _add(f"op_bitmap_{_how}", _set_by_bitmaps(_how), oracles.set_query(_how, H))


def op_topk_nearest(spark: SparkSession, sf: str) -> DataFrame:
    centres = spark.range(1, 11).select(F.col("id").alias("qid"), (F.col("id") * 37 % (1 << H)).alias("qx"), (F.col("id") * 53 % (1 << H)).alias("qy"))
    return nearest(centres, _p(spark, sf, "orders"), 7, "o_orderkey")


_add("op_topk_nearest", op_topk_nearest, oracles.nearest(H, 7))


def op_cell_join(spark: SparkSession, sf: str) -> DataFrame:
    """Orders and line items that share a level-5 node: counts meet, not rows."""
    a, b = (cells(spark, sf, n, H).groupBy(F.shiftright("z", 2).alias("node")).agg(F.count("*").alias(c)) for n, c in (("orders", "n_orders"), ("uniform", "n_items")))
    return a.join(b, "node").select("node", "n_orders", "n_items", (F.col("n_orders") * F.col("n_items")).alias("pairs"))


_add("op_cell_join", op_cell_join, oracles.cell_join(H))


def op_box_join(spark: SparkSession, sf: str) -> DataFrame:
    """Pairs of vectors within one cell of each other: each cell looks into its nine neighbours."""
    e = cells(spark, sf, "embed", H).select("vec_id", "px", "py")
    near = e.withColumn("dx", F.explode(F.sequence(F.lit(-1), F.lit(1)))).withColumn("dy", F.explode(F.sequence(F.lit(-1), F.lit(1))))
    near = near.select(F.col("vec_id").alias("a"), (F.col("px") + F.col("dx")).alias("px"), (F.col("py") + F.col("dy")).alias("py"))
    return near.join(e.withColumnRenamed("vec_id", "b"), ["px", "py"]).where("a < b").groupBy("a").agg(F.count("*").alias("n"))


_add("op_box_join", op_box_join, oracles.box_join(H))


def op_asof_cell(spark: SparkSession, sf: str) -> DataFrame:
    """For each event the latest one before it in the same level-4 node."""
    e = cells(spark, sf, "events", H).withColumn("node", F.shiftright("z", 2 * (H - 4)))
    return e.select("event_id", F.lag("event_id").over(Window.partitionBy("node").orderBy("event_id")).alias("before"))


_add("op_asof_cell", op_asof_cell, oracles.asof_cell(H))
_add("op_json_axis", lambda spark, sf: read(spark, sf, "events").select(F.get_json_object("props", "$.k").cast("long").alias("k")).groupBy("k").agg(F.count("*").alias("n")), "select cast(json_extract_string(props, '$.k') as bigint) as k, count(*) as n from events group by 1")
_add("op_string_labels", lambda spark, sf: cells(spark, sf, "orders", H).select(node_label(H, "z", H).alias("label")).where("label like '0010%'").groupBy("label").agg(F.count("*").alias("n")), oracles.string_labels("orders", H))
_add("op_distinct_cells", lambda spark, sf: cells(spark, sf, "uniform", H).agg(*[F.count_distinct(F.shiftright("z", 2 * (H - k))).alias(f"l{k}") for k in range(H + 1)]), oracles.distinct_cells("uniform", H))
_add("op_3d_counts", lambda spark, sf: read(spark, sf, "lineitem").select(F.expr(oracles.cell3("spark", 0)).alias("x"), F.expr(oracles.cell3("spark", 1)).alias("y"), F.expr(oracles.cell3("spark", 2)).alias("w")).groupBy("x", "y", "w").agg(F.count("*").alias("n")), oracles.COUNTS_3D)



def op_3d_nodes(spark: SparkSession, sf: str) -> DataFrame:
    """Points per node of a hierarchy over three axes."""
    z = read(spark, sf, "lineitem").select(z_key_of([F.expr(oracles.cell3("spark", a)) for a in range(3)], 3).alias("z")).groupBy("z").agg(F.count("*").alias("n"))
    at = z.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(3))))
    return at.groupBy("level", F.call_function("shiftright", F.col("z"), ((F.lit(3) - F.col("level")) * 3).cast("int")).alias("prefix")).agg(F.sum("n").alias("n"))


_add("op_3d_nodes", op_3d_nodes, oracles.nodes_3d(3))


def op_approx_distinct_cells(spark: SparkSession, sf: str) -> DataFrame:
    """Non-empty cells by a sketch, and whether it is within a tenth of their number."""
    found = cells(spark, sf, "uniform", H).agg(F.count_distinct("z").alias("cells"), F.approx_count_distinct("z", 0.02).alias("about"))
    return found.select("cells", (F.abs(F.col("about") - F.col("cells")) <= 0.1 * F.col("cells")).alias("near"))


_add("op_approx_distinct_cells", op_approx_distinct_cells, f"with {oracles.pts('uniform', H)} select count(distinct z) as cells, true as near from pts")

for _name, (_query, _oracle) in node_counts.QUERIES.items():
    _add(_name, _query, _oracle)


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The flagship: uniform points, 20 queries of a tenth of the space per axis, planned together and run incrementally."""
    return range_count(workload(spark, 20, 0.10, H), pyramid_of(spark, sf_dir, "uniform", H, "z", K))
