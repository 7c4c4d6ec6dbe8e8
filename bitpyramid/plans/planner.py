"""Planning a workload: relevant nodes, costs, the cut, and plans.

``plan`` works in one pass over the nodes where the driver may hold them (``hierarchy``). Beyond that, queries
meet nodes by arithmetic: at level l a rectangle covers the prefixes of its corners shifted by h - l, so
relevance is an equi-join with the catalog.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitpyramid.functions.curve import quadrants, z_key
from bitpyramid.operators.build import Pyramid
from bitpyramid.plans import hierarchy
from bitpyramid.plans.workload import normalise
from bitpyramid.sources.tables import written

#: Relevant nodes that the driver decides at most, and rows of a plan that it makes.
PLANNED_ON_DRIVER = 2_000_000
#: Queries of a workload that the driver plans.
QUERIES_ON_DRIVER = 200_000


def _shift(c: str, by) -> F.Column:
    return F.call_function("shiftright", F.col(c), by)


def _up(h: int):
    """Prefix of a leaf's ancestor at column ``level``."""
    return F.call_function("shiftright", F.col("leaf"), ((F.lit(h) - F.col("level")) * 2).cast("int"))


def touched(queries: DataFrame, h: int, low: int, high: int) -> DataFrame:
    """``qid, level, prefix`` of all nodes, empty ones too, between two levels that meet a query."""
    q = queries.where("x0 <= x1 and y0 <= y1").withColumn("level", F.explode(F.sequence(F.lit(low), F.lit(high))))
    s = (F.lit(h) - F.col("level")).cast("int")
    q = q.withColumn("nx", F.explode(F.sequence(_shift("x0", s), _shift("x1", s)))).withColumn("ny", F.explode(F.sequence(_shift("y0", s), _shift("y1", s))))
    return q.select("qid", "level", z_key("nx", "ny").alias("prefix"))


def relevant_nodes(queries: DataFrame, p: Pyramid) -> DataFrame:
    """``qid, level, prefix`` of the non-empty internal nodes that meet a query."""
    if p.h == 0:
        return touched(queries, 0, 0, 0).where("false")
    return touched(queries, p.h, 0, p.h - 1).join(p.sizes().select("level", "prefix"), ["level", "prefix"], "left_semi").select("qid", "level", "prefix")


def leaf_hits(queries: DataFrame, p: Pyramid) -> DataFrame:
    """``qid, leaf, size``: non-empty leaves that meet a query."""
    leaves = p.sizes().where(F.col("level") == p.h).select("prefix", "size")
    return touched(queries, p.h, p.h, p.h).join(leaves, "prefix").select("qid", F.col("prefix").alias("leaf"), "size")


def node_costs(queries: DataFrame, p: Pyramid) -> DataFrame:
    """``qid, level, prefix, icost, ecost, exclusive`` of every relevant pair.

    ``icost`` adds up the leaf bitmaps under the node that meet the query; ``ecost`` is the node's own bitmap
    and the leaf bitmaps that miss it. Exclusive only if strictly cheaper.
    """
    hits = leaf_hits(queries, p).withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(max(0, p.h - 1)))))
    inside = hits.groupBy("qid", "level", _up(p.h).alias("prefix")).agg(F.sum("size").alias("icost"))
    pairs = relevant_nodes(queries, p).join(inside, ["qid", "level", "prefix"], "left").join(p.sizes().drop("card"), ["level", "prefix"])
    icost = F.coalesce("icost", F.lit(0)).cast("long")
    ecost = F.col("size") + F.col("leaf_sum") - icost
    return pairs.select("qid", "level", "prefix", icost.alias("icost"), ecost.alias("ecost"), (ecost < icost).alias("exclusive"))


def costs_per_node(pairs: DataFrame) -> DataFrame:
    """``level, prefix, cost, reads``: the cheaper plan of each query added up; whether any query reads the node's bitmap."""
    return pairs.groupBy("level", "prefix").agg(F.sum(F.least("icost", "ecost")).alias("cost"), F.max("exclusive").alias("reads"))


def cut_no_io(pairs: DataFrame, h: int) -> DataFrame:
    """``level, prefix, kind, cost``: the cheapest complete cut when blocks cost nothing; runs level by level, distributed.

    Upwards, a node's best is the smaller of its own cost and its children's bests (its own if equal);
    downwards, a node is in the cut if it chose itself and no ancestor did.
    """
    nodes = costs_per_node(pairs)
    best = nodes.where(F.col("level") == h - 1).select("level", "prefix", "cost", "reads", F.col("cost").alias("r"), F.lit(True).alias("itself"))
    levels = {h - 1: written(best, "cut")}
    for level in range(h - 2, -1, -1):
        below = levels[level + 1].groupBy(F.shiftright("prefix", 2).alias("prefix")).agg(F.sum("r").alias("stay"))
        own = nodes.where(F.col("level") == level).join(below, "prefix")
        levels[level] = written(own.select("level", "prefix", "cost", "reads", F.least("cost", "stay").alias("r"), (F.col("cost") <= F.col("stay")).alias("itself")), "cut")
    open_, chosen = levels[0], []
    for level in range(h):
        chosen.append(open_.where("itself").select("level", "prefix", "reads", "cost"))
        if level + 1 < h:
            parents = open_.where("not itself").select(F.col("prefix").alias("up"))
            open_ = levels[level + 1].join(parents, F.shiftright("prefix", 2) == F.col("up"), "left_semi")
    out = chosen[0]
    for c in chosen[1:]:
        out = out.unionByName(c)
    return out.select("level", "prefix", F.when(F.col("reads"), "E").otherwise("I").alias("kind"), "cost")


def bottom_up_cut(nodes: dict[tuple[int, int], tuple[int, bool]], block_of: dict[tuple[int, int], tuple[int, int]], h: int, io_mode: str = "published", alpha_io: float = 1.0, alpha_cpu: float = 1.0) -> dict[tuple[int, int], str]:
    """The cut by one bottom-up pass over a whole hierarchy; see ``hierarchy.bottom_up_cut``."""
    return hierarchy.bottom_up_cut(nodes, block_of, h, io_mode, alpha_io, alpha_cpu)[0]


def block_sizes(p: Pyramid) -> DataFrame:
    """``level, prefix, block, bytes``: the block that a node is charged for, that of its whole bitmap."""
    return p.whole_blocks().select("level", "prefix", F.xxhash64("level", "block_id").alias("block"), "bytes")


def select_cut(pairs: DataFrame, p: Pyramid, io_mode: str = "published", alpha_io: float = 1.0, alpha_cpu: float = 1.0, on_driver: int = PLANNED_ON_DRIVER) -> DataFrame:
    """``level, prefix, kind, cost`` of the chosen cut; empty if there is no internal node.

    Up to ``on_driver`` relevant nodes are decided in one pass on the driver. Beyond that each subtree at level
    ``p.split`` is decided by a task, which is the same since blocks don't cross subtrees, and the driver
    goes on above their roots.
    """
    if p.h == 0:
        return pairs.select("level", "prefix", F.lit("I").alias("kind"), F.col("icost").alias("cost")).where("false")
    if io_mode == "none":
        return cut_no_io(pairs, p.h)
    per_node = costs_per_node(pairs).join(block_sizes(p), ["level", "prefix"], "left")
    spark, schema, costs = pairs.sparkSession, "level int, prefix long, kind string, cost long", (io_mode, alpha_io, alpha_cpu)
    if not 0 < p.split < p.h - 1 or per_node.count() <= on_driver:
        nodes, block_of = _node_tables(per_node.collect())
        cut = bottom_up_cut(nodes, block_of, p.h, *costs)
        return spark.createDataFrame([(level, prefix, kind, nodes[level, prefix][0]) for (level, prefix), kind in sorted(cut.items())], schema)
    h, split = p.h, p.split

    def decide(own: pd.DataFrame) -> pd.DataFrame:
        """Standing nodes of one subtree; and a row of level -1 with its root's revised cost, whether it stands, and the bytes that are read."""
        nodes, block_of = _node_tables(list(own.itertuples()))
        cut, roots = hierarchy.bottom_up_cut(nodes, block_of, h, *costs, top=split)
        ((root, (standing, revised, marks)),) = roots.items()
        out = [(level, prefix, kind, nodes[level, prefix][0], False, 0) for (level, prefix), kind in cut.items()]
        out.append((-1, root[1], "", revised, standing == [root], sum(dict(block_of[m] for m in marks).values())))
        return pd.DataFrame(out, columns=["level", "prefix", "kind", "cost", "stands", "read_bytes"])

    up = F.call_function("shiftright", F.col("prefix"), ((F.col("level") - split) * 2).cast("int"))
    low = per_node.where(F.col("level") >= split).withColumn("subtree", up).groupBy("subtree")
    found = written(low.applyInPandas(decide, "level int, prefix long, kind string, cost long, stands boolean, read_bytes long"), "subtrees")
    roots = {r.prefix: (r.cost, r.stands, r.read_bytes) for r in found.where("level = -1").collect()}  # no more than 4^split
    nodes, block_of = _node_tables(per_node.where(F.col("level") <= split).collect())
    top, kept = _above_subtrees(nodes, block_of, roots, split, *costs)
    rows = found.where("level >= 0").select("level", "prefix", "kind", "cost")
    stay = F.broadcast(spark.createDataFrame([(x,) for x in sorted(kept)], "subtree long"))
    rows = rows.withColumn("subtree", up).join(stay, "subtree", "left_semi").drop("subtree")
    return rows.unionByName(spark.createDataFrame([(level, prefix, kind, nodes[level, prefix][0]) for (level, prefix), kind in sorted(top.items())], schema))


def _node_tables(rows: list) -> tuple[dict, dict]:
    nodes = {(r.level, r.prefix): (r.cost, r.reads) for r in rows}
    return nodes, {(r.level, r.prefix): (int(r.block), int(r.bytes)) for r in rows if r.block is not None and r.block == r.block}


def _above_subtrees(nodes: dict, block_of: dict, roots: dict, split: int, io_mode: str, alpha_io: float, alpha_cpu: float) -> tuple[dict, set[int]]:
    """Go on above the subtrees' roots, whose blocks nothing else shares: nodes chosen there, and the subtrees that keep their own cut."""
    exact = io_mode == "block_exact"
    state = {(split, prefix): (revised, stands, read, set(), {prefix}) for prefix, (revised, stands, read) in roots.items()}
    for n in sorted((n for n in nodes if n[0] < split), key=lambda n: (-n[0], n[1])):
        below = [c for c in ((n[0] + 1, 4 * n[1] + i) for i in range(4)) if c in state]
        own = [state.pop(c) for c in below]
        size, (cost, reads) = block_of.get(n, (-1, 0))[1], nodes[n]
        stay, read = sum(x[0] for x in own), sum(x[2] for x in own)
        io_stay = read if exact else sum(0 if x[1] else block_of.get(c, (-1, 0))[1] for c, x in zip(below, own, strict=True))
        io_go = size if reads or not exact else 0
        go, keep = alpha_cpu * cost + alpha_io * io_go, alpha_cpu * stay + alpha_io * io_stay
        if go < keep or (go == keep and (reads or not exact)):
            state[n] = (cost, True, io_go, {n}, set())
        else:
            state[n] = (stay, False, read, set().union(*(x[3] for x in own)), set().union(*(x[4] for x in own)))
    chosen, kept = set().union(*(x[3] for x in state.values())), set().union(*(x[4] for x in state.values()))
    return {n: "E" if nodes[n][1] else "I" for n in chosen}, kept


def check_cut(cut: DataFrame, queries: DataFrame, p: Pyramid) -> tuple[bool, bool]:
    """Whether no node of the cut is another's ancestor; and whether every result leaf is below one."""
    ups = cut.select("prefix", F.col("level").alias("own"), F.explode(F.sequence(F.lit(0), F.col("level") - 1)).alias("level")).where("level < own")
    ancestors = ups.select("level", F.call_function("shiftright", F.col("prefix"), ((F.col("own") - F.col("level")) * 2).cast("int")).alias("prefix"))
    valid = not ancestors.join(cut, ["level", "prefix"], "left_semi").head(1)
    return valid, not _uncovered(leaf_hits(queries, p), cut, p.h).head(1)


def _under(leaves: DataFrame, cut: DataFrame, h: int) -> DataFrame:
    """Rows with a column ``leaf``, and the cut node above each: ``cut_level, cut_prefix``."""
    up = leaves.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(max(0, h - 1))))).withColumn("prefix", _up(h))
    return up.join(cut.select("level", "prefix"), ["level", "prefix"]).withColumnRenamed("level", "cut_level").withColumnRenamed("prefix", "cut_prefix")


def _uncovered(hits: DataFrame, cut: DataFrame, h: int) -> DataFrame:
    return hits.join(_under(hits, cut, h).select("qid", "leaf"), ["qid", "leaf"], "left_anti")


PLAN = ["qid", "cut_level", "cut_prefix", "op", "level", "prefix"]


def plan_from_cut(queries: DataFrame, p: Pyramid, cut: DataFrame, pairs: DataFrame | None = None) -> DataFrame:
    """Plan rows ``qid, cut_level, cut_prefix, op, level, prefix`` for any valid cut, complete or not.

    Where a node is exclusive for a query: its bitmap (``base``) without the leaves below that miss the
    query (``andnot``). Else, and outside the cut: the leaves that meet it (``or``).
    """
    pairs = node_costs(queries, p) if pairs is None else pairs
    chosen = pairs.join(cut.select("level", "prefix"), ["level", "prefix"]).select("qid", F.col("level").alias("cut_level"), F.col("prefix").alias("cut_prefix"), "exclusive")
    hits = written(leaf_hits(queries, p).select("qid", "leaf"), "hits")
    under_hits = _under(hits, cut, p.h)
    keys = ["qid", "cut_level", "cut_prefix"]
    base = chosen.where("exclusive").select(*keys, F.lit("base").alias("op"), F.col("cut_level").alias("level"), F.col("cut_prefix").alias("prefix"))
    at_leaf = [F.lit(p.h).alias("level"), F.col("leaf").alias("prefix")]
    ors = under_hits.join(chosen.where("not exclusive"), keys).select(*keys, F.lit("or").alias("op"), *at_leaf)
    leaves = p.sizes().where(F.col("level") == p.h).select(F.col("prefix").alias("leaf"))
    below = _under(leaves, cut, p.h).join(chosen.where("exclusive"), ["cut_level", "cut_prefix"])
    nots = below.join(hits, ["qid", "leaf"], "left_anti").select(*keys, F.lit("andnot").alias("op"), *at_leaf)
    rest = _uncovered(hits, cut, p.h).select("qid", F.lit(None).cast("int").alias("cut_level"), F.lit(None).cast("long").alias("cut_prefix"), F.lit("or").alias("op"), *at_leaf)
    return base.unionByName(ors).unionByName(nots).unionByName(rest).select(*PLAN)


def plan(queries: DataFrame, p: Pyramid, *, kind: str = "cut", io_mode: str = "published", alpha_io: float = 1.0, alpha_cpu: float = 1.0, cut: DataFrame | None = None, hybrid_level: int | None = None, one_pass: bool = True) -> DataFrame:
    """Plan rows of one of the shapes.

    ``leaf_only``: all leaves that meet the query. ``inclusive``: the fewest nodes that make it up.
    ``exclusive``: the root without all other leaves. ``hybrid``: the cheaper of both kinds at one level.
    ``cut``: over the chosen cut. ``given_cut``: over the cut given. ``each``: every query over the cut that is
    cheapest for it alone. Corners must not be null or inverted.

    Workloads and indexes that the driver may hold are planned there in one pass over the nodes (``one_pass``);
    larger ones by joins.
    """
    spark = queries.sparkSession
    if kind not in ("leaf_only", "inclusive", "exclusive", "hybrid", "cut", "given_cut", "each"):
        raise ValueError(f"unknown kind of plan {kind!r}")
    if io_mode not in ("published", "block_exact", "none"):
        raise ValueError("io_mode is 'published', 'block_exact' or 'none'")
    if (one_pass or kind == "each") and kind not in ("given_cut",) and (planned := _Planned.of(queries, p)):
        if (rows := planned.rows(kind, io_mode, alpha_io, alpha_cpu, hybrid_level)) is not None:
            return rows
    if kind == "each":
        raise ValueError("planning each query by itself is for workloads that the driver can hold")
    queries = normalise(queries, p.h)
    none = [F.lit(None).cast("int").alias("cut_level"), F.lit(None).cast("long").alias("cut_prefix")]
    if kind == "leaf_only" or p.h == 0:
        return leaf_hits(queries, p).select("qid", *none, F.lit("or").alias("op"), F.lit(p.h).alias("level"), F.col("leaf").alias("prefix"))
    if kind == "inclusive":
        parts = quadrants(queries.where("x0 <= x1 and y0 <= y1"), p.h).join(p.sizes().select("level", "prefix"), ["level", "prefix"], "left_semi")
        return parts.select("qid", *none, F.lit("or").alias("op"), "level", "prefix")
    if kind == "exclusive":
        root = spark.createDataFrame([(0, 0)], "level int, prefix long")
        pairs = node_costs(queries, p).where("level = 0").withColumn("exclusive", F.lit(True))
        return plan_from_cut(queries, p, root, pairs)
    if kind == "hybrid":
        level = min(p.h - 1, hybrid_level if hybrid_level is not None else p.h // 2)
        pairs = node_costs(queries, p).where(F.col("level") == level)
        return plan_from_cut(queries, p, pairs.select("level", "prefix").distinct(), pairs)
    pairs = written(node_costs(queries, p), "costs")
    chosen = cut if kind == "given_cut" else select_cut(pairs, p, io_mode, alpha_io, alpha_cpu)
    return plan_from_cut(queries, p, chosen, pairs)


class _Planned:
    """A workload and an index on the driver."""

    def __init__(self, queries: DataFrame, p: Pyramid, table: pa.Table):
        self.spark, self.p, self.qid = queries.sparkSession, p, table.column("qid").to_numpy()
        self.rects = np.stack([table.column(c).to_numpy() for c in ("x0", "y0", "x1", "y1")], axis=1) if len(self.qid) else np.empty((0, 4), np.int64)
        self.tree = p.hierarchy()

    @classmethod
    def of(cls, queries: DataFrame, p: Pyramid) -> _Planned | None:
        """None if the workload or the index is too large."""
        if p.hierarchy() is None:
            return None
        table = queries.select(*[F.col(c).cast("long") for c in ("qid", "x0", "y0", "x1", "y1")]).limit(QUERIES_ON_DRIVER + 1).toArrow()
        if table.num_rows > QUERIES_ON_DRIVER:
            return None
        if any(c.null_count for c in table.columns) or pc.any(pc.or_(pc.greater(table["x0"], table["x1"]), pc.greater(table["y0"], table["y1"]))).as_py():
            raise ValueError("a query needs an id and corners with x0 <= x1 and y0 <= y1")
        return cls(queries, p, table)

    def rows(self, kind: str, io_mode: str, alpha_io: float, alpha_cpu: float, hybrid_level: int | None) -> DataFrame | None:
        """None if the plan would have more rows than the driver may hold."""
        tree, h = self.tree, self.p.h
        if kind == "each":
            parts = []
            for i in range(len(self.qid)):
                tree.descend(self.rects[i : i + 1])
                tree.estimate()
                parts.append(tree.rows(tree.cut_without_io() if h else []))
                parts[-1]["query"] = parts[-1]["query"] + i
            names = ("query", "cut_level", "cut_prefix", "op", "level", "prefix")
            return self.frame({n: np.concatenate([np.empty(0, np.int64), *(x[n] for x in parts)]) for n in names})
        tree.descend(self.rects)
        if kind == "inclusive":
            found = [(level.in_query, np.full(len(level.in_query), k), level.prefix[level.in_node]) for k, level in enumerate(tree.levels)]
            q, level, prefix = (np.concatenate(x) for x in zip(*found, strict=True))
            return self.frame({"query": q, "cut_level": np.full(len(q), -1), "cut_prefix": np.full(len(q), -1), "op": np.zeros(len(q), int), "level": level, "prefix": prefix})
        if kind == "exclusive" or self.size() > PLANNED_ON_DRIVER:
            return None
        tree.estimate()
        if kind == "leaf_only" or h == 0:
            chosen = [np.zeros(len(x.prefix), bool) for x in tree.levels[:h]]
        elif kind == "hybrid":
            level = min(h - 1, hybrid_level if hybrid_level is not None else h // 2)
            chosen = [x.met if k == level else np.zeros(len(x.prefix), bool) for k, x in enumerate(tree.levels[:h])]
        else:
            chosen = self.cut(io_mode, alpha_io, alpha_cpu)
        return self.frame(tree.rows(chosen))

    def size(self) -> int:
        """Leaves that meet queries: about the rows of a plan."""
        return int(self.tree.levels[self.p.h].inside.sum())

    def cut(self, io_mode: str, alpha_io: float, alpha_cpu: float) -> list[np.ndarray]:
        tree = self.tree
        if io_mode == "none":
            return tree.cut_without_io()
        cut = bottom_up_cut(tree.nodes(), self.p.charged(), self.p.h, io_mode, alpha_io, alpha_cpu)
        chosen = [np.zeros(len(x.prefix), bool) for x in tree.levels[: self.p.h]]
        for level, prefix in cut:
            chosen[level][np.searchsorted(tree.levels[level].prefix, prefix)] = True
        return chosen

    def frame(self, rows: dict[str, np.ndarray]) -> DataFrame:
        none = rows["cut_level"] < 0
        return self.spark.createDataFrame(pa.table({
            "qid": pa.array(self.qid[rows["query"]] if len(self.qid) else np.empty(0, np.int64), pa.int64()), "cut_level": pa.array(rows["cut_level"].astype(np.int32), pa.int32(), mask=none), "cut_prefix": pa.array(rows["cut_prefix"], pa.int64(), mask=none),
            "op": pa.DictionaryArray.from_arrays(pa.array(rows["op"].astype(np.int8)), pa.array(["or", "base", "andnot"])).cast(pa.string()), "level": pa.array(rows["level"].astype(np.int32)), "prefix": pa.array(rows["prefix"].astype(np.int64)),
        }))


def all_cuts(h: int) -> list[set[tuple[int, int]]]:
    """Every complete cut of internal nodes of a small full tree, for tests."""

    def below(level: int, prefix: int) -> list[frozenset[tuple[int, int]]]:
        own = [frozenset({(level, prefix)})]
        if level == h - 1:
            return own
        out = [frozenset()]
        for child in range(4):
            out = [a | b for a in out for b in below(level + 1, prefix * 4 + child)]
        return own + out

    return [set(c) for c in below(0, 0)]

