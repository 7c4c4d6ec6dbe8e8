"""What the pyramid is compared with: scans, curve keys, quadtree paths and three R-trees."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bitpyramid.functions.curve import hilbert_key, leaf_span, node_label, quadrants, z_cell
from bitpyramid.sources.tables import numbered, written

#: Bytes of a workload that may be broadcast: 40 a query.
QUERIES_TO_BROADCAST = 200_000


def _small(queries: DataFrame) -> DataFrame:
    """The workload as a broadcast side; its size is checked."""
    if queries.limit(QUERIES_TO_BROADCAST + 1).count() > QUERIES_TO_BROADCAST:
        raise ValueError("too many queries to compare with every point or page; use an index with equi-joins")
    return F.broadcast(queries)


def _all(queries: DataFrame, counts: DataFrame) -> DataFrame:
    return queries.select("qid").join(counts, "qid", "left").select("qid", F.coalesce("cnt", F.lit(0)).alias("cnt"))


def scan_count(queries: DataFrame, points: DataFrame) -> DataFrame:
    """Every point against every query: the truth that the others must equal."""
    q = _small(queries)
    hit = points.select("px", "py").join(q, (F.col("px").between(F.col("x0"), F.col("x1"))) & (F.col("py").between(F.col("y0"), F.col("y1"))))
    return _all(queries, hit.groupBy("qid").agg(F.count("*").alias("cnt")))


def _interval_count(queries: DataFrame, intervals: DataFrame, keyed: DataFrame, bucket_bits: int) -> DataFrame:
    """Counts of keys in ``qid, lo, hi``: both sides meet by key bucket, then the ends are checked. ``keyed`` has the number ``n`` of each key."""
    per_key = keyed.withColumn("bucket", F.shiftright("key", bucket_bits))
    spread = intervals.withColumn("bucket", F.explode(F.sequence(F.shiftright("lo", bucket_bits), F.shiftright("hi", bucket_bits))))
    hit = spread.join(per_key, "bucket").where("key between lo and hi")
    return _all(queries, hit.groupBy("qid").agg(F.sum("n").alias("cnt")))


def z_ranges(queries: DataFrame, h: int) -> DataFrame:
    """``qid, lo, hi``: the disjoint, maximal runs of Z keys that make up each rectangle."""
    parts = quadrants(queries.where("x0 <= x1 and y0 <= y1"), h)
    spans = [leaf_span(level, "prefix", h) for level in range(h + 1)]
    lo = F.coalesce(*[F.when(F.col("level") == i, a) for i, (a, _) in enumerate(spans)])
    hi = F.coalesce(*[F.when(F.col("level") == i, b) for i, (_, b) in enumerate(spans)])
    return _joined(parts.select("qid", lo.alias("lo"), hi.alias("hi")))


def _joined(spans: DataFrame) -> DataFrame:
    """Adjacent spans of a query become one."""
    by = Window.partitionBy("qid").orderBy("lo")
    starts = spans.withColumn("new", (F.coalesce(F.lag("hi").over(by), F.lit(-2)) + 1 != F.col("lo")).cast("int")).withColumn("run", F.sum("new").over(by))
    return starts.groupBy("qid", "run").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).select("qid", "lo", "hi")


def zrange_count(queries: DataFrame, points: DataFrame, h: int) -> DataFrame:
    """Z keys without bitmaps: counts of keys inside each query's runs."""
    return _interval_count(queries, z_ranges(queries, h), points.groupBy(F.col("z").alias("key")).agg(F.count("*").alias("n")), max(0, 2 * h - 8))


def hilbert_ranges(queries: DataFrame, h: int) -> DataFrame:
    """``qid, lo, hi``: runs of Hilbert keys. A quadrant is one run of the curve, which the key of its place among the nodes of its level names."""
    parts = quadrants(queries.where("x0 <= x1 and y0 <= y1"), h)
    x, y = z_cell("prefix")
    keyed = parts.select("qid", "level", hilbert_key(x, y, "level").alias("own"))
    width = F.call_function("shiftleft", F.lit(1).cast("long"), ((F.lit(h) - F.col("level")) * 2).cast("int"))
    return _joined(keyed.select("qid", (F.col("own") * width).alias("lo"), (F.col("own") * width + width - 1).alias("hi")))


def hilbert_index(points: DataFrame, h: int) -> DataFrame:
    """``key, n``: Hilbert keys in key order with their numbers of points, as a B-tree's leaves hold them; files have narrow key ranges."""
    per_key = points.groupBy("px", "py").agg(F.count("*").alias("n")).select(hilbert_key("px", "py", h).alias("key"), "n")
    return written(per_key.repartitionByRange("key").sortWithinPartitions("key"), "hilbert")


def hilbert_btree_count(queries: DataFrame, points: DataFrame, h: int) -> DataFrame:
    """Queries become runs of keys of a ``hilbert_index``, which is built here from points."""
    return _interval_count(queries, hilbert_ranges(queries, h), points if "key" in points.columns else hilbert_index(points, h), max(0, 2 * h - 8))


def prefix_index(points: DataFrame, h: int) -> DataFrame:
    """``token, n``: how many points lie under each quadtree path, all levels; an inverted index of path strings."""
    per_cell = points.groupBy("z").agg(F.count("*").alias("n")).withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(h))))
    token = F.coalesce(*[F.when(F.col("level") == level, node_label(level, F.shiftright("z", 2 * (h - level)), h)) for level in range(h + 1)])
    return written(per_cell.select(token.alias("token"), "n").groupBy("token").agg(F.sum("n").alias("n")).repartitionByRange("token").sortWithinPartitions("token"), "paths")


def prefix_count(queries: DataFrame, points: DataFrame, h: int) -> DataFrame:
    """The fewest path tokens that make up each rectangle, looked up in the inverted index, which is built here from points."""
    parts = quadrants(queries.where("x0 <= x1 and y0 <= y1"), h)
    token = F.coalesce(*[F.when(F.col("level") == level, node_label(level, "prefix", h)) for level in range(h + 1)])
    hit = parts.select("qid", token.alias("token")).join(points if "token" in points.columns else prefix_index(points, h), "token")
    return _all(queries, hit.groupBy("qid").agg(F.sum("n").alias("cnt")))


#: Children of a node above the leaf pages.
FANOUT = 64


@dataclass
class PageTree:
    """Leaf pages as cells with their numbers of points, and the boxes of all nodes: level 0 are the pages, each level above has a ``FANOUT``-th as many."""

    pages: DataFrame
    nodes: DataFrame
    height: int


def page_tree(paged: DataFrame) -> PageTree:
    """The tree over points with a ``page``; pages next to each other in number share a parent."""
    pages = written(paged.groupBy("page", "px", "py").agg(F.count("*").alias("n")), "pages")
    boxes = pages.groupBy("page").agg(F.min("px").alias("a0"), F.max("px").alias("a1"), F.min("py").alias("b0"), F.max("py").alias("b1"), F.sum("n").alias("n"))
    leaves = numbered(boxes, "page")
    height, many = 0, leaves.count()
    while many > FANOUT:
        height, many = height + 1, -(-many // FANOUT)
    at = leaves.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(height))))
    at = at.withColumn("node", F.floor(F.col("number") / F.pow(F.lit(float(FANOUT)), F.col("level"))).cast("long"))
    nodes = at.groupBy("level", "node").agg(F.min("a0").alias("a0"), F.max("a1").alias("a1"), F.min("b0").alias("b0"), F.max("b1").alias("b1"), F.sum("n").alias("n"), F.min("page").alias("page"))
    return PageTree(pages, written(nodes.withColumn("parent", F.floor(F.col("node") / FANOUT).cast("long")), "tree"), height)


def paged_count(queries: DataFrame, index: PageTree | DataFrame) -> DataFrame:
    """Counts by descent: the few nodes of the top level meet all queries, children meet those that cross their parent; nodes wholly inside count as they are."""
    tree = index if isinstance(index, PageTree) else page_tree(index)
    meets = (F.col("a0") <= F.col("x1")) & (F.col("a1") >= F.col("x0")) & (F.col("b0") <= F.col("y1")) & (F.col("b1") >= F.col("y0"))
    inside = (F.col("a0") >= F.col("x0")) & (F.col("a1") <= F.col("x1")) & (F.col("b0") >= F.col("y0")) & (F.col("b1") <= F.col("y1"))
    corners = ["qid", "x0", "y0", "x1", "y1"]
    top = F.broadcast(tree.nodes.where(F.col("level") == tree.height))  # FANOUT nodes at most
    met, whole = queries.select(*corners).join(top, meets), []
    for level in range(tree.height, -1, -1):
        whole.append(met.where(inside).select("qid", "n"))
        open_ = met.where(~inside)
        if level:
            children = tree.nodes.where(F.col("level") == level - 1)
            met = open_.select(*corners, F.col("node").alias("parent")).join(children, "parent").where(meets)
    # Never by broadcast: the pages' files are far smaller than their rows.
    part = open_.select(*corners, "page").join(tree.pages.hint("merge"), "page").where("px between x0 and x1 and py between y0 and y1").groupBy("qid").agg(F.sum("n").alias("n"))
    for w in whole:
        part = part.unionByName(w)
    return _all(queries, part.groupBy("qid").agg(F.sum("n").alias("cnt")))


def page_stats(paged: DataFrame) -> DataFrame:
    """``pages, points, most, area``: how full pages are, and the area that their boxes cover."""
    boxes = paged.groupBy("page").agg(F.count("*").alias("n"), ((F.max("px") - F.min("px") + 1) * (F.max("py") - F.min("py") + 1)).alias("area"))
    return boxes.agg(F.count("*").alias("pages"), F.sum("n").alias("points"), F.max("n").alias("most"), F.sum("area").alias("area"))


def hilbert_pages(points: DataFrame, h: int, page_rows: int = 256, fill: float = 0.99) -> DataFrame:
    """A packed Hilbert R-tree's leaves: points in Hilbert order, cut into pages filled so far."""
    ranked = numbered(points.select("px", "py").withColumn("hk", hilbert_key("px", "py", h)).withColumn("tie", F.xxhash64("px", "py", F.monotonically_increasing_id())), "hk", "tie")
    return ranked.select("px", "py", F.floor(F.col("number") / max(1, int(page_rows * fill))).cast("long").alias("page"))


def _tiled(points: DataFrame, h: int, make: Callable[[np.ndarray, np.ndarray], np.ndarray], rows_in_tile: int) -> DataFrame:
    """Page numbers made tile by tile; tiles are quadrants of a size that holds few enough points, split again where many meet."""
    level = max(0, min(h, math.ceil(math.log(max(1, points.count() / rows_in_tile), 4))))
    per = points.groupBy(F.shiftright("z", 2 * (h - level)).alias("tile")).agg(F.count("*").alias("n")).where(F.col("n") > 4 * rows_in_tile)
    crowded = per.select("tile", (F.ceil(F.col("n") / rows_in_tile)).cast("int").alias("ways"))
    own = points.select("px", "py", F.shiftright("z", 2 * (h - level)).alias("tile")).join(crowded, "tile", "left")
    own = own.withColumn("salt", F.when(F.col("ways").isNull(), 0).otherwise(F.pmod(F.xxhash64("px", "py", F.monotonically_increasing_id()), F.col("ways"))).cast("long"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        page = make(pdf["px"].to_numpy(), pdf["py"].to_numpy())
        base = (int(pdf["tile"].iloc[0]) << 40) + (int(pdf["salt"].iloc[0]) << 24)
        return pd.DataFrame({"px": pdf["px"], "py": pdf["py"], "page": page + base})

    return own.groupBy("tile", "salt").applyInPandas(run, "px long, py long, page long")


def rstar_split(px: np.ndarray, py: np.ndarray, page_rows: int) -> np.ndarray:
    """Pages by top-down packing: the axis of the smaller margin sum, then the cut of least overlap, then least area."""
    page, made = np.zeros(len(px), np.int64), 0
    todo = [np.arange(len(px))]
    while todo:
        rows = todo.pop()
        if len(rows) <= page_rows:
            page[rows] = made
            made += 1
            continue
        pages = -(-len(rows) // page_rows)
        cuts = sorted({round(pages * f / 8) * page_rows for f in range(1, 8)} - {0} | {pages // 2 * page_rows})
        cuts = [c for c in cuts if 0 < c < len(rows)]
        best = None
        for first, second in ((px, py), (py, px)):
            order = rows[np.lexsort((second[rows], first[rows]))]
            a, b = first[order], second[order]
            low, high = np.minimum.accumulate(b), np.maximum.accumulate(b)
            low_r, high_r = np.minimum.accumulate(b[::-1])[::-1], np.maximum.accumulate(b[::-1])[::-1]
            margin, options = 0, []
            for c in cuts:
                l, r = (a[c - 1] - a[0] + 1, high[c - 1] - low[c - 1] + 1), (a[-1] - a[c] + 1, high_r[c] - low_r[c] + 1)
                margin += sum(l) + sum(r)
                across = max(0, min(high[c - 1], high_r[c]) - max(low[c - 1], low_r[c]) + 1)
                options.append((across * (a[c - 1] == a[c]), l[0] * l[1] + r[0] * r[1], c))
            if best is None or margin < best[0]:
                best = (margin, min(options), order)
        cut = best[1][2]
        todo += [best[2][:cut], best[2][cut:]]
    return page


def rstar_pages(points: DataFrame, h: int, page_rows: int = 256, fill: float = 0.95, rows_in_tile: int = 20_000) -> DataFrame:
    """A packed R*-tree's leaves, tile by tile."""
    size = max(1, int(page_rows * fill))
    return _tiled(points, h, lambda x, y: rstar_split(x, y, size), rows_in_tile)


def quadratic_insert(px: np.ndarray, py: np.ndarray, page_rows: int) -> np.ndarray:
    """Pages of an R-tree grown by insertion: the page that grows least takes a point; a full one splits by its worst pair of seeds."""
    boxes = np.empty((0, 4), np.int64)
    members: list[list[int]] = []
    for i, (x, y) in enumerate(zip(px.tolist(), py.tolist(), strict=True)):
        if not members:
            boxes, members = np.array([[x, x, y, y]]), [[i]]
            continue
        grown = np.stack([np.minimum(boxes[:, 0], x), np.maximum(boxes[:, 1], x), np.minimum(boxes[:, 2], y), np.maximum(boxes[:, 3], y)], axis=1)
        area = (boxes[:, 1] - boxes[:, 0] + 1) * (boxes[:, 3] - boxes[:, 2] + 1)
        at = np.lexsort((area, (grown[:, 1] - grown[:, 0] + 1) * (grown[:, 3] - grown[:, 2] + 1) - area))[0]
        members[at].append(i)
        boxes[at] = grown[at]
        if len(members[at]) > page_rows:
            own = np.array(members[at])
            ox, oy = px[own], py[own]
            waste = (np.abs(ox[:, None] - ox) + 1) * (np.abs(oy[:, None] - oy) + 1)
            s, t = np.unravel_index(np.argmax(waste), waste.shape)
            to_s = (np.abs(ox - ox[s]) + 1) * (np.abs(oy - oy[s]) + 1) <= (np.abs(ox - ox[t]) + 1) * (np.abs(oy - oy[t]) + 1)
            if s == t or to_s.all():
                to_s = np.arange(len(own)) < len(own) // 2
            parts = [own[to_s], own[~to_s]]
            new = np.array([[px[m].min(), px[m].max(), py[m].min(), py[m].max()] for m in parts])
            members[at], boxes[at] = parts[0].tolist(), new[0]
            members.append(parts[1].tolist())
            boxes = np.vstack([boxes, new[1]])
    page = np.zeros(len(px), np.int64)
    for k, m in enumerate(members):
        page[m] = k
    return page


def rtree_pages(points: DataFrame, h: int, page_rows: int = 256, rows_in_tile: int = 5_000) -> DataFrame:
    """A dynamic R-tree's leaves: one tree per tile, since insertion is sequential; tiles are the root's entries."""
    return _tiled(points, h, lambda x, y: quadratic_insert(x, y, page_rows), rows_in_tile)


def plain_bitmaps(points: DataFrame, h: int) -> DataFrame:
    """``z, bucket, bits`` uncompressed, by Spark's own bitmap functions; buckets of 32768 positions."""
    position = F.col("number")
    return points.groupBy("z", F.bitmap_bucket_number(position).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(position)).alias("bits"))


def plain_bitmap_count(queries: DataFrame, points: DataFrame, h: int) -> DataFrame:
    """Counts from uncompressed leaf bitmaps, OR-ed per query and bucket without leaving the JVM. ``points`` need ``z, number``."""
    from bitpyramid.plans.planner import touched

    hit = touched(queries, h, h, h).select("qid", F.col("prefix").alias("z")).join(plain_bitmaps(points, h), "z")
    per = hit.groupBy("qid", "bucket").agg(F.bitmap_count(F.bitmap_or_agg("bits")).alias("n"))
    return _all(queries, per.groupBy("qid").agg(F.sum("n").alias("cnt")))

