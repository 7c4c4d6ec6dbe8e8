"""Measures of point sets and indexes: occupancy, box counting, sizes."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def occupancy(points: DataFrame) -> DataFrame:
    """``cells, points, least, most``: points in non-empty cells."""
    per_cell = points.groupBy("z").agg(F.count("*").alias("n"))
    return per_cell.agg(F.count("*").alias("cells"), F.sum("n").alias("points"), F.min("n").alias("least"), F.max("n").alias("most"))


def box_counts(points: DataFrame, h: int) -> DataFrame:
    """``level, boxes``: non-empty boxes at each level; distinct cells first, so the levels multiply cells and not points."""
    cells = points.select("z").distinct().withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(h))))
    box = F.call_function("shiftright", F.col("z"), ((F.lit(h) - F.col("level")) * 2).cast("int"))
    return cells.select("level", box.alias("box")).distinct().groupBy("level").agg(F.count("*").alias("boxes"))


def box_slope(counts: list[tuple[int, int]], n_points: int) -> float:
    """Slope of log2 boxes over level, on levels that have not run out of points; a lower slope is more skew."""
    used = [(level, math.log2(boxes)) for level, boxes in sorted(counts) if boxes < n_points / 2] or [(level, math.log2(b)) for level, b in sorted(counts)]
    n, sx, sy = len(used), sum(x for x, _ in used), sum(y for _, y in used)
    sxx, sxy = sum(x * x for x, _ in used), sum(x * y for x, y in used)
    return (n * sxy - sx * sy) / (n * sxx - sx * sx) if n > 1 else 0.0


def index_size(catalog: DataFrame) -> DataFrame:
    """``level, nodes, bytes``."""
    return catalog.groupBy("level").agg(F.count("*").alias("nodes"), F.sum("size_bytes").alias("bytes"))


def same_counts(a: DataFrame, b: DataFrame) -> int:
    """Queries whose counts differ; every method is exact, so 0."""
    return a.join(b.select("qid", F.col("cnt").alias("other")), "qid", "full").where("not (cnt <=> other)").count()
