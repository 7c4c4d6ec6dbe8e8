"""Workloads of rectangular range queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Name: share of the space per axis.
RANGES = {"0p5": 0.005, "1": 0.01, "5": 0.05, "10": 0.10, "25": 0.25}


def side_of(range_frac: float, h: int) -> int:
    return max(1, round(range_frac * (1 << h)))


def generator_sql(n: int, range_frac: float, h: int, engine: str = "spark") -> str:
    """``qid, x0, y0, x1, y1`` of squares at places that a fixed rule scatters, in either engine's words."""
    side = side_of(range_frac, h)
    room, div = (1 << h) - side + 1, "div" if engine == "spark" else "//"
    ids = f"select id as i from range(1, {n + 1})" if engine == "spark" else f"select cast(range as bigint) as i from range(1, {n + 1})"
    x = f"((i * 1103515245 + 12345) % 2147483648) {div} 65536 % {room}"
    y = f"((i * 134775813 + 1) % 4294967296) {div} 65536 % {room}"
    return f"select i as qid, {x} as x0, {y} as y0, {x} + {side - 1} as x1, {y} + {side - 1} as y1 from ({ids}) as ids"


def workload(spark: SparkSession, n: int, range_frac: float, h: int) -> DataFrame:
    return spark.sql(generator_sql(n, range_frac, h))


def normalise(queries: DataFrame, h: int) -> DataFrame:
    """Clip to the space. Inverted or null corners are errors; queries outside the space stay, as empty rectangles."""
    bad = queries.where("qid is null or x0 is null or y0 is null or x1 is null or y1 is null or x0 > x1 or y0 > y1").limit(1).count()
    if bad:
        raise ValueError("a query needs an id and corners with x0 <= x1 and y0 <= y1")
    top = F.lit((1 << h) - 1)
    return queries.select(F.col("qid").cast("long"), *[F.greatest(F.lit(0), F.col(c)).cast("long").alias(c) for c in ("x0", "y0")], *[F.least(top, F.col(c)).cast("long").alias(c) for c in ("x1", "y1")])
