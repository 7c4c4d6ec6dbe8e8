"""The grid: axes, snapping of coordinates to cells, and the point sets of the given tables.

Both engines evaluate the same operations in the same order, so cells agree bit for bit.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Axis:
    """A numeric SQL expression (in Spark's and DuckDB's words) with its domain [low, low + width)."""

    spark: str
    low: float
    width: float
    duckdb: str = ""


@dataclass(frozen=True)
class GridSpec:
    """2^h cells per axis; ``x`` gives the more significant bit of each pair."""

    h: int
    x: Axis
    y: Axis

    def __post_init__(self) -> None:
        if not 0 <= self.h <= 31:
            raise ValueError("h must lie between 0 and 31")
        if min(self.x.width, self.y.width) <= 0:
            raise ValueError("axes need a positive width")

    def cell_sql(self, axis: Axis, engine: str = "spark") -> str:
        n = f"{1 << self.h}e0"
        value = axis.spark if engine == "spark" else axis.duckdb or axis.spark
        inner = f"cast(floor((cast({value} as double) - {float(axis.low)!r}e0) * {n} / {float(axis.width)!r}e0) as bigint)"
        return f"least({(1 << self.h) - 1}, greatest(0, {inner}))".replace("- -", "+ ")


def snap(df: DataFrame, grid: GridSpec) -> DataFrame:
    """Add ``px, py``. Rows with a null or NaN coordinate lie outside the space and go; others clamp to the border."""
    inside = [F.expr(f"cast({a.spark} as double)") for a in (grid.x, grid.y)]
    known = inside[0].isNotNull() & ~F.isnan(inside[0]) & inside[1].isNotNull() & ~F.isnan(inside[1])
    return df.where(known).withColumn("px", F.expr(grid.cell_sql(grid.x)).cast("long")).withColumn("py", F.expr(grid.cell_sql(grid.y)).cast("long"))


def snapped(value: Column, low: float, width: float, h: int) -> Column:
    """The cell of a column value on one axis."""
    n = 1 << h
    return F.least(F.lit(n - 1), F.greatest(F.lit(0), F.floor((value.cast("double") - F.lit(float(low))) * F.lit(float(n)) / F.lit(float(width))))).cast("long")


@dataclass(frozen=True)
class PointSet:
    """A table with two axes and the columns whose order numbers its rows."""

    name: str
    table: str
    key: tuple[str, ...]
    x: Axis
    y: Axis

    def grid(self, h: int) -> GridSpec:
        return GridSpec(h, self.x, self.y)


def _days(column: str) -> Axis:
    return Axis(f"datediff(to_date({column}), date'1995-01-01')", 0.0, 2560.0, f"date_diff('day', date '1995-01-01', cast({column} as date))")


POINT_SETS: dict[str, PointSet] = {
    s.name: s
    for s in (
        PointSet("uniform", "lineitem", ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate"), _days("l_shipdate"), Axis("l_extendedprice", 0.0, 106000.0)),
        PointSet("orders", "orders", ("o_orderkey",), _days("o_orderdate"), Axis("o_totalprice", 0.0, 500000.0)),
        PointSet(
            "events", "events", ("event_id",),
            Axis("timestampdiff(MICROSECOND, timestamp_ntz'2024-01-01 00:00:00', ts)", 0.0, 2592000000000.0, "epoch_us(ts)-1704067200000000"), Axis("value", 0.0, 600.0),
        ),
        PointSet(
            "hotspot", "events", ("event_id",),
            Axis("(user_id*7919)%360*1000 + (event_id*31)%29*value", 0.0, 360000.0), Axis("(user_id*104729)%180*1000 + (event_id*17)%23*value", 0.0, 180000.0),
        ),
        PointSet("embed", "embeddings", ("vec_id",), Axis("embedding[0]", -0.5, 1.0, "embedding[1]"), Axis("embedding[1]", -0.5, 1.0, "embedding[2]")),
        PointSet("docs", "documents", ("doc_id",), Axis("doc_id", 0.0, 10000.0), Axis("n_chars", 0.0, 140000.0)),
    )
}
