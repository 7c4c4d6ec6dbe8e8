"""Space-filling curves and the implicit hierarchy, as Spark columns; all but the Hilbert keys stay inside generated code.

A node is (level, prefix): level 0 is the whole space, level h one cell, and a node's parent is
``prefix >> 2``. Within a pair of bits x comes first, so children 0..3 are SW, NW, SE, NE.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

_STEPS = ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555))


def _spread(c: Column) -> Column:
    c = c.cast("long").bitwiseAND(F.lit(0x7FFFFFFF))
    for shift, mask in _STEPS:
        c = c.bitwiseOR(F.shiftleft(c, shift)).bitwiseAND(F.lit(mask))
    return c


def _gather(c: Column) -> Column:
    c = c.bitwiseAND(F.lit(_STEPS[-1][1]))
    for (shift, _), (_, mask) in zip(reversed(_STEPS), [*reversed(_STEPS[:-1]), (0, 0x00000000FFFFFFFF)], strict=True):
        c = c.bitwiseOR(F.shiftright(c, shift)).bitwiseAND(F.lit(mask))
    return c


def _column(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def z_key(px: Column | str, py: Column | str) -> Column:
    """Z-order key of a cell."""
    return F.shiftleft(_spread(_column(px)), 1).bitwiseOR(_spread(_column(py)))


def z_key_of(axes: list[Column | str], h: int) -> Column:
    """Z-order key of a cell of any number of axes, ``h`` bits each; a node at level l is the key shifted by (h - l) * axes."""
    d = len(axes)
    bits = [F.shiftleft(F.shiftright(_column(c).cast("long"), i).bitwiseAND(F.lit(1)), d * i + d - 1 - a) for a, c in enumerate(axes) for i in range(h)]
    out = bits[0]
    for b in bits[1:]:
        out = out.bitwiseOR(b)
    return out


def z_cell(z: Column | str) -> tuple[Column, Column]:
    """The cell (x, y) of a Z key."""
    z = _column(z)
    return _gather(F.shiftright(z, 1)), _gather(z)


def parent_of(prefix: Column | str, up: int | Column = 1) -> Column:
    return F.call_function("shiftright", _column(prefix), F.lit(2 * up) if isinstance(up, int) else (2 * up).cast("int"))


def children_of(prefix: Column | str) -> Column:
    first = F.shiftleft(_column(prefix), 2)
    return F.array(*[first + i for i in range(4)])


def leaf_span(level: int, prefix: Column | str, h: int) -> tuple[Column, Column]:
    """First and last Z key under a node."""
    width = 2 * (h - level)
    first = F.shiftleft(_column(prefix), width)
    return first, first + ((1 << width) - 1)


def node_rect(level: int, prefix: Column | str, h: int) -> tuple[Column, Column, Column, Column]:
    """x0, y0, x1, y1 of a node, corners included."""
    x, y = z_cell(prefix)
    s = h - level
    x0, y0 = F.shiftleft(x, s), F.shiftleft(y, s)
    return x0, y0, x0 + ((1 << s) - 1), y0 + ((1 << s) - 1)


def node_label(level: int, prefix: Column | str, h: int) -> Column:
    """The node's path in bits, filled with stars."""
    bits = F.lpad(F.conv(_column(prefix).cast("string"), 10, 2), 2 * level, "0") if level else F.lit("")
    return F.rpad(bits, 2 * h, "*")


def hilbert_numbers(x: np.ndarray, y: np.ndarray, bits: np.ndarray | int) -> np.ndarray:
    """Hilbert keys of cells of grids with 2^bits cells an axis, all at once."""
    x, y, bits = x.astype(np.int64), y.astype(np.int64), np.broadcast_to(np.asarray(bits, np.int64), x.shape)
    d = np.zeros(len(x), np.int64)
    for b in range(int(bits.max(initial=0)) - 1, -1, -1):
        on = b < bits
        rx, ry = x >> b & 1, y >> b & 1
        d += np.where(on, (3 * rx ^ ry) << 2 * b, 0)
        low = (1 << b) - 1
        lx, ly = x & low, y & low
        turn, flip = on & (ry == 0), on & (ry == 0) & (rx == 1)
        fx, fy = np.where(flip, low - lx, lx), np.where(flip, low - ly, ly)
        x, y = np.where(turn, fy, np.where(on, lx, x)), np.where(turn, fx, np.where(on, ly, y))
    return d


def hilbert_key(px: Column | str, py: Column | str, bits: Column | str | int) -> Column:
    """Hilbert-curve key of a cell; the curve turns by the bits before, so columns of a batch are worked on as arrays."""
    keys = F.pandas_udf(lambda x, y, b: pd.Series(hilbert_numbers(x.to_numpy(), y.to_numpy(), b.to_numpy())), LongType())
    return keys(_column(px).cast("long"), _column(py).cast("long"), F.lit(bits) if isinstance(bits, int) else _column(bits))


def hilbert_of(x: int, y: int, h: int) -> int:
    """The same key for plain numbers."""
    d = 0
    for b in range(h - 1, -1, -1):
        s = 1 << b
        rx, ry = int(x & s > 0), int(y & s > 0)
        d += s * s * ((3 * rx) ^ ry)
        x, y = x & (s - 1), y & (s - 1)
        if not ry:
            if rx:
                x, y = s - 1 - x, s - 1 - y
            x, y = y, x
    return d


def quadrants(workload: DataFrame, h: int) -> DataFrame:
    """``qid, level, prefix``: the fewest nodes that make up each query's rectangle; linear in its perimeter.

    Level by level, nodes that meet the query and lie inside it are kept, nodes across its border are split.
    """
    levels = workload.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(h))))
    # At level l a query covers whole nodes (x0 + side - 1) >> s .. ((x1 + 1) >> s) - 1 per axis; those whose parent is covered too are not needed.
    s = F.lit(h) - F.col("level")
    side = F.call_function("shiftleft", F.lit(1).cast("long"), s)

    def inner(lo: str, hi: str, shift: Column, width: Column) -> tuple[Column, Column]:
        return F.call_function("shiftright", F.col(lo) + width - 1, shift), F.call_function("shiftright", F.col(hi) + 1, shift) - 1

    a0, a1 = inner("x0", "x1", s, side)
    b0, b1 = inner("y0", "y1", s, side)
    c0, c1 = inner("x0", "x1", s + 1, side * 2)
    e0, e1 = inner("y0", "y1", s + 1, side * 2)
    spans = levels.select("qid", "level", a0.alias("a0"), a1.alias("a1"), b0.alias("b0"), b1.alias("b1"), c0.alias("c0"), c1.alias("c1"), e0.alias("e0"), e1.alias("e1")).where("a0 <= a1 and b0 <= b1")
    # Columns of nodes right and left of the parents' rectangle in full height, the middle ones above and below it.
    covered = "c0 <= c1 and e0 <= e1"
    ys = F.expr(f"case when {covered} and nx >= 2*c0 and nx <= 2*c1+1 then concat(case when b0 < 2*e0 then sequence(b0, 2*e0-1) else array() end, case when b1 > 2*e1+1 then sequence(2*e1+2, b1) else array() end) else sequence(b0, b1) end")
    found = spans.withColumn("nx", F.explode(F.sequence("a0", "a1"))).withColumn("ny", F.explode(ys))
    return found.select("qid", "level", z_key("nx", "ny").alias("prefix"))
