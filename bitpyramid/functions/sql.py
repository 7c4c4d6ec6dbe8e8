"""Bitmap operations as column functions, and their registration for SQL.

Types are objects rather than strings, which could be read with a session only: the module imports without one.
"""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, BinaryType, LongType, StructField, StructType

from bitpyramid.functions import codec


def _both(f):  # noqa: ANN001, ANN202
    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([None if x is None or y is None else f(bytes(x), bytes(y)) for x, y in zip(a, b, strict=True)])

    return run


bm_or = pandas_udf(_both(codec.bit_or), BinaryType())
bm_and = pandas_udf(_both(codec.bit_and), BinaryType())
bm_xor = pandas_udf(_both(codec.bit_xor), BinaryType())
bm_andnot = pandas_udf(_both(codec.andnot), BinaryType())


@pandas_udf(LongType())
def bm_card(b: pd.Series) -> pd.Series:
    return b.map(lambda x: None if x is None else codec.card(bytes(x)))


@pandas_udf(ArrayType(LongType()))
def bm_positions(b: pd.Series) -> pd.Series:
    return b.map(lambda x: None if x is None else codec.positions(bytes(x)))


@pandas_udf(BinaryType())
def bm_encode(p: pd.Series) -> pd.Series:
    """A bitmap from an array of positions, in any order."""
    return p.map(lambda x: None if x is None else codec.encode(x))


@pandas_udf(BinaryType())
def bm_not(b: pd.Series, bits: pd.Series) -> pd.Series:
    return pd.Series([None if x is None else codec.complement(bytes(x), int(n)) for x, n in zip(b, bits, strict=True)])


@pandas_udf(BinaryType())
def bm_or_agg(b: pd.Series) -> bytes:
    return codec.or_many(bytes(x) for x in b if x is not None)


@pandas_udf(BinaryType())
def bm_and_agg(b: pd.Series) -> bytes:
    """Intersection of a group; nulls are passed over, a group of nulls gives the empty bitmap."""
    own = [bytes(x) for x in b if x is not None]
    return reduce(codec.bit_and, own) if own else b""


class _ZRanges:
    def eval(self, x0: int, y0: int, x1: int, y1: int, h: int):  # noqa: ANN201
        """Rows ``lo, hi``: the maximal runs of Z keys of a rectangle."""
        if None in (x0, y0, x1, y1, h):
            return
        out: list[list[int]] = []
        todo = [(0, 0, 0, 1 << h)]
        while todo:
            prefix, x, y, side = todo.pop()
            if x > x1 or y > y1 or x + side - 1 < x0 or y + side - 1 < y0:
                continue
            if x >= x0 and y >= y0 and x + side - 1 <= x1 and y + side - 1 <= y1:
                lo, hi = prefix * side * side, (prefix + 1) * side * side - 1
                if out and out[-1][1] + 1 == lo:
                    out[-1][1] = hi
                else:
                    out.append([lo, hi])
                continue
            half = side >> 1
            todo += [(prefix * 4 + k, x + (k >> 1) * half, y + (k & 1) * half, half) for k in (3, 2, 1, 0)]
        yield from map(tuple, out)


z_ranges = udtf(_ZRanges, returnType=StructType([StructField("lo", LongType()), StructField("hi", LongType())]))


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL: bm_or, bm_and, bm_xor, bm_andnot, bm_not, bm_card, bm_positions, bm_encode, bm_or_agg, bm_and_agg, z_ranges."""
    for name, f in {"bm_or": bm_or, "bm_and": bm_and, "bm_xor": bm_xor, "bm_andnot": bm_andnot, "bm_not": bm_not, "bm_card": bm_card, "bm_positions": bm_positions, "bm_encode": bm_encode, "bm_or_agg": bm_or_agg, "bm_and_agg": bm_and_agg}.items():
        spark.udf.register(name, f)
    spark.udtf.register("z_ranges", z_ranges)
