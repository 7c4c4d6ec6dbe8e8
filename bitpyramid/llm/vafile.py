"""Exact top-k inner products with a vector-approximation file.

The file keeps one byte per component: the number of the cell, of equal width within the component's range, that
its value lies in. A scan of the file alone bounds each query's score with every vector. The k-th greatest lower
bound over all blocks rules out most vectors; the others are read exactly in the order of their upper bounds, the
first few of each query first, and then only those that could still be among its k best.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from bitpyramid.llm.common import staged

#: Rows of a block of the file, and of a block of queries; blocks of queries that a task holds at once, about.
VECTORS_IN_BLOCK, QUERIES_IN_BLOCK, QUERY_BLOCKS = 4096, 256, 16
#: Cells of a component's range.
CELLS = 64
#: Exact vectors, as a multiple of k, that each query reads before it looks at its bounds again.
FIRST_READS = 2


class Grid:
    """Cells of vectors of one length: the least value of each component, and the width of its cells."""

    def __init__(self, low: np.ndarray, high: np.ndarray):
        self.low, self.width = low, np.maximum(1, -(-(high - low + 1) // CELLS))

    def cells(self, vectors: np.ndarray) -> np.ndarray:
        return ((vectors - self.low) // self.width).astype(np.uint8)

    def sums(self, cells: np.ndarray, queries: np.ndarray) -> np.ndarray:
        """Score of each query with the least corner of each vector's cell."""
        return (queries * self.width) @ cells.T.astype(np.float64) + (queries @ self.low)[:, None]

    def slack(self, queries: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """What to add to a sum at least and at most, the same for every vector."""
        rest = self.width - 1
        # Sums are doubles: beyond 2^53 they are rounded, by less than this.
        error = 1e-12 * (np.abs(queries) @ (np.abs(self.low) + CELLS * self.width))
        error = np.where(error < 0.01, 0.0, error)
        return np.minimum(queries, 0) @ rest - error, np.maximum(queries, 0) @ rest + error


def grids(vectors: DataFrame) -> dict[int, Grid]:
    """A grid for each length of vectors, from the ranges of all of them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for _, rows in _by_length(batches):
            low, high = held.get(rows.shape[1], (rows[0], rows[0]))
            held[rows.shape[1]] = np.minimum(low, rows.min(axis=0)), np.maximum(high, rows.max(axis=0))
        for low, high in held.values():
            n = len(low)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(n, n), pa.int64()), pa.array(np.arange(n)), pa.array(low), pa.array(high)], names=["dims", "i", "low", "high"])

    found: dict[int, list] = {}
    for r in vectors.mapInArrow(run, "dims long, i long, low long, high long").groupBy("dims", "i").agg(F.min("low").alias("low"), F.max("high").alias("high")).orderBy("dims", "i").collect():  # a row a component
        found.setdefault(r.dims, []).append((r.low, r.high))
    return {n: Grid(*np.array(rows, np.int64).T) for n, rows in found.items()}


def _by_length(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Ids and vectors as matrices, of one length each, from ``vec_id, v``."""
    for batch in batches:
        if not batch.num_rows:
            continue
        ids, v = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1)
        size = np.diff(v.offsets.to_numpy())
        flat = v.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
        begin = np.cumsum(size) - size
        for n in np.unique(size).tolist():
            at = np.flatnonzero(size == n)
            yield ids[at], flat[begin[at][:, None] + np.arange(n)]


def _blocks(of: DataFrame, rows_in_block: int, code) -> DataFrame:  # noqa: ANN001
    """``dims, ids, payload``: blocks of vectors of one length, coded."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, rows in _by_length(batches):
            for at in range(0, len(ids), rows_in_block):
                part = slice(at, at + rows_in_block)
                yield pa.RecordBatch.from_arrays([pa.array([rows.shape[1]]), pa.array([ids[part].tobytes()], pa.binary()), pa.array([code(rows[part]).tobytes()], pa.binary())], names=["dims", "ids", "payload"])

    return of.select("vec_id", "v").mapInArrow(run, "dims long, ids binary, payload binary")


def integer_vectors(table: DataFrame, vec_id: str = "vec_id", embedding: str = "embedding", scale: int = 64) -> DataFrame:
    """``vec_id, v``: components become floor(scale * x). Vectors that are null, empty, or hold a null or non-finite component go."""
    x = F.transform(F.col(embedding), lambda e: e.cast("double"))
    whole = F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < float("inf")))
    return table.where(F.col(vec_id).isNotNull() & F.col(embedding).isNotNull()).where(whole & (F.size(embedding) > 0)).select(
        F.col(vec_id).alias("vec_id"), F.transform(x, lambda e: F.floor(e * scale)).alias("v")
    )


def _meet(file: DataFrame, asked: DataFrame, work: Callable, schema: str) -> DataFrame:
    """Each block of the file with each block of queries; a task holds a block of the file and a few of queries."""
    parts, groups = max(1, file.count()), -(-asked.count() // QUERY_BLOCKS) or 1
    own = file.withColumn("part", F.pmod(F.xxhash64("ids"), F.lit(parts))).withColumn("crew", F.explode(F.sequence(F.lit(0), F.lit(groups - 1))))
    other = asked.withColumn("crew", F.pmod(F.xxhash64("asked"), F.lit(groups)).cast("int")).withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(parts - 1).cast("long"))))
    types = to_arrow_schema(file.sparkSession.createDataFrame([], schema).schema)

    def run(blocks: pa.Table, queries: pa.Table) -> pa.Table:
        made = [pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, types, strict=True)], schema=types) for columns in work(_scanned(blocks, queries))]
        return pa.Table.from_batches(made, types)

    return own.groupBy("part", "crew").cogroup(other.groupBy("part", "crew")).applyInArrow(run, schema)


def _scanned(blocks: pa.Table, queries: pa.Table) -> Iterator[tuple]:
    """For each meeting of vectors of one length: ids of both, the queries, their thresholds if any, and the cells."""
    for row in blocks.to_pylist():
        n = row["dims"]
        ids, cells = np.frombuffer(row["ids"], np.int64), np.frombuffer(row["payload"], np.uint8).reshape(-1, n)
        for q in queries.to_pylist():
            if q["dims"] == n:
                least = np.frombuffer(q["least"], np.float64) if "least" in q else None
                yield np.frombuffer(q["asked"], np.int64), np.frombuffer(q["queries"], np.int64).reshape(-1, n), least, ids, cells


def top_k(vectors: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """``query_id, rank, vec_id, score`` with the k greatest integer inner products of each query, ties to smaller ids.

    Both frames are ``vec_id, v``. Rows with the query's own id are no candidates; vectors of another length than
    the query are none either. Candidates that share an id count each. Queries that share an id are one query with
    several vectors, whose scores are ranked together; equal ones count once.
    """
    exact = staged(vectors.select("vec_id", "v"), "vectors")
    asked = staged(queries.select("vec_id", "v").dropDuplicates(["vec_id", "v"]), "queries")
    grid = grids(exact)
    file = staged(_blocks(exact, VECTORS_IN_BLOCK, lambda rows: grid[rows.shape[1]].cells(rows)), "cells")
    blocks_of = _blocks(asked, QUERIES_IN_BLOCK, lambda rows: rows)
    asked_blocks = staged(blocks_of.where(F.col("dims").isin(list(grid))).select("dims", F.col("ids").alias("asked"), F.col("payload").alias("queries")), "asked")

    def lower(met: Iterator[tuple]) -> Iterator[tuple]:
        """The k greatest lower bounds that each query finds in a block."""
        for asked, rows, _, ids, cells in met:
            own = grid[rows.shape[1]]
            least = np.where(asked[:, None] == ids[None, :], -np.inf, own.sums(cells, rows) + own.slack(rows)[0][:, None])
            best = -np.partition(-least, min(k, len(ids)) - 1, axis=1)[:, :k]
            there = np.isfinite(best)
            yield np.repeat(asked, there.sum(axis=1)), best[there]

    bounds = _meet(file, asked_blocks, lower, "query_id long, least double")
    ordered = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("least")))
    kth = staged(bounds.withColumn("n", ordered).where(F.col("n") == k).select("query_id", F.col("least")), "thresholds")

    def upper(met: Iterator[tuple]) -> Iterator[tuple]:
        """Vectors whose upper bound reaches the query's threshold."""
        for asked, rows, least, ids, cells in met:
            own = grid[rows.shape[1]]
            most = own.sums(cells, rows) + own.slack(rows)[1][:, None]
            i, j = np.nonzero((most >= least[:, None]) & (asked[:, None] != ids[None, :]))
            yield np.full(len(i), rows.shape[1]), asked[i], ids[j], most[i, j]

    def with_thresholds(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for n in np.unique(batch.column("dims").to_numpy()).tolist():
                own = [r for r in batch.to_pylist() if r["dims"] == n]
                for at in range(0, len(own), QUERIES_IN_BLOCK):
                    part = own[at : at + QUERIES_IN_BLOCK]
                    columns = [np.array([r["vec_id"] for r in part], np.int64).tobytes(), np.array([r["v"] for r in part], np.int64).tobytes(), np.array([r["least"] for r in part]).tobytes()]
                    yield pa.RecordBatch.from_arrays([pa.array([n]), *(pa.array([c], pa.binary()) for c in columns)], names=["dims", "asked", "queries", "least"])

    # A query that found fewer than k vectors has no threshold: all of them are its result.
    known = asked.withColumn("dims", F.size("v").cast("long")).where(F.col("dims").isin(list(grid))).join(kth.withColumnRenamed("query_id", "vec_id"), "vec_id", "left").select("dims", "vec_id", "v", F.coalesce("least", F.lit(float("-inf"))).alias("least"))
    judged = staged(known.mapInArrow(with_thresholds, "dims long, asked binary, queries binary, least binary"), "judged")
    left = _meet(file, judged, upper, "dims long, query_id long, vec_id long, most double").groupBy("dims", "query_id", "vec_id").agg(F.max("most").alias("most"))
    turn = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("most"), "vec_id"))
    left = staged(left.withColumn("turn", turn), "left")
    first = staged(_read(left.where(F.col("turn") <= FIRST_READS * k), exact, asked), "first")
    sure = first.withColumn("n", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score")))).where(F.col("n") == k).select("query_id", F.col("score").alias("sure"))
    rest = left.where(F.col("turn") > FIRST_READS * k).join(sure, "query_id", "left").where("sure is null or most >= sure").drop("sure")
    found = first.unionByName(_read(rest, exact, asked))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _read(pairs: DataFrame, exact: DataFrame, asked: DataFrame) -> DataFrame:
    """``query_id, vec_id, score`` of the pairs, from the exact vectors: a row for each row of vectors and of queries with these ids."""
    q = asked.select(F.col("vec_id").alias("query_id"), F.col("v").alias("q"))
    both = pairs.select("dims", "query_id", "vec_id").distinct().join(exact, "vec_id").join(q, "query_id").where((F.size("v") == F.col("dims")) & (F.size("q") == F.col("dims")))
    return both.select("query_id", "vec_id", F.aggregate(F.zip_with("v", "q", lambda a, b: a * b), F.lit(0).cast("long"), lambda a, x: a + x).alias("score"))


def top_k_of_every(table: DataFrame, every: int = 20, k: int = 20) -> DataFrame:
    """Queries: rows whose id is divisible by ``every``; candidates: all rows but the query's own."""
    vectors = integer_vectors(table)
    return top_k(vectors, vectors.where(F.col("vec_id") % every == 0), k)


SQL = """
with v as (
  select vec_id, list_transform(embedding, lambda x: cast(floor(64 * cast(x as double)) as bigint)) as q
  from embeddings
  where vec_id is not null and embedding is not null and len(embedding) > 0
    and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0
), pairs as (
  select a.vec_id as query_id, b.vec_id as vec_id, cast(list_sum(list_transform(list_zip(a.q, b.q), lambda z: z[1] * z[2])) as bigint) as score
  from v a join v b on a.vec_id <> b.vec_id and len(a.q) = len(b.q) where a.vec_id % 20 = 0
), ranked as (
  select *, cast(row_number() over (partition by query_id order by score desc, vec_id) as int) as rank from pairs
)
select query_id, rank, vec_id, score from ranked where rank <= 20
"""
