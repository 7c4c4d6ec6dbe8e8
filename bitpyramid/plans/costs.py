"""Cost models of plans: bytes read and bytes combined, buffered or incremental."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitpyramid.operators.build import Pyramid
from bitpyramid.operators.execute import lru_replay, trace, working_bytes


def operation_cost(nodes: DataFrame, p: Pyramid) -> DataFrame:
    """``io_bytes, cpu_bytes`` of one operation on the given nodes: distinct blocks that hold them; their own sizes."""
    own = nodes.select("level", "prefix").join(p.whole_blocks(), ["level", "prefix"])
    read = own.select("level", "block_id", "bytes").distinct().agg(F.coalesce(F.sum("bytes"), F.lit(0)).alias("io_bytes"))
    return read.join(own.agg(F.coalesce(F.sum("size"), F.lit(0)).alias("cpu_bytes")))


def plan_costs(rows: DataFrame, p: Pyramid) -> DataFrame:
    """One row: ``operations, io_blocks, io_bytes, cpu_bytes, mem_bytes`` of a workload's plan, everything read once.

    ``io_bytes``: distinct blocks of all operating nodes; ``cpu_bytes``: operand sizes over all queries;
    ``mem_bytes``: sizes of the distinct operating nodes. All are of whole bitmaps, however many segments store them.
    """
    used = rows.join(p.whole_blocks(), ["level", "prefix"])
    blocks = used.select("level", "block_id", "bytes").distinct().agg(F.count("*").alias("io_blocks"), F.coalesce(F.sum("bytes"), F.lit(0)).alias("io_bytes"))
    cpu = used.agg(F.count("*").alias("operations"), F.coalesce(F.sum("size"), F.lit(0)).alias("cpu_bytes"))
    memory = used.select("level", "prefix", "size").distinct().agg(F.coalesce(F.sum("size"), F.lit(0)).alias("mem_bytes"))
    return blocks.join(cpu).join(memory).select("operations", "io_blocks", "io_bytes", "cpu_bytes", "mem_bytes")  # one row each


def time_buffered(rows: DataFrame, p: Pyramid, alpha_io: float = 1.0, alpha_cpu: float = 1.0) -> float:
    c = plan_costs(rows, p).first()
    return alpha_io * c.io_bytes + alpha_cpu * c.cpu_bytes


def time_incremental(rows: DataFrame, p: Pyramid, buffer_bytes: int, alpha_io: float = 1.0, alpha_cpu: float = 1.0) -> float:
    """As buffered, but blocks that the buffer lost are read again."""
    misses = lru_replay(trace(rows, p, whole=True), [buffer_bytes]).first()
    return alpha_io * (misses.miss_bytes if misses else 0) + alpha_cpu * plan_costs(rows, p).first().cpu_bytes


def memory_incremental(results: DataFrame, accesses: DataFrame, buffer_bytes: int) -> int:
    """Bytes of all results and of the largest working set of blocks, as far as the buffer holds it."""
    return int(results.agg(F.coalesce(F.sum(F.octet_length("bitmap")), F.lit(0))).first()[0]) + min(buffer_bytes, working_bytes(accesses))


def calibrate(samples: list[tuple[float, float, float]]) -> tuple[float, float]:
    """alpha_io and alpha_cpu in seconds a byte by least squares over (io_bytes, cpu_bytes, seconds)."""
    import numpy as np

    a = np.array([s[:2] for s in samples], float)
    io, cpu = np.linalg.lstsq(a, np.array([s[2] for s in samples]), rcond=None)[0]
    return float(io), float(cpu)
