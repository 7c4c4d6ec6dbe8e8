"""Connected components of a distributed edge list: local union-find, then large-star and small-star rounds."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitpyramid.llm.common import drop_staged, staged

#: Links that one task joins with union-find before the distributed rounds.
LINKS_IN_TASK = 1_000_000


def union_find(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes of the edges (a, b) and the smallest node of each one's component."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = at[: len(a)], at[len(a) :]
    root = np.arange(len(nodes))
    while True:
        ru, rv = root[u], root[v]
        low, high = np.minimum(ru, rv), np.maximum(ru, rv)
        if not (low < high).any():
            return nodes, nodes[root]
        np.minimum.at(root, high, low)
        while (jump := root[root]).tobytes() != root.tobytes():
            root = jump


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A task's edges become links of a node to the smallest node that they join it with."""
    held = [[c.to_numpy(zero_copy_only=False) for c in batch.columns[:2]] for batch in batches if batch.num_rows]
    if held:
        nodes, least = union_find(*(np.concatenate(c) for c in zip(*held, strict=True)))
        off = nodes != least
        yield pa.RecordBatch.from_arrays([pa.array(nodes[off]), pa.array(least[off])], names=["u", "v"])


def components(edges: DataFrame) -> DataFrame:
    """``node, component`` (the smallest reachable node) for every node of ``edges`` (two long columns).

    Loops and repeated edges don't matter; no edges give no rows. Each round is written to the shared
    folder, so a lost executor costs that round at most.
    """
    a, b = edges.columns[:2]
    links = edges.select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v")).where("u is not null and v is not null and u != v")
    links = staged(links, "links")
    tasks = links.count() // LINKS_IN_TASK + 1
    links = staged(links.coalesce(tasks).mapInArrow(_forest, "u long, v long"), "links")
    if tasks == 1:
        return _labels(links)
    state = None
    while True:
        now = links.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == state or not now[0]:
            break
        state = now
        both = links.union(links.select("v", "u"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").where("u != v").distinct()
        before, links = links, staged(small, "links")
        drop_staged(before)
    return _labels(links)


def _labels(stars: DataFrame) -> DataFrame:
    return stars.select(F.col("u").alias("node"), F.col("v").alias("component")).union(stars.select(F.col("v"), F.col("v")).distinct())
