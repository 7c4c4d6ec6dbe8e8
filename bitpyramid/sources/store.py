"""Keeping a pyramid: tables under one path, appended to segment by segment, compacted when there are many."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitpyramid.operators.build import Pyramid, build
from bitpyramid.sources.tables import folder

_TABLES = ("points", "nodes", "catalog", "blocks", "payload")


def _write(p: Pyramid, path: str, mode: str) -> None:
    p.points.write.mode(mode).parquet(f"{path}/points")
    for name in _TABLES[1:]:
        # Sorted within files, so that a read of few nodes skips row groups; a level is a folder.
        getattr(p, name).repartition("level", "seg").sortWithinPartitions("level", "z_lo" if name == "payload" else "prefix").write.mode(mode).partitionBy("level").parquet(f"{path}/{name}")


def save(p: Pyramid, path: str) -> None:
    _write(p, path, "overwrite")
    spark = p.points.sparkSession
    spark.createDataFrame([(p.h, p.order, p.target, p.split, p.seg_bits)], "h int, ord string, target int, split int, seg_bits int").coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")


def load(spark: SparkSession, path: str) -> Pyramid:
    meta = spark.read.parquet(f"{path}/meta").first()
    return Pyramid(meta.h, meta.ord, meta.target, *(spark.read.parquet(f"{path}/{name}") for name in _TABLES), split=meta.split, seg_bits=meta.seg_bits)


def exists(spark: SparkSession, path: str) -> bool:
    meta, files = folder(spark, f"{path}/meta")
    return files.exists(meta)


def append(spark: SparkSession, path: str, points: DataFrame, key: tuple[str, ...]) -> Pyramid:
    """Index new points as segments after those that are there; nothing old is rewritten. ``points`` have the stored columns."""
    old = load(spark, path)
    last = old.points.agg(F.coalesce(F.max("seg"), F.lit(-1)).alias("n")).first().n
    new = build(points, old.h, order=old.order, target=old.target, seg_bits=old.seg_bits, key=key, split=old.split)
    moved = [df.withColumn("seg", (F.col("seg") + last + 1).cast("int")) for df in (new.points, new.nodes, new.catalog, new.blocks, new.payload)]
    _write(Pyramid(old.h, old.order, old.target, *moved, split=old.split, seg_bits=old.seg_bits), path, "append")
    return load(spark, path)


def compact(spark: SparkSession, path: str, to: str, key: tuple[str, ...]) -> Pyramid:
    """One fresh index of all points, written to another path."""
    old = load(spark, path)
    save(build(old.points.drop("seg", "ord", "pid"), old.h, order=old.order, target=old.target, seg_bits=old.seg_bits, key=key, split=old.split), to)
    return load(spark, to)
