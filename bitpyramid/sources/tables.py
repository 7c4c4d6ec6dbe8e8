"""Reading the given tables as point sets, and where written tables go."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitpyramid.functions.curve import z_key
from bitpyramid.functions.grid import POINT_SETS, PointSet, snap


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def read_points(spark: SparkSession, path: str, fmt: str, schema: str, **options: str) -> DataFrame:
    """Points or workloads from CSV, JSON, ORC or Parquet files, with the schema given rather than inferred."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def cells(spark: SparkSession, sf_dir: str, name: str, h: int) -> DataFrame:
    """``px, py, z`` and the key columns of a point set; only the columns that these need are read."""
    s = POINT_SETS[name]
    snapped = snap(read(spark, sf_dir, s.table), s.grid(h))
    return snapped.select(*s.key, "px", "py").withColumn("z", z_key("px", "py"))


def point_set(name: str) -> PointSet:
    if name not in POINT_SETS:
        raise ValueError(f"unknown point set {name!r}; known: {', '.join(POINT_SETS)}")
    return POINT_SETS[name]


def shared_dir(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``; in local mode without one, a temporary folder."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    path = tempfile.mkdtemp(prefix="bitpyramid-")
    spark.conf.set("spark.checkpoint.dir", path)
    return path


_WRITTEN: list[tuple[SparkSession, str]] = []


def folder(spark: SparkSession, path: str):  # noqa: ANN201
    """A path and its file system, by Spark's own readers."""
    found = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return found, found.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


@atexit.register
def _cleanup() -> None:
    """Tables last as long as the session; what a dead session leaves is the folder's owner's."""
    for spark, path in _WRITTEN:
        try:
            found, files = folder(spark, path)
            files.delete(found, True)
        except Exception:  # noqa: BLE001 - the session may be gone
            return


def written(df: DataFrame, tag: str, *partition_by: str) -> DataFrame:
    """``df`` after a trip through Parquet in the shared folder: stable, and safe from lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    _WRITTEN.append((spark, path))
    df.write.partitionBy(*partition_by).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def stored_bytes(df: DataFrame) -> int:
    """Bytes of the files behind a written table."""
    total = 0
    for f in df.inputFiles():
        found, files = folder(df.sparkSession, f)
        total += files.getFileStatus(found).getLen()
    return total


def numbered(df: DataFrame, *order: str) -> DataFrame:
    """Add ``number``, the 0-based rank by the given columns, without a single-task sort.

    Rows are dealt by ranges of the order and written; the number is the rank in its range plus the rows of
    the ranges before. Ties of all columns get distinct numbers in any order.
    """
    from pyspark.sql import Window

    part = F.spark_partition_id()
    dealt = written(df.repartitionByRange(*[F.col(c) for c in order]).withColumn("_part", part), "ranges")
    sizes = sorted((r._part, r["count"]) for r in dealt.groupBy("_part").count().collect())  # one row a partition
    before, total = [], 0
    for p, n in sizes:
        before.append((p, total))
        total += n
    offsets = F.broadcast(df.sparkSession.createDataFrame(before or [(0, 0)], "_part int, _before long"))
    rank = F.row_number().over(Window.partitionBy("_part").orderBy(*order)) - 1
    return dealt.withColumn("_rank", rank).join(offsets, "_part").withColumn("number", F.col("_before") + F.col("_rank")).drop("_part", "_rank", "_before")
