"""Shared helpers: tables in the shared folder, Arrow batches, small text utilities."""

from __future__ import annotations

import atexit
import ctypes
import gc
import time
import uuid
from collections.abc import Callable, Collection, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitpyramid.sources.tables import shared_dir

#: Bytes of texts that a function of ``map_rows`` gets at once.
BYTES_AT_ONCE = 4 << 20
_STAGED: list[tuple[SparkSession, str]] = []


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def _cleanup() -> None:
    for spark, path in _STAGED:
        try:
            _delete(spark, path)
        except Exception:  # noqa: BLE001 - the session may be gone; files then stay for the owner of the folder
            return


def staged(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` as Parquet to the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/bitpyramid-{tag}-{uuid.uuid4().hex}"
    _STAGED.append((spark, path))
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_staged(df: DataFrame) -> None:
    """Delete the files behind a frame that ``staged`` returned."""
    spark = df.sparkSession
    for path in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        for entry in [x for x in _STAGED if path.endswith(x[1].split(":", 1)[-1].lstrip("/"))]:
            _delete(spark, entry[1])
            _STAGED.remove(entry)


def drop_shuffles(spark: SparkSession) -> None:
    """Let Spark delete the files of shuffles that no frame refers to any more."""
    spark.range(1).count()  # the last query stays referenced until another has run
    gc.collect()
    time.sleep(2)  # py4j hands dead references over once a second
    spark.sparkContext._jvm.java.lang.System.gc()


def parts_of(batch: pa.RecordBatch, sized: Collection[str]) -> Iterator[pa.RecordBatch]:
    """The batch in slices whose ``sized`` columns hold about ``BYTES_AT_ONCE`` at most; a longer row is a slice alone."""
    sizes = np.zeros(batch.num_rows, np.int64)
    for n in sized:
        if n in batch.schema.names:
            sizes += pc.fill_null(pc.binary_length(batch.column(n)), 0).to_numpy(zero_copy_only=False)
    cell = np.cumsum(sizes) // BYTES_AT_ONCE
    cuts = np.flatnonzero(cell[1:] != cell[:-1]) + 1
    for s, e in zip([0, *cuts.tolist()], [*cuts.tolist(), batch.num_rows], strict=True):
        yield batch.slice(s, e - s)


def release() -> None:
    """Give memory that a task has let go of back to the system: workers are reused, by other stages too."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        return


def map_rows(df: DataFrame, make: Callable[[], Callable[[dict], pa.RecordBatch | dict]], schema: str, sized: Collection[str] = ("text",)) -> DataFrame:
    """``mapInArrow`` with a function built once per task; it maps a dict of columns to a dict of columns.

    It gets slices of bounded size, by the bytes of the ``sized`` columns.
    """
    fields = df.sparkSession.createDataFrame([], schema).schema
    arrow = _arrow_schema(fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for whole in batches:
            for batch in parts_of(whole, sized) if whole.num_rows else ():
                got = work({n: batch.column(i) for i, n in enumerate(batch.schema.names)})
                yield pa.RecordBatch.from_arrays([pa.array(got[f.name], type=f.type) if not isinstance(got[f.name], pa.Array) else got[f.name].cast(f.type) for f in arrow], schema=arrow)
                del got
        del work
        release()

    return df.mapInArrow(run, schema)


def _arrow_schema(fields) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(fields)


def texts_of(column: pa.Array) -> list[str]:
    """Python strings; a null text counts as empty."""
    return [t or "" for t in column.to_pylist()]


def text_hash_of(text: str):
    """64 bits that stand for a text; a null text counts as empty."""
    return F.xxhash64(F.coalesce(F.col(text), F.lit("")))


def free_names(df: DataFrame, *wanted: str) -> list[str]:
    """Names like the wanted ones that no column of ``df`` has, in any case of letters."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in wanted:
        while (name := f"_{name}").lower() in taken:
            pass
        taken.add(name)
        out.append(name)
    return out


def doc_bucket(doc_id: str, mod: int):
    """``crc32(doc_id as text) mod n``, null where the id is null."""
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % mod


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")
