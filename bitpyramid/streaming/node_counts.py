"""Event-time counts per node with Structured Streaming, and indexing batch by batch.

A stream reads the files of ``events``; tests and registered queries run it until the input is used up.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitpyramid.functions.curve import z_key
from bitpyramid.functions.grid import POINT_SETS, snap
from bitpyramid.oracles import late_drop, pts, range_count, w
from bitpyramid.plans.workload import workload
from bitpyramid.sources.tables import read, shared_dir

H, LEVEL = 6, 3


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a stream with their node; files are taken as they are."""
    schema = read(spark, sf_dir, "events").schema
    raw = spark.readStream.schema(schema).parquet(f"{sf_dir}/events.parquet*")
    snapped = snap(raw, POINT_SETS["events"].grid(H)).withColumn("z", z_key("px", "py"))
    return snapped.withColumn("node", F.shiftright("z", 2 * (H - LEVEL))).withColumn("at", F.col("ts").cast("timestamp"))


def finished(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """Run a stream over all that is there, and return what it has written: files, in complete mode those of the last batch."""
    spark = stream.sparkSession
    where = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    batches = []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(f"{where}/out")
        batches.append(number)

    stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{where}/log").trigger(availableNow=True).start().awaitTermination()
    if not batches:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(f"{where}/out")


def appended(stream: DataFrame) -> DataFrame:
    """The same for large outputs: files, in append mode."""
    spark = stream.sparkSession
    where = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    stream.writeStream.outputMode("append").format("parquet").option("path", f"{where}/out").option("checkpointLocation", f"{where}/log").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{where}/out")


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = events(spark, sf_dir).withWatermark("at", "1 hour").groupBy(F.window("at", "1 day").alias("w"), "node").agg(F.count("*").alias("n"))
    return finished(counts).select(F.to_date("w.start").alias("day"), "node", "n")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = events(spark, sf_dir).withWatermark("at", "1 hour").groupBy(F.window("at", "2 days", "1 day").alias("w"), "node").agg(F.count("*").alias("n"))
    return finished(counts).select(F.to_date("w.start").alias("day"), "node", "n")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = events(spark, sf_dir).withWatermark("at", "1 hour").groupBy(F.session_window("at", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return finished(counts).select("user_id", F.unix_micros("w.start").alias("start_us"), "n")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    once = events(spark, sf_dir).withWatermark("at", "31 days").dropDuplicatesWithinWatermark(["event_id"])
    return appended(once.select("event_id", "node"))


def running_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals per node kept as state between batches."""

    def add(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:  # noqa: ANN001
        total = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((total,))
        yield pd.DataFrame({"node": [key[0]], "n": [total]})

    rows = events(spark, sf_dir).select("node").groupBy("node").applyInPandasWithState(add, "node long, n long", "n long", "update", "NoTimeout")
    return finished(rows, "update").groupBy("node").agg(F.max("n").alias("n"))


def with_workload(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stream against a fixed workload: counts per query and day."""
    q = F.broadcast(workload(spark, 20, 0.25, H))  # 20 queries
    hit = events(spark, sf_dir).join(q, F.col("px").between(F.col("x0"), F.col("x1")) & F.col("py").between(F.col("y0"), F.col("y1")))
    return finished(hit.groupBy("qid", F.to_date("at").alias("day")).agg(F.count("*").alias("cnt")))


def late_dropped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of even ids come first; of the others those go that are late: their day ended before the watermark of the first.

    A batch judges lateness by the watermark that the batch before began with, so one without points stands in between.
    """
    where = f"{shared_dir(spark)}/late-{uuid.uuid4().hex}"
    rows = read(spark, sf_dir, "events")
    between = rows.limit(1).withColumn("value", F.lit(None).cast("double"))
    for batch in (rows.where("event_id % 2 = 0"), between, rows.where("event_id % 2 = 1")):
        batch.coalesce(1).write.mode("append").parquet(f"{where}/in")
    raw = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{where}/in")
    snapped = snap(raw, POINT_SETS["events"].grid(H)).withColumn("z", z_key("px", "py"))
    nodes = snapped.withColumn("node", F.shiftright("z", 2 * (H - LEVEL))).withColumn("at", F.col("ts").cast("timestamp"))
    counts = nodes.withWatermark("at", "1 hour").groupBy(F.window("at", "1 day").alias("w"), "node").agg(F.count("*").alias("n"))
    return finished(counts, "update").groupBy(F.to_date("w.start").alias("day"), "node").agg(F.max("n").alias("n"))


def indexed_batches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each micro-batch is appended to a stored index as segments of its own; range counts over all of them."""
    from bitpyramid.operators.build import build
    from bitpyramid.operators.execute import range_count as counted
    from bitpyramid.sources import store

    where = f"{shared_dir(spark)}/index-{uuid.uuid4().hex}"

    def index(batch: DataFrame, number: int) -> None:
        points = batch.select("event_id", "px", "py", "z")
        if store.exists(spark, f"{where}/index"):
            store.append(spark, f"{where}/index", points, ("event_id",))
        else:
            store.save(build(points, H, order="z", key=("event_id",)), f"{where}/index")

    events(spark, sf_dir).writeStream.foreachBatch(index).option("checkpointLocation", f"{where}/log").trigger(availableNow=True).start().awaitTermination()
    q = workload(spark, 100, 0.05, H)
    if not store.exists(spark, f"{where}/index"):
        return q.select("qid", F.lit(0).cast("long").alias("cnt"))
    return counted(q, store.load(spark, f"{where}/index"))


_NODE = f"z >> {2 * (H - LEVEL)}"
_BASE = f"with {pts('events', H, 'ts', 'user_id')}"
QUERIES: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {
    "stream_tumbling_nodes": (tumbling, f"{_BASE} select cast(ts as date) as day, {_NODE} as node, count(*) as n from pts group by 1, 2"),
    "stream_sliding_nodes": (sliding, f"{_BASE}, d as (select cast(ts as date) as day, {_NODE} as node from pts), b as (select day, node from d union all select cast(day - 1 as date), node from d) select day, node, count(*) as n from b group by 1, 2"),
    "stream_session_users": (sessions, f"{_BASE}, g as (select user_id, epoch_us(ts) as us, (epoch_us(ts) - coalesce(lag(epoch_us(ts)) over (partition by user_id order by ts), -99999999999) >= 21600000000)::int as f from pts), s as (select *, sum(f) over (partition by user_id order by us) as k from g) select user_id, min(us) as start_us, count(*) as n from s group by user_id, k"),
    "stream_late_drop": (late_dropped, late_drop(H, LEVEL, "interval 1 hour")),
    "stream_dedup": (deduplicated, f"{_BASE} select distinct event_id, {_NODE} as node from pts"),
    "stream_running_node_totals": (running_totals, f"{_BASE} select {_NODE} as node, count(*) as n from pts group by 1"),
    "stream_static_workload": (with_workload, f"{_BASE}, {w(H, 20, 0.25)} select qid, cast(ts as date) as day, count(*) as cnt from w join pts on px between x0 and x1 and py between y0 and y1 group by 1, 2"),
    "stream_index_append": (indexed_batches, range_count("events", H, 100, 0.05)),
}
