"""Readings as a stream: closing paths, keeping flow counts up to date, windowed counts.

Every function takes or gives a streaming DataFrame; ``replay`` runs one over files that are there and returns what it wrote.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from pathcube.operators.algebra import merge_trees
from pathcube.operators.tree import BASE, flow_counts
from pathcube.sources.store import shared_dir

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, per_trigger: int = 1) -> DataFrame:
    """A stream over a folder of event files; ts becomes a TIMESTAMP, which watermarks need."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).option("pathGlobFilter", "*.parquet").parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def split_events(spark: SparkSession, sf_dir: str, files: int = 4) -> str:
    """The events table as several files, written one after another in time order, so that a replay has ordered batches."""
    path = f"{shared_dir(spark)}/events-{uuid.uuid4().hex}"
    df = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("__us", F.unix_micros(F.col("ts").cast("timestamp")))
    bounds = df.agg(F.percentile_approx("__us", F.array(*[F.lit(i / files) for i in range(1, files)]), 10_000)).first()[0] or []
    edges = [None, *bounds, None]
    for low, high in zip(edges[:-1], edges[1:], strict=True):
        part = df if low is None else df.where(F.col("__us") > low)
        part = part if high is None else part.where((F.col("__us") <= high) | (F.col("__us").isNull() if low is None else F.lit(False)))
        part.drop("__us").coalesce(1).write.mode("append").parquet(path)
    return path


def late_events(spark: SparkSession, sf_dir: str, late: str = "error") -> str:
    """Three files: the first half of time without its ``late`` rows, every row twice; the next quarter; the last quarter and those that came late.

    A batch's late rows are told by the watermark that the batch before it began with, so a batch lies between.
    """
    path = f"{shared_dir(spark)}/late-{uuid.uuid4().hex}"
    df = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("__us", F.unix_micros(F.col("ts").cast("timestamp")))
    ends = df.agg(F.min("__us"), F.max("__us")).first()
    middle, third = ((ends[0] + ends[1]) // 2, (ends[0] + 3 * ends[1]) // 4) if ends[0] is not None else (0, 0)
    first = (F.col("__us") <= middle) & (F.col("event_type") != late)
    early = df.where(first)
    early.unionByName(early).drop("__us").coalesce(1).write.mode("append").parquet(path)
    between = (F.col("__us") > middle) & (F.col("__us") <= third)
    for rows in (df.where(between), df.where(~first & ~between)):
        rows.drop("__us").coalesce(1).write.mode("append").parquet(path)
    return path


def replay(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run to the end of what is there; rows of the last complete state, or all appended ones."""
    spark = stream.sparkSession
    at = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    seen = []

    def keep(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/out/{i}")
        seen.append(i)

    query = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{at}/log").trigger(availableNow=True).start()
    query.awaitTermination()
    if not seen:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(*[f"{at}/out/{i}" for i in (seen[-1:] if mode == "complete" else sorted(set(seen)))])


def distinct_readings(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def tumbling_places(events: DataFrame, size: str = "1 day", delay: str = "1 hour") -> DataFrame:
    w = F.window("ts", size)
    return events.withWatermark("ts", delay).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(
        F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n"
    )


def sliding_places(events: DataFrame, size: str = "2 days", step: str = "1 day", delay: str = "1 hour") -> DataFrame:
    w = F.window("ts", size, step)
    return events.withWatermark("ts", delay).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(
        F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n"
    )


def tag_sessions(events: DataFrame, gap: str = "6 hours", delay: str = "1 hour") -> DataFrame:
    w = F.session_window("ts", gap)
    return events.withWatermark("ts", delay).groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(
        F.col("w.start").cast("timestamp_ntz").alias("start"), "user_id", "n"
    )


STATE = "places array<string>, firsts array<long>, last long"
CLOSED = "user_id long, start long, n_stages long, path string, dwell_us long"


def close_paths(events: DataFrame, gap_hours: int = 12, delay: str = "1 hour") -> DataFrame:
    """One row per finished path of a tag: it ends with a gap of ``gap_hours``, or when the watermark has passed one.

    Only open tags have state. Readings inside a batch are ordered by time; ones older than the watermark are late and left out.
    """
    gap = gap_hours * 3600 * 1_000_000

    def row(user, places, firsts, last):
        return {"user_id": user, "start": firsts[0], "n_stages": len(places), "path": ">".join(places), "dwell_us": last - firsts[0]}

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        out = []
        places, firsts, last = ([], [], None)
        if state.exists:
            places, firsts, last = state.get
            places, firsts = list(places), list(firsts)
        if state.hasTimedOut:
            state.remove()
            yield pd.DataFrame([row(key[0], places, firsts, last)])
            return
        rows = pd.concat(list(frames)).sort_values(["us", "event_id"])
        for us, place in zip(rows["us"].tolist(), rows["event_type"].tolist(), strict=True):
            if last is not None and us - last > gap:
                out.append(row(key[0], places, firsts, last))
                places, firsts = [], []
            if not places or places[-1] != place:
                places.append(place)
                firsts.append(us)
            last = us
        state.update((places, firsts, last))
        state.setTimeoutTimestamp(max(last // 1000 + gap // 1000, state.getCurrentWatermarkMs() + 1))
        if out:
            yield pd.DataFrame(out)

    seen = events.withWatermark("ts", delay).withColumn("us", F.unix_micros("ts"))
    return seen.groupBy("user_id").applyInPandasWithState(step, CLOSED, STATE, "append", GroupStateTimeout.EventTimeTimeout)


def closed_paths_batch(events: DataFrame, gap_hours: int = 12) -> DataFrame:
    """The same of a table: what the stream gives once every path is closed."""
    from pyspark.sql import Window

    gap = gap_hours * 3600 * 1_000_000
    order = Window.partitionBy("user_id").orderBy("us", "event_id")
    rows = events.withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    rows = rows.withColumn("new", (F.col("us") - F.lag("us").over(order) > gap).cast("int"))
    rows = rows.withColumn("part", F.sum(F.coalesce("new", F.lit(0))).over(order))
    inside = Window.partitionBy("user_id", "part").orderBy("us", "event_id")
    rows = rows.withColumn("moved", F.coalesce((F.lag("event_type").over(inside) != F.col("event_type")), F.lit(True)))
    cells = F.array_sort(F.collect_list(F.when(F.col("moved"), F.struct("us", "event_id", "event_type"))))
    got = rows.groupBy("user_id", "part").agg(cells.alias("c"), F.min("us").alias("start"), F.max("us").alias("last"))
    return got.select("user_id", "start", F.size("c").cast("long").alias("n_stages"), F.array_join(F.transform("c", lambda x: x["event_type"]), ">").alias("path"), (F.col("last") - F.col("start")).alias("dwell_us"))


class CountsUpkeep:
    """Flow counts kept by adding each batch's own counts, which is legal because they are sums.

    Every batch writes a folder named by its id, so that a repeated batch replaces itself; ``compact`` sums the folders.
    Exceptions are holistic: they are stale after a batch and are mined anew on demand.
    """

    def __init__(self, spark: SparkSession, folder: str | None = None):
        self.spark = spark
        self.folder = folder or f"{shared_dir(spark)}/upkeep-{uuid.uuid4().hex}"
        self.stale = True

    def add(self, paths: DataFrame, batch: int) -> None:
        flow_counts(paths).write.mode("overwrite").parquet(f"{self.folder}/batch={batch}")
        self.stale = True

    def current(self) -> DataFrame:
        parts = self.spark.read.option("basePath", self.folder).parquet(f"{self.folder}/batch=*")
        return merge_trees(parts.select(*BASE, "n"))

    def run(self, closed: DataFrame) -> DataFrame:
        """``closed``: a stream with ``path`` array<struct<loc,dur>> and w."""
        at = f"{self.folder}-log"
        query = closed.writeStream.foreachBatch(self.add).option("checkpointLocation", at).trigger(availableNow=True).start()
        query.awaitTermination()
        return self.current()


def with_dims(events: DataFrame, dims: DataFrame, key: str) -> DataFrame:
    """Stream-static join: the table is read anew for every batch; it may be changed between batches."""
    return events.join(dims, key, "left")


def copresence(events: DataFrame, within: str = "10 minutes", delay: str = "1 hour") -> DataFrame:
    """Stream-stream join: two users' readings at one place within an interval.

    Readings meet by equality on place and slot of time, of which the second one stands in every slot that it reaches: a pair meets once, in
    the first one's slot, and a row is compared with its slot's rows instead of all that a place has in state.
    """
    width = F.unix_micros(F.timestamp_seconds(F.lit(0)) + F.expr(f"interval {within}"))
    slot = lambda us: F.floor(us / width)
    a = events.select("user_id", "event_type", "ts", slot(F.unix_micros("ts")).alias("slot")).withWatermark("ts", delay)
    reached = F.sequence(slot(F.unix_micros("ts") - width), slot(F.unix_micros("ts") + width))
    b = events.select(F.col("user_id").alias("other"), F.col("event_type").alias("place"), F.col("ts").alias("ts2"), F.explode(reached).alias("slot2")).withWatermark("ts2", delay)
    near = (F.col("ts2") >= F.col("ts") - F.expr(f"interval {within}")) & (F.col("ts2") <= F.col("ts") + F.expr(f"interval {within}"))
    met = a.join(b, (F.col("event_type") == F.col("place")) & (F.col("slot") == F.col("slot2")) & (F.col("user_id") < F.col("other")) & near)
    return met.select("user_id", "other", "event_type", "ts", "ts2")
