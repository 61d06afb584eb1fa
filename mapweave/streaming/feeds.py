"""Live feeds of readings: hourly cells, running bands in state, and upkeep of a tree by micro-batches."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mapweave.store import shared_dir, ship_package


def event_stream(spark: SparkSession, sf_dir: str, watermark: str = "1 hour") -> DataFrame:
    """The events as a stream. Event time is a timestamp in UTC: watermarks aren't allowed on zone-less timestamps."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).parquet(f"{sf_dir}/events.parquet*")
    k = F.get_json_object("props", "$.k").try_cast("int").alias("k")
    return raw.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", k).withWatermark("ts", watermark)


def hourly_cells(events: DataFrame, side: int = 5) -> DataFrame:
    """Count and mean per cell and hour."""
    cell = F.floor(F.col("k") / side).alias("cell")
    return events.groupBy(F.window("ts", "1 hour"), cell).agg(F.count(F.lit(1)).alias("n"), F.avg("value").alias("mean"))


def replay(spark: SparkSession, sf_dir: str, make: Callable[[DataFrame], DataFrame], mode: str) -> DataFrame:
    """Runs a query over all that the source holds and returns what it wrote. Each batch writes a folder of its own
    number, so a repeated batch replaces itself; in complete mode the last one holds the result."""
    base = f"{shared_dir(spark)}/mapweave/stream-{uuid.uuid4().hex}"
    done: list[int] = []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/{number}")
        done.append(number)

    query = make(event_stream(spark, sf_dir)).writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(write).start()
    query.awaitTermination()
    numbers = sorted(set(done))
    return spark.read.parquet(*[f"{base}/out/{n}" for n in (numbers[-1:] if mode == "complete" else numbers)])


def running_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user_id, n, up, lo after the last reading, from state that every batch updates."""
    ship_package(spark)

    def step(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, up, lo = state.get if state.exists else (0, float("-inf"), float("inf"))
        for f in frames:
            n, up, lo = n + len(f), max(up, float(f["value"].max())), min(lo, float(f["value"].min()))
        state.update((n, up, lo))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "up": [up], "lo": [lo]})

    def make(events: DataFrame) -> DataFrame:
        return events.select("user_id", "value").groupBy("user_id").applyInPandasWithState(step, "user_id bigint, n bigint, up double, lo double", "n bigint, up double, lo double", "update", "NoTimeout")

    rows = replay(spark, sf_dir, make, "update")
    # later batches have seen more readings
    return rows.groupBy("user_id").agg(F.max_by(F.struct("n", "up", "lo"), "n").alias("s")).select("user_id", "s.*")


def late_hours(spark: SparkSession, sf_dir: str, mode: str, watermark: str = "1 hour") -> DataFrame:
    """hour, n of readings of which every odd one comes a batch after all even ones: those of hours that the watermark
    has passed are late and don't count. ``mode`` append gives each hour once, when the watermark passes it; update gives
    every change, of which the last is kept."""
    base = f"{shared_dir(spark)}/mapweave/late-{uuid.uuid4().hex}"
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    done: list[int] = []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/{number}")
        done.append(number)

    for half in (0, 1):
        events.filter(F.pmod("event_id", F.lit(2)) == half).coalesce(1).write.mode("append").parquet(f"{base}/in/{half}")
        feed = spark.readStream.schema(events.schema).parquet(f"{base}/in/*").withWatermark("ts", watermark)
        made = feed.groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("hour"), "n")
        made.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(write).start().awaitTermination()
    rows = spark.read.parquet(*[f"{base}/out/{n}" for n in sorted(set(done))])
    return rows.groupBy("hour").agg(F.max("n").alias("n"))


def newest_tree(spark: SparkSession, folder: str):
    """(number of the last batch, tree) as ``keep_tree`` stored them, or None."""
    from mapweave.operators.tree import load

    path = spark._jvm.org.apache.hadoop.fs.Path
    files = path(folder).getFileSystem(spark._jsc.hadoopConfiguration())
    if not files.exists(path(folder)):
        return None
    # the folder of the parameters is written last, so a tree that has it is whole
    numbers = [int(f.getPath().getName()) for f in files.listStatus(path(folder)) if files.exists(path(f"{folder}/{f.getPath().getName()}/meta/_SUCCESS"))]
    return (max(numbers), load(spark, f"{folder}/{max(numbers)}")) if numbers else None


def keep_tree(spark: SparkSession, tree, source: DataFrame, checkpoint: str, on_tree: Callable) -> object:
    """Inserts each micro-batch of geolocated series into a tree; ``on_tree(tree, batch_number)`` gets every new state, for
    instance to answer the views of open maps anew. The tree is stored beside the checkpoint under its batch's number, two
    of them at a time: after a restart the stored tree goes on, whatever ``tree`` says, and a batch that comes again is
    recognised by its number and skipped."""
    from mapweave.operators import maintain

    folder = f"{checkpoint.rstrip('/')}-trees"
    path = spark._jvm.org.apache.hadoop.fs.Path
    files = path(folder).getFileSystem(spark._jsc.hadoopConfiguration())
    last, kept = newest_tree(spark, folder) or (-1, tree)
    state = {"tree": kept, "last": last}

    def take(batch: DataFrame, number: int) -> None:
        if number <= state["last"] or not batch.limit(1).count():
            return
        maintain.insert(state["tree"], batch).save(f"{folder}/{number}")
        before, (state["last"], state["tree"]) = state["last"], newest_tree(spark, folder)
        for f in list(files.listStatus(path(folder))):
            if int(f.getPath().getName()) < before:
                files.delete(f.getPath(), True)
        on_tree(state["tree"], number)

    query = source.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(take).start()
    query.awaitTermination()
    return state["tree"]
