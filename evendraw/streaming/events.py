"""Streams of edges and events: windows of degrees, incremental statistics, a stateful
reservoir, and samples of a stream joined with tables."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.keep import Scratch
from ..plans.model import JoinQuery, JoinTree

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, name: str = "events.parquet", files: int | None = 1) -> DataFrame:
    """The events file, or files that arrive in a folder, so many at once, as a stream; ts
    becomes a timestamp, as watermarks need one."""
    reader = spark.readStream.schema(SCHEMA).option("pathGlobFilter", name)
    reader = reader.option("maxFilesPerTrigger", files) if files else reader
    return reader.parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def run_to_end(stream: DataFrame, mode: str) -> DataFrame:
    """Drives a stream over what is there now and returns what it put out: of mode
    "complete" the last batch, else all. Batches go to tables that executors write, so
    none of it meets on the driver; a batch run again replaces its own."""
    spark, scratch, done = stream.sparkSession, Scratch(stream.sparkSession), []

    def write(batch: DataFrame, batch_id: int) -> None:
        path = f"{scratch.root}/batch-{batch_id}"
        batch.write.mode("overwrite").parquet(path)
        if path not in done:
            done.append(path)

    q = stream.writeStream.foreachBatch(write).outputMode(mode).trigger(availableNow=True).start()
    try:
        q.awaitTermination()
    finally:
        q.stop()
    if not done:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(*(done[-1:] if mode == "complete" else done))


def tumbling_degrees(events: DataFrame, width: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", width).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("d")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "user_id", "d")


def sliding_degrees(events: DataFrame, width: str = "1 day", step: str = "6 hours") -> DataFrame:
    return events.groupBy(F.window("ts", width, step).alias("w")).agg(F.count(F.lit(1)).alias("d")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "d")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    w = F.session_window("ts", gap).alias("w")
    return events.withWatermark("ts", "2 hours").groupBy(w, "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "user_id", "n")


def closed_windows(events: DataFrame, lateness: str = "2 hours", width: str = "1 day") -> DataFrame:
    """Windows that the watermark has closed; rows later than it are dropped."""
    return events.withWatermark("ts", lateness).groupBy(F.window("ts", width).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def arriving(parts: list[DataFrame], scratch: Scratch, lateness: str = "2 hours") -> DataFrame:
    """Windows closed while parts of the events arrive one after another: the stream ends
    after each and goes on from its checkpoint, with its watermark."""
    spark, root = parts[0].sparkSession, f"{scratch.root}/arriving-{uuid.uuid4().hex}"
    for part in parts:
        part.select("event_id", "ts", "user_id", "event_type", "value", "props").write.mode("append").parquet(f"{root}/in")
        windows = closed_windows(event_stream(spark, f"{root}/in", "*.parquet", None), lateness)
        q = windows.writeStream.format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/state").outputMode("append").trigger(availableNow=True).start()
        try:
            q.awaitTermination()
        finally:
            q.stop()
    return spark.read.schema("start timestamp_ntz, n long").parquet(f"{root}/out")


def reservoir(events: DataFrame, size: int = 8) -> DataFrame:
    """Each user's degree and the size events with the least hashes: a uniform sample
    that any order of arrival gives alike."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, kept = state.get if state.exists else (0, "")
        held = [tuple(map(int, x.split(":"))) for x in kept.split(",") if x]
        for f in frames:
            n += len(f)
            held = sorted([*held, *zip(f["h"].tolist(), f["event_id"].tolist(), strict=True)])[:size]
        state.update((n, ",".join(f"{h}:{e}" for h, e in held)))
        yield pd.DataFrame({"user_id": [key[0]], "d": [n], "events": [",".join(str(e) for _, e in held)]})

    hashed = events.select("user_id", "event_id", F.shiftrightunsigned(F.xxhash64("event_id"), 1).alias("h"))
    return hashed.groupBy("user_id").applyInPandasWithState(update, "user_id long, d long, events string", "n long, kept string", "update", GroupStateTimeout.NoTimeout)


def degree_tables(stream: DataFrame, keys: list[str], path: str, checkpoint: str):
    """Keeps degrees up to date by micro-batch: each batch's signed counts are appended
    to path as deltas (one file set a batch, replayed batches overwrite their own), and
    ``read_degrees`` sums them; the maximum-degree bound is one aggregation away."""

    def merge(batch: DataFrame, batch_id: int) -> None:
        op = F.col("op") if "op" in batch.columns else F.lit(1)
        batch.groupBy(*keys).agg(F.sum(op).alias("d")).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return stream.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def read_degrees(spark: SparkSession, path: str, keys: list[str]) -> DataFrame:
    return spark.read.parquet(path).groupBy(*keys).agg(F.sum("d").alias("d")).filter("d > 0")


def delta_weights(stream: DataFrame, state: dict, query: JoinQuery, tree: JoinTree, alias: str, checkpoint: str):
    """Carries signed changes of one relation into exact weights, batch by batch; state
    holds the current weights and query under "weights" and "query"."""
    from ..operators import delta

    def merge(batch: DataFrame, _: int) -> None:
        state["weights"], state["query"] = delta.apply(state["query"], tree, state["weights"], alias, batch)

    return stream.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def sampled_join(events: DataFrame, index: DataFrame, keys: list[str], most: int, seed: int = 1, mode: str = "xx") -> DataFrame:
    """Each arriving row walks one step into a static position index (keys, pos, ...): a
    position below the maximum degree, a missing one rejects it."""
    from ..functions.rng import draw

    return events.withColumn("pos", F.pmod(draw(mode, F.lit(seed), F.col("event_id")), F.lit(most))).join(index, [*keys, "pos"])
