"""Continuous forms over the event stream: probes, windows, sessions, late rows, replicas, state, joins, filter upkeep.

Each function takes a streaming frame with columns event_id, user_id, event_type, value
and ts (timestamp) and returns a streaming frame; ``run`` drives one to the end of its input.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.keyedhash import QueryKey, hmac_code, message, short_code
from ..operators import filters
from ..sources.scratch import scratch_dir
from ..sources.tables import load

SCHEMA = "event_id bigint, user_id bigint, event_type string, value double, ts timestamp"


def source(spark: SparkSession, sf_dir: str, files: int = 4, late: bool = False) -> DataFrame:
    """The events as a file stream in order of time, one file a trigger.

    ``late``: a tenth of the rows comes in a last file, whatever its time.
    """
    d = scratch_dir(spark, "stream")
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value", F.col("ts").cast("timestamp").alias("ts"))
    behind = F.col("event_id") % 10 == 3 if late else F.lit(False)
    on_time, second = e.where(~behind), F.unix_seconds("ts")
    cuts = on_time.select(second.cast("double").alias("s")).approxQuantile("s", [i / files for i in range(1, files)], 0.01)
    edges = [float("-inf"), *cuts, float("inf")]
    for i, (a, b) in enumerate(zip(edges, edges[1:])):  # one after the other: the file source goes by age
        on_time.where((second > a) & (second <= b)).coalesce(1).write.parquet(f"{d}/a{i}")
    if late:
        e.where(behind).coalesce(1).write.parquet(f"{d}/late")
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(d)


def run(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Everything the stream gives until its input ends, written batch by batch to shared files."""
    spark = stream.sparkSession
    d = scratch_dir(spark, "sink")
    write = lambda batch, _: batch.write.mode("append" if mode == "append" else "overwrite").parquet(f"{d}/out")
    q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{d}/state").trigger(availableNow=True).foreachBatch(write).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{d}/out")


def probe(stream: DataFrame, flt: DataFrame, key: QueryKey, bits: int) -> DataFrame:
    """Site-side probe of a published filter: stream-static left semi join on the short code."""
    code = short_code(hmac_code(message(F.lit("person"), F.col("user_id")), key), bits)
    return filters.probe_list(stream.withColumn("code", code), flt, 1 << bits).select("event_id")


def windows(stream: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """Counts per class in tumbling or sliding windows."""
    return stream.groupBy(F.window("ts", size, slide), "event_type").agg(F.count("*").alias("n")).select(F.date_format("window.start", "yyyy-MM-dd HH:mm").alias("start"), "event_type", "n")


def sessions(stream: DataFrame, gap: str = "1 hour") -> DataFrame:
    return stream.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select("user_id", "n")


def late_counts(stream: DataFrame, delay: str = "2 hours") -> DataFrame:
    """Daily counts that close at the watermark; rows behind it are dropped."""
    return stream.withWatermark("ts", delay).groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n")).select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")


def replicas_once(stream: DataFrame, delay: str = "2 hours") -> DataFrame:
    """Each fact once, though several sites send it."""
    twice = stream.withColumn("copy", F.explode(F.when(F.col("event_id") % 7 == 0, F.array(F.lit(0), F.lit(1))).otherwise(F.array(F.lit(0)))))
    return twice.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"]).select("event_id")


def exposure_then_outcome(stream: DataFrame) -> DataFrame:
    """Persons with an exposure (error over 150) and a later outcome (purchase over 100), kept as state."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        first, done = state.get if state.exists else (None, False)
        rows = pd.concat(list(batches)).sort_values("ts")
        emit = False
        for kind, value, ts in zip(rows["event_type"], rows["value"], rows["ts"]):
            if kind == "error" and value > 150 and first is None:
                first = ts.to_pydatetime()
            elif kind == "purchase" and value > 100 and first is not None and not done and ts > first:
                done = emit = True
        state.update((first, done))
        if emit:
            yield pd.DataFrame({"user_id": [key[0]]})

    return stream.groupBy("user_id").applyInPandasWithState(step, "user_id bigint", "first timestamp, done boolean", "append", GroupStateTimeout.NoTimeout)


def interval_join(stream: DataFrame, other: DataFrame, days: int = 7) -> DataFrame:
    """Exposure and outcome of a person within ``days``, both sides under watermarks."""
    a = stream.where("event_type = 'error' and value > 100").select(F.col("user_id").alias("p"), F.col("event_id").alias("exposure"), F.col("ts").alias("t")).withWatermark("t", "2 hours")
    b = other.where("event_type = 'purchase' and value > 100").select(F.col("user_id").alias("q"), F.col("event_id").alias("outcome"), F.col("ts").alias("s")).withWatermark("s", "2 hours")
    return a.join(b, F.expr(f"p = q AND s > t AND s <= t + INTERVAL {days} DAYS")).select("exposure", "outcome")


def keep_filter(stream: DataFrame, key: QueryKey, bits: int) -> DataFrame:
    """A bit field kept up to date batch by batch: each batch's field is merged into the last."""
    spark = stream.sparkSession
    d = scratch_dir(spark, "filter")
    state = {"at": None}

    def step(batch: DataFrame, i: int) -> None:
        code = short_code(hmac_code(message(F.lit("person"), F.col("user_id")), key), bits)
        new = filters.build_bitmap(batch.select(code.alias("code")))
        if state["at"]:
            new = filters.merge(spark.read.schema("bucket bigint, bits binary").parquet(state["at"]), new)
        new.write.mode("overwrite").parquet(f"{d}/v{i}")
        state["at"] = f"{d}/v{i}"

    stream.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{d}/state").foreachBatch(step).start().awaitTermination()
    return spark.read.schema("bucket bigint, bits binary").parquet(state["at"])
