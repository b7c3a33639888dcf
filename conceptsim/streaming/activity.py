"""Keeps instance counts and event strings fresh as events arrive."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.scratch import scratch, small

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str, per_trigger: int | None = None) -> DataFrame:
    """The events files as a stream, with an instant that watermarks accept."""
    reader = spark.readStream.schema(EVENTS).option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true")
    if per_trigger:
        reader = reader.option("maxFilesPerTrigger", per_trigger)
    return reader.parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def late_after(stream: DataFrame, delay: str | None) -> DataFrame:
    """A watermark; None where the stream has one already (a second one is not allowed)."""
    return stream.withWatermark("ts", delay) if delay else stream


def once(stream: DataFrame, delay: str | None = "1 hour") -> DataFrame:
    """Each event once, as long as its repeats arrive within the watermark (further stateful steps then need append mode)."""
    return late_after(stream, delay).dropDuplicatesWithinWatermark(["event_id"])


def instance_counts(stream: DataFrame, window: str = "1 day", slide: str | None = None, delay: str | None = "1 hour") -> DataFrame:
    """(start, concept, n): instances per concept and window; tumbling, or sliding with ``slide``."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    concept = F.concat(F.lit("key:"), "event_type", F.lit("/"), F.get_json_object("props", "$.k"))
    return late_after(stream, delay).groupBy(w.alias("w"), concept.alias("concept")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "concept", "n")


def sessions(stream: DataFrame, gap: str = "30 minutes", delay: str | None = "1 hour") -> DataFrame:
    """(user_id, start, end, n, string): events of a user without a longer gap; the string holds the first letters in order."""
    w = F.session_window("ts", gap)
    got = late_after(stream, delay).groupBy("user_id", w.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sort_array(F.collect_list(F.struct("ts", "event_id", F.substring("event_type", 1, 1).alias("s")))).alias("e"))
    return got.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", F.concat_ws("", F.transform("e", lambda x: x["s"])).alias("string"))


def with_ancestors(counts: DataFrame, closure: DataFrame) -> DataFrame:
    """Stream-static join: every count is also counted for the ancestors of its concept."""
    return counts.join(small(closure.where("ontology = 'behaviour'").select("concept", "ancestor")), "concept")


def run_available(result: DataFrame, mode: str = "complete", keys: list[str] | None = None, report: dict | None = None) -> DataFrame:
    """Process what is there into a Parquet table of the shared folder and return its rows; nothing passes the driver.

    ``complete``: the rows of the last batch; ``append``: those of all batches; ``update``: the newest row of each of ``keys``. ``report`` receives
    the number of rows that came too late for the watermark.
    """
    spark = result.sparkSession
    target = f"{scratch(spark).rstrip('/')}/sink-{uuid.uuid4().hex}"
    done: list[int] = []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{target}/batch={number}")
        done.append(number)

    q = result.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", f"{target}-state").trigger(availableNow=True).start()
    q.awaitTermination()
    if report is not None:
        report["late"] = sum(o["numRowsDroppedByWatermark"] for p in q.recentProgress for o in p["stateOperators"])
    if not done:
        return spark.createDataFrame([], result.schema)
    if mode == "complete":
        return spark.read.schema(result.schema).parquet(f"{target}/batch={done[-1]}")
    rows = spark.read.schema(result.schema.add("batch", "long")).parquet(target)
    return rows.drop("batch") if mode == "append" else _newest(rows, keys or [])


def _newest(rows: DataFrame, keys: list[str]) -> DataFrame:
    if not keys:
        raise ValueError("update mode needs the keys whose newest row counts")
    rest = [c for c in rows.columns if c not in keys and c != "batch"]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("r")).select(*keys, "r.*")


def upsert(stream: DataFrame, target: str):
    """foreachBatch sink in update mode: a Parquet table with one folder per batch, so that a repeated batch replaces itself."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{target}/batch={number}")

    return stream.writeStream.foreachBatch(write).outputMode("update").option("checkpointLocation", f"{target}-state").trigger(availableNow=True)


def latest(spark: SparkSession, target: str, keys: list[str]) -> DataFrame:
    """The current rows of an ``upsert`` table: the newest of each key."""
    return _newest(spark.read.parquet(target), keys)


def user_strings(stream: DataFrame, longest: int = 200) -> DataFrame:
    """(user_id, string): the last ``longest`` event letters of a user, held as state between batches (update mode)."""
    import pandas as pd

    def fold(key, batches, state):
        have = state.get[0] if state.exists else ""
        new = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        have = (have + "".join(new["event_type"].str[0]))[-longest:]
        state.update((have,))
        yield pd.DataFrame({"user_id": [key[0]], "string": [have]})

    return stream.groupBy("user_id").applyInPandasWithState(fold, "user_id long, string string", "string string", "update", "NoTimeout")
