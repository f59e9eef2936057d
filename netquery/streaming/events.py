"""Structured streaming over moving users: windows, late rows, state, joins.

Streams are read from Parquet folders and run with ``availableNow``; results land in the shared folder by way of a
Parquet or foreachBatch sink, so that no memory sink grows on the driver.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from netquery.sources.shared import shared_dir


def read_events(spark: SparkSession, path: str, per_trigger: int | None = None) -> DataFrame:
    """A stream of a Parquet file or folder; ``ts`` becomes a timestamp (session time zone UTC)."""
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema)
    if per_trigger:
        reader = reader.option("maxFilesPerTrigger", per_trigger)
    folder, _, name = path.rpartition("/")
    found = reader.option("pathGlobFilter", name).parquet(folder) if name.endswith(".parquet") and not _is_folder(spark, path) else reader.parquet(path)
    return found.withColumn("ts", F.col("ts").cast("timestamp"))


def _is_folder(spark: SparkSession, path: str) -> bool:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def run_once(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All data that is there, then stop; the rows written.  mode complete or update keeps the last row of each batch."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        writer = stream.writeStream.format("parquet").option("path", f"{base}/out")
    else:
        writer = stream.writeStream.foreachBatch(lambda df, n: df.withColumn("batch", F.lit(n)).write.mode("overwrite").parquet(f"{base}/out/batch_no={n}"))
    done = writer.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    done.awaitTermination()
    out = spark.read.schema(stream.schema).option("recursiveFileLookup", "true").parquet(f"{base}/out")
    return out


def tumbling(events: DataFrame, size: str, delay: str) -> DataFrame:
    w = events.withWatermark("ts", delay).groupBy(F.window("ts", size), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").alias("start"), F.col("window.end").alias("stop"), "event_type", "n")


def sliding(events: DataFrame, size: str, slide: str, delay: str) -> DataFrame:
    w = events.withWatermark("ts", delay).groupBy(F.window("ts", size, slide)).agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str, delay: str) -> DataFrame:
    w = events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return w.select("user_id", F.col("session_window.start").alias("start"), "n")


def last_position(events: DataFrame) -> DataFrame:
    """user_id, ts, event_id of each user's latest event: state is one row per user, dropped after a day of silence in event time."""

    def keep(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        best = state.get if state.exists else None
        for b in batches:
            row = b.sort_values(["ts", "event_id"]).iloc[-1]
            now = (int(row["ts"].value // 1000), int(row["event_id"]))
            best = now if best is None or now > tuple(best) else best
        state.update(tuple(best))
        state.setTimeoutTimestamp(max(best[0] // 1000, state.getCurrentWatermarkMs()) + 86_400_000)
        yield pd.DataFrame({"user_id": [key[0]], "us": [best[0]], "event_id": [best[1]]})

    rows = events.withWatermark("ts", "1 hour").select("user_id", "ts", "event_id").groupBy("user_id")
    return rows.applyInPandasWithState(keep, "user_id long, us long, event_id long", "us long, event_id long", "update", GroupStateTimeout.EventTimeTimeout)


def progress_of(stream: DataFrame, mode: str = "append") -> tuple[DataFrame, list[dict]]:
    """run_once, and the progress reports of its batches."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    done = stream.writeStream.format("parquet").option("path", f"{base}/out").outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    done.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out"), [p if isinstance(p, dict) else json.loads(p.json) for p in done.recentProgress]


def changes(rows: DataFrame, key: str, value: str) -> DataFrame:
    """key, ts, event_id, value where it differs from the key's value before; rows: key, ts, event_id and value.

    State is one value per key, dropped after a day of silence in event time.
    """

    def keep(of: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        last, latest = state.get if state.exists else (None, 0)
        every = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        before = every[value].shift()
        before.iloc[0] = last
        out = every[every[value].astype("Int64").ne(before.astype("Int64")).fillna(True)]
        latest = max(latest, int(every["ts"].iloc[-1].value // 1_000_000))
        state.update((int(every[value].iloc[-1]), latest))
        state.setTimeoutTimestamp(max(latest, state.getCurrentWatermarkMs()) + 86_400_000)
        yield pd.DataFrame({key: of[0], "event_id": out["event_id"], value: out[value]})

    rows = rows.withWatermark("ts", "1 hour").select(key, "ts", "event_id", value).groupBy(key)
    return rows.applyInPandasWithState(keep, f"{key} long, event_id long, {value} long", f"{value} long, latest long", "append", GroupStateTimeout.EventTimeTimeout)


def running_totals(rows: DataFrame, key: str) -> DataFrame:
    """key, total: units so far, whenever a batch brings more; rows: key and units.  State is one number per key."""

    def keep(of: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        total = (state.get[0] if state.exists else 0) + sum(int(b["units"].sum()) for b in batches)
        state.update((total,))
        yield pd.DataFrame({key: [of[0]], "total": [total]})

    return rows.select(key, "units").groupBy(key).applyInPandasWithState(keep, f"{key} long, total long", "total long", "update", GroupStateTimeout.NoTimeout)


def deduped(events: DataFrame, delay: str) -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def enriched(events: DataFrame, places: DataFrame) -> DataFrame:
    """Stream-static join on user_id."""
    return events.join(places, "user_id")


def followed(events: DataFrame, first: str, then: str, minutes: int, delay: str) -> DataFrame:
    """Stream-stream join: an event of type ``then`` of the same user within so many minutes after one of ``first``."""
    a = events.filter(F.col("event_type") == first).select("user_id", F.col("ts").alias("t1"), F.col("event_id").alias("a")).withWatermark("t1", delay)
    b = events.filter(F.col("event_type") == then).select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("b")).withWatermark("t2", delay)
    return a.join(b, (F.col("user_id") == F.col("u2")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {minutes} MINUTES"))).select("a", "b")
