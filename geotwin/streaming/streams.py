"""Streams of readings: windows, deduplication, kept profiles, and joins of new objects with a stored index.

Watermarks need a timestamp with a time zone, so readings' ts is cast (sessions run in UTC). Each query here runs a
stream over files to its end (`availableNow`) into a table of the shared folder, and returns that table.
"""
from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.kernels import z_normalize
from ..operators import tiered
from ..operators.grid import UniformGrid
from ..plans import ingest
from ..sources.tables import alone, load, shared_dir, written

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f
    return add


def folder(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def source(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream of readings from a folder or file of Parquet, its schema taken from the files there."""
    schema = spark.read.parquet(path).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def staged(spark: SparkSession, sf_dir: str, files: int = 4) -> str:
    """Events as several files in order of time: what arrives trigger by trigger."""
    return in_order(load(spark, sf_dir, "events"), files)


def in_order(events: DataFrame, files: int) -> str:
    """Write one file after the other, as a file stream reads files by their time of writing."""
    path = folder(events.sparkSession, "events")
    lo, hi = events.agg(F.min(F.unix_timestamp(F.col("ts").cast("timestamp"))), F.max(F.unix_timestamp(F.col("ts").cast("timestamp")))).first()
    part = F.least(F.lit(files - 1), F.floor((F.unix_timestamp(F.col("ts").cast("timestamp")) - lo) * files / max(1, hi - lo)))
    for k in range(files):
        events.where(part == k).coalesce(1).write.mode("append").parquet(path)
    return path


def run(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Drain a stream into Parquet (append), or into a table with one version a batch (complete): readers keep the version they hold."""
    out = folder(stream.sparkSession, name)
    writer = stream.writeStream.trigger(availableNow=True).option("checkpointLocation", folder(stream.sparkSession, f"{name}-state"))
    if mode == "append":
        writer.format("parquet").option("path", out).outputMode("append").start().awaitTermination()
    else:
        versions: list[str] = []

        def add(batch: DataFrame, number: int) -> None:
            versions.append(f"{out}/version-{number:09d}")
            batch.write.mode("overwrite").parquet(versions[-1])
        writer.outputMode(mode).foreachBatch(add).start().awaitTermination()
        out = versions[-1] if versions else out
    return stream.sparkSession.read.schema(stream.schema).parquet(out)


@query("stream_scan", "SELECT event_id, user_id, round(value, 6) AS value FROM events WHERE event_type = 'click'")
def stream_scan(spark, sf):
    s = source(spark, staged(spark, sf)).where("event_type = 'click'").select("event_id", "user_id", F.round("value", 6).alias("value"))
    return run(s, "scan")


@query("win_tumbling", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
def win_tumbling(spark, sf):
    s = source(spark, staged(spark, sf)).withWatermark("ts", "2 days").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return run(s.select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n"), "tumbling", "complete")


@query("win_sliding", "SELECT strftime(start, '%Y-%m-%d %H') AS start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '2024-01-01'), time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '2024-01-01') - INTERVAL 12 HOUR]) AS start FROM events) GROUP BY ALL")
def win_sliding(spark, sf):
    s = source(spark, staged(spark, sf)).groupBy(F.window("ts", "24 hours", "12 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return run(s.select(F.date_format("w.start", "yyyy-MM-dd HH").alias("start"), "n"), "sliding", "complete")


@query("win_session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w >= INTERVAL 6 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, k")
def win_session(spark, sf):
    """Sessions as a stream; two last readings, of no user, move the watermark beyond all of them, so each is closed and written."""
    e = load(spark, sf, "events")
    path = in_order(e, 4)
    empty = [F.lit(None).cast(f.dataType).alias(f.name) for f in e.schema if f.name not in ("ts", "user_id")]
    for days in (30, 31):
        close = e.agg((F.max("ts") + F.expr(f"INTERVAL {days} DAYS")).alias("ts"))
        close.select("ts", F.lit(-1).cast(e.schema["user_id"].dataType).alias("user_id"), *empty).select(*e.columns).coalesce(1).write.mode("append").parquet(path)
    s = source(spark, path).withWatermark("ts", "10 days").groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    out = run(s.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"), "session")
    return out.where("user_id <> -1")  # not in the stream: there the filter would go before the watermark


@query("stream_dedup", "SELECT event_id, user_id FROM events")
def stream_dedup(spark, sf):
    """Readings that arrive twice count once, with state bounded by the watermark."""
    e = load(spark, sf, "events")
    path = in_order(e.unionByName(e.where("event_id % 7 = 0")), 4)
    s = source(spark, path).withWatermark("ts", "3 days").dropDuplicatesWithinWatermark(["event_id"])
    return run(s.select("event_id", "user_id"), "dedup")


@query("stream_profile", "SELECT user_id, CAST((isodow(ts) - 1) * 24 + hour(ts) AS INTEGER) AS slot, count(*) AS n, round(avg(value), 6) AS v FROM events GROUP BY ALL")
def stream_profile(spark, sf):
    """Sums and counts of each source and slot, kept up to date by the stream."""
    slot = (F.weekday("ts") * 24 + F.hour("ts")).cast("int").alias("slot")
    s = source(spark, staged(spark, sf)).groupBy("user_id", slot).agg(F.count(F.lit(1)).alias("n"), F.avg("value").alias("_v"))
    return run(s.select("user_id", "slot", "n", F.round("_v", 6).alias("v")), "profile", "complete")


@query("stream_static_join", f"WITH {ingest.sql_weekly(10)},\n{ingest.sql_pairs(150, 0.35)}\nSELECT CAST(r_id AS BIGINT) AS r_id, CAST(s_id AS BIGINT) AS s_id, round(d_sp, 4) AS d_sp, round(d_ts, 4) AS d_ts FROM pairs")
def stream_static_join(spark: SparkSession, sf: str) -> DataFrame:
    """New objects (all, batch by batch) against stored ones, which lie bucketed by cell: only a batch's rows move, to the cells of their buffers.

    What arrives are profiles, a tenth of their objects, which are made where profiles are read.
    """
    table, grid = f"cells_{uuid.uuid4().hex}", UniformGrid.over(0, 0, ingest.EXTENT, ingest.EXTENT, 20)
    profiles, arriving, out = ingest.weekly_profiles(spark, sf), folder(spark, "arriving"), folder(spark, "matches")
    tiered.store_cells(ingest.replicate(profiles, 10), grid, table)
    profiles.repartition(18).write.parquet(arriving)
    stream = ingest.replicate(spark.readStream.schema(profiles.schema).option("maxFilesPerTrigger", 6).parquet(arriving), 10)  # six tasks make a batch's objects

    def join(batch: DataFrame, number: int) -> None:
        found = alone(batch.sparkSession, lambda: tiered.probe_cells(written(batch, "batch"), table, 150.0, 0.35, grid, "ordered"), "found")
        # one folder a batch, so a batch that is run again after a failure brings no pair twice
        found.select("r_id", "s_id", F.round("d_sp", 4).alias("d_sp"), F.round("d_ts", 4).alias("d_ts")).write.mode("overwrite").parquet(f"{out}/batch={number}")

    stream.writeStream.trigger(availableNow=True).option("checkpointLocation", folder(spark, "join-state")).foreachBatch(join).start().awaitTermination()
    return spark.read.parquet(out).drop("batch")


@query("stream_stream_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
def stream_stream_join(spark, sf):
    """Two feeds on a key and a bound in time; state goes once the watermark has passed the bound."""
    path = staged(spark, sf)
    a = source(spark, path).where("event_type = 'click'").select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("ts").alias("at")).withWatermark("at", "10 days")
    b = source(spark, path).where("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("user_id").alias("v"), F.col("ts").alias("bt")).withWatermark("bt", "10 days")
    return run(a.join(b, F.expr("u = v AND bt >= at AND bt <= at + INTERVAL 6 HOURS")).select("a", "b"), "joined")


class LastValues:
    """State of a source: its last n values, in order of time."""

    def __init__(self, n: int):
        self.n = n

    def update(self, key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        kept = list(zip(*state.get)) if state.exists else []
        for f in frames:
            kept += list(zip(f["at"].tolist(), f["value"].tolist()))
        kept = sorted(kept)[-self.n :]
        state.update(tuple(map(list, zip(*kept))))
        yield pd.DataFrame({"user_id": [key[0]], "n": [len(kept)], "last_mean": [sum(v for _, v in kept) / len(kept)]})


@query("stream_ring")
def stream_ring(spark, sf):
    """A ring of each source's last 24 values, as arbitrary state; the last row of a source is its newest state."""
    s = source(spark, staged(spark, sf)).select("user_id", F.col("ts").cast("double").alias("at"), "value")
    rings = s.groupBy("user_id").applyInPandasWithState(LastValues(24).update, "user_id long, n long, last_mean double", "at array<double>, value array<double>", "append", "NoTimeout")
    return run(rings, "ring")


def profiles_as_objects(profile: DataFrame) -> DataFrame:
    """A kept profile table (user_id, slot, v) as objects for the joins."""
    return ingest._located(ingest.to_series(profile, "user_id", "slot", "v", 168), "user_id", "user").withColumn("series", z_normalize("series"))
