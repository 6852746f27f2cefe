"""Windowed and streaming workloads over events."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from countlens.hashing import HashFamily
from countlens.sources.tables import load, stream_events
from countlens.streaming.sketches import stream_sketch

from . import twin
from .registry import query

USERS = HashFamily(4, 64, fingerprint="int")


@query("window_cells_daily", f"WITH s AS (SELECT strftime(ts, '%Y-%m-%d') AS day, user_id AS token FROM events), {twin.cells('SELECT day, token FROM s', USERS, extra='day')} SELECT * FROM cells")
def window_cells_daily(spark, d):
    e = load(spark, d, "events").select(F.date_format("ts", "yyyy-MM-dd").alias("day"), F.posexplode(USERS.buckets_of("user_id")).alias("row", "bucket"))
    return e.groupBy("day", "row", "bucket").agg(F.count("*").alias("cnt"))


@query("stream_cells_users", f"WITH s AS (SELECT user_id AS token FROM events), {twin.cells('SELECT token FROM s', USERS)} SELECT * FROM cells")
def stream_cells_users(spark, d):
    """events as a stream to its end: the state equals the batch sketch."""
    name = f"cells_{uuid.uuid4().hex}"
    s = stream_sketch(stream_events(spark, f"{d}/events.parquet"), "user_id", USERS)
    q = s.writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


@query("stream_cells_windows", f"WITH s AS (SELECT strftime(ts, '%Y-%m-%d') AS day, user_id AS token FROM events), {twin.cells('SELECT day, token FROM s', USERS, extra='day')} SELECT * FROM cells")
def stream_cells_windows(spark, d):
    """Tumbling days, all windows still open at the end."""
    name = f"cells_{uuid.uuid4().hex}"
    s = stream_sketch(stream_events(spark, f"{d}/events.parquet"), "user_id", USERS, ts="ts", window="1 day")
    q = s.writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name).select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "row", "bucket", "cnt")


@query("stream_cells_sliding", f"WITH s AS (SELECT strftime(ts + INTERVAL (o) DAY, '%Y-%m-%d') AS day, user_id AS token FROM events, (VALUES (-1), (0)) v(o)), {twin.cells('SELECT day, token FROM s', USERS, extra='day')} SELECT * FROM cells")
def stream_cells_sliding(spark, d):
    """Windows of two days that begin every day; an event counts in both windows that hold it."""
    name = f"cells_{uuid.uuid4().hex}"
    s = stream_sketch(stream_events(spark, f"{d}/events.parquet"), "user_id", USERS, ts="ts", window="2 days", slide="1 day")
    q = s.writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name).select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "row", "bucket", "cnt")
