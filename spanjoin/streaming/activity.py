"""Streaming forms of the activity workload over ``events``; each run ends when all files are taken in."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.spans import coalesce
from ..plans.store import shared_path
from ..workloads import SMALL

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
SECONDS = "timestampdiff(SECOND, TIMESTAMP_NTZ'2024-01-01', ts)"
#: Cells of the curve in a tile of the prepared side.
TILE = 4096
#: Seconds without activity that close a user's span.
QUIET = 600


def key(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def source(spark: SparkSession, d: str, most_files: int = 64) -> DataFrame:
    """``events`` as a file stream; ``at`` is its time as an instant."""
    schema = spark.read.parquet(f"{d}/events.parquet").schema
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{d}/events.parquet")
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", most_files)
    if path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory():
        rows = stream.parquet(f"{d}/events.parquet")
    else:  # a stream reads folders, so the file is picked out of its own
        rows = stream.option("pathGlobFilter", "events.parquet").parquet(d)
    return rows.withColumn("at", F.col("ts").cast("timestamp"))


def drain(df: DataFrame, mode: str, name: str) -> DataFrame:
    """Run until the input is used up. A batch writes its own folder, so that a retried one replaces itself."""
    spark = df.sparkSession
    path, state = shared_path(spark, name), shared_path(spark, name + "-state")
    schema = df.schema

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(path if mode == "complete" else f"{path}/batch={number}")

    df.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    found = spark.read.schema(schema).parquet(path)
    return found.select(*schema.names)


def plain(column: str):
    return F.col(column).cast("timestamp_ntz")


@key("src_stream_events", "SELECT event_id, user_id, event_type FROM events")
def src_stream(spark, d):
    return drain(source(spark, d, 1).select("event_id", "user_id", "event_type"), "append", "events")


@key("sink_foreach_batch", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def sink_batches(spark, d):
    """Counts that replace themselves with each batch."""
    return drain(source(spark, d).groupBy("event_type").agg(F.count("*").alias("n")), "complete", "counts")


@key("st_tumbling", "SELECT user_id, time_bucket(INTERVAL 1 DAY, ts) AS start, count(*) AS n FROM events GROUP BY 1, 2")
def tumbling(spark, d):
    found = source(spark, d).groupBy("user_id", F.window("at", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return drain(found.select("user_id", plain("w.start").alias("start"), "n"), "complete", "tumbling")


@key("st_sliding", "SELECT event_type, start, count(*) AS n FROM (SELECT event_type, time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR * k AS start FROM events, (SELECT range AS k FROM range(2))) GROUP BY 1, 2")
def sliding(spark, d):
    found = source(spark, d).groupBy("event_type", F.window("at", "12 hours", "6 hours").alias("w")).agg(F.count("*").alias("n"))
    return drain(found.select("event_type", plain("w.start").alias("start"), "n"), "complete", "sliding")


SESSIONS = "SELECT user_id, ts, sum(CASE WHEN gap THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS run FROM (SELECT *, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) {op} INTERVAL {s} SECOND, FALSE) AS gap FROM events)"


@key("st_session", f"SELECT user_id, min(ts) AS start, count(*) AS n FROM ({SESSIONS.format(op='>=', s=3600)}) GROUP BY user_id, run")
def sessions(spark, d):
    found = source(spark, d).groupBy("user_id", F.session_window("at", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return drain(found.select("user_id", plain("w.start").alias("start"), "n"), "complete", "sessions")


@key("st_watermark_late", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, count(*) AS n FROM events GROUP BY 1 HAVING time_bucket(INTERVAL 1 HOUR, any_value(ts)) + INTERVAL 1 HOUR <= (SELECT date_trunc('millisecond', max(ts)) - INTERVAL 2 HOUR FROM events)")
def late(spark, d):
    """Closed hourly counts; rows behind the watermark are dropped, and the last hours stay open. With one input file none is late."""
    found = source(spark, d, 1).withWatermark("at", "2 hours").groupBy(F.window("at", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return drain(found.select(plain("w.start").alias("start"), "n"), "append", "late")


@key("st_dedup", "SELECT DISTINCT event_id, user_id FROM events")
def dedup(spark, d):
    rows = source(spark, d)
    twice = rows.unionByName(source(spark, d)).withWatermark("at", "1 day").dropDuplicatesWithinWatermark(["event_id"])
    return drain(twice.select("event_id", "user_id"), "append", "dedup")


W4 = SMALL["w4"]


@key(
    "st_static_join",
    f"WITH cells AS ({W4.sql}) SELECT DISTINCT e.event_id, c.id AS other FROM events e JOIN cells c ON c.cls = 1 AND c.z = epoch_us(e.ts) // 1000000 - 1704067200 WHERE e.event_type = 'error'",
)
def static_join(spark, d):
    """Streamed errors against the prepared purchase spans, met by tile."""
    spans = coalesce(W4.cells(spark, d)).where("cls = 1").select(F.col("id").alias("other"), "lo", "hi")
    tiled = spans.withColumn("tile", F.explode(F.sequence(F.expr(f"lo div {TILE}"), F.expr(f"hi div {TILE}"))))
    rows = source(spark, d).where("event_type = 'error'").select("event_id", F.expr(SECONDS).alias("z")).withColumn("tile", F.expr(f"z div {TILE}"))
    return drain(rows.join(tiled, "tile").where("z between lo and hi").select("event_id", "other"), "append", "static")


@key("st_stream_stream", "SELECT e.event_id AS error, p.event_id AS purchase FROM events e JOIN events p ON e.user_id = p.user_id AND e.event_type = 'error' AND p.event_type = 'purchase' AND p.ts BETWEEN e.ts AND e.ts + INTERVAL 1 HOUR")
def stream_stream(spark, d):
    left = source(spark, d).where("event_type = 'error'").select(F.col("event_id").alias("error"), F.col("user_id").alias("u"), F.col("at").alias("a")).withWatermark("a", "1 hour")
    right = source(spark, d).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("v"), F.col("at").alias("b")).withWatermark("b", "1 hour")
    met = left.join(right, F.expr("u = v AND b >= a AND b <= a + INTERVAL 1 HOUR"))
    return drain(met.select("error", "purchase"), "append", "both")


def extend(user: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """A user's open span grows while events keep coming within ``QUIET`` seconds; a later one closes it."""
    if state.hasTimedOut:
        lo, hi, n = state.get
        state.remove()
        yield pd.DataFrame({"user_id": [user[0]], "lo": [lo], "hi": [hi], "n": [n]})
        return
    z = sorted(x for frame in frames for x in frame["z"].tolist())
    done = []
    lo, hi, n = state.get if state.exists else (z[0], z[0], 0)
    for x in z:
        if x - hi > QUIET:
            done.append((user[0], lo, hi, n))
            lo, hi, n = x, x, 0
        lo, hi, n = min(lo, x), max(hi, x), n + 1
    state.update((lo, hi, n))
    state.setTimeoutTimestamp((hi + QUIET + 1704067200) * 1000)
    yield pd.DataFrame(done, columns=["user_id", "lo", "hi", "n"])


@key(
    "st_incremental_cover",
    f"""WITH e AS (SELECT user_id, epoch_us(ts) // 1000000 - 1704067200 AS z FROM events),
        c AS (SELECT *, CASE WHEN z - lag(z) OVER (PARTITION BY user_id ORDER BY z) > {QUIET} THEN 1 ELSE 0 END AS cut FROM e),
        r AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY z) AS run FROM c),
        s AS (SELECT user_id, run, min(z) AS lo, max(z) AS hi, count(*) AS n FROM r GROUP BY user_id, run)
        SELECT user_id, lo, hi, n FROM s WHERE run < (SELECT max(t.run) FROM s t WHERE t.user_id = s.user_id) OR (hi + {QUIET} + 1704067200) * 1000 < (SELECT epoch_ms(max(ts)) - 3600000 FROM events)""",
)
def incremental_cover(spark, d):
    """Closed activity spans of each user: by a later event, or by the watermark's timer. The others stay in the state."""
    rows = source(spark, d).select("user_id", F.expr(SECONDS).alias("z"), "at").withWatermark("at", "1 hour")
    spans = rows.groupBy("user_id").applyInPandasWithState(extend, "user_id long, lo long, hi long, n long", "lo long, hi long, n long", "append", GroupStateTimeout.EventTimeTimeout)
    return drain(spans, "append", "cover")
