"""Arrival streams: windows, deduplication, joins, and online caching as the baseline without a workload view."""

from __future__ import annotations

import uuid
from itertools import groupby

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planreuse.queries_core import register
from planreuse.tables import shared_folder, table
from planreuse.workloads.nested import EVENTS_SQL, event_graph, event_nodes

STATE = "spark.sql.streaming.stateStore.providerClass"


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table as a file stream with a zoned event time."""
    schema = table(spark, sf_dir, "events").schema
    s = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "true").option("maxFilesPerTrigger", files_per_trigger).parquet(sf_dir)
    return s.withColumn("ts", F.col("ts").cast("timestamp"))


def run_available(spark: SparkSession, streamed: DataFrame, mode: str) -> DataFrame:
    """Run what is there to its end and return the result table."""
    name = f"t_{uuid.uuid4().hex}"
    path = f"{shared_folder(spark).rstrip('/')}/{name}"
    q = streamed.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", path).trigger(availableNow=True).start()
    try:
        q.awaitTermination()
    finally:
        q.stop()
    return spark.table(name)


def run_to_table(spark: SparkSession, streamed: DataFrame) -> DataFrame:
    """Run what is there to its end in append mode into Parquet in the shared folder, batch by batch, and read the table: only closed windows leave the state, and no output is held by the driver."""
    path = f"{shared_folder(spark).rstrip('/')}/{uuid.uuid4().hex}"
    q = streamed.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").outputMode("append").trigger(availableNow=True).start()
    try:
        q.awaitTermination()
    finally:
        q.stop()
    return spark.read.schema(streamed.schema).parquet(f"{path}/out")


def run_complete(spark: SparkSession, streamed: DataFrame) -> DataFrame:
    """Run what is there to its end in complete mode. Each batch's whole result replaces the one before as Parquet in the shared folder, and the state lies in RocksDB: neither is held on the driver or the heap."""
    path = f"{shared_folder(spark).rstrip('/')}/{uuid.uuid4().hex}"

    def on_batch(df: DataFrame, _: int) -> None:
        df.write.mode("overwrite").parquet(f"{path}/out")

    old = spark.conf.get(STATE, None)
    spark.conf.set(STATE, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        q = streamed.writeStream.foreachBatch(on_batch).option("checkpointLocation", f"{path}/state").outputMode("complete").trigger(availableNow=True).start()
    finally:
        spark.conf.unset(STATE) if old is None else spark.conf.set(STATE, old)
    try:
        q.awaitTermination()
        ran = q.lastProgress is not None
    finally:
        q.stop()
    return spark.read.schema(streamed.schema).parquet(f"{path}/out") if ran else spark.createDataFrame([], streamed.schema)


def closed_sliding(spark: SparkSession, sf: str) -> DataFrame:
    """Sliding windows that the watermark has closed: later than them by an hour some event has come."""
    w = event_stream(spark, sf).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day", "12 hours"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return run_to_table(spark, w).select(_us("window.start").alias("start_us"), "event_type", "n")


def closed_sessions(spark: SparkSession, sf: str) -> DataFrame:
    w = event_stream(spark, sf).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "2 hours"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return run_to_table(spark, w).select(_us("session_window.start").alias("start_us"), "user_id", "n")


def _us(c):
    return F.expr(f"unix_micros({c})")


def tumbling(spark: SparkSession, sf: str) -> DataFrame:
    w = event_stream(spark, sf).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return run_available(spark, w, "complete").select(_us("window.start").alias("start_us"), "event_type", "n")


def sliding(spark: SparkSession, sf: str) -> DataFrame:
    w = event_stream(spark, sf).groupBy(F.window("ts", "1 day", "12 hours"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return run_available(spark, w, "complete").select(_us("window.start").alias("start_us"), "event_type", "n")


def sessions(spark: SparkSession, sf: str) -> DataFrame:
    w = event_stream(spark, sf).groupBy(F.session_window("ts", "2 hours"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return run_complete(spark, w).select(_us("session_window.start").alias("start_us"), "user_id", "n")


def dedup(spark: SparkSession, sf: str) -> DataFrame:
    """First event of each user and type, as far as the watermark keeps state; the output is the distinct keys."""
    s = event_stream(spark, sf).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return run_available(spark, s.select("user_id", "event_type"), "append")


def stream_static(spark: SparkSession, sf: str) -> DataFrame:
    """Arrivals joined with a static table of chosen event types: the hit count by type."""
    chosen = table(spark, sf, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("c")).where("event_type <> 'view'").select("event_type")
    s = event_stream(spark, sf).join(F.broadcast(chosen), "event_type").groupBy("event_type").agg(F.count(F.lit(1)).alias("hits"))
    return run_available(spark, s, "complete")


def stream_stream(spark: SparkSession, sf: str) -> DataFrame:
    """Producer and consumer events of one user within an hour, both sides with watermarks."""
    a = event_stream(spark, sf).where("event_type = 'click'").select(F.col("event_id").alias("a"), F.col("ts").alias("ta"), F.col("user_id").alias("ua")).withWatermark("ta", "1 hour")
    b = event_stream(spark, sf).where("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("ts").alias("tb"), F.col("user_id").alias("ub")).withWatermark("tb", "1 hour")
    j = a.join(b, F.expr("ua = ub and tb >= ta and tb <= ta + interval 1 hour"))
    return run_available(spark, j.select("a", "b"), "append")


_DAY = "(epoch_us(ts) // 86400000000) * 86400000000"
register("stream_tumbling", tumbling, f"SELECT {_DAY} AS start_us, event_type, count(*) AS n FROM events GROUP BY 1, 2")
register("stream_sliding", sliding, "SELECT start_us, event_type, count(*) AS n FROM (SELECT event_type, (epoch_us(ts) // 43200000000 - i) * 43200000000 AS start_us FROM events, range(2) t(i)) GROUP BY 1, 2")
register("stream_session", sessions, "SELECT CAST(min(epoch_us(ts)) AS BIGINT) AS start_us, user_id, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 7200000000 THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, g")
_CLOSED = "(SELECT max(epoch_us(ts)) - 3600000000 FROM events)"
register("stream_sliding_closed", closed_sliding, f"SELECT * FROM (SELECT start_us, event_type, count(*) AS n FROM (SELECT event_type, (epoch_us(ts) // 43200000000 - i) * 43200000000 AS start_us FROM events, range(2) t(i)) GROUP BY 1, 2) WHERE start_us + 86400000000 <= {_CLOSED}")
register("stream_session_closed", closed_sessions, f"SELECT start_us, user_id, n FROM (SELECT CAST(min(epoch_us(ts)) AS BIGINT) AS start_us, max(epoch_us(ts)) + 7200000000 AS end_us, user_id, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 7200000000 THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, g) WHERE end_us <= {_CLOSED}")
register("stream_dedup", dedup, "SELECT DISTINCT user_id, event_type FROM events")
register("stream_join", stream_static, "SELECT event_type, count(*) AS hits FROM events WHERE event_type <> 'view' GROUP BY 1")
register("stream_stream_join", stream_stream, "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.event_type = 'click' AND b.event_type = 'purchase' AND a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")

# --- online caching -------------------------------------------------------------------------


class OnlineCache:
    """Decides on arrival from local information: a fragment seen often enough is stored; what earns least per size is evicted while the cap is exceeded.

    State is one row per fragment, kept across micro-batches; a batch is first
    aggregated by fragment, so the cost per batch is its distinct fragments.
    """

    def __init__(self, cap: int, threshold: int = 2):
        self.cap, self.threshold = cap, threshold
        self.seen: dict[int, int] = {}
        self.earned: dict[int, int] = {}
        self.stored: dict[int, int] = {}
        self.used, self.hits, self.misses, self.gain = 0, 0, 0, 0

    def arrive(self, batch: list[tuple[int, int, int, int]]) -> None:
        """(fragment, arrivals, their gain, foot), in order of fragment."""
        for f, n, g, foot in sorted(batch):
            if f in self.stored:
                self.hits += n
                self.gain += g
            else:
                self.misses += n
            self.seen[f] = self.seen.get(f, 0) + n
            self.earned[f] = self.earned.get(f, 0) + g
            if f not in self.stored and self.seen[f] >= self.threshold and foot <= self.cap:
                self.stored[f] = foot
                self.used += foot
        while self.used > self.cap:
            out = min(self.stored, key=lambda k: (self.earned[k] / self.stored[k], k))
            self.used -= self.stored.pop(out)


def cache_stream(spark: SparkSession, batches: DataFrame, cache: OnlineCache):
    """foreachBatch handler over links (frag_id, gain, foot) for a writeStream query."""

    def on_batch(df: DataFrame, _: int) -> None:
        rows = df.groupBy("frag_id").agg(F.count(F.lit(1)).alias("n"), F.sum("gain").alias("g"), F.max("foot").alias("foot")).collect()
        cache.arrive([tuple(r) for r in rows])

    return batches.writeStream.foreachBatch(on_batch)


def online_cache(spark: SparkSession, sf: str) -> DataFrame:
    """Batch replay by day of the event carrier, in order of time and within a day hour by hour: hits, misses and gain of caching without a workload view, beside the gain of keeping all."""
    g = event_graph(spark, sf)
    cap = max(1, int((g.fragments.agg(F.sum("foot")).first()[0] or 0) * 0.1))
    cache = OnlineCache(cap)
    hours = event_nodes(spark, sf).groupBy("job_id").agg(F.min("hour").alias("hour"))
    links = g.links.join(g.fragments.select("frag_id", "foot"), "frag_id").join(hours, "job_id")
    rows = links.groupBy("hour", "frag_id").agg(F.count(F.lit(1)).alias("n"), F.sum("gain").alias("g"), F.max("foot").alias("foot")).withColumn("day", F.substring("hour", 1, 8)).cache()
    for d in sorted(r["day"] for r in rows.select("day").distinct().collect()):
        day = sorted(rows.where(F.col("day") == d).select("hour", "frag_id", "n", "g", "foot").collect())
        for _, batch in groupby(day, key=lambda r: r["hour"]):
            cache.arrive([tuple(r)[1:] for r in batch])
    rows.unpersist()
    total = links.agg(F.sum("gain")).first()[0] or 0
    return spark.createDataFrame([(cache.hits, cache.misses, cache.gain, total, cache.used, cap)], "hits long, misses long, gain long, possible long, used long, cap long")


register("online_cache", online_cache)


def arrivals(spark: SparkSession, sf: str) -> DataFrame:
    """Fragment arrivals by day, the input of the online baseline."""
    g = event_graph(spark, sf)
    return g.links.groupBy("frag_id").agg(F.count(F.lit(1)).alias("n"), F.sum("gain").alias("g"))


register("online_arrivals", arrivals, f"WITH {EVENTS_SQL}, p AS (SELECT frag_id FROM nodes GROUP BY 1 HAVING count(DISTINCT job_id) > 1) SELECT frag_id, count(*) AS n, CAST(sum(gain) AS BIGINT) AS g FROM nodes JOIN p USING (frag_id) WHERE gain >= 1 GROUP BY 1")
