"""Streaming queries: each runs its stream over the event files to the end and returns what the sink holds."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace.plans.iterate import shared_folder
from graphplace.sources.tables import table
from graphplace.streaming import admission

#: vCPUs of a cell of the admission streams.
CAPACITY = 8

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLE_SQL[f.__name__] = sql
        return f

    return add


def _events(spark: SparkSession, d: str, late: bool = False) -> tuple[DataFrame, str]:
    """A stream of the events in four files by time, one a trigger, so that watermarks move between batches. Returns the stream and a working folder.

    late: every 50th event comes three days of event time after its own time, so behind the watermark if a later file has it."""
    work = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    events = table(spark, d, "events")
    comes = F.when(F.lit(late) & (F.col("event_id") % 50 == 0), F.expr("ts + INTERVAL 3 DAYS")).otherwise(F.col("ts"))
    # files are replayed in order of their writing times, so they are written one after the other
    edges = events.select(F.percentile_approx(comes.cast("timestamp").cast("long"), [0.25, 0.5, 0.75], 10_000).alias("q")).first()["q"] or [0, 0, 0]
    at = comes.cast("timestamp").cast("long")
    for i, (lo, hi) in enumerate(zip([None, *edges], [*edges, None])):
        part = events if lo is None else events.where(at > lo)
        part = part if hi is None else part.where(at <= hi)
        part.coalesce(1).write.mode("append").parquet(f"{work}/in")
    return admission.source(spark, f"{work}/in", 1), work


def _run(stream: DataFrame, work: str, mode: str = "append") -> DataFrame:
    spark = stream.sparkSession
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{work}/out").option("checkpointLocation", f"{work}/check").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{work}/out")
    q = admission.write_ledger(stream, f"{work}/out", f"{work}/check") if mode == "ledger" else stream.writeStream.outputMode(mode).foreachBatch(lambda b, i: b.write.mode("overwrite").parquet(f"{work}/out")).option("checkpointLocation", f"{work}/check").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).option("recursiveFileLookup", "true").parquet(f"{work}/out")


_DAY = "strftime(date_trunc('day', ts), '%Y-%m-%d')"


@query(f"SELECT {_DAY} AS day, count(*) AS n, CAST(sum(1 + CAST(floor(value) AS BIGINT) % 4) AS BIGINT) AS cpu FROM events WHERE event_type IN ('signup', 'purchase') GROUP BY 1")
def st_tumbling_arrivals(spark, d):
    e, work = _events(spark, d)
    w = e.where("event_type IN ('signup', 'purchase')").groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n"), F.sum(1 + F.floor("value").cast("long") % 4).alias("cpu"))
    return _run(w, work, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n", "cpu")


@query("SELECT strftime(s, '%Y-%m-%d %H') AS start, count(*) AS n FROM (SELECT date_trunc('hour', ts) - to_hours(unnest(range(6))) AS s FROM events) GROUP BY 1")
def st_sliding_load(spark, d):
    e, work = _events(spark, d)
    w = e.groupBy(F.window("ts", "6 hours", "1 hour")).agg(F.count("*").alias("n"))
    return _run(w, work, "complete").select(F.date_format("window.start", "yyyy-MM-dd HH").alias("start"), "n")


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
SELECT user_id, count(*) AS n FROM s GROUP BY user_id, k""")
def st_session_life(spark, d):
    e, work = _events(spark, d)
    w = e.groupBy(F.session_window("ts", "12 hours"), "user_id").agg(F.count("*").alias("n"))
    return _run(w, work, "complete").select("user_id", "n")


@query("SELECT a.event_id AS arrival, b.event_id AS ending FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 DAY WHERE a.event_type = 'signup' AND b.event_type = 'error'")
def st_interval_join(spark, d):
    e, work = _events(spark, d)
    a = e.where("event_type = 'signup'").select(F.col("event_id").alias("arrival"), F.col("user_id").alias("u"), F.col("ts").alias("t1")).withWatermark("t1", "1 hour")
    b = e.where("event_type = 'error'").select(F.col("event_id").alias("ending"), F.col("user_id").alias("v"), F.col("ts").alias("t2")).withWatermark("t2", "1 hour")
    return _run(a.join(b, F.expr("u = v AND t2 >= t1 AND t2 <= t1 + INTERVAL 1 DAY")).select("arrival", "ending"), work)


@query("SELECT event_id, s_suppkey FROM events JOIN supplier ON user_id = s_suppkey")
def st_static_hosts(spark, d):
    e, work = _events(spark, d)
    return _run(e.join(table(spark, d, "supplier").select("s_suppkey"), F.col("user_id") == F.col("s_suppkey")).select("event_id", "s_suppkey"), work)


@query("SELECT DISTINCT event_id, user_id FROM events")
def st_dedup(spark, d):
    """Every event submitted twice, the second time half an hour later by its own clock; state goes with the watermark."""
    e, work = _events(spark, d)
    twice = e.select("event_id", "user_id", F.explode(F.array(F.col("ts"), F.expr("ts + INTERVAL 30 MINUTES"))).alias("ts"))
    return _run(twice.withWatermark("ts", "2 hours").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"), work)


@query()
def st_admission(spark, d):
    e, work = _events(spark, d)
    return _run(admission.admit(admission.requests(e), CAPACITY), work)


@query()
def st_admission_batch(spark, d):
    """The batch twin of the stream with timers; a test holds them against each other."""
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return admission.admit_batch(admission.requests(e), CAPACITY)


@query()
def st_admission_timers(spark, d):
    """Departures as event-time timers. The RocksDB store is asked for the query's duration only."""
    name = "spark.sql.streaming.stateStore.providerClass"
    was = spark.conf.get(name, None)
    spark.conf.set(name, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        e, work = _events(spark, d)
        return _run(admission.admit_with_timers(admission.requests(e), CAPACITY), work)
    finally:
        if was is None:
            spark.conf.unset(name)
        else:
            spark.conf.set(name, was)


@query()
def st_late_data(spark, d):
    """Daily counts that a watermark of one hour closes; some events come days late and are not counted if their day is closed."""
    e, work = _events(spark, d, late=True)
    w = e.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n"))
    return _run(w, work).select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def st_output_modes(spark, d):
    e, work = _events(spark, d)
    return _run(e.groupBy("event_type").agg(F.count("*").alias("n")), work, "complete")


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def st_update_mode(spark, d):
    """Update mode: batches hold changed groups only; the last row of each group stands."""
    e, work = _events(spark, d)

    def save(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{work}/out/at={number}")

    counts = e.groupBy("event_type").agg(F.count("*").alias("n"))
    counts.writeStream.outputMode("update").foreachBatch(save).option("checkpointLocation", f"{work}/check").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{work}/out").groupBy("event_type").agg(F.max_by("n", "batch").alias("n"))


@query("SELECT event_id, event_type FROM events")
def st_restart(spark, d):
    """A stream that stops and goes on from its checkpoint when more files have come: nothing is lost or doubled."""
    e, work = _events(spark, d)
    out = lambda: e.select("event_id", "event_type").writeStream.format("parquet").option("path", f"{work}/out").option("checkpointLocation", f"{work}/check")
    out().trigger(once=True).start().awaitTermination()
    out().trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{work}/out").select("event_id", "event_type")


@query("SELECT event_id, user_id FROM events WHERE event_type = 'error'")
def sink_foreach_batch(spark, d):
    e, work = _events(spark, d)
    return _run(e.where("event_type = 'error'").select("event_id", "user_id"), work, "ledger")


@query("SELECT count(*) AS n FROM events")
def src_stream_requests(spark, d):
    e, work = _events(spark, d)
    return _run(e.select("event_id"), work).agg(F.count("*").alias("n"))
