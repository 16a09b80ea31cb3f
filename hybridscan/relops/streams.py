"""Structured Streaming around the methods: replayed with ``availableNow`` into shared storage, so that a stream's result is a batch's."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..geometry import lattice
from ..layouts import LAYOUTS, event_boxes, table
from ..session import ship
from ..storage import new_path
from .joins import box_rows, box_values, theta_join

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
IDLE_HOURS = 12
STANDING = lattice(LAYOUTS["event2d"].domain, 0.4)


def replay(spark: SparkSession, sf_dir: str, name: str = "events", **columns) -> DataFrame:
    """A table's file as a stream."""
    path = f"{sf_dir}/{name}.parquet"
    schema = spark.read.parquet(path).schema
    folder = spark._jvm.org.apache.hadoop.fs.Path(path).getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(spark._jvm.org.apache.hadoop.fs.Path(path)).isDirectory()
    reader = spark.readStream.schema(schema)
    return reader.parquet(path) if folder else reader.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there and reads its sink."""
    spark = stream.sparkSession
    out, marks = new_path(spark, "stream"), new_path(spark, "marks")

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("append" if mode == "append" else "overwrite").parquet(out)

    stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def add(name: str, make, oracle: str | None) -> None:
    QUERIES[name] = make
    if oracle:
        ORACLES[name] = oracle


def _events(spark, sf):
    return replay(spark, sf).select("event_id", "user_id", "event_type", "value", F.col("ts").cast("timestamp").alias("ts"))  # watermarks ask for this type; zone-free either way in a UTC session


def _tumbling(spark, sf):
    counted = _events(spark, sf).groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")
    return drained(counted, "complete")


def _sliding(spark, sf):
    return drained(_events(spark, sf).groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n"), "complete")


def _event_boxes(spark, sf):
    return event_boxes(replay(spark, sf).select("event_id", "user_id", "value", "ts"))


def _boxes(spark, sf):
    """Running box of each user's events: one row of state a user."""
    lo, hi = F.col("box.x_lo"), F.col("box.x_hi")
    return drained(_event_boxes(spark, sf).groupBy(F.col("box.y_lo").cast("long").alias("user_id")).agg(F.min(lo).alias("lo"), F.max(hi).alias("hi"), F.count("*").alias("n")), "complete")


def _idle_boxes(spark, sf):
    """The same box, told by a timer once the watermark has passed a user's last event by ``IDLE_HOURS``; the user's state goes with it.

    Users still active at the end aren't told.  One row of state a user, no group is ever gathered:
    rows arrive in Arrow batches and only their least, greatest and count are kept.
    """
    ship(spark)
    idle = IDLE_HOURS * 3_600_000

    def told(key, frames, state):
        if state.hasTimedOut:
            lo, hi, n, _ = state.get
            state.remove()
            yield pd.DataFrame({"user_id": [key[0]], "lo": [lo], "hi": [hi], "n": [n]})
            return
        lo, hi, n, last = state.get if state.exists else (float("inf"), float("-inf"), 0, 0)
        for rows in frames:
            lo, hi, n, last = min(lo, float(rows["lo"].min())), max(hi, float(rows["hi"].max())), n + len(rows), max(last, int(rows["ms"].max()))
        state.update((lo, hi, n, last))
        state.setTimeoutTimestamp(max(last + idle, state.getCurrentWatermarkMs() + 1))

    arrived = event_boxes(replay(spark, sf).select("event_id", "user_id", "value", "ts"), F.col("user_id").cast("long").alias("user_id"), F.col("ts").cast("timestamp").alias("at"))
    rows = arrived.select("user_id", "at", F.unix_millis("at").alias("ms"), F.col("box.x_lo").alias("lo"), F.col("box.x_hi").alias("hi")).withWatermark("at", "1 hour")
    out, kept = "user_id long, lo double, hi double, n long", "lo double, hi double, n long, last long"
    return drained(rows.groupBy("user_id").applyInPandasWithState(told, out, kept, "append", "EventTimeTimeout"))


def _standing(spark, sf):
    """Standing query boxes over the boxes of arriving events: a fixed, small static side, no state."""
    layout = LAYOUTS["event2d"]
    return drained(theta_join(box_rows(spark, STANDING, layout.dims), _event_boxes(spark, sf), layout.dims))


def _dedup(spark, sf):
    twice = _events(spark, sf).select("event_id", "ts", F.explode(F.array(F.lit(1), F.lit(2))).alias("copy"))
    return drained(twice.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))


def _late(spark, sf):
    """Counts by hour in append mode over events that arrive in batches of four days, every fiftieth of them ten days late.

    A batch drops rows whose hour ended before the watermark of the batch before it; hours are
    told once the watermark has passed them, so the last open ones aren't.
    """
    arrived = table(spark, sf, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.expr("(day(ts) - 1) div 4").alias("batch"))
    arrived = arrived.withColumn("ts", F.when(F.col("event_id") % 50 == 0, F.col("ts") - F.expr("INTERVAL 10 DAYS")).otherwise(F.col("ts")))
    folder = new_path(spark, "arriving")
    for k in range(8):  # one after the other: files arrive by their times
        arrived.filter(F.col("batch") == k).select("event_id", "ts").coalesce(1).write.mode("append").parquet(folder)
    late = spark.readStream.schema("event_id long, ts timestamp").option("maxFilesPerTrigger", 1).parquet(folder)
    counted = late.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))
    return drained(counted.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n"))


def _session(spark, sf):
    counted = _events(spark, sf).groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("n"))
    return drained(counted.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n"), "complete")


def _join(spark, sf):
    """Purchases within an hour after a view of the same user, both sides watermarked."""
    views = _events(spark, sf).filter("event_type = 'view'").select(F.col("user_id").alias("viewer"), F.col("ts").alias("seen"), F.col("event_id").alias("view_id")).withWatermark("seen", "1 hour")
    bought = _events(spark, sf).filter("event_type = 'purchase'").select("user_id", "ts", "event_id").withWatermark("ts", "1 hour")
    return drained(views.join(bought, F.expr("viewer = user_id AND ts >= seen AND ts <= seen + INTERVAL 1 HOUR")).select("view_id", "event_id"))


add("stream_late", _late, """WITH a AS (SELECT (day(ts) - 1) // 4 AS batch, CASE WHEN event_id % 50 = 0 THEN ts - INTERVAL 10 DAY ELSE ts END AS ts FROM events),
m AS (SELECT batch, max(ts) - INTERVAL 1 HOUR AS mark FROM a GROUP BY batch),
w AS (SELECT batch, max(mark) OVER (ORDER BY batch ROWS BETWEEN UNBOUNDED PRECEDING AND 2 PRECEDING) AS mark FROM m)
SELECT date_trunc('hour', a.ts) AS start, count(*) AS n FROM a JOIN w USING (batch)
WHERE (w.mark IS NULL OR date_trunc('hour', a.ts) + INTERVAL 1 HOUR > w.mark) AND date_trunc('hour', a.ts) + INTERVAL 1 HOUR <= (SELECT max(mark) FROM m) GROUP BY 1""")
add("stream_session", _session, "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, session")
add("stream_join", _join, "SELECT v.event_id AS view_id, p.event_id FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR")
add("stream_tumbling", _tumbling, "SELECT date_trunc('hour', ts) AS start, count(*) AS n FROM events GROUP BY 1")
add("stream_sliding", _sliding, "SELECT start, count(*) AS n FROM (SELECT unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS start FROM events) GROUP BY 1")
add("stream_mbr_state", _boxes, f"SELECT y_lo::BIGINT AS user_id, min(x_lo) AS lo, max(x_hi) AS hi, count(*) AS n FROM ({LAYOUTS['event2d'].sql}) GROUP BY 1")
add("stream_mbr_timer", _idle_boxes, f"""SELECT b.y_lo::BIGINT AS user_id, min(b.x_lo) AS lo, max(b.x_hi) AS hi, count(*) AS n FROM ({LAYOUTS['event2d'].sql}) b JOIN events e ON e.event_id = b.obj_id
GROUP BY 1 HAVING max(e.ts) + INTERVAL {IDLE_HOURS} HOUR < (SELECT max(ts) FROM events) - INTERVAL 1 HOUR""")
add("stream_standing", _standing, f"SELECT query_id::INT AS query_id, obj_id FROM ({LAYOUTS['event2d'].sql}) o JOIN {box_values(STANDING, ('x', 'y'))} ON o.x_lo <= q.x_hi AND o.x_hi >= q.x_lo AND o.y_lo <= q.y_hi AND o.y_hi >= q.y_lo")
add("stream_dedup", _dedup, "SELECT event_id FROM events")
