"""Event streams: windows, late rows, deduplication, joins, and a standing star that keeps each pivot's best leaves."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.relational import _scratch
from ..sources.graphs import table

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def stream_events(spark: SparkSession, sf_dir: str, slices: int = 4, rows_a_file: int = 1_000_000) -> DataFrame:
    """The events replayed as `slices` equal spans of their time, one a trigger. Each span is written by as many tasks as its rows need, one span
    after the other, so that files are older the earlier their rows; a real stream is read from where it lands."""
    path = _scratch(spark)
    e = table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props").where("ts is not null")
    lo, hi, n = e.agg(F.min(F.unix_micros("ts")), F.max(F.unix_micros("ts")), F.count("*")).head()
    files = max(1, -(-n // (slices * rows_a_file)))
    for k in range(slices):
        part = e.where((F.unix_micros("ts") >= lo + (hi + 1 - lo) * k // slices) & (F.unix_micros("ts") < lo + (hi + 1 - lo) * (k + 1) // slices)) if n else e
        part.repartition(files, "event_id").write.mode("append").parquet(path)
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files).parquet(path)


def drained(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run the stream over what is there into a table and return it."""
    spark = df.sparkSession
    out, state = _scratch(spark), _scratch(spark)
    if mode == "append":
        q = df.writeStream.format("parquet").option("checkpointLocation", state).outputMode("append").trigger(availableNow=True).start(out)
        q.awaitTermination()
        return spark.read.schema(df.schema).parquet(out)
    name = f"sl_{uuid.uuid4().hex}"

    def upsert(batch: DataFrame, epoch: int) -> None:
        batch.withColumn("_epoch", F.lit(epoch)).write.mode("append").parquet(out)

    q = df.writeStream.foreachBatch(upsert).option("checkpointLocation", state).outputMode(mode).queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(out)


def stream_tumbling(spark, d):
    e = stream_events(spark, d).withWatermark("ts", "10 minutes")
    return drained(e.groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n"))


def stream_sliding(spark, d):
    e = stream_events(spark, d).withWatermark("ts", "10 minutes")
    return drained(e.groupBy(F.window("ts", "1 hour", "30 minutes")).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n"))


def stream_session(spark, d):
    e = stream_events(spark, d).withWatermark("ts", "10 minutes")
    return drained(e.groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), "user_id", "n"))


def stream_dedupe(spark, d):
    e = stream_events(spark, d)
    twice = e.unionByName(e).withWatermark("ts", "10 minutes")
    return drained(twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"))


def stream_late_drop(spark, d):
    """Rows later than the watermark are dropped by the windowed count."""
    e = stream_events(spark, d).withColumn("ts", F.when(F.col("event_id") % 100 == 0, F.col("ts") - F.expr("interval 1 hour")).otherwise(F.col("ts")))
    return drained(e.withWatermark("ts", "10 minutes").groupBy(F.window("ts", "10 minutes")).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n"))


def stream_static_candidates(spark, d):
    wanted = spark.createDataFrame([("click", 1_000_000), ("view", 600_000)], "event_type string, score long")
    return drained(stream_events(spark, d).join(F.broadcast(wanted), "event_type").select("event_id", "score"))


def stream_stream_coactive(spark, d):
    a = stream_events(spark, d).withWatermark("ts", "10 minutes").select(F.col("event_id").alias("a_id"), F.col("user_id").alias("a_user"), F.col("event_type").alias("a_type"), F.col("ts").alias("a_ts"))
    b = stream_events(spark, d).withWatermark("ts", "10 minutes").select(F.col("event_id").alias("b_id"), F.col("user_id").alias("b_user"), F.col("event_type").alias("b_type"), F.col("ts").alias("b_ts"))
    on = (F.col("a_type") == F.col("b_type")) & (F.col("a_user") != F.col("b_user")) & (F.col("b_ts") > F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr("interval 2 minutes"))
    return drained(a.join(b, on).select("a_id", "b_id"))


def standing_star(spark, d, keep: int = 3):
    """For each user (pivot) the best values of each event type (slot), `keep` deep, as events arrive; the last state of each user is its answer."""

    def update(key, batches, state):
        held: dict[str, list[float]] = {k: list(v) for k, v in zip(state.get[0], state.get[1])} if state.exists else {}
        for pdf in batches:
            for kind, v in zip(pdf.event_type, pdf.value):
                held[kind] = sorted({*held.get(kind, []), round(float(v), 6)}, reverse=True)[:keep]
        kinds = sorted(held)
        state.update((kinds, [held[k] for k in kinds]))
        yield pd.DataFrame({"user_id": [key[0]], "slots": [len(kinds)], "score": [round(sum(held[k][0] for k in kinds), 6)]})

    e = stream_events(spark, d).where("user_id is not null and event_type is not null and value is not null").select("user_id", "event_type", "value")
    out = e.groupBy("user_id").applyInPandasWithState(update, "user_id long, slots int, score double", "kinds array<string>, best array<array<double>>", "update", "NoTimeout")
    rows = drained(out, "update")
    return rows.groupBy("user_id").agg(F.max_by("slots", "_epoch").alias("slots"), F.max_by("score", "_epoch").alias("score"))


def stream_foreach_batch(spark, d):
    """Counts by type, every batch merged into what the earlier ones left."""
    rows = drained(stream_events(spark, d).groupBy("event_type").agg(F.count("*").alias("n")), "update")
    return rows.groupBy("event_type").agg(F.max_by("n", "_epoch").alias("n"))


OPS = {f.__name__: f for f in (stream_tumbling, stream_sliding, stream_session, stream_dedupe, stream_late_drop, stream_static_candidates, stream_stream_coactive, standing_star, stream_foreach_batch)}
_BOUNDS = "b AS (SELECT epoch_us(min(ts)) AS lo, epoch_us(max(ts)) AS hi FROM events)"
SQL = {
    # A window is out once it ends 10 minutes before the latest event.
    "stream_tumbling": """SELECT * FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts::TIMESTAMP) AS start, event_type, count(*)::BIGINT AS n FROM events WHERE ts IS NOT NULL GROUP BY ALL)
WHERE start + INTERVAL 1 HOUR <= (SELECT max(ts)::TIMESTAMP - INTERVAL 10 MINUTE FROM events)""",
    "stream_sliding": """SELECT * FROM (SELECT time_bucket(INTERVAL 30 MINUTE, ts::TIMESTAMP) - INTERVAL 30 MINUTE * i AS start, count(*)::BIGINT AS n FROM events, range(2) r(i) WHERE ts IS NOT NULL GROUP BY ALL)
WHERE start + INTERVAL 1 HOUR <= (SELECT max(ts)::TIMESTAMP - INTERVAL 10 MINUTE FROM events)""",
    "stream_session": """SELECT min(t) AS start, user_id, count(*)::BIGINT AS n FROM (
  SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY t, event_id) AS run FROM (
    SELECT event_id, user_id, ts::TIMESTAMP AS t, CASE WHEN ts::TIMESTAMP < lag(ts::TIMESTAMP) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WHERE ts IS NOT NULL WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)))
GROUP BY user_id, run HAVING max(t) + INTERVAL 30 MINUTE <= (SELECT max(ts)::TIMESTAMP - INTERVAL 10 MINUTE FROM events)""",
    "stream_stream_coactive": """SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.event_type = b.event_type AND a.user_id <> b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 MINUTE""",
    "stream_late_drop": f"""WITH {_BOUNDS},
e AS (SELECT event_id, CASE WHEN event_id % 100 = 0 THEN ts::TIMESTAMP - INTERVAL 1 HOUR ELSE ts::TIMESTAMP END AS t, max(k) AS k FROM events, b, range(4) r(k)
  WHERE epoch_us(ts) >= lo + (hi + 1 - lo) * k // 4 GROUP BY ALL),
mark AS (SELECT k + 2 AS k, max(max(t)) OVER (ORDER BY k) - INTERVAL 10 MINUTE AS mark FROM e GROUP BY k),
kept AS (SELECT time_bucket(INTERVAL 10 MINUTE, t) AS start FROM e LEFT JOIN mark USING (k) WHERE mark IS NULL OR time_bucket(INTERVAL 10 MINUTE, t) + INTERVAL 10 MINUTE > mark)
SELECT start, count(*)::BIGINT AS n FROM kept GROUP BY start HAVING start + INTERVAL 10 MINUTE <= (SELECT max(t) - INTERVAL 10 MINUTE FROM e)""",
    "standing_star": "SELECT user_id, count(*)::INT AS slots, round(sum(v), 6) AS score FROM (SELECT user_id, event_type, round(max(value), 6) AS v FROM events WHERE user_id IS NOT NULL AND event_type IS NOT NULL AND value IS NOT NULL GROUP BY ALL) GROUP BY user_id",
    "stream_foreach_batch": "SELECT event_type, count(*)::BIGINT AS n FROM events GROUP BY event_type",
    "stream_dedupe": "SELECT DISTINCT event_id, user_id FROM events",
    "stream_static_candidates": "SELECT event_id, (CASE event_type WHEN 'click' THEN 1000000 ELSE 600000 END)::BIGINT AS score FROM events WHERE event_type IN ('click', 'view')",
}
