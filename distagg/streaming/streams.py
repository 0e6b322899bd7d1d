"""Streams over events: windows, sessions, state, deduplication, joins, merging.

Events are written as several files and replayed with all that is available;
sinks are Parquet folders in the shared scratch space.  Nothing is late in a
replay, so results equal the batch query over the same rows.
"""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from distagg.algebra.spec import AVG
from distagg.sources.scratch import root
from distagg.sources.tables import table

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def query(sql: str):
    def keep(fn):
        QUERIES[fn.__name__], ORACLE[fn.__name__] = fn, sql
        return fn

    return keep


def replay(rows: DataFrame, files: int = 4, key: str = "event_id") -> DataFrame:
    """A stream over the rows, one file a batch, in ranges of a key."""
    spark, path = rows.sparkSession, f"{root(rows.sparkSession)}/stream-in-{uuid.uuid4().hex}"
    rows.repartitionByRange(files, key).write.parquet(path)
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(path)


def events(spark, d) -> DataFrame:
    rows = table(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")
    return replay(rows)


def drained(stream: DataFrame, mode: str) -> DataFrame:
    """Run a stream to its end and read what its sink holds.

    ``complete`` keeps the last table; other modes keep all rows with the
    number of the batch they came in.
    """
    spark = stream.sparkSession
    at = f"{root(spark)}/stream-out-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        if mode == "complete":
            batch.write.mode("overwrite").parquet(f"{at}/rows")
        else:
            batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{at}/rows/{number:06d}")

    run = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).foreachBatch(keep).start()
    run.awaitTermination()
    if mode == "complete":
        return spark.read.parquet(f"{at}/rows")
    return spark.read.option("recursiveFileLookup", "true").parquet(f"{at}/rows")


HOUR = "floor(epoch(ts))::BIGINT"


@query(f"SELECT (({HOUR}) // 86400) * 86400 AS start, event_type, count(*) AS n, round(sum(value), 2) AS v FROM events GROUP BY ALL")
def stream_tumbling(spark, d):
    w = events(spark, d).withWatermark("ts", "60 days").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 2).alias("v"))
    return drained(w, "complete").select(F.unix_timestamp("window.start").alias("start"), "event_type", "n", "v")


@query(f"""SELECT start, count(*) AS n FROM (SELECT unnest([(({HOUR}) // 43200) * 43200, (({HOUR}) // 43200) * 43200 - 43200]) AS start FROM events) GROUP BY start""")
def stream_sliding(spark, d):
    w = events(spark, d).withWatermark("ts", "60 days").groupBy(F.window("ts", "1 day", "12 hours")).agg(F.count(F.lit(1)).alias("n"))
    return drained(w, "complete").select(F.unix_timestamp("window.start").alias("start"), "n")


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events),
  s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, new DESC ROWS UNBOUNDED PRECEDING) AS part FROM g)
  SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start, count(*) AS n FROM s GROUP BY user_id, part""")
def stream_session(spark, d):
    w = events(spark, d).withWatermark("ts", "60 days").groupBy(F.session_window("ts", "2 hours"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drained(w, "complete").select("user_id", F.unix_timestamp("session_window.start").alias("start"), "n")


@query("SELECT user_id, round(avg(value), 6) AS mean, count(value) AS n FROM events GROUP BY user_id")
def stream_accumulator(spark, d):
    """The accumulator of an average as state of each user."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    def update(key, parts, state):
        held = state.get if state.exists else AVG.init()
        for part in parts:
            for v in part["value"]:
                held = AVG.step(held, (None if pd.isna(v) else float(v),))
        state.update(held)
        (mean,) = next(iter(AVG.final(held)))
        yield pd.DataFrame({"user_id": [key[0]], "mean": [mean], "n": [held[1]]})

    out = events(spark, d).groupBy("user_id").applyInPandasWithState(update, "user_id long, mean double, n long", AVG.state, "update", GroupStateTimeout.NoTimeout)
    last = drained(out, "update").groupBy("user_id").agg(F.max_by(F.struct("mean", "n"), "batch").alias("s"))
    return last.select("user_id", F.round("s.mean", 6).alias("mean"), "s.n")


@query("SELECT event_id, user_id FROM events")
def stream_dedup(spark, d):
    """Every event twice, told once."""
    rows = table(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id")
    stream = replay(rows.union(rows)).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"])
    return drained(stream.select("event_id", "user_id"), "append").drop("batch")


@query("SELECT event_id, c_name FROM events JOIN customer ON user_id = c_custkey")
def stream_static_join(spark, d):
    customers = table(spark, d, "customer").select("c_custkey", "c_name")
    met = events(spark, d).join(customers, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_name")
    return drained(met, "append").drop("batch")


@query("""SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase'
  AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR""")
def stream_join(spark, d):
    clicks = events(spark, d).where("event_type = 'click'").select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta")).withWatermark("ta", "60 days")
    bought = events(spark, d).where("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb")).withWatermark("tb", "60 days")
    met = clicks.join(bought, F.expr("ua = ub AND tb > ta AND tb <= ta + INTERVAL 6 HOURS"))
    return drained(met.select("a", "b"), "append").drop("batch")


@query("SELECT event_type, count(*) AS n, round(sum(value), 2) AS v, max(value) AS most FROM events GROUP BY 1")
def stream_incremental(spark, d):
    """Partial states of each micro-batch merged into a stored table.

    Merging is legal because the states' combiner is associative; each version
    of the table is written beside the last, so a repeated batch is harmless.
    """
    at = f"{root(spark)}/stream-merge-{uuid.uuid4().hex}"
    last: list[str] = []

    def merge(batch: DataFrame, number: int) -> None:
        part = batch.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("v"), F.max("value").alias("most"))
        if last:
            part = spark.read.parquet(last[-1]).unionByName(part).groupBy("event_type").agg(F.sum("n").alias("n"), F.sum("v").alias("v"), F.max("most").alias("most"))
        part.write.mode("overwrite").parquet(f"{at}/v{number}")
        last.append(f"{at}/v{number}")

    events(spark, d).writeStream.option("checkpointLocation", f"{at}/state").trigger(availableNow=True).foreachBatch(merge).start().awaitTermination()
    return spark.read.parquet(last[-1]).withColumn("v", F.round("v", 2))
