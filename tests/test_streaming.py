"""Late rows, and what streams keep."""

import time

from pyspark.sql import functions as F

from distagg.streaming.streams import drained


def test_rows_behind_the_watermark_are_dropped(spark, tmp_path):
    parts = [[("2024-01-01 10:00:00", 1), ("2024-01-01 12:00:00", 2)], [("2024-01-01 12:05:00", 3)], [("2024-01-01 10:01:00", 4), ("2024-01-01 15:00:00", 5)], [("2024-01-01 15:01:00", 6)]]
    for i, rows in enumerate(parts):
        df = spark.createDataFrame(rows, "t string, v int").select(F.col("t").cast("timestamp").alias("ts"), "v")
        df.coalesce(1).write.mode("append").parquet(f"file://{tmp_path}/in")
        time.sleep(1.1)
    stream = spark.readStream.schema("ts timestamp, v int").option("maxFilesPerTrigger", 1).parquet(f"file://{tmp_path}/in")
    counts = stream.withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    out = {r["h"]: r["n"] for r in drained(counts, "append").select(F.hour("window.start").alias("h"), "n").collect()}
    assert out[10] == 1 and out[12] == 2
