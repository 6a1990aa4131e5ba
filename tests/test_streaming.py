import os
import time

from pyspark.sql import functions as F

from coupled_spark.streaming import stream


def test_rows_behind_the_watermark_are_dropped(spark, tmp_path):
    source = str(tmp_path / "in")
    rows = [["2024-01-10 08:00:00", "2024-01-10 09:00:00"], ["2024-01-12 08:00:00"], ["2024-01-12 08:30:00"], ["2024-01-09 08:00:00", "2024-01-12 09:00:00"], ["2024-01-15 08:00:00"]]
    for k, times in enumerate(rows):
        spark.createDataFrame([(t,) for t in times], "t string").select(F.to_timestamp("t").alias("ts")).coalesce(1).write.parquet(f"{source}/{k}")
        for f in os.listdir(f"{source}/{k}"):
            os.utime(f"{source}/{k}/{f}", (time.time() - 100 + k, time.time() - 100 + k))
    s = spark.readStream.schema("ts timestamp").option("maxFilesPerTrigger", 1).option("pathGlobFilter", "*.parquet").parquet(f"{source}/*")
    counted = s.withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    got = {str(r.day): r.n for r in stream.drain(counted.select(F.to_date("w.start").alias("day"), "n"), "append", "late").collect()}
    # rows are late by the watermark of the batch before theirs: the ninth came behind the eleventh, the fifteenth is still open
    assert got == {"2024-01-10": 2, "2024-01-12": 3}
