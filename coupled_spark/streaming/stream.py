"""Streams of events as increments of a tensor.

Event time is cast to a zoned timestamp, which watermarks need. Batch-checkable
sinks write Parquet to the shared folder; each run has its own checkpoint.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from coupled_spark.model import CoupledProblem, SparseTensor
from coupled_spark.operators.als import Fit, coupled_als
from coupled_spark.sources.store import commit, scratch


def read_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream, in its own schema."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    rows = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "false").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str, label: str) -> DataFrame:
    """Run what is there to its end. Complete and update results are kept by their last batch."""
    spark = stream.sparkSession
    out, kept = scratch(spark, label), scratch(spark, f"{label}-state")
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", kept).trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", out).start().awaitTermination()
    else:
        writer.foreachBatch(lambda df, n: df.write.mode("overwrite").parquet(out)).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = read_events(spark, sf_dir).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return drain(s.select(F.col("w.start").alias("start"), "event_type", "n"), "complete", "tumbling")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = read_events(spark, sf_dir).groupBy(F.window("ts", "2 days", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return drain(s.select(F.col("w.start").alias("start"), "event_type", "n"), "complete", "sliding")


def sessions(spark: SparkSession, sf_dir: str, gap: str = "12 hours") -> DataFrame:
    s = read_events(spark, sf_dir).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return drain(s.select("user_id", F.col("w.start").alias("start"), "n"), "complete", "sessions")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = read_events(spark, sf_dir).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"])
    return drain(s.select("event_id", "user_id", "event_type"), "append", "dedup")


def with_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", F.col("c_nationkey").alias("nation"))
    s = read_events(spark, sf_dir)
    return drain(s.join(c, s.user_id == c.c_custkey).select("event_id", "nation"), "append", "static-join")


def followed(spark: SparkSession, sf_dir: str, first: str, then: str, within: str = "1 hour") -> DataFrame:
    """Pairs of a user's events of two types, the second within an interval after the first."""
    a = read_events(spark, sf_dir).filter(F.col("event_type") == first).select(F.col("event_id").alias("first_id"), F.col("user_id").alias("u"), F.col("ts").alias("a_ts")).withWatermark("a_ts", "60 days")
    b = read_events(spark, sf_dir).filter(F.col("event_type") == then).select(F.col("event_id").alias("then_id"), F.col("user_id").alias("v"), F.col("ts").alias("b_ts")).withWatermark("b_ts", "60 days")
    near = F.expr(f"u = v and b_ts >= a_ts and b_ts <= a_ts + interval {within}")
    return drain(a.join(b, near).select("first_id", "then_id"), "append", "stream-join")


class RunningCount(StatefulProcessor):
    """Cells of a (user, type) fiber so far."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("n", "n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        n = (self.state.get()[0] if self.state.exists() else 0) + sum(len(x) for x in rows)
        self.state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "event_type": [key[1]], "n": [n]})

    def close(self) -> None:
        pass


def running_nonzeros(spark: SparkSession, sf_dir: str) -> DataFrame:
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        s = read_events(spark, sf_dir).groupBy("user_id", "event_type").transformWithStateInPandas(RunningCount(), "user_id long, event_type string, n long", "Update", "None")
        out = drain(s, "update", "stateful")
    finally:
        spark.conf.set(key, before)
    return out.groupBy("user_id", "event_type").agg(F.max("n").alias("n"))


def merge_increments(spark: SparkSession, sf_dir: str, batch_days: int = 10, rank: int = 2) -> list[Fit]:
    """Tensor increments by batches of days; each fit starts from the factors of the one before."""
    from coupled_spark.sources.ingest import user_type_day

    whole = user_type_day(spark, sf_dir)
    place = scratch(spark, "increments")
    whole.df.withColumn("batch", F.floor(F.col("day") / batch_days)).repartition("batch").write.partitionBy("batch").parquet(place)
    schema = spark.read.parquet(place).schema
    fits: list[Fit] = []
    cells: list[DataFrame] = []

    def merge(df: DataFrame, _: int) -> None:
        # a batch frame lives as long as its batch: what is to be kept is written
        cells.append(commit(df.select(*whole.modes, "val"), "increment"))
        total = cells[0]
        for more in cells[1:]:
            total = total.unionByName(more)
        tensor = SparseTensor.from_frame(total, whole.modes, "val", lengths=whole.lengths)
        tensor = SparseTensor(commit(tensor.df, "merged"), whole.modes, whole.lengths)
        fits.append(coupled_als(CoupledProblem(tensor), rank, max_iter=1, init=fits[-1].factors if fits else "hash"))

    s = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(place)
    s.writeStream.foreachBatch(merge).option("checkpointLocation", scratch(spark, "merge-state")).trigger(availableNow=True).start().awaitTermination()
    return fits
