"""Windows over event streams, run to the end of what is there (availableNow) and read back."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.io import shared_folder


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream: its file, or the files of its folder."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def run_to_memory(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """All rows of a streaming query whose result is small."""
    name = "q" + uuid.uuid4().hex
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", shared_folder(stream.sparkSession)).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def run_to_table(stream: DataFrame, fold) -> DataFrame:
    """A stream whose state is large: fold gives the state after a micro-batch from the rows of the state before (None at
    first) and of the batch. States are tables in the shared folder, one for each batch; a batch that is replayed writes
    its own again. The driver holds no rows.
    """
    spark, path = stream.sparkSession, shared_folder(stream.sparkSession)
    states: dict[int, str] = {}

    def step(batch: DataFrame, batch_id: int) -> None:
        before = states.get(max((i for i in states if i < batch_id), default=-1))
        states[batch_id] = f"{path}/state={batch_id}"
        fold(batch.sparkSession.read.parquet(before) if before else None, batch).write.mode("overwrite").parquet(states[batch_id])
        for old in sorted(states)[:-2]:  # the one before stays for a replay
            place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(states.pop(old))
            place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)

    stream.writeStream.foreachBatch(step).option("checkpointLocation", f"{path}/check").trigger(availableNow=True).start().awaitTermination()
    if states:
        return spark.read.parquet(states[max(states)])
    empty = spark.createDataFrame([], stream.schema)
    return fold(None, empty)


def tumbling(stream: DataFrame, width: str = "1 day") -> DataFrame:
    return stream.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(stream: DataFrame, width: str = "2 days", step: str = "1 day") -> DataFrame:
    return stream.groupBy(F.window("ts", width, step).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(stream: DataFrame, gap: str = "6 hours") -> DataFrame:
    return stream.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def fold_sessions(before: DataFrame | None, batch: DataFrame, gap: str = "6 hours") -> DataFrame:
    """user_id, start, last, n: the sessions of a batch, joined with the earlier ones that they touch. An event that comes
    the whole gap after the last one begins a new session."""
    own = batch.select("user_id", F.col("ts").alias("start"), F.col("ts").alias("last"), F.lit(1).cast("long").alias("n"))
    by = Window.partitionBy("user_id").orderBy("start", "last")
    upto = F.max("last").over(by.rowsBetween(Window.unboundedPreceding, -1))
    rows = (own if before is None else before.unionByName(own)).withColumn("fresh", F.when(F.col("start") < upto + F.expr(f"interval {gap}"), 0).otherwise(1))
    rows = rows.withColumn("k", F.sum("fresh").over(by.rowsBetween(Window.unboundedPreceding, 0)))
    return rows.groupBy("user_id", "k").agg(F.min("start").alias("start"), F.max("last").alias("last"), F.sum("n").alias("n")).drop("k")


def fold_toggles(before: DataFrame | None, batch: DataFrame) -> DataFrame:
    """user_id, k, n: how often each pair was toggled so far."""
    k = F.get_json_object("props", "$.k").cast("long").alias("k")
    own = batch.select("user_id", k).groupBy("user_id", "k").agg(F.count(F.lit(1)).alias("n"))
    return own if before is None else before.unionByName(own).groupBy("user_id", "k").agg(F.sum("n").alias("n"))


def toggles(stream: DataFrame) -> DataFrame:
    """user_id, k, present: state is one count for each pair; odd means present."""
    k = F.get_json_object("props", "$.k").cast("long").alias("k")
    return stream.groupBy("user_id", k).agg((F.count(F.lit(1)) % 2 == 1).alias("present"))
