"""Sketches of update streams. A sketch is a sum, so late or reordered updates do no harm and windows add up."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import UPDATES
from ..operators.cells import KEYS, _summed, measured, merge
from ..plans.spec import Spec


def read_updates(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """A stream of update files (seq, ts, members, sign)."""
    return spark.readStream.schema(UPDATES).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def _changes(updates: DataFrame) -> DataFrame:
    return updates.groupBy("members").agg(F.sum(F.col("sign").cast("long")).alias("mult")).filter("mult <> 0")


def stream_sketch(updates: DataFrame, spec: Spec, path: str, checkpoint: str):
    """Writes each micro-batch's cells under path/batch=<id>. A batch that is replayed overwrites its own files."""

    def write(batch: DataFrame, batch_id: int) -> None:
        _summed(measured(_changes(batch), spec), KEYS, spec).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return updates.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stream_state_sketch(updates: DataFrame, spec: Spec) -> DataFrame:
    """The stateful variant: one running sum per cell, for outputMode update or complete. Edges are not combined first."""
    rows = measured(updates.select("members", F.col("sign").cast("long").alias("mult")), spec)
    return rows.groupBy(*KEYS).agg(*[F.pmod(F.sum(v), F.lit(2147483647).cast("long")).alias(v) for v in spec.values])


def snapshot(spark: SparkSession, path: str, spec: Spec) -> DataFrame:
    """The sketch of all batches so far."""
    return _summed(spark.read.option("basePath", path).parquet(f"{path}/batch=*").drop("batch"), KEYS, spec)


def compact(spark: SparkSession, path: str, spec: Spec, to: str) -> DataFrame:
    """Writes the sum of all batches as one batch in a new folder."""
    snapshot(spark, path, spec).write.mode("overwrite").parquet(f"{to}/batch=0")
    return snapshot(spark, to, spec)


def windowed_sketch(updates: DataFrame, spec: Spec, width: str = "1 day", watermark: str | None = None) -> DataFrame:
    """Cells for each tumbling window (pane start). In a stream the watermark bounds the state."""
    rows = updates.withColumn("ts", F.col("ts").cast("timestamp"))
    if watermark:
        rows = rows.withWatermark("ts", watermark)
    rows = rows.withColumn("pane", F.window("ts", width)["start"])
    per = rows.groupBy("pane", "members").agg(F.sum(F.col("sign").cast("long")).alias("mult"))
    cells = measured(per, spec, ["pane"])
    return _summed(cells, ["pane", *KEYS], spec)


def sliding_sketch(panes: DataFrame, spec: Spec, first, last) -> DataFrame:
    """The sketch of a run of panes: their sum. Moving on by one pane adds one and subtracts one."""
    return _summed(panes.filter(F.col("pane").between(first, last)).drop("pane"), KEYS, spec)


def slide(cells: DataFrame, entering: DataFrame, leaving: DataFrame, spec: Spec) -> DataFrame:
    minus = leaving.select(*KEYS, *[F.pmod(-F.col(v), F.lit(2147483647).cast("long")).alias(v) for v in spec.values])
    return merge(spec, cells, entering.select(*KEYS, *spec.values), minus)


def session_edges(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """One set of vids for each user's session: events (user_id, ts, vid)."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return rows.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.array_sort(F.collect_set("vid")).alias("members")).select("user_id", F.col("w.start").alias("start"), "members")


def wellformed_stream(updates: DataFrame) -> DataFrame:
    """members, n: in a stream, how often each hyperedge was toggled; odd means present. State is a count for each."""
    return updates.groupBy("members").agg(F.count(F.lit(1)).alias("n"))
