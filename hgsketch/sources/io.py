"""Sinks and sources for sketches and edges."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.spec import Spec


def shared_folder(spark: SparkSession) -> str:
    """A new path in the folder that the cluster shares; a temporary one in local mode only."""
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if base is None:
        base = tempfile.mkdtemp(prefix="sketch-") if spark.sparkContext.master.startswith("local") else spark.conf.get("spark.sql.warehouse.dir")
    return f"{base}/{uuid.uuid4().hex}"


def write_sketch(cells: DataFrame, spec: Spec, path: str) -> None:
    """Cells as Parquet by copy, and the spec as a row of JSON beside them."""
    cells.write.mode("overwrite").partitionBy("copy").parquet(f"{path}/cells")
    cells.sparkSession.createDataFrame([(spec.to_json(),)], "spec string").coalesce(1).write.mode("overwrite").text(f"{path}/spec")


def read_sketch(spark: SparkSession, path: str) -> tuple[DataFrame, Spec]:
    spec = Spec.from_json(spark.read.text(f"{path}/spec").first()[0])
    cells = spark.read.parquet(f"{path}/cells")
    return cells.withColumn("copy", F.col("copy").cast("int")), spec


def round_trip(df: DataFrame, form: str, partition: str | None = None) -> DataFrame:
    """Writes and reads back, by the declared schema."""
    path = shared_folder(df.sparkSession)
    writer = df.write.format(form)
    if form == "csv":
        writer = writer.option("header", True)
    (writer.partitionBy(partition) if partition else writer).save(path)
    reader = df.sparkSession.read.format(form).schema(df.schema)
    return (reader.option("header", True) if form == "csv" else reader).load(path)
