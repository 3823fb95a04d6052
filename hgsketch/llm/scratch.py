"""Intermediate tables in the folder that the whole cluster shares, and joins on keys that may be hot."""

from __future__ import annotations

import contextlib
import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

#: A key is hot when it holds more than one in this many of all rows; so there are fewer hot keys than this.
HOT_SHARE = 1024
#: Rows of (key, a few numbers) that may be broadcast; a larger side is shuffled.
BROADCAST_ROWS = 500_000

#: Rows, and bytes but for the last row's, that go to a Python worker at once while durable() writes.
BATCH = {"spark.sql.execution.arrow.maxRecordsPerBatch": 1000, "spark.sql.execution.arrow.maxBytesPerBatch": 4 << 20}

_local_dir: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where it is unset, a temporary folder in local mode and the warehouse on a cluster."""
    conf = spark.sparkContext.getConf()
    base = spark.conf.get("spark.checkpoint.dir", None) or conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    if spark.sparkContext.master.startswith("local[") or spark.sparkContext.master == "local":
        if not _local_dir:
            _local_dir.append("file://" + tempfile.mkdtemp(prefix="scratch-"))
        return _local_dir[0]
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_scratch"


def small_batches(spark: SparkSession) -> None:
    """Bounds what goes to a Python worker at once."""
    for k, most in BATCH.items():
        now = spark.conf.get(k, None) or ""
        spark.conf.set(k, str(min(int(now), most) if now.isdigit() and int(now) > 0 else most))


@contextlib.contextmanager
def bounded(spark: SparkSession) -> Iterator[None]:
    """small_batches() for the jobs that run in this context."""
    before = {k: spark.conf.get(k, None) for k in BATCH}
    small_batches(spark)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def durable(df: DataFrame) -> DataFrame:
    """Writes df as Parquet in the shared folder and reads it back: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{spark.sparkContext.applicationId}-{uuid.uuid4().hex}"
    with bounded(spark):  # for this write only: texts can be long
        df.write.parquet(path)
    jvm = spark.sparkContext._jvm
    place = jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(place)
    back = spark.read.schema(df.schema).parquet(path)
    back._scratch_path = path
    return back


def release(*frames: DataFrame) -> None:
    """Deletes the files of durable() tables that nothing reads any more."""
    for df in frames:
        sc = df.sparkSession.sparkContext
        place = sc._jvm.org.apache.hadoop.fs.Path(df._scratch_path)
        place.getFileSystem(sc._jsc.hadoopConfiguration()).delete(place, True)


def plain(names: list[str]) -> list:
    """Columns by their whole names, which may hold dots or backticks."""
    return [F.col(f"`{c.replace('`', '``')}`") for c in names]


def mapped(df: DataFrame, work, added: int = 0) -> DataFrame:
    """df.mapInArrow(work), where work gives df's columns less the last ones that were added.

    The columns may have any names, also such as mapInArrow does not take: but for text they go by number. Whoever
    writes the result does so later, so the bounds on what goes to a worker at once stay set in the session.
    """
    small_batches(df.sparkSession)
    own = df.schema.fields[: len(df.columns) - added]
    safe = [f.name if f.name == "text" else f"_{i}" for i, f in enumerate(own)]
    schema = StructType([StructField(c, f.dataType, f.nullable) for c, f in zip(safe, own, strict=True)])
    numbered = df.toDF(*safe, *[f"_added{i}" for i in range(added)])
    return numbered.mapInArrow(work, schema).toDF(*[f.name for f in own])


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df with a broadcast hint if it has at most so many rows (df must be a durable table), else df for a shuffle join."""
    return F.broadcast(df) if df.count() <= rows else df


def join_hot(left: DataFrame, right: DataFrame, keys: list[str], weight: str, total: int) -> DataFrame:
    """Left join on keys that are unique in right, where right[weight] is the number of left rows of the key.

    Fewer than HOT_SHARE keys can hold more than total / HOT_SHARE rows each: their right rows are broadcast, so
    no task gathers the left rows of a hot key. The other keys are joined by a shuffle. Both sides are durable tables.
    """
    limit = total // HOT_SHARE
    added = [c for c in right.columns if c not in keys]
    hot = F.broadcast(right.filter(F.col(weight) > limit).select(*keys, F.lit(True).alias("_hot"), *added))
    marked = left.join(hot, keys, "left")
    done = marked.filter("_hot").drop("_hot")
    rest = marked.filter("_hot is null").drop("_hot", *added)
    rest = rest.join(right.filter(F.col(weight) <= limit), keys, "left")
    return done.unionByName(rest.select(done.columns))
