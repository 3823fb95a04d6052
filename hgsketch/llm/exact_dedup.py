"""Exact deduplication by a tree merge of sorted digest runs, in DataFrame operations only.

Every input partition is a run. A run keeps, for each digest, the best row and the number of rows. In each binomial
round the runs whose numbers agree but for the last bits are merged (several ways at once), keeping the best row of
each digest at every level, until one run, spread over the cluster by digest, is left. The best row has the longest
original text, then the smallest doc_id, then the first place. A digest is only merged with an equal one of equal
normalised length.

Nulls: a null text counts as empty; a null doc_id sorts after every other. Empty texts are equal to each other.
Repeated rows: of rows that agree in all respects one is kept. Empty table: empty result. Other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import durable, join_hot, plain, small

SPACE = r"[\x20\x09-\x0D]+"
#: A round merges two to this power runs at once, that is, so many binomial rounds.
MERGE_BITS = 4


def digest(text):
    return F.unhex(F.sha2(F.regexp_replace(F.coalesce(text, F.lit("")), SPACE, ""), 256))


def digest_runs(docs: DataFrame) -> DataFrame:
    """One small row per document: its digest, normalised length, place and run."""
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select("doc_id", text.alias("text")).withColumn("bare", F.regexp_replace("text", SPACE, ""))
    return rows.select(
        "doc_id",
        F.unhex(F.sha2("bare", 256)).alias("digest"),
        F.length("bare").alias("bare_length"),
        F.length("text").alias("length"),
        F.monotonically_increasing_id().alias("place"),
        F.spark_partition_id().alias("run"),
    )


def tree_merge(runs: DataFrame, bits: int = MERGE_BITS) -> DataFrame:
    """digest, bare_length, best (struct), group_size: the run that is left after the last round."""
    best = F.struct((-F.col("length")).alias("shorter"), F.col("doc_id").isNull().alias("no_id"), "doc_id", "place")
    level = runs.groupBy("digest", "bare_length", "run").agg(F.min(best).alias("best"), F.count(F.lit(1)).alias("group_size"))
    most = runs.agg(F.max("run")).first()[0] or 0
    while most:
        most >>= bits
        key = F.shiftright("run", bits).alias("run") if most else F.lit(0).alias("run")
        level = level.groupBy("digest", "bare_length", key).agg(F.min("best").alias("best"), F.sum("group_size").alias("group_size"))
    return level.drop("run")


def exact_groups(docs: DataFrame, bits: int = MERGE_BITS) -> DataFrame:
    """For each row of docs: doc_id, digest, place, keep_id, group_size, kept."""
    runs = durable(digest_runs(docs))
    total = runs.count()
    merged = durable(tree_merge(runs, bits).select("digest", "bare_length", F.col("best.doc_id").alias("keep_id"), F.col("best.place").alias("keep_place"), "group_size"))
    rows = join_hot(runs, merged, ["digest", "bare_length"], "group_size", total)
    return rows.select("doc_id", "digest", "place", "keep_id", "group_size", (F.col("place") == F.col("keep_place")).alias("kept"))


def drop_copies(docs: DataFrame) -> DataFrame:
    """The rows of docs that stay, with all their columns."""
    rows = durable(exact_groups(docs).select("doc_id", "digest", "kept"))
    keys = rows.groupBy("doc_id", "digest").agg(F.count(F.lit(1)).alias("n"), F.max("kept").alias("any_kept"))
    gone = durable(keys.filter("n > 1 or not any_kept"))
    names = docs.columns
    marked = docs.withColumn("__digest", digest(F.col("text")))

    def matches(other):
        return marked["doc_id"].eqNullSafe(other["doc_id"]) & (marked["__digest"] == other["digest"])

    stay = marked.join(small(gone), matches(gone), "left_anti")
    again = gone.filter("any_kept")
    if not again.isEmpty():  # rows that repeat a doc_id with an equal text: the one with the longest text stays
        from pyspark.sql import Window

        order = Window.partitionBy("doc_id", "__digest").orderBy(F.length("text").desc_nulls_last())
        once = marked.join(small(again), matches(again), "left_semi").withColumn("__nth", F.row_number().over(order))
        stay = stay.unionByName(once.filter("__nth = 1").drop("__nth"))
    return stay.select(*plain(names))


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return exact_groups(docs).select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


SQL = r"""
with t as (
  select doc_id, length(coalesce(text, '')) as n, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', '', 'g')) as h from documents
)
select doc_id, first_value(doc_id) over w as keep_id, count(*) over (partition by h) as group_size,
       row_number() over w = 1 as kept, h as text_sha256
from t window w as (partition by h order by n desc, doc_id rows between unbounded preceding and unbounded following)
"""
