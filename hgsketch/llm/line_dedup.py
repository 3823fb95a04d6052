"""Removal of repeated lines by overlapping windows of three lines.

Each three neighbouring non-empty lines of a document are a window, known by a hash. Of equal windows, anywhere in the
corpus, the first (by doc_id, place in the table, line) stays; the lines that the later ones cover are removed.

Nulls: a null text has no lines; a null doc_id comes after all others. Documents of fewer than three lines have no
window and stay as they are. Repeated rows are documents of their own: the first one stays. Empty table: empty result.
Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import durable, join_hot, mapped, plain
from .words import LINE_END, chained, slices, spans

LINES = 3


def line_windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        hashes, heads = spans(batch.column("text").fill_null(""), LINE_END, fold=False)
        found = [chained(hashes[a:b], LINES).view(np.int64) for a, b in zip(heads[:-1], heads[1:], strict=True)]
        flat = pa.ListArray.from_arrays(np.cumsum([0, *map(len, found)]).astype(np.int32), pa.array(np.concatenate([*found, np.empty(0, np.int64)])))
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(np.diff(heads)), flat], ["doc_id", "n_lines", "windows"])


def repeated_lines(docs: DataFrame) -> DataFrame:
    """doc_id, place, n_lines, removed (the numbers of the removed non-empty lines) for each row of docs."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(line_windows, "doc_id long, n_lines long, windows array<long>")
    rows = durable(rows.withColumn("place", F.monotonically_increasing_id()))
    windows = rows.select("doc_id", "place", F.posexplode("windows").alias("line", "hash"))
    order = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "place", "line")
    again = durable(windows.groupBy("hash").agg(F.min(order).alias("first"), F.count(F.lit(1)).alias("n")).filter("n > 1").select("hash", F.col("first.place").alias("place1"), F.col("first.line").alias("line1"), "n"))
    later = join_hot(windows, again, ["hash"], "n", rows.agg(F.sum("n_lines")).first()[0] or 0)
    later = later.filter("n is not null and (place <> place1 or line <> line1)")
    covered = F.flatten(F.transform("at", lambda p: F.sequence(p, p + (LINES - 1))))
    cut = later.groupBy("place").agg(F.collect_list("line").alias("at")).select("place", F.sort_array(F.array_distinct(covered)).alias("removed"))
    return rows.select("doc_id", "place", "n_lines").join(cut, "place", "left").withColumn("removed", F.coalesce("removed", F.array().cast("array<int>")))


def query(spark, sf_dir: str) -> DataFrame:
    rows = repeated_lines(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return rows.select("doc_id", "n_lines", F.size("removed").cast("long").alias("n_removed"), F.array_join(F.col("removed").cast("array<string>"), ",").alias("removed"))


def without_repeats(docs: DataFrame) -> DataFrame:
    """docs with the repeated lines taken out of text; all other columns as they are."""
    names = docs.columns
    source = durable(docs.withColumn("__place", F.monotonically_increasing_id()))
    found = repeated_lines(source.select(F.col("__place").alias("doc_id"), "text")).select(F.col("doc_id").alias("__place"), F.col("removed").alias("__removed"))
    rows = source.join(found.filter(F.size("__removed") > 0), "__place", "left")
    return mapped(rows.select(*plain(names), "__removed"), _cut, 1)


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        out = []
        for text, removed in zip(batch.column("text").to_pylist(), batch.column(batch.num_columns - 1).to_pylist(), strict=True):
            if removed:
                gone, number, kept = set(removed), -1, []
                for line in text.split("\n"):
                    number += line != ""
                    if line == "" or number not in gone:
                        kept.append(line)
                text = "\n".join(kept)
            out.append(text)
        i = batch.schema.get_field_index("text")
        yield batch.set_column(i, "text", pa.array(out, batch.schema.field("text").type)).select(range(batch.num_columns - 1))


SQL = r"""
with l as (
  select doc_id, list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: x <> '') as lines from documents
), w as (
  select doc_id, i as line, lines[i + 1] || chr(10) || lines[i + 2] || chr(10) || lines[i + 3] as body
  from (select doc_id, lines, unnest(range(0, greatest(len(lines) - 2, 0))) as i from l)
), n as (
  select doc_id, line, row_number() over (partition by body order by doc_id, line) as nth from w
), c as (
  select doc_id, unnest([line, line + 1, line + 2]) as line from n where nth > 1
), d as (
  select doc_id, count(distinct line) as n_removed, array_to_string(list_sort(list_distinct(list(line))), ',') as removed from c group by doc_id
)
select l.doc_id, len(lines) as n_lines, coalesce(n_removed, 0) as n_removed, coalesce(removed, '') as removed from l left join d using (doc_id)
"""
