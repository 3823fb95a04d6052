"""Hyperedges, vertices and update streams as DataFrames.

A hyperedge is an ascending array of 2 to r distinct positive BIGINT vertex ids. Updates carry a sign of 1 or -1. Rows with
null members are dropped; so are singletons; larger hyperedges are refused by filter and can be counted.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

UPDATES = "seq BIGINT, ts TIMESTAMP_NTZ, members ARRAY<BIGINT>, sign INT"
EDGES = "members ARRAY<BIGINT>, mult BIGINT"
VERTICES = "vid BIGINT, vkey STRING"
#: Vertex ids are a natural key times this, plus a tag for its type, so that types never collide.
TAGS = 8
TAG = {"region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "order": 6, "user": 1, "k": 2, "doc": 1, "line": 2, "item": 3, "page": 1, "host": 2}


def vertex(key: Column, kind: str) -> Column:
    """The id of a vertex with a natural key of 0 or more."""
    return (key.cast("long") + 1) * TAGS + TAG[kind]


def text_vertex(text: Column, kind: str) -> Column:
    """The id of a vertex that a string names: 58 bits of its hash, positive. Needs two limbs."""
    return F.shiftrightunsigned(F.xxhash64(text), 9) * TAGS + TAG[kind]


def canonical(members: Column) -> Column:
    return F.array_sort(F.array_distinct(F.filter(members, lambda x: x.isNotNull())))


def sized(edges: DataFrame, rank: int) -> DataFrame:
    """Hyperedges of 2 to rank members."""
    return edges.filter(F.size("members").between(2, rank))


def size_guard(edges: DataFrame, rank: int) -> DataFrame:
    """How many rows are singletons or empty, within the rank, and beyond it."""
    n = F.size("members")
    return edges.agg(F.count_if(n < 2).alias("too_small"), F.count_if(n.between(2, rank)).alias("within"), F.count_if(n > rank).alias("too_large"))


def as_set(edges: DataFrame, rank: int = 2) -> DataFrame:
    """Each hyperedge once."""
    return sized(edges.select(canonical(F.col("members")).alias("members")), rank).distinct().withColumn("mult", F.lit(1).cast("long"))


def net(updates: DataFrame) -> DataFrame:
    """The hyperedges that are present after all updates, with multiplicities."""
    return updates.groupBy("members").agg(F.sum(F.col("sign").cast("long")).alias("mult")).filter("mult <> 0")


def toggled(updates: DataFrame) -> DataFrame:
    """Gives occurrences of each hyperedge alternating signs, in the order of seq."""
    nth = F.row_number().over(Window.partitionBy("members").orderBy("seq"))
    return updates.withColumn("sign", F.when(nth % 2 == 1, 1).otherwise(-1))


def validate_stream(updates: DataFrame) -> DataFrame:
    """Updates at which a hyperedge's running multiplicity is negative."""
    running = F.sum("sign").over(Window.partitionBy("members").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0))
    return updates.withColumn("running", running).filter("running < 0")


def vertices_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode("members").alias("vid")).distinct()


def incidence(edges: DataFrame) -> DataFrame:
    """A row for each member: the first one carries size - 1, each other -1, times the multiplicity."""
    rows = edges.select("members", "mult", F.posexplode("members").alias("pos", "vid"))
    return rows.select("vid", "members", (F.when(F.col("pos") == 0, F.size("members") - 1).otherwise(-1) * F.col("mult")).cast("long").alias("coef"))


def cut(edges: DataFrame, side: DataFrame) -> DataFrame:
    """Hyperedges with members inside and outside side (vid)."""
    inside = edges.select("members", F.explode("members").alias("vid")).join(side, "vid", "left_semi").groupBy("members").agg(F.count(F.lit(1)).alias("inside"))
    return edges.join(inside.filter(F.col("inside") < F.size("members")).select("members"), "members", "left_semi")


def cut_by_incidence(edges: DataFrame, side: DataFrame) -> DataFrame:
    """The same by cancellation: the sum of the side's vectors is nonzero on the cut only."""
    return incidence(edges).join(side, "vid", "left_semi").groupBy("members").agg(F.sum("coef").alias("value")).filter("value <> 0")


def cut_weight(edges: DataFrame, side: Column, weight: Column) -> DataFrame:
    """The total weight of hyperedges that cross a side given as an array."""
    inside = F.size(F.array_intersect("members", side))
    return edges.agg(F.coalesce(F.sum(F.when((inside > 0) & (inside < F.size("members")), weight)), F.lit(0.0)).alias("cut"))
