"""Registered functions for SQL users. Built-in forms exist for all and are faster; these are for queries as text."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udf, udtf


@udf(T.ArrayType(T.LongType()))
def hg_canonical(members):
    return None if members is None else sorted({m for m in members if m is not None})


@pandas_udf(T.LongType())
def hg_min_degree(vertex: pd.Series) -> int:
    """A grouped aggregate: the least number of rows of any vertex in a group."""
    return int(vertex.value_counts().min()) if len(vertex) else 0


@udtf(returnType=T.StructType([T.StructField("vid", T.LongType()), T.StructField("coef", T.LongType())]))
class HgIncidence:
    """The members of a hyperedge with their coefficients."""

    def eval(self, members: list):
        members = sorted(set(members or []))
        for i, m in enumerate(members):
            yield m, (len(members) - 1 if i == 0 else -1)


def register(spark: SparkSession) -> None:
    spark.udf.register("hg_canonical", hg_canonical)
    spark.udf.register("hg_min_degree", hg_min_degree)
    spark.udtf.register("hg_incidence", HgIncidence)


def hg_level(members, seed: int = 1):
    """The built-in form of a hyperedge's sample level."""
    from .hashing import edge_level

    return edge_level(F.col(members) if isinstance(members, str) else members, seed)
