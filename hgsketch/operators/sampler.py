"""One nonzero coordinate of each component's vector, from summed cells, as column expressions.

A cell holds one hyperedge when its member sums over its coefficient are ascending vertex ids whose hash has the cell's
level and whose fingerprints agree. A level is tried as it is, and together with all higher ones.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import hashing
from ..plans.spec import LIMB_BITS, PRIME, Spec
from .local import LocalSketch

GROUP = ["copy", "round", "rep", "comp"]


def inverse(x: Column) -> Column:
    """x to the power PRIME - 2, modulo PRIME."""
    step = lambda s, bit: F.struct(
        F.when(bit == 1, F.pmod(s["r"] * s["b"], F.lit(PRIME).cast("long"))).otherwise(s["r"]).alias("r"),
        F.pmod(s["b"] * s["b"], F.lit(PRIME).cast("long")).alias("b"),
    )
    bits = F.array(*[F.lit((PRIME - 2) >> i & 1) for i in range(31)])
    return F.aggregate(bits, F.struct(F.lit(1).cast("long").alias("r"), x.alias("b")), step, lambda s: s["r"])


def decode_cell(cells: DataFrame, spec: Spec) -> DataFrame:
    """Adds members (null if the cell does not hold exactly one hyperedge) and the signed coefficient."""
    mod = lambda x: F.pmod(x, F.lit(PRIME).cast("long"))
    rows = cells.withColumn("_inv", inverse(F.col("c")))
    limbs = [[mod(F.col(f"s{j}_{b}") * F.col("_inv")) for b in range(spec.limbs)] for j in range(spec.rank)]
    small = reduce(lambda a, b: a & b, [x < (1 << LIMB_BITS) for js in limbs for x in js])
    ids = [reduce(lambda a, b: a + b, [F.shiftleft(x, LIMB_BITS * b) for b, x in enumerate(js)]) for js in limbs]
    rows = rows.withColumn("_ids", F.when((F.col("c") != 0) & small, F.array(*ids)))
    # trailing zeros stand for no member; what is left must ascend
    members = F.filter("_ids", lambda x: x != 0)
    rows = rows.withColumn("members", members)
    shape = (F.size("members") >= 2) & (F.slice("_ids", 1, F.greatest(F.size("members"), F.lit(1))) == F.col("members")) & (F.array_sort(F.array_distinct("members")) == F.col("members"))
    base = hashing.member_hash(F.col("members"))
    level = hashing.level(base, spec.seed, F.col("copy"), F.col("round"), F.col("rep"))
    right = F.when(F.col("nested"), level >= F.col("lvl")).otherwise(level == F.col("lvl"))
    prints = reduce(lambda a, b: a & b, [F.col(f"f{i}") == mod(F.col("c") * hashing.fingerprint(base, spec.seed, i)) for i in (1, 2)])
    good = F.when(F.col("members").isNotNull(), shape & right & prints).otherwise(False)
    signed = F.when(F.col("c") > PRIME // 2, F.col("c") - PRIME).otherwise(F.col("c"))
    return rows.withColumn("members", F.when(good, F.col("members"))).withColumn("coef", signed).drop("_inv", "_ids")


def with_nested(cells: DataFrame, spec: Spec) -> DataFrame:
    """Each level as it is, and summed with all higher ones."""
    above = Window.partitionBy(*GROUP).orderBy(F.desc("lvl")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    nested = cells.select(*GROUP, "lvl", *[F.pmod(F.sum(v).over(above), F.lit(PRIME).cast("long")).alias(v) for v in spec.values])
    return cells.select(*GROUP, "lvl", *spec.values).withColumn("nested", F.lit(False)).unionByName(nested.withColumn("nested", F.lit(True)))


def sample_nonzero(cells: DataFrame, spec: Spec) -> DataFrame:
    """copy, round, comp, members, coef: a hyperedge for each component for which one can be decoded."""
    found = decode_cell(with_nested(cells, spec), spec).filter("members is not null")
    return found.groupBy("copy", "round", "comp").agg(F.min(F.struct("members", "coef")).alias("e")).select("copy", "round", "comp", "e.members", "e.coef")


#: Measurements that a worker decodes at once, at most, where they are spread evenly.
WORKER_CELLS = 200_000


def sample_by_workers(cells: DataFrame, spec: Spec, most: int) -> DataFrame:
    """The same by the array decoder, for cells (at most so many) of one copy and round: each worker has whole components."""
    share = F.pmod(F.xxhash64("comp"), F.lit(max(1, -(-most // WORKER_CELLS))).cast("long"))

    def run(pdf):
        comps, at = np.unique(pdf["comp"], return_inverse=True)
        copy, round_ = int(pdf["copy"].iloc[0]), int(pdf["round"].iloc[0])
        keys = [pdf[k].to_numpy(np.int64) for k in ("copy", "round", "rep")] + [at, pdf["lvl"].to_numpy(np.int64)]
        own = LocalSketch(spec, comps, keys, pdf[spec.values].to_numpy(np.int64))
        _, _, group, ids, coef = own.sample(round_, np.arange(len(comps))[None], np.array([copy]))
        return pd.DataFrame({"copy": copy, "round": round_, "comp": comps[group], "members": [[v for v in e if v] for e in ids.tolist()], "coef": coef})

    return cells.withColumn("share", share).groupBy("share").applyInPandas(run, "copy int, round int, comp long, members array<long>, coef long")


def recover_sparse(cells: DataFrame, spec: Spec) -> DataFrame:
    """All hyperedges that stand alone in some cell of a component: a small support comes out whole."""
    return decode_cell(with_nested(cells, spec), spec).filter("members is not null").select("copy", "comp", "members").distinct()


def sampler_failure_rate(cells: DataFrame, spec: Spec) -> DataFrame:
    """Groups (copy, round, comp) that are not zero, and those of them from which nothing is decoded."""
    groups = cells.select("copy", "round", "comp").distinct()
    got = sample_nonzero(cells, spec).select("copy", "round", "comp", F.lit(1).alias("got"))
    return groups.join(got, ["copy", "round", "comp"], "left").agg(F.count(F.lit(1)).alias("groups"), F.count_if(F.col("got").isNull()).alias("failed"))


def multiplicity(members: Column, coef: Column, inside: Column) -> Column:
    """The multiplicity behind a recovered coefficient; inside: how many members lie in the component, with the first?"""
    n, first = F.size(inside), F.array_contains(inside, F.get(members, F.lit(0)))
    return F.round(coef / F.when(first, F.size(members) - n).otherwise(-n)).cast("long")
