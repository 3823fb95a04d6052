"""Sketches as DataFrames of cells, and their linear algebra.

A cell (copy, round, rep, vid, lvl) holds sums modulo a prime over the hyperedges of one vertex that hash to one level: of
the coefficients, of the coefficients times each member, and times two fingerprints. Sketches are built by one aggregation
with partial sums before the shuffle; merging, subtracting and updating are sums of cells.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import hashing
from ..plans.spec import LIMB_BITS, PRIME, TOP_LEVEL, Spec

KEYS = ["copy", "round", "rep", "vid", "lvl"]


def _mod(x: Column) -> Column:
    return F.pmod(x, F.lit(PRIME).cast("long"))


def _summed(rows: DataFrame, keys: list[str], spec: Spec) -> DataFrame:
    """Sums the values modulo the prime; cells that became zero are left out."""
    out = rows.groupBy(*keys).agg(*[_mod(F.sum(v)).alias(v) for v in spec.values])
    return out.filter(reduce(lambda a, b: a | b, [F.col(v) != 0 for v in spec.values]))


def measured(edges: DataFrame, spec: Spec, along: list[str] | None = None, only: int | None = None) -> DataFrame:
    """Uncombined cell rows of edges (members, mult[, copies]); copies, an array, restricts an edge to some copies.

    along: further columns of edges that the rows carry. only: one round instead of all.
    """
    along = along or []
    copies = F.col("copies") if "copies" in edges.columns else F.sequence(F.lit(0), F.lit(spec.copies - 1))
    rows = edges.select("members", "mult", copies.alias("copies"), *along, F.posexplode("members").alias("pos", "vid"))
    coef = F.when(F.col("pos") == 0, F.size("members") - 1).otherwise(-1) * F.col("mult")
    base = hashing.member_hash(F.col("members"))
    rows = rows.select("vid", "members", _mod(coef.cast("long")).alias("c"), base.alias("base"), "copies", *along)
    mask = (1 << LIMB_BITS) - 1
    limb = lambda j, b: F.coalesce(F.shiftright(F.get("members", F.lit(j)), LIMB_BITS * b).bitwiseAND(mask), F.lit(0).cast("long"))
    values = [_mod(F.col("c") * limb(j, b)).alias(f"s{j}_{b}") for j in range(spec.rank) for b in range(spec.limbs)]
    values += [_mod(F.col("c") * hashing.fingerprint(F.col("base"), spec.seed, i)).alias(f"f{i}") for i in (1, 2)]
    rows = rows.select("vid", "base", "c", *values, *along, F.explode("copies").alias("copy"))
    first, last = (0, spec.rounds) if only is None else (only, only + 1)
    rows = rows.select("*", F.explode(F.sequence(F.lit(first * spec.reps), F.lit(last * spec.reps - 1))).alias("at"))
    rows = rows.withColumns({"round": F.floor(F.col("at") / spec.reps).cast("int"), "rep": (F.col("at") % spec.reps).cast("int")})
    return rows.withColumn("lvl", hashing.level(F.col("base"), spec.seed, F.col("copy"), F.col("round"), F.col("rep"))).select(*KEYS, *spec.values, *along)


def sketch(edges: DataFrame, spec: Spec) -> DataFrame:
    """The cells of a set or multiset of hyperedges."""
    return _summed(measured(edges, spec), KEYS, spec)


def expected_cells(edges: DataFrame, spec: Spec, halvings: int = 0) -> int:
    """How many cells the sketch of a set has on average over seeds, from the degrees alone: no sketch is built.

    halvings: the copies are dealt to so many further samples, each with half the edges of the one before.
    """
    degrees = edges.select(F.explode("members").alias("vid")).groupBy("vid").agg(F.count(F.lit(1)).alias("d")).groupBy("d").agg(F.count(F.lit(1)).alias("n")).collect()
    levels = sum(r["n"] * sum(1 - (1 - 0.5 ** (x + 1)) ** (r["d"] / 2**i) for x in range(TOP_LEVEL)) for r in degrees for i in range(halvings + 1))
    return int(levels * spec.copies / (halvings + 1) * spec.rounds * spec.reps)


def merge(spec: Spec, *parts: DataFrame) -> DataFrame:
    """The sketch of the union of what the parts have seen."""
    return _summed(reduce(DataFrame.unionByName, parts), KEYS, spec)


def apply_updates(cells: DataFrame, updates: DataFrame, spec: Spec) -> DataFrame:
    """Insertions and deletions, in any order."""
    changed = updates.groupBy("members").agg(F.sum(F.col("sign").cast("long")).alias("mult")).filter("mult <> 0")
    return merge(spec, cells, measured(changed, spec))


def subtract(cells: DataFrame, known: DataFrame, spec: Spec) -> DataFrame:
    """Takes known hyperedges (members, mult[, copies]) out of a sketch."""
    return merge(spec, cells, measured(known.withColumn("mult", -F.col("mult")), spec))


def aggregate_by_label(cells: DataFrame, labels: DataFrame, spec: Spec) -> DataFrame:
    """Sums the cells of the vertices of each component; labels (copy, vid, comp)."""
    return _summed(cells.join(labels, ["copy", "vid"]), ["copy", "round", "rep", "comp", "lvl"], spec)


def sketch_of_components(crossing: DataFrame, spec: Spec, only: int) -> DataFrame:
    """The summed cells of one round, from plain edges (copy, members, comps) and the components of their two ends.

    What aggregate_by_label makes of the whole sketch: the cells are linear, and an edge within a component adds nothing.
    """
    edges = crossing.select("members", F.lit(1).cast("long").alias("mult"), F.array("copy").alias("copies"), F.get("members", F.lit(0)).alias("first"), "comps")
    rows = measured(edges, spec, ["first", "comps"], only)
    rows = rows.withColumn("comp", F.when(F.col("vid") == F.col("first"), F.get("comps", F.lit(0))).otherwise(F.get("comps", F.lit(1))))
    return _summed(rows, ["copy", "round", "rep", "comp", "lvl"], spec)


def is_zero(cells: DataFrame, spec: Spec) -> bool:
    """Whether nothing is left in a sketch."""
    return cells.filter(reduce(lambda a, b: a | b, [F.col(v) != 0 for v in spec.values])).isEmpty()


def sketch_size(cells: DataFrame, spec: Spec) -> DataFrame:
    """How many cells are not zero, and the linear measurements in them."""
    return cells.agg(F.count(F.lit(1)).alias("cells"), (F.count(F.lit(1)) * len(spec.values)).alias("measurements"))


def player_messages(cells: DataFrame, spec: Spec) -> DataFrame:
    """What each vertex sends: measurements, and bits at 31 a value."""
    return cells.groupBy("vid").agg((F.count(F.lit(1)) * len(spec.values)).alias("measurements"), (F.count(F.lit(1)) * (len(spec.values) * 31)).alias("bits"))


def max_message_bits(cells: DataFrame, spec: Spec) -> int:
    return player_messages(cells, spec).agg(F.max("bits")).first()[0] or 0


def changed_vertices(before: DataFrame, after: DataFrame) -> DataFrame:
    """Vertices whose cells differ: after one edge changes, its members only."""
    both = before.exceptAll(after).unionByName(after.exceptAll(before))
    return both.select("vid").distinct()


def parity_sketch(edges: DataFrame, spec: Spec) -> DataFrame:
    """Cells of plain graphs under exclusive or, valid for sets of pairs: two equal contributions cancel."""
    if spec.rank != 2 or spec.semantics != "set":
        raise ValueError("parity cells hold sets of pairs only")
    base = hashing.member_hash(F.col("members"))
    rows = edges.select("members", base.alias("base"), F.explode("members").alias("vid"))
    rows = rows.select("*", F.explode(F.sequence(F.lit(0), F.lit(spec.copies * spec.rounds * spec.reps - 1))).alias("at"))
    per = spec.rounds * spec.reps
    rows = rows.withColumns({"copy": F.floor(F.col("at") / per).cast("int"), "round": F.floor((F.col("at") % per) / spec.reps).cast("int"), "rep": (F.col("at") % spec.reps).cast("int")})
    rows = rows.withColumn("lvl", hashing.level(F.col("base"), spec.seed, F.col("copy"), F.col("round"), F.col("rep")))
    return rows.groupBy(*KEYS).agg(F.bit_xor(F.get("members", F.lit(0))).alias("x0"), F.bit_xor(F.get("members", F.lit(1))).alias("x1"), F.bit_xor("base").alias("f"))


def parity_decode(cells: DataFrame, labels: DataFrame) -> DataFrame:
    """Pairs that stand alone in a component's parity cell: copy, round, comp, members."""
    summed = cells.join(labels, ["copy", "vid"]).groupBy("copy", "round", "rep", "comp", "lvl").agg(F.bit_xor("x0").alias("x0"), F.bit_xor("x1").alias("x1"), F.bit_xor("f").alias("f"))
    pair = F.array("x0", "x1")
    return summed.filter((F.col("x0") > 0) & (F.col("x0") < F.col("x1")) & (hashing.member_hash(pair) == F.col("f"))).select("copy", "round", "comp", pair.alias("members"))
