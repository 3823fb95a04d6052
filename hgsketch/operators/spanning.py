"""Spanning graphs and connected components: from a sketch, from data at rest, and exactly.

Every loop is driven from the driver, but all data stay in DataFrames; each round's small labels are written to
the shared folder so that plans do not grow and lost executors do no harm; tables of earlier rounds are deleted.
"""

from __future__ import annotations

import gc

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import Spec
from ..sources.io import shared_folder
from .cells import aggregate_by_label, sketch_of_components
from .cuts import component_pairs
from .local import DecodeError
from .sampler import sample_by_workers, sample_nonzero


#: Chosen hyperedges of one round that the driver joins itself; more are joined by the distributed loop.
DRIVER_PICKS = 100_000
#: The same for plain edges, which go to the driver as arrays.
DRIVER_PAIRS = 4_000_000


def cut_lineage(df: DataFrame) -> DataFrame:
    """A table in the cluster's shared folder (spark.checkpoint.dir), compressed; in a folder of its own in local mode only."""
    sc = df.sparkSession.sparkContext
    if sc.getConf().get("spark.checkpoint.dir", None) is None and not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    path = shared_folder(df.sparkSession)
    df.write.parquet(path)
    place = sc._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(sc._jsc.hadoopConfiguration()).deleteOnExit(place)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back._cut_path = path
    return back


def release(*frames: DataFrame) -> None:
    """Deletes the files of cut_lineage() tables that nothing reads any more, and lets Spark drop the shuffles behind them."""
    for df in frames:
        sc = df.sparkSession.sparkContext
        place = sc._jvm.org.apache.hadoop.fs.Path(df._cut_path)
        place.getFileSystem(sc._jsc.hadoopConfiguration()).delete(place, True)
    gc.collect()
    frames[0].sparkSession.sparkContext._jvm.System.gc()


def across(edges: DataFrame, labels: DataFrame, rank: int = 0) -> DataFrame:
    """copy, members, comps: the hyperedges (copy, members) whose members lie in several components, and these.

    rank 2 promises plain edges: their two labels are looked up, and nothing is grouped by hyperedge.
    """
    if rank == 2:
        end = lambda at, as_: labels.select("copy", F.col("vid").alias(at), F.col("comp").alias(as_))
        rows = edges.select("copy", "members", F.get("members", F.lit(0)).alias("a"), F.get("members", F.lit(1)).alias("b"))
        rows = rows.join(end("a", "x"), ["copy", "a"]).join(end("b", "y"), ["copy", "b"]).filter("x <> y")
        return rows.select("copy", "members", F.array("x", "y").alias("comps"))
    member = edges.select("copy", F.explode("members").alias("vid"), "members").join(labels, ["copy", "vid"])
    return member.groupBy("copy", "members").agg(F.collect_set("comp").alias("comps")).filter(F.size("comps") > 1)


def contract(labels: DataFrame, picks: DataFrame, rank: int = 0) -> DataFrame:
    """Joins the components of the members of each pick: labels (copy, vid, comp), picks (copy, members)."""
    stars = across(picks, labels, rank)
    if rank == 2:
        pairs = stars.select("copy", F.get("comps", F.lit(0)).alias("a"), F.get("comps", F.lit(1)).alias("b")).limit(DRIVER_PAIRS + 1).toArrow()
        if pairs.num_rows <= DRIVER_PAIRS:
            copy, a, b = (pairs.column(x).to_numpy().astype(np.int64) for x in ("copy", "a", "b"))
            comps, at = np.unique(np.concatenate([a, b]), return_inverse=True)
            nodes, ends = np.unique(np.tile(copy, 2) * len(comps) + at, return_inverse=True)
            root = nodes[component_pairs(*np.split(ends, 2), len(nodes))]
            rows = {"copy": pa.array(nodes // max(1, len(comps)), pa.int32()), "comp": comps[nodes % max(1, len(comps))], "label": comps[root % max(1, len(comps))]}
            joined = labels.join(labels.sparkSession.createDataFrame(pa.table(rows)), ["copy", "comp"], "left")
            return joined.select("copy", "vid", F.coalesce("label", "comp").alias("comp"))
    few = stars.select("copy", "comps").limit(DRIVER_PICKS + 1).collect()
    if len(few) <= DRIVER_PICKS:  # within a checked bound the components are joined on the driver
        parent: dict = {}

        def find(x):
            while parent.get(x, x) != x:
                parent[x] = parent.get(parent[x], parent[x])
                x = parent[x]
            return x

        for r in few:
            roots = sorted({find((r["copy"], c)) for c in r["comps"]})
            for x in roots[1:]:
                parent[x] = roots[0]
        found = labels.sparkSession.createDataFrame([(c, v, find((c, v))[1]) for c, v in parent], "copy int, comp long, label long")
        joined = labels.join(F.broadcast(found), ["copy", "comp"], "left")
        return joined.select("copy", "vid", F.coalesce("label", "comp").alias("comp"))
    edges = stars.select("copy", F.array_min("comps").alias("a"), F.explode("comps").alias("b")).filter("a <> b")
    roots = component_labels(edges.select("copy", "a", "b"))
    joined = labels.join(roots.withColumnRenamed("node", "comp"), ["copy", "comp"], "left")
    return joined.select("copy", "vid", F.coalesce("label", "comp").alias("comp"))


def component_labels(edges: DataFrame) -> DataFrame:
    """copy, node, label of all nodes of edges (copy, a, b): the smallest node, by least labels and pointer jumps."""
    both = cut_lineage(edges.unionByName(edges.select("copy", F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    labels = cut_lineage(both.groupBy("copy", F.col("a").alias("node")).agg(F.least(F.min("a"), F.min("b")).alias("label")))
    while True:
        near = both.join(labels.select("copy", F.col("node").alias("b"), "label"), ["copy", "b"]).groupBy("copy", F.col("a").alias("node")).agg(F.min("label").alias("near"))
        step = labels.join(near, ["copy", "node"]).select("copy", "node", F.col("label").alias("old"), F.least("label", "near").alias("mid"))
        jump = labels.select("copy", F.col("node").alias("mid"), F.col("label").alias("new"))
        after = cut_lineage(step.join(jump, ["copy", "mid"]).select("copy", "node", "old", F.col("new").alias("label")))
        same = after.filter("old <> label").isEmpty()
        release(*([labels, both] if same else [labels]))
        labels = after.select("copy", "node", "label")
        labels._cut_path = after._cut_path
        if same:
            return labels


def spanning_forest(cells: DataFrame, vertices: DataFrame, spec: Spec, only: int | None = None) -> tuple[DataFrame, DataFrame]:
    """Forest (copy, round, members) and labels (copy, vid, comp) of each copy, all copies in the same jobs.

    only restricts it to one copy. Round t uses the measurements of round t only. Raises DecodeError if a component is not empty after the last round.
    """
    first, last = (0, spec.copies) if only is None else (only, only + 1)
    copies = cells.sparkSession.range(first, last).select(F.col("id").cast("int").alias("copy"))
    cells = cells.filter(F.col("copy").between(first, last - 1))
    labels = cut_lineage(vertices.select("vid").crossJoin(F.broadcast(copies)).select("copy", "vid", F.col("vid").alias("comp")))
    forest = None
    for t in range(spec.rounds):
        summed = cut_lineage(aggregate_by_label(cells.filter(F.col("round") == t), labels, spec))
        if summed.isEmpty():
            return (forest if forest is not None else summed.select("copy", "round", F.array("comp").alias("members")).limit(0)), labels
        picks = cut_lineage(sample_nonzero(summed, spec).select("copy", "round", "members").distinct())
        forest = picks if forest is None else forest.unionByName(picks)
        labels = cut_lineage(contract(labels, picks))
    if not aggregate_by_label(cells.filter(F.col("round") == spec.rounds - 1), labels, spec).isEmpty():
        raise DecodeError(f"components are not empty after {spec.rounds} rounds")
    return forest, labels


def spanning_forest_by_rounds(edges: DataFrame, vertices: DataFrame, spec: Spec, copy: int = 0) -> tuple[DataFrame, DataFrame]:
    """spanning_forest of one copy of the sketch of a set of plain edges at rest, whose cells are never there at once.

    A round's measurements are made when it comes, summed by component at once, decoded and dropped.
    Forest (copy, round, members) and labels (copy, vid, comp). Raises DecodeError if a component is not empty after the last round.
    """
    labels = cut_lineage(vertices.select(F.lit(copy).alias("copy"), "vid", F.col("vid").alias("comp")))
    left, forest = edges.select(F.lit(copy).alias("copy"), "members"), None
    for t in range(spec.rounds + 1):
        crossing = cut_lineage(across(left, labels, 2))  # what lies within a component adds nothing to its sums
        n = crossing.count()
        if not n:
            return (forest if forest is not None else crossing.select("copy", F.lit(0).alias("round"), "members")), labels
        if t == spec.rounds:
            raise DecodeError(f"components are not empty after {spec.rounds} rounds")
        found = sample_by_workers(sketch_of_components(crossing, spec, t), spec, 2 * n * spec.reps)
        picks = cut_lineage(found.select("copy", "round", "members").distinct())
        forest = picks if forest is None else forest.unionByName(picks)
        before, labels = labels, cut_lineage(contract(labels, picks, 2))
        release(before, *([left] if t else []))
        left = crossing


def spanning_forest_rescan(edges: DataFrame, vertices: DataFrame, seed: int = 1, rank: int = 0) -> tuple[DataFrame, DataFrame]:
    """Forest and labels by repeated scans of edges at rest: each round every component takes its least crossing edge.

    State is one label a vertex; no cells are made. For plain graphs and hypergraphs.
    """
    labels = cut_lineage(vertices.select(F.lit(0).alias("copy"), "vid", F.col("vid").alias("comp")))
    left, forest, t = edges.select(F.lit(0).alias("copy"), "members"), None, 0
    while True:
        crossing = cut_lineage(across(left, labels, rank))  # what lies within a component never crosses again
        each = crossing.select("members", F.xxhash64("members", F.lit(seed + t)).alias("h"), F.explode("comps").alias("comp"))
        least = each.groupBy("comp").agg(F.min("h").alias("h"))
        picks = each.join(least, ["comp", "h"]).groupBy("comp").agg(F.min("members").alias("members"))
        picks = cut_lineage(picks.select(F.lit(0).alias("copy"), F.lit(t).alias("round"), "members").distinct())
        if t:
            release(left)
        if picks.isEmpty():
            release(crossing)
            return (forest if forest is not None else picks), labels
        forest = picks if forest is None else forest.unionByName(picks)
        before, labels = labels, cut_lineage(contract(labels, picks, rank))
        release(before)
        left = crossing
        t += 1


def exact_components(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """vid, comp: the smallest vertex of each vertex's component."""
    star = edges.select(F.lit(0).alias("copy"), F.array_min("members").alias("a"), F.explode("members").alias("b")).filter("a <> b")
    labels = component_labels(star).select(F.col("node").alias("vid"), "label")
    return vertices.select("vid").join(labels, "vid", "left").select("vid", F.coalesce("label", "vid").alias("comp"))


def edge_across(cells: DataFrame, side: DataFrame, spec: Spec) -> DataFrame:
    """A hyperedge that crosses the cut of side (vid), from the first round of the first copy; empty if none crosses."""
    labels = side.select(F.lit(0).alias("copy"), "vid", F.lit(0).cast("long").alias("comp"))
    mine = cells.filter("copy = 0 and round = 0")
    return sample_nonzero(aggregate_by_label(mine, labels, spec), spec).select("members")


def component_sizes(labels: DataFrame) -> DataFrame:
    return labels.groupBy("comp").agg(F.count(F.lit(1)).alias("n")).groupBy("n").agg(F.count(F.lit(1)).alias("components"))


def is_connected(labels: DataFrame) -> bool:
    return labels.select("comp").distinct().limit(2).count() < 2
