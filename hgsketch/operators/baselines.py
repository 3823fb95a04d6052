"""What the sketches are compared with: per-vertex reconstruction, scan-first search trees and certificates, BFS trees."""

from __future__ import annotations

from collections import defaultdict

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .local import LocalSketch
from .spanning import cut_lineage


def reconstruct_degenerate(own: LocalSketch, d: int) -> tuple[list[tuple], bool]:
    """Reconstruction of a d-degenerate graph from each vertex's own message.

    A vertex of degree at most d can list its edges from its cells. They are taken out of its neighbours' messages,
    whose degrees fall; it ends when no vertex of low degree is left. The graph is whole if all messages are empty.
    """
    out: list[tuple] = []
    copies = np.array([0])
    own = own.restricted(copies)
    while not own.is_zero():
        listed: dict[int, set[tuple]] = defaultdict(set)
        each = np.arange(len(own.vids))[None, :]
        for t in range(own.spec.rounds):
            some = own.keys[1] == t
            copy, round_, rep, vid, lvl = (k[some] for k in own.keys)
            ok, ids, _ = own.decode(each[0][vid], copy, round_, rep, lvl, own.values[some], np.zeros(some.sum(), bool))
            for v, e in zip(vid[ok], ids[ok], strict=True):
                listed[int(v)].add(tuple(int(x) for x in e if x))
        few = {v: es for v, es in listed.items() if len(es) <= d}
        candidates = sorted({e for es in few.values() for e in es})
        if not candidates:
            break
        after = own.minus(candidates, None, copies)
        left = set(after.keys[3].tolist())
        taken = sorted({e for v, es in few.items() if v not in left for e in es})  # the whole list was found
        if not taken:
            break
        out += taken
        own = own.minus(taken, None, copies)
    return out, own.is_zero()


def adjacency(edges: list[tuple]) -> dict:
    near = defaultdict(set)
    for a, b in edges:
        near[a].add(b)
        near[b].add(a)
    return near


def scan_first_tree_local(edges: list[tuple], root, vertices=()) -> list[tuple]:
    """(vertex, parent): scans a marked vertex, marks all its unmarked neighbours with it as parent, and so on.

    A new root, the smallest unmarked vertex, begins when no marked vertex is unscanned.
    """
    near, marked, out = adjacency(edges), set(), []
    for start in [*([] if root is None else [root]), *sorted(set(near) | set(vertices))]:
        if start in marked:
            continue
        marked.add(start)
        queue = [start]
        for v in queue:
            for w in sorted(near[v] - marked):
                marked.add(w)
                out.append((w, v))
                queue.append(w)
    return out


def _grow(edges: DataFrame, root: int) -> DataFrame:
    """vid, parent, depth, place: level by level; a vertex's parent is the first scanned of its neighbours a level up."""
    both = cut_lineage(edges.select(F.get("members", F.lit(0)).alias("a"), F.get("members", F.lit(1)).alias("b")))
    both = both.unionByName(both.select(F.col("b").alias("a"), F.col("a").alias("b")))
    spark = edges.sparkSession
    tree = cut_lineage(spark.createDataFrame([(root, None, 0, 1)], "vid long, parent long, depth int, place long"))
    level, depth = tree, 0
    while True:
        depth += 1
        reached = both.join(level.select(F.col("vid").alias("a"), "place"), "a").join(tree.select(F.col("vid").alias("b")), "b", "left_anti")
        first = reached.groupBy("b").agg(F.min(F.struct("place", "a")).alias("p"))
        # a level's places follow its parents' places; levels are numbered apart so that no global order is needed twice
        order = Window.partitionBy(F.lit(depth)).orderBy("p.place", "b")
        level = cut_lineage(first.select(F.col("b").alias("vid"), F.col("p.a").alias("parent"), F.lit(depth).alias("depth"), F.row_number().over(order).cast("long").alias("place")))
        if level.isEmpty():
            return tree
        tree = cut_lineage(tree.unionByName(level))


def scan_first_tree(edges: DataFrame, root: int) -> DataFrame:
    """The scan-first search tree of root's component that scans vertices in the order in which they were marked."""
    return _grow(edges, root).filter("parent is not null").select("vid", "parent")


def bfs_tree(edges: DataFrame, root: int) -> DataFrame:
    """vid, parent, depth by breadth-first frontiers."""
    return _grow(edges, root).select("vid", "parent", "depth")


def scan_first_certificate(edges: list[tuple], k: int, vertices=()) -> list[tuple]:
    """Offline certificate of k-vertex-connectivity: k scan-first forests, each of what the earlier ones leave."""
    left, out = set(edges), []
    for _ in range(k):
        forest = {tuple(sorted(e)) for e in scan_first_tree_local(sorted(left), None, vertices)}
        out += sorted(forest)
        left -= forest
    return out
