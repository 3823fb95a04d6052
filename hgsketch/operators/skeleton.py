"""k-skeletons: unions of spanning graphs of what the earlier ones leave, each from a sketch of its own."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import Spec
from .cells import subtract
from .cuts import cuts_at_least, edge_lambda
from .local import LocalSketch
from .spanning import cut_lineage, spanning_forest, spanning_forest_by_rounds, spanning_forest_rescan


def k_skeleton_local(own: LocalSketch, copies: list[int], reuse: bool = False) -> list[list[tuple]]:
    """One layer for each copy. reuse takes the first copy for all layers, which is NOT valid; it is here for measuring."""
    layers: list[list[tuple]] = []
    known: list[tuple] = []
    mult: dict[tuple, int] = {}
    for c in copies:
        at = np.array([copies[0] if reuse else c])
        mults = np.array([mult.get(e, 1) for e in known]) if known else None
        forest, _, stats = own.restricted(at).minus(known, mults, at).spanning(at)
        mult |= stats["mult"]
        layers.append(forest[int(at[0])])
        known = known + layers[-1]
    return layers


def k_skeleton(cells: DataFrame, vertices: DataFrame, spec: Spec, k: int) -> DataFrame:
    """members, layer: the distributed form, for sets; layer j comes from copy j after the earlier layers are taken out."""
    if k > spec.copies:
        raise ValueError("a layer needs a copy of its own")
    out = None
    for j in range(k):
        mine = cells.filter(F.col("copy") == j)
        if out is not None:
            mine = subtract(mine, out.select("members", F.lit(1).cast("long").alias("mult"), F.array(F.lit(j)).alias("copies")), spec)
        forest, _ = spanning_forest(cut_lineage(mine), vertices, spec, j)
        layer = forest.select("members", F.lit(j).alias("layer"))
        out = cut_lineage(layer if out is None else out.unionByName(layer))
    return out


def k_skeleton_rescan(edges: DataFrame, vertices: DataFrame, k: int, rank: int = 0) -> DataFrame:
    """members, layer: from edges at rest; each layer is a spanning forest, by scans, of what the earlier ones leave."""
    left, out = edges.select("members"), None
    for j in range(k):
        forest, _ = spanning_forest_rescan(left, vertices, seed=1 + j, rank=rank)
        layer = forest.select("members", F.lit(j).alias("layer"))
        out = layer if out is None else out.unionByName(layer)
        left = left.join(forest.select("members"), "members", "left_anti")
    return cut_lineage(out)


def k_skeleton_by_rounds(edges: DataFrame, vertices: DataFrame, spec: Spec, k: int) -> tuple[DataFrame, DataFrame]:
    """k_skeleton for a set of plain edges at rest, of whose sketch only one round of one copy is made at a time; and the
    labels (vid, comp) of the connected components."""
    if k > spec.copies:
        raise ValueError("a layer needs a copy of its own")
    left, out, comps = edges.select("members"), None, None
    for j in range(k):
        forest, labels = spanning_forest_by_rounds(left, vertices, spec, j)
        comps = labels.select("vid", "comp") if comps is None else comps
        layer = forest.select("members", F.lit(j).alias("layer"))
        out = layer if out is None else out.unionByName(layer)
        left = left.join(forest.select("members"), "members", "left_anti")  # cells are linear: subtracting would leave the same
    return cut_lineage(out), comps


def edge_connectivity_at_least(layers: list[list[tuple]], vertices, k: int) -> bool:
    """Whether every cut holds k hyperedges: the same on a k-skeleton as on the whole."""
    return cuts_at_least([e for layer in layers for e in layer], vertices, k)


def lambda_threshold(layers: list[list[tuple]], k: int) -> dict[tuple, bool]:
    """For each hyperedge of a (k+1)-skeleton, whether some cut of at most k holds it; all that have one are in it."""
    edges = [e for layer in layers for e in layer]
    return {e: value <= k for e, value in zip(edges, edge_lambda(edges, k + 1), strict=True)}


def k_skeleton_exact(edges: list[tuple], k: int) -> list[list[tuple]]:
    """By definition, from stored edges: each layer joins what it can of the edges that are left."""
    left, layers = list(edges), []
    for _ in range(k):
        parent: dict = {}

        def find(x):
            while parent.setdefault(x, x) != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        layer = []
        for e in left:
            roots = {find(v) for v in e}
            if len(roots) > 1:
                layer.append(e)
                top = min(roots)
                for r in roots:
                    parent[r] = top
        layers.append(layer)
        gone = set(layer)
        left = [e for e in left if e not in gone]
    return layers
