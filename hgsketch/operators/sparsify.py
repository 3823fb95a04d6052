"""Sparsifiers: weighted subgraphs that keep every cut, by a chain of half-rate samples; and sampling baselines."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import hashing
from ..plans.spec import Spec
from . import local
from .cells import expected_cells, sketch
from .cuts import edge_lambda, edge_strength, light_edges_exact, light_pairs
from .light import light_edges_local
from .local import LocalSketch, as_rows
from .spanning import cut_lineage, spanning_forest_rescan


class IncompleteError(RuntimeError):
    """Hyperedges were left after the last level: the result would not keep all cuts."""


def sparsifier_spec(n: int, k: int, levels: int, rank: int = 2, seed: int = 1, limbs: int = 1, rounds: int = 0) -> Spec:
    return Spec(n, rank, (levels + 1) * (k + 1), rounds=rounds, seed=seed, limbs=limbs)


def sparsifier_sketch(edges: DataFrame, spec: Spec, k: int) -> DataFrame:
    """Copy (level, layer): a hyperedge is in the levels up to its own, about two of them."""
    levels = spec.copies // (k + 1) - 1
    last = F.least(hashing.edge_level(F.col("members"), spec.seed), F.lit(levels))
    return sketch(edges.select("members", "mult", F.sequence(F.lit(0), (last + 1) * (k + 1) - 1).alias("copies")), spec)


def sparsify_local(own: LocalSketch, k: int, early_stop: bool = True) -> list[tuple[tuple, int, float]]:
    """(members, level, weight): level i gives the light edges of sample i less the earlier ones, with weight 2**i.

    At level i only those earlier edges are subtracted that are in sample i. early_stop ends at the first level whose
    residual is zero: later samples hold nothing new.
    """
    levels = own.spec.copies // (k + 1) - 1
    out: list[tuple[tuple, int, float]] = []
    for i in range(levels + 1):
        copies = list(range(i * (k + 1), (i + 1) * (k + 1)))
        earlier = [e for e, _, _ in out]
        if earlier:
            deep = hashing.edge_level_np(as_rows(earlier, own.spec.rank), own.spec.seed) >= i
            earlier = [e for e, d in zip(earlier, deep, strict=True) if d]
        part = own.restricted(np.array(copies)).minus(earlier, None, np.array(copies))
        found, rest = light_edges_local(part, k, copies)
        out += [(e, i, float(2**i)) for e, _ in found]
        if rest.is_zero() and early_stop:
            return out
    if not rest.is_zero():
        raise IncompleteError(f"the sample of level {levels} is not empty; take more levels or a larger k")
    return out


def sparsify(edges: DataFrame, vertices: DataFrame, k: int, levels: int, rank: int = 2, seed: int = 1, limbs: int = 1, rounds: int = 0) -> list[tuple[tuple, int, float]]:
    """The sparsifier of a set of hyperedges, through its sketch."""
    spec = sparsifier_spec(vertices.count(), k, levels, rank, seed, limbs, rounds)
    return sparsify_local(LocalSketch.collect(sparsifier_sketch(edges, spec, k), vertices, spec), k)


def sparsify_whole(edges: DataFrame, vertices: DataFrame, k: int, rank: int = 2, seed: int = 1, limbs: int = 1) -> list[tuple[tuple, int, float]]:
    """The sparsifier that changes no cut: k is doubled until all hyperedges are light at the first level."""
    while True:
        try:
            return sparsify(edges, vertices, k, 0, rank, seed, limbs)
        except IncompleteError:
            k *= 2


def sparsify_exact(edges: list[tuple], k: int, levels: int, rank: int = 2, seed: int = 1) -> list[tuple[tuple, int, float]]:
    """The same recursion on stored edges."""
    level = dict(zip(edges, hashing.edge_level_np(as_rows(edges, rank), seed).tolist(), strict=True)) if edges else {}
    out, known = [], set()
    for i in range(levels + 1):
        left = [e for e in edges if level[e] >= i and e not in known]
        found = [e for e, _ in light_edges_exact(left, k, pre_peel=True)]
        out += [(e, i, float(2**i)) for e in found]
        known |= set(found)
        if len(found) == len(left):
            return out
    raise IncompleteError(f"the sample of level {levels} is not empty; take more levels or a larger k")


def sparsify_pairs(members: np.ndarray, k: int, levels: int, seed: int = 1) -> np.ndarray:
    """The same recursion on the edges of a plain graph, a row each: the level at which each is light, -1 for those that no level takes."""
    last = hashing.edge_level_np(members, seed)
    at, left = np.full(len(members), -1), np.arange(len(members))
    for i in range(levels + 1):
        left = left[last[left] >= i]
        light = light_pairs(members[left, 0], members[left, 1], k)
        at[left[light]] = i
        left = left[~light]
        if not len(left):
            return at
    raise IncompleteError(f"the sample of level {levels} is not empty; take more levels or a larger k")


def sparsify_stored(edges: DataFrame, labels: DataFrame, k: int, levels: int, seed: int = 1) -> DataFrame:
    """members, level, weight from the stored edges of a plain graph: the recursion of sparsify_exact, a connected component
    for each worker. labels (vid, comp)."""

    def run(pdf):
        own = np.array(pdf["members"].tolist(), np.int64)
        at = sparsify_pairs(own, k, levels, seed)
        own, at = own[at >= 0], at[at >= 0]
        return pd.DataFrame({"members": own.tolist(), "level": at, "weight": 2.0**at})

    rows = edges.select("members", F.get("members", F.lit(0)).alias("vid")).join(labels, "vid").select("comp", "members")
    return rows.groupBy("comp").applyInPandas(run, "members array<long>, level int, weight double")


def sparsify_frame(edges: DataFrame, vertices: DataFrame, k: int, levels: int, rank: int = 2, seed: int = 1, limbs: int = 1, rounds: int = 0, labels: list | None = None) -> DataFrame:
    """members, level, weight. The sketch of a plain graph that is beyond the driver's bound is told from the degrees, and
    the same chain is then taken from the stored edges. labels: keeps the components for the next call."""
    spec, labels = sparsifier_spec(vertices.count(), k, levels, rank, seed, limbs, rounds), labels if labels is not None else []
    if rank == 2 and expected_cells(edges, spec, levels) > local.DRIVER_CELLS:
        if not labels:
            labels.append(spanning_forest_rescan(edges, vertices, rank=rank)[1].select("vid", "comp"))
        return cut_lineage(sparsify_stored(edges, labels[0], k, levels, seed))
    rows = [(list(e), i, w) for e, i, w in sparsify_local(LocalSketch.collect(sparsifier_sketch(edges, spec, k), vertices, spec), k)]
    return edges.sparkSession.createDataFrame(rows, "members array<long>, level int, weight double")


def sparsify_measured(edges: DataFrame, vertices: DataFrame, k: int, levels: int, rank: int, limbs: int, rounds: int, most: float, mean: float) -> tuple[DataFrame, dict[str, float]]:
    """A sparsifier with its errors on the standard sides: k is doubled until they are within what is asked, or above all degrees."""
    degree = edges.select(F.explode("members").alias("vid")).groupBy("vid").count().agg(F.max("count")).first()[0] or 0
    labels: list = []
    while True:
        found = sparsify_frame(edges, vertices, k, levels, rank, 1, limbs, rounds, labels)
        error = measured_errors(edges, vertices, found)
        if (error["max"] <= most and error["mean"] <= mean) or k > degree:
            return found, error
        k *= 2


def uniform_sparsifier(edges: DataFrame, p: float, seed: int = 1) -> DataFrame:
    """Baseline: every hyperedge with the same probability; needs p of about log n over the least cut."""
    return edges.filter(hashing.uniform(F.col("members"), seed, 1) < p).select("members", F.lit(1 / p).alias("weight"))


def _sampled(edges: list[tuple], chance: list[float], rank: int, seed: int, salt: int) -> list[tuple[tuple, float]]:
    if not edges:
        return []
    h = hashing.chained(hashing.member_hash_np(as_rows(edges, rank)).view(np.int64), hashing.code(seed, 40 + salt))
    u = (h >> np.uint64(11)).astype(np.float64) * 2.0**-53
    return [(e, 1 / p) for e, p, x in zip(edges, chance, u, strict=True) if x < p]


def connectivity_sparsifier(edges: list[tuple], epsilon: float, n: int, constant: float = 1.0, seed: int = 1) -> list[tuple[tuple, float]]:
    """Baseline for graphs: each edge by its own connectivity."""
    chance = [min(1.0, constant * math.log(n) / (epsilon**2 * x)) for x in edge_lambda(edges)]
    return _sampled(edges, chance, 2, seed, 2)


def strength_sparsifier(edges: list[tuple], epsilon: float, n: int, constant: float = 1.0, seed: int = 1) -> list[tuple[tuple, float]]:
    """Baseline for graphs: each edge by its strength."""
    strength = edge_strength(edges)
    chance = [min(1.0, constant * math.log(n) / (epsilon**2 * strength[e])) for e in edges]
    return _sampled(edges, chance, 2, seed, 3)


def approx_cut(weighted: list[tuple[tuple, float]], side: set) -> float:
    """The weight of a cut, answered from a sparsifier."""
    return sum(w for e, w in weighted if 0 < sum(v in side for v in e) < len(e))


def cut_errors(edges: list[tuple], weighted: list[tuple[tuple, float]], sides: list[set]) -> list[float]:
    """For each side with a cut, the relative error of the weighted cut."""
    out = []
    for side in sides:
        true = approx_cut([(e, 1.0) for e in edges], side)
        if true:
            out.append(abs(approx_cut(weighted, side) / true - 1))
    return out


def audit_step(edges: list[tuple], k: int, sides: list[set], seed: int = 1, rank: int = 2) -> float:
    """One step of the chain: the light edges and twice the sampled others against all; the largest error over sides."""
    light = {e for e, _ in light_edges_exact(edges, k, pre_peel=True)}
    rest = [e for e in edges if e not in light]
    kept = [e for e, lv in zip(rest, hashing.edge_level_np(as_rows(rest, rank), seed).tolist(), strict=True) if lv >= 1] if rest else []
    return max(cut_errors(edges, [(e, 1.0) for e in light] + [(e, 2.0) for e in kept], sides), default=0.0)


def measured_errors(edges: DataFrame, vertices: DataFrame, found: DataFrame, halves: int = 100, seed: int = 1) -> dict[str, float]:
    """The largest and the mean error of a sparsifier (members, weight) over the standard sides, without collecting edges."""
    both = edges.select("members").join(found.select("members", "weight"), "members", "left").na.fill(0.0, ["weight"])
    one = both.select(F.explode("members").alias("vid"), "weight").groupBy("vid").agg(F.abs(F.sum("weight") / F.count(F.lit(1)) - 1).alias("error"))
    side = lambda vids: np.stack([hashing.chained(vids, hashing.code(seed, 50), np.full(len(vids), i)) >> np.uint64(63) for i in range(halves)], 1).astype(bool)

    def sums(batches):
        for batch in batches:
            if batch.num_rows:
                members, weight = batch.column("members"), batch.column("weight").to_numpy()
                vids, at = np.unique(members.flatten().to_numpy(), return_inverse=True)
                heads = np.concatenate([[0], np.cumsum(members.value_lengths().to_numpy())[:-1]])
                inside = side(vids)[at]
                crossing = np.logical_or.reduceat(inside, heads, 0) & ~np.logical_and.reduceat(inside, heads, 0)
                yield pa.RecordBatch.from_pydict({"i": np.arange(halves, dtype=np.int32), "cut": crossing.sum(0).astype(float), "got": weight @ crossing})

    half = both.mapInArrow(sums, "i int, cut double, got double").groupBy("i").agg(F.sum("cut").alias("cut"), F.sum("got").alias("got")).filter("cut > 0")
    errors = one.select("error").unionByName(half.select(F.abs(F.col("got") / F.col("cut") - 1).alias("error")))
    row = errors.agg(F.max("error").alias("max"), F.avg("error").alias("mean"), F.count(F.lit(1)).alias("cuts")).first()
    return {"max": row["max"] or 0.0, "mean": row["mean"] or 0.0, "cuts": float(row["cuts"])}


def standard_sides(vertices, halves: int = 100, seed: int = 1) -> list[set]:
    """All singletons, and hash halves."""
    vids = np.array(sorted(vertices), np.int64)
    out = [{int(v)} for v in vids]
    for i in range(halves):
        h = hashing.chained(vids, hashing.code(seed, 50), np.full(len(vids), i))
        side = {int(v) for v, x in zip(vids, h, strict=True) if int(x) >> 63}
        if 0 < len(side) < len(vids):
            out.append(side)
    return out
