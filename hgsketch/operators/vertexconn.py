"""Vertex removal and vertex connectivity from spanning forests of random vertex samples."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import hashing
from ..plans.spec import Spec, vertex_sample_count
from .cells import sketch
from .cuts import components, spanning_pairs, vertex_connectivity
from .local import LocalSketch
from .spanning import exact_components


def sampled_edges(edges: DataFrame, samples: int, seed: int, k: int, deletion: str = "strict") -> DataFrame:
    """members, mult, copies: each hyperedge with the vertex samples in which it survives.

    strict: all members must be kept. shrink: a hyperedge is trimmed to the members that are kept, if two are left.
    The samples are hashes of (seed, sample, vertex) and are never stored. k counts as 2 at least.
    """
    k = max(k, 2)
    kept = lambda v, i: hashing.kept_vertex(v, i, seed, k)
    all_ = F.sequence(F.lit(0), F.lit(samples - 1))
    if deletion == "strict":
        alive = F.filter(all_, lambda i: F.forall("members", lambda v: kept(v, i)))
        return edges.select("members", "mult", alive.alias("copies")).filter(F.size("copies") > 0)
    rows = edges.select("members", "mult", F.explode(all_).alias("i"))
    rows = rows.select(F.filter("members", lambda v: kept(v, F.col("i"))).alias("members"), "mult", "i").filter(F.size("members") > 1)
    return rows.groupBy("members", "i").agg(F.sum("mult").alias("mult")).select("members", "mult", F.array("i").alias("copies"))


def removal_spec(n: int, k: int, rank: int = 2, epsilon: float | None = None, factor: float = 1.0, seed: int = 1, limbs: int = 1, deletion: str = "strict") -> Spec:
    samples = vertex_sample_count(n, k, epsilon, factor)
    if deletion == "strict":
        samples *= max(k, 2) ** (rank - 2)
    inside = max(2, 2 * n // max(k, 2))
    return Spec(n, rank, samples, rounds=int(np.ceil(np.log2(inside))) + 5, seed=seed, limbs=limbs, semantics="multi" if deletion == "shrink" else "set")


def removal_sketch(edges: DataFrame, spec: Spec, k: int, deletion: str = "strict") -> DataFrame:
    """The cells of all vertex samples, in one aggregation: the copy is the sample."""
    return sketch(sampled_edges(edges, spec.copies, spec.seed, k, deletion), spec)


def removal_certificate(cells: DataFrame, vertices: DataFrame, spec: Spec) -> list[tuple]:
    """The union of the samples' spanning forests."""
    forest, _, _ = LocalSketch.collect(cells, vertices, spec).spanning()
    return sorted({e for es in forest.values() for e in es})


def removal_certificate_stored(edges: DataFrame, spec: Spec, k: int) -> DataFrame:
    """members: the same union for the stored edges of a plain graph, with a spanning forest of every vertex sample.

    Each task reduces its edges to a forest of every sample, and these are reduced again, a sample to a worker.
    """

    def forest(own: np.ndarray) -> np.ndarray:
        vids = np.unique(own)
        a, b = np.searchsorted(vids, own).T
        return own[spanning_pairs(a, b, len(vids))]

    def part(batches):
        held = [np.array(batch.column("members").flatten().to_numpy()).reshape(-1, 2) for batch in batches if batch.num_rows]
        if not held:
            return
        own = np.concatenate(held)
        vids, at = np.unique(own, return_inverse=True)
        at = at.reshape(-1, 2)
        for i in range(spec.copies):
            kept = hashing.kept_vertex_np(vids, i, spec.seed, max(k, 2))[at].all(1)
            if kept.any():
                found = forest(own[kept])
                yield pa.RecordBatch.from_pydict({"copy": np.full(len(found), i, np.int32), "a": found[:, 0], "b": found[:, 1]})

    def whole(pdf):
        return pd.DataFrame(forest(pdf[["a", "b"]].to_numpy()), columns=["a", "b"])

    found = edges.select("members").mapInArrow(part, "copy int, a long, b long").groupBy("copy").applyInPandas(whole, "a long, b long")
    return found.distinct().select(F.array("a", "b").alias("members"))


def disconnects(certificate: list[tuple], vertices, removed, k: int | None = None) -> bool:
    """Whether the vertices that are left fall apart. More than k removed vertices are refused: the certificate is for k."""
    removed = set(removed)
    if k is not None and len(removed) > k:
        raise ValueError(f"{len(removed)} vertices removed, but the certificate is for {k}")
    left = [v for v in vertices if v not in removed]
    kept = [e for e in certificate if not removed & set(e)]
    return len(set(components(kept, left).values())) > 1


def disconnects_exact(edges: DataFrame, vertices: DataFrame, removed: DataFrame) -> bool:
    """The same on the stored graph, for any number of removed vertices (vid)."""
    left = vertices.join(removed, "vid", "left_anti")
    hit = edges.select("members", F.explode("members").alias("vid")).join(removed, "vid", "left_semi").select("members")
    kept = edges.join(hit, "members", "left_anti")
    return exact_components(kept, left).select("comp").distinct().limit(2).count() > 1


def disconnects_many(edges: DataFrame, vertices: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, components for each query (query_id, removed array): all queries in the same jobs.

    edges may be a certificate. A vertex of a query is named by its place in the pair (query, vertex).
    """
    from .spanning import component_labels

    q = queries.select("query_id", "removed")
    left = vertices.select("vid").crossJoin(F.broadcast(q)).filter(~F.array_contains("removed", F.col("vid"))).select(F.col("query_id").alias("copy"), "vid")
    kept = edges.select("members").crossJoin(F.broadcast(q)).filter(~F.arrays_overlap("members", "removed"))
    star = kept.select(F.col("query_id").alias("copy"), F.array_min("members").alias("a"), F.explode("members").alias("b")).filter("a <> b")
    labels = component_labels(star).withColumnRenamed("node", "vid")
    found = left.join(labels, ["copy", "vid"], "left").select("copy", F.coalesce("label", "vid").alias("comp"))
    return found.groupBy(F.col("copy").alias("query_id")).agg(F.countDistinct("comp").alias("components"))


@dataclass(frozen=True)
class Verdict:
    """accepted: the certificate is k-connected, hence the graph is. Otherwise the graph is not (1 + epsilon) k-connected
    unless the sampling failed; between k and (1 + epsilon) k both answers are allowed."""

    accepted: bool
    k: int
    epsilon: float
    certificate_edges: int


def is_k_vertex_connected(cells: DataFrame, vertices: DataFrame, spec: Spec, k: int, epsilon: float) -> Verdict:
    certificate = removal_certificate(cells, vertices, spec)
    vids = [r[0] for r in vertices.select("vid").collect()]
    return Verdict(vertex_connectivity(certificate, vids, k) >= k, k, epsilon, len(certificate))


def estimate_vertex_connectivity(edges: DataFrame, vertices: DataFrame, epsilon: float, k_max: int, factor: float = 1.0, seed: int = 1) -> int:
    """The largest k on a grid of steps of 1 + epsilon that the tester accepts, or 0."""
    n, k, best = vertices.count(), 1, 0
    while k <= k_max:
        spec = removal_spec(n, k, epsilon=epsilon, factor=factor, seed=seed + k)
        if not is_k_vertex_connected(removal_sketch(edges, spec, k), vertices, spec, k, epsilon).accepted:
            break
        best = k
        k = max(k + 1, int(k * (1 + epsilon)))
    return best


def avoiding_samples(vids: np.ndarray, spec: Spec, k: int, removed) -> list[int]:
    """The samples that hold none of the removed vertices."""
    gone = np.array(sorted(removed), np.int64)
    return [i for i in range(spec.copies) if not hashing.kept_vertex_np(gone, i, spec.seed, max(k, 2)).any()]


def sample_stats(vids: np.ndarray, spec: Spec, k: int, removed=()) -> dict:
    """Sizes of the vertex samples, and how many avoid a set."""
    sizes = [int(hashing.kept_vertex_np(vids, i, spec.seed, max(k, 2)).sum()) for i in range(spec.copies)]
    return {"samples": spec.copies, "mean_vertices": float(np.mean(sizes)), "avoiding": len(avoiding_samples(vids, spec, k, removed)) if len(removed) else spec.copies}


def vertex_samples(vertices: DataFrame, samples: int, seed: int, k: int) -> DataFrame:
    """sample, vid: the samples written out, for looking at them."""
    return vertices.select("vid", F.explode(F.sequence(F.lit(0), F.lit(samples - 1))).alias("sample")).filter(hashing.kept_vertex(F.col("vid"), F.col("sample"), seed, max(k, 2))).select("sample", "vid")


def sampled_connectivity(edges: list[tuple], vertices, p: float, seed: int = 1) -> int:
    """Baseline: vertex connectivity of one sample that keeps each vertex with probability p."""
    kept = [v for v in vertices if (int(hashing.chained(np.array([v]), hashing.code(seed, 31))[0]) >> 11) * 2.0**-53 < p]
    own = set(kept)
    return vertex_connectivity([e for e in edges if set(e) <= own], kept)


def crosses(side: Column) -> Column:
    inside = F.size(F.array_intersect("members", side))
    return (inside > 0) & (inside < F.size("members"))
