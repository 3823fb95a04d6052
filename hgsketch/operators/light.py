"""Light hyperedges and reconstruction: peeling what small cuts hold, from one sketch of a skeleton."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import code
from ..plans.spec import Spec
from .cells import subtract
from .cuts import bridge_pairs, by_component, edge_lambda, edge_strength, peel_low_degree, small_cut_pairs
from .local import DecodeError, LocalSketch
from .skeleton import k_skeleton, k_skeleton_by_rounds, k_skeleton_local
from .spanning import cut_lineage, exact_components


def light_edges_local(own: LocalSketch, k: int, copies: list[int] | None = None, pre_peel: bool = True) -> tuple[list[tuple[tuple, int]], LocalSketch]:
    """The hyperedges with their peel round, and the sketch of what is left.

    The same k + 1 copies serve every round: what is peeled depends on the graph only, not on the sketch's randomness.
    pre_peel takes the hyperedges at vertices of low degree where there are any; the closure is the same.
    """
    copies = list(range(k + 1)) if copies is None else copies
    own, out, round_ = own.restricted(np.array(copies)), [], 0
    while not own.is_zero():
        skeleton = [e for layer in k_skeleton_local(own, copies) for e in layer]
        low = peel_low_degree(skeleton, k)[0] if pre_peel else []
        if not low and pre_peel and own.spec.rank == 2 and skeleton:
            vids, at = np.unique(np.array(skeleton), return_inverse=True)
            low = [skeleton[i] for i in np.flatnonzero(small_cut_pairs(*at.reshape(-1, 2).T, len(vids), k))]
        elif not low:
            low = [e for e, value in zip(skeleton, edge_lambda(skeleton, k + 1), strict=True) if value <= k]
        if not low:
            break
        round_ += 1
        out += [(e, round_) for e in low]
        own = own.minus(low, None, np.array(copies))
        if round_ > len(own.vids):
            raise RuntimeError("more peel rounds than vertices")
    return out, own


def reconstruct_local(own: LocalSketch, d: int) -> tuple[list[tuple], bool]:
    """All hyperedges of a d-cut-degenerate hypergraph; whether the residual sketch is zero certifies that none is left."""
    found, rest = light_edges_local(own, d)
    return [e for e, _ in found], rest.is_zero()


#: Hyperedges of one part on average, where a graph is sketched by parts.
PART_EDGES = 1000


def reconstruct_parts(edges: DataFrame, rank: int, d: int, seed: int = 1, limbs: int = 1, decoder=None, spread: bool = True) -> DataFrame:
    """members: all hyperedges of a set, from sketches of its parts, each decoded by a worker.

    A hyperedge's hash gives its part, so the parts' cells together are again a linear sketch, and a part is no less
    degenerate than the whole. No cells are shuffled or stored. In a part d is doubled until its residual is zero; a
    part on which the decoder runs out of rounds is sketched anew by another seed, and after five seeds it raises.
    decoder: the sketch and d to hyperedges and whether they are all; spread: whether it takes d + 1 copies or one.
    """
    decoder, parts = decoder or reconstruct_local, max(1, -(-edges.count() // PART_EDGES))
    part = F.pmod(F.xxhash64("members", F.lit(code(seed, 60)).cast("long")), F.lit(parts).cast("long"))

    def run(pdf):
        import pandas as pd

        own = [tuple(int(v) for v in m) for m in pdf["members"]]
        vids, most, failed = np.unique(np.concatenate([np.array(e, np.int64) for e in own])), d, 0
        while True:
            spec = Spec(len(vids), rank, most + 1 if spread else 1, seed=seed + failed, limbs=limbs)
            try:
                found, whole = decoder(LocalSketch.of_edges(own, vids, spec), most)
            except DecodeError:
                failed += 1
                if failed == 5:
                    raise
                continue
            if whole:
                return pd.DataFrame({"members": [list(e) for e in found]})
            most *= 2

    # by number, or small tables would be put together into one task
    rows = edges.select("members", part.alias("part")).repartition(min(parts, 2000), "part")
    return rows.groupBy("part").applyInPandas(run, "members array<long>")


def light_by_strength(edges: list[tuple], k: int) -> list[tuple]:
    """For plain graphs the light edges are those of strength at most k."""
    return [e for e, s in edge_strength(edges).items() if s <= k]


def light_edges(cells: DataFrame, vertices: DataFrame, spec: Spec, k: int) -> tuple[DataFrame, DataFrame]:
    """The distributed form, for sets: members, peel_round; and the cells of what is left.

    Each round decodes a skeleton, takes hyperedges at vertices of low degree or, where there are none, those with a
    small cut, component by component in parallel workers, and subtracts them from all copies.
    """
    cells, out, round_ = cut_lineage(cells), None, 0
    copies = F.sequence(F.lit(0), F.lit(k))
    while not cells.isEmpty():
        skeleton = cut_lineage(k_skeleton(cells, vertices, spec, k + 1).select("members"))
        low_vertices = skeleton.select(F.explode("members").alias("vid")).groupBy("vid").agg(F.count(F.lit(1)).alias("d")).filter(F.col("d") <= k)
        at = skeleton.select("members", F.explode("members").alias("vid"))
        low = cut_lineage(at.join(low_vertices, "vid", "left_semi").select("members").distinct())
        if low.isEmpty():
            labels = exact_components(skeleton, vertices)
            kernel = lambda es: [(list(e),) for e, value in zip(es, edge_lambda(es, k + 1), strict=True) if value <= k]
            low = cut_lineage(by_component(skeleton, labels, kernel, "members array<long>"))
            if low.isEmpty():
                break
        round_ += 1
        part = low.select("members", F.lit(round_).alias("peel_round"))
        out = cut_lineage(part if out is None else out.unionByName(part))
        cells = cut_lineage(subtract(cells, low.select("members", F.lit(1).cast("long").alias("mult"), copies.alias("copies")), spec))
    if out is None:
        out = vertices.select(F.array("vid").alias("members"), F.lit(0).alias("peel_round")).limit(0)
    return out, cells


#: Edges of a skeleton that a worker takes at least, where components are smaller.
WORKER_EDGES = 200_000


def light_edges_by_rounds(edges: DataFrame, vertices: DataFrame, spec: Spec, k: int) -> DataFrame:
    """members of the light edges of a set of plain edges at rest whose sketch is too large to be stored.

    As light_edges: skeletons are decoded from the sketch, of which only one round of one copy is made at a time; edges of
    small cuts are found in them by the workers, whole components each, and taken out of all copies. All edges that are a
    cut alone are found at once, and none of what they leave is one; for a larger k a further skeleton shows that.
    """
    left, out = edges.select("members"), None
    while True:
        skeleton, comps = k_skeleton_by_rounds(left, vertices, spec, k + 1)
        shares = max(1, -(-skeleton.count() // WORKER_EDGES))
        a, b = F.get("members", F.lit(0)).alias("a"), F.get("members", F.lit(1)).alias("b")
        share = F.pmod(F.xxhash64("comp"), F.lit(shares).cast("long")).alias("share")
        rows = skeleton.select(a, b).join(comps.withColumnRenamed("vid", "a"), "a").select("a", "b", share)

        def run(pdf):
            vids, ends = np.unique(pdf[["a", "b"]].to_numpy(np.int64), return_inverse=True)
            x, y = ends.reshape(-1, 2).T
            found = bridge_pairs(x, y, len(vids)) if k == 1 else small_cut_pairs(x, y, len(vids), k)
            return pdf.loc[found, ["a", "b"]]

        low = cut_lineage(rows.groupBy("share").applyInPandas(run, "a long, b long").select(F.array("a", "b").alias("members")))
        out = low if out is None else cut_lineage(out.unionByName(low))
        if k == 1 or low.isEmpty():
            return out
        left = cut_lineage(left.join(low, "members", "left_anti"))


def peel_degrees(edges: DataFrame, k: int, least: float = 0.0) -> tuple[DataFrame, DataFrame]:
    """From stored edges: those that leave by repeatedly taking vertices of degree at most k, and the others.

    Ends early after a round that takes less than this share of what there was: long paths need many rounds.
    """
    left, gone = cut_lineage(edges.select("members")), None
    while True:
        at = left.select("members", F.explode("members").alias("vid"))
        low = at.groupBy("vid").agg(F.count(F.lit(1)).alias("d")).filter(F.col("d") <= k)
        part = cut_lineage(at.join(low, "vid", "left_semi").select("members").distinct())
        if part.isEmpty():
            return (gone if gone is not None else part), left
        gone, few = part if gone is None else cut_lineage(gone.unionByName(part)), part.count() < least * left.count()
        left = cut_lineage(left.join(part, "members", "left_anti"))
        if few:
            return gone, left
