"""Graphs that encode a bit matrix, by which lower bounds are shown: an algorithm's answer reads a bit back."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def bit_matrix(spark: SparkSession, rows: int, columns: int, seed: int = 1) -> DataFrame:
    """i, j, x: a hash bit for each place."""
    at = spark.range(rows * columns).select((F.col("id") / columns).cast("int").alias("i"), (F.col("id") % columns).cast("int").alias("j"))
    return at.withColumn("x", F.pmod(F.xxhash64(F.lit(seed), "i", "j"), F.lit(2)).cast("int"))


def removal_instance(bits: dict[tuple[int, int], int], i: int, j: int, k: int, n: int) -> tuple[list[tuple], list[int], list[int]]:
    """Edges, vertices and the set to remove: what is left falls apart exactly if bit (i, j) is 0.

    k + 1 left vertices have their bits as edges to n right ones; the right ones but j are a clique. All left vertices but
    i are removed. Left vertex i is tied to one right vertex other than j, so that it never matters.
    """
    left = [1 + a for a in range(k + 1)]
    right = [k + 2 + b for b in range(n)]
    edges = {(left[a], right[b]) for (a, b), x in bits.items() if x}
    edges |= {(right[a], right[b]) for a in range(n) for b in range(a + 1, n) if j not in (a, b)}
    edges.add((left[i], right[(j + 1) % n]))
    return sorted(edges), left + right, [v for a, v in enumerate(left) if a != i]


def scan_first_instance(bits: dict[tuple[int, int], int], n: int, i: int) -> tuple[list[tuple], dict]:
    """Edges of four groups t, u, v, w of n vertices each; a bit (l, k) gives the edges t_k u_l and v_l w_k.

    With u_i v_i added, every scan-first tree holds t_j u_i or v_i w_j exactly if bit (i, j) is set.
    """
    name = {(g, a): 1 + "tuvw".index(g) * n + a for g in "tuvw" for a in range(n)}
    edges = set()
    for (l, k), x in bits.items():
        if x:
            edges.add(tuple(sorted((name["t", k], name["u", l]))))
            edges.add(tuple(sorted((name["v", l], name["w", k]))))
    edges.add(tuple(sorted((name["u", i], name["v", i]))))
    return sorted(edges), name


def read_bit(tree: list[tuple], name: dict, i: int, j: int) -> bool:
    held = {tuple(sorted(e)) for e in tree}
    return tuple(sorted((name["t", j], name["u", i]))) in held or tuple(sorted((name["v", i], name["w", j]))) in held
