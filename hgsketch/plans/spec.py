"""What a sketch measures, and what it costs."""

from __future__ import annotations

import json
import math
from dataclasses import asdict, dataclass

#: The field of the cell values.
PRIME = (1 << 31) - 1
#: Members are stored in limbs below the prime.
LIMB_BITS = 30
#: Levels above this are counted as this one.
TOP_LEVEL = 40


@dataclass(frozen=True)
class Spec:
    """n vertices, hyperedges of at most rank members; seed is the public randomness of all players.

    copies are independent spanning sketches; each has a fresh measurement for every round of the decoder, repeated reps
    times. limbs is 1 for vertex ids below 2**30, else 2.
    """

    n: int
    rank: int = 2
    copies: int = 1
    rounds: int = 0
    reps: int = 0
    seed: int = 1
    limbs: int = 1
    semantics: str = "set"

    def __post_init__(self) -> None:
        if self.n < 1 or self.rank < 2 or self.copies < 1:
            raise ValueError("a sketch needs vertices, a rank of 2 or more and a copy")
        if not self.rounds:
            object.__setattr__(self, "rounds", math.ceil(math.log2(max(self.n, 2))) + 4)
        if not self.reps:
            object.__setattr__(self, "reps", 2 if self.rank == 2 else 3)

    def to_json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @staticmethod
    def from_json(text: str) -> Spec:
        return Spec(**json.loads(text))

    @property
    def values(self) -> list[str]:
        """The value columns of a cell."""
        return ["c", *[f"s{j}_{b}" for j in range(self.rank) for b in range(self.limbs)], "f1", "f2"]


def dimension(n: int, rank: int) -> int:
    """Coordinates of a vertex's vector: the subsets of 2 to rank vertices."""
    return sum(math.comb(n, i) for i in range(2, rank + 1))


def vertex_sample_count(n: int, k: int, epsilon: float | None = None, factor: float = 1.0) -> int:
    """How many vertex samples: for removal queries, or with epsilon for the connectivity tester. k counts as 2 at least."""
    k, log = max(k, 2), math.log(max(n, 2))
    base = 16 * k * k * log if epsilon is None else 160 * k * k * log / epsilon
    return max(1, math.ceil(factor * base))


def sparsifier_parameters(n: int, rank: int, epsilon: float, constant: float = 1.0) -> dict:
    """k and levels by theory, with the error divided over the chain of samples."""
    log = math.log2(max(n, 2))
    levels = math.ceil((rank + 1) * log)
    step = epsilon / (2 * max(1, math.ceil(3 * log)))
    return {"levels": levels, "epsilon_step": step, "k": math.ceil(constant * (log + rank) / step**2)}


def predicted_error(epsilon: float, levels: int) -> float:
    """The factor by which a chain of approximate steps may be off, less 1."""
    return (1 + epsilon) ** levels - 1


def lower_bound_bits(method: str, n: int, k: int = 1) -> int:
    """Bits that any one-pass algorithm needs: k n for removal queries, n squared for scan-first trees."""
    return {"removal": k * n, "scan_first": n * n}[method]


def explain_cost(spec: Spec, m: int, mean_size: float = 2.0) -> dict:
    """Rows that the build makes before combining, cells after it at most, their bytes, and decoder rounds."""
    rows = int(m * mean_size * spec.copies * spec.rounds * spec.reps)
    keys = int(spec.n * spec.copies * spec.rounds * spec.reps * max(1.0, math.log2(max(2.0, mean_size * m / spec.n))))
    return {"rows": rows, "cells": min(rows, keys), "bytes": min(rows, keys) * 8 * (len(spec.values) + 3), "rounds": spec.rounds}
