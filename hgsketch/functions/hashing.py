"""The hashes of the sketch, as Spark expressions and as the same numbers in numpy.

Both chain the 64-bit hash of longs: the hash of one value is the seed for the next.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from ..plans.spec import PRIME, TOP_LEVEL

# The constants of the public 64-bit xxHash.
P1, P2, P3, P4, P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
_START = np.uint64(42)


def _rotate(x: np.ndarray, by: int) -> np.ndarray:
    return (x << np.uint64(by)) | (x >> np.uint64(64 - by))


def hash_long(x: np.ndarray, seed: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        h = seed + P5 + np.uint64(8)
        h = h ^ (_rotate(x * P2, 31) * P1)
        h = _rotate(h, 27) * P1 + P4
        h = (h ^ (h >> np.uint64(33))) * P2
        h = (h ^ (h >> np.uint64(29))) * P3
        return h ^ (h >> np.uint64(32))


def chained(*values: np.ndarray) -> np.ndarray:
    h = _START
    for v in values:
        h = hash_long(np.asarray(v).astype(np.int64).view(np.uint64) if np.ndim(v) else np.uint64(int(v) & (1 << 64) - 1), h)
    return h


def member_hash(members: Column) -> Column:
    return F.xxhash64(members)


def member_hash_np(members: np.ndarray) -> np.ndarray:
    """members: one row each, zero after the last; ids are positive."""
    h = np.full(len(members), _START)
    for j in range(members.shape[1]):
        there = members[:, j] != 0
        h = np.where(there, hash_long(members[:, j].astype(np.int64).view(np.uint64), h), h)
    return h


def code(seed: int, kind: int) -> int:
    """A long for each use of the hash."""
    return (seed & 0xFFFFFFFF) * 1000 + kind


def level(base: Column, seed: int, copy: Column, round_: Column, rep: Column) -> Column:
    """Trailing zeros of a hash of the hyperedge and the measurement."""
    h = F.shiftrightunsigned(F.xxhash64(base, F.lit(code(seed, 1)).cast("long"), copy.cast("long"), round_.cast("long"), rep.cast("long")), 2)
    return F.least(F.bit_count(h.bitwiseAND(-h) - 1), F.lit(TOP_LEVEL)).cast("int")


def level_np(base: np.ndarray, seed: int, copy, round_, rep) -> np.ndarray:
    h = chained(base.view(np.int64), code(seed, 1), copy, round_, rep) >> np.uint64(2)
    low = h & (~h + np.uint64(1))
    zeros = np.where(h == 0, 64, np.round(np.log2(np.maximum(low, 1).astype(np.float64)))).astype(np.int64)
    return np.minimum(zeros, TOP_LEVEL)


def fingerprint(base: Column, seed: int, which: int) -> Column:
    return F.pmod(F.xxhash64(base, F.lit(code(seed, 10 + which)).cast("long")), F.lit(PRIME).cast("long"))


def fingerprint_np(base: np.ndarray, seed: int, which: int) -> np.ndarray:
    return np.mod(chained(base.view(np.int64), code(seed, 10 + which)).view(np.int64), PRIME)


def edge_level(members: Column, seed: int) -> Column:
    """The last of the nested half-rate samples that hold the hyperedge."""
    h = F.shiftrightunsigned(F.xxhash64(member_hash(members), F.lit(code(seed, 20)).cast("long")), 2)
    return F.least(F.bit_count(h.bitwiseAND(-h) - 1), F.lit(TOP_LEVEL)).cast("int")


def edge_level_np(members: np.ndarray, seed: int) -> np.ndarray:
    h = chained(member_hash_np(members).view(np.int64), code(seed, 20)) >> np.uint64(2)
    low = h & (~h + np.uint64(1))
    zeros = np.where(h == 0, 64, np.round(np.log2(np.maximum(low, 1).astype(np.float64)))).astype(np.int64)
    return np.minimum(zeros, TOP_LEVEL)


def kept_vertex(vid: Column, sample: Column, seed: int, k: int) -> Column:
    """Whether a vertex is in a sample that keeps each with probability 1 / k."""
    return F.pmod(F.xxhash64(vid.cast("long"), F.lit(code(seed, 30)).cast("long"), sample.cast("long")), F.lit(k).cast("long")) == 0


def kept_vertex_np(vids: np.ndarray, sample: int, seed: int, k: int) -> np.ndarray:
    return np.mod(chained(vids, code(seed, 30), np.full(len(vids), sample)).view(np.int64), k) == 0


def uniform(members: Column, seed: int, salt: int) -> Column:
    """A number from 0 to 1 for each hyperedge."""
    h = F.xxhash64(member_hash(members), F.lit(code(seed, 40 + salt)).cast("long"))
    return F.shiftrightunsigned(h, 11).cast("double") * F.lit(2.0**-53)
