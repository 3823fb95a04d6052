"""The same sketch algebra in numpy, for sketches that fit the driver.

The decoders work on small sketches after the stream has ended. When the number of cells is within a checked bound they
are brought to the driver and decoded here; the distributed decoder in spanning.py gives the same kind of result for any
size.
"""

from __future__ import annotations

import numpy as np

from ..functions import hashing
from ..plans.spec import LIMB_BITS, PRIME, Spec

#: Cells that the driver takes at most.
DRIVER_CELLS = 6_000_000


class DecodeError(RuntimeError):
    """A component was still not empty after the last round: the result would not be whole."""


class TooLarge(ValueError):
    """A sketch has more cells than the driver takes."""


def inverse(x: np.ndarray) -> np.ndarray:
    out, base, e = np.ones_like(x), x % PRIME, PRIME - 2
    while e:
        if e & 1:
            out = out * base % PRIME
        base, e = base * base % PRIME, e >> 1
    return out


def as_rows(edges: list[tuple], rank: int) -> np.ndarray:
    out = np.zeros((len(edges), rank), np.int64)
    for i, e in enumerate(edges):
        out[i, : len(e)] = e
    return out


def grouped_sum(keys: list[np.ndarray], values: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """Sums rows of equal keys, modulo the prime; keys come out sorted."""
    if not len(values):
        return keys, values
    order = np.lexsort(keys[::-1])
    keys, values = [k[order] for k in keys], values[order]
    new = np.zeros(len(order), bool)
    new[0] = True
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    heads = np.flatnonzero(new)
    return [k[heads] for k in keys], np.add.reduceat(values, heads) % PRIME


class LocalSketch:
    """Cells as arrays: copy, round, rep, vid (an index into vids), lvl, and a matrix of values."""

    def __init__(self, spec: Spec, vids: np.ndarray, keys: list[np.ndarray], values: np.ndarray) -> None:
        self.spec, self.vids, self.keys, self.values = spec, vids, keys, values
        self._sort()

    def _sort(self) -> None:
        order = np.lexsort((self.keys[1], self.keys[0]))
        self.keys, self.values = [k[order] for k in self.keys], self.values[order]

    @classmethod
    def collect(cls, cells, vertices, spec: Spec, limit: int = DRIVER_CELLS) -> LocalSketch:
        """Brings a sketch to the driver, if it is within the limit. vertices (vid) are all vertices."""
        table = cells.limit(limit + 1).toArrow()
        if table.num_rows > limit:
            raise TooLarge(f"more than {limit} cells; use the distributed decoder")
        vids = np.unique(np.array([r[0] for r in vertices.select("vid").collect()], np.int64))
        own = table.column("vid").to_numpy()
        keys = [table.column(k).to_numpy().astype(np.int64) for k in ("copy", "round", "rep")] + [np.searchsorted(vids, own), table.column("lvl").to_numpy().astype(np.int64)]
        values = np.stack([table.column(v).to_numpy() for v in spec.values], 1) if table.num_rows else np.zeros((0, len(spec.values)), np.int64)
        return cls(spec, vids, keys, values)

    @classmethod
    def of_edges(cls, edges: list[tuple], vids: np.ndarray, spec: Spec, mults: np.ndarray | None = None, copies: list[np.ndarray] | None = None) -> LocalSketch:
        empty = cls(spec, vids, [np.zeros(0, np.int64)] * 5, np.zeros((0, len(spec.values)), np.int64))
        return empty.plus(edges, mults, copies)

    def measure(self, edges: list[tuple], mults: np.ndarray | None = None, copies: list | None = None) -> tuple[list[np.ndarray], np.ndarray]:
        """Cells of some hyperedges. copies: the same for all as one range, or an array for each."""
        spec = self.spec
        rows = as_rows(edges, spec.rank)
        mults = np.ones(len(rows), np.int64) if mults is None else np.asarray(mults, np.int64)
        sizes = (rows != 0).sum(1)
        base = hashing.member_hash_np(rows)
        lists = [np.arange(spec.copies)] * len(rows) if copies is None else (copies if isinstance(copies, list) else [copies] * len(rows))
        e = np.repeat(np.arange(len(rows)), [len(x) for x in lists])
        copy = np.concatenate(lists) if lists else np.zeros(0, np.int64)
        at = np.tile(np.arange(spec.rounds * spec.reps), len(e))
        e, copy = np.repeat(e, spec.rounds * spec.reps), np.repeat(copy, spec.rounds * spec.reps)
        round_, rep = at // spec.reps, at % spec.reps
        lvl = hashing.level_np(base[e], spec.seed, copy, round_, rep)
        member = [(e[(k := np.flatnonzero(sizes[e] > j))], k, j) for j in range(spec.rank)]
        mask, parts_k, parts_v = (1 << LIMB_BITS) - 1, [], []
        prints = [hashing.fingerprint_np(base, spec.seed, i) for i in (1, 2)]
        for who, k, j in member:
            coef = (np.where(j == 0, sizes[who] - 1, -1) * mults[who]) % PRIME
            cols = [coef] + [coef * ((rows[who, x] >> (LIMB_BITS * b)) & mask) % PRIME for x in range(spec.rank) for b in range(spec.limbs)] + [coef * p[who] % PRIME for p in prints]
            parts_v.append(np.stack(cols, 1))
            parts_k.append([copy[k], round_[k], rep[k], np.searchsorted(self.vids, rows[who, j]), lvl[k]])
        return [np.concatenate([p[i] for p in parts_k]) for i in range(5)], np.concatenate(parts_v)

    def plus(self, edges: list[tuple], mults=None, copies=None, sign: int = 1) -> LocalSketch:
        if not edges:
            return self
        keys, values = self.measure(edges, mults, copies)
        both = [np.concatenate([a, b]) for a, b in zip(self.keys, keys, strict=True)]
        keys, values = grouped_sum(both, np.concatenate([self.values, values * sign % PRIME]))
        some = (values != 0).any(1)
        return LocalSketch(self.spec, self.vids, [k[some] for k in keys], values[some])

    def minus(self, edges: list[tuple], mults=None, copies=None) -> LocalSketch:
        return self.plus(edges, mults, copies, -1)

    def is_zero(self, copies: np.ndarray | None = None) -> bool:
        return not len(self.values) if copies is None else not np.isin(self.keys[0], copies).any()

    def restricted(self, copies: np.ndarray) -> LocalSketch:
        some = np.isin(self.keys[0], copies)
        return LocalSketch(self.spec, self.vids, [k[some] for k in self.keys], self.values[some])

    def decode(self, group: np.ndarray, copy: np.ndarray, round_: np.ndarray, rep: np.ndarray, lvl: np.ndarray, values: np.ndarray, nested: np.ndarray):
        """Which cells hold one hyperedge, its members and signed coefficient."""
        spec = self.spec
        c = values[:, 0]
        ok = c != 0
        inv = inverse(c)
        limbs = values[:, 1 : 1 + spec.rank * spec.limbs] * inv[:, None] % PRIME
        ok &= (limbs < 1 << LIMB_BITS).all(1)
        ids = np.zeros((len(c), spec.rank), np.int64)
        for b in range(spec.limbs):
            ids |= limbs[:, b :: spec.limbs] << (LIMB_BITS * b)
        there = ids != 0
        ok &= there.sum(1) >= 2
        ok &= (there[:, :-1] >= there[:, 1:]).all(1)
        ok &= ((ids[:, 1:] > ids[:, :-1]) | ~there[:, 1:]).all(1)
        base = hashing.member_hash_np(ids)
        for i in (1, 2):
            ok &= values[:, -3 + i] == c * hashing.fingerprint_np(base, spec.seed, i) % PRIME
        level = hashing.level_np(base, spec.seed, copy, round_, rep)
        ok &= np.where(nested, level >= lvl, level == lvl)
        return ok, ids, np.where(c > PRIME // 2, c - PRIME, c)

    def sample(self, round_: int, comp: np.ndarray, copies: np.ndarray):
        """A hyperedge for each component of each copy: (copy, comp) still not empty, and those with members found.

        comp: for each copy (row) and vertex (column) its component.
        """
        some = (self.keys[1] == round_) & np.isin(self.keys[0], copies)
        copy, _, rep, vid, lvl = (k[some] for k in self.keys)
        row = np.searchsorted(copies, copy)
        group = comp[row, vid]
        (copy, group, rep, lvl), values = grouped_sum([copy, group, rep, lvl], self.values[some])
        alive = (values != 0).any(1)
        copy, group, rep, lvl, values = copy[alive], group[alive], rep[alive], lvl[alive], values[alive]
        if not len(values):
            return np.zeros((0, 2), np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros((0, self.spec.rank), np.int64), np.zeros(0, np.int64)
        # sums from each level up: reversed running sums that start anew at each group
        rev = slice(None, None, -1)
        sums = np.cumsum(values[rev], 0)
        new = np.ones(len(copy), bool)
        new[1:] = (copy[rev][1:] != copy[rev][:-1]) | (group[rev][1:] != group[rev][:-1]) | (rep[rev][1:] != rep[rev][:-1])
        begin = np.maximum.accumulate(np.where(new, np.arange(len(copy)), 0))
        nested = ((sums - np.where(begin[:, None] > 0, sums[np.maximum(begin - 1, 0)], 0)) % PRIME)[rev]
        two = lambda x: np.concatenate([x, x])
        ok, ids, coef = self.decode(two(group), two(copy), np.full(2 * len(copy), round_), two(rep), two(lvl), np.concatenate([values, nested]), np.repeat([False, True], len(copy)))
        alive_groups = np.unique(np.stack([copy, group], 1), axis=0)
        at = np.flatnonzero(ok)
        key = np.stack([two(copy)[at], two(group)[at]], 1)
        _, first = np.unique(key, axis=0, return_index=True)
        at = at[first]
        return alive_groups, two(copy)[at], two(group)[at], ids[at], coef[at]

    def spanning(self, copies: np.ndarray | None = None, present: np.ndarray | None = None, strict: bool = True):
        """For each copy a spanning forest: lists of hyperedges, and the labels (copy by vertex) of the components.

        A chosen hyperedge joins all its members. Every round uses measurements that were not used before.
        """
        copies = np.arange(self.spec.copies) if copies is None else np.asarray(copies)
        comp = np.tile(np.arange(len(self.vids)), (len(copies), 1))
        forest: dict[int, list[tuple]] = {int(c): [] for c in copies}
        stats = {"rounds": 0, "failures": 0, "mult": {}}
        for t in range(self.spec.rounds):
            alive, copy, group, ids, coef = self.sample(t, comp, copies)
            if not len(alive):
                return forest, comp, stats
            stats["rounds"] = t + 1
            stats["failures"] += len(alive) - len(copy)
            for c in np.unique(copy):
                row = comp[np.searchsorted(copies, c)]
                parent = {}

                def find(x):
                    while parent.get(x, x) != x:
                        parent[x] = parent.get(parent[x], parent[x])
                        x = parent[x]
                    return x

                mine = np.flatnonzero(copy == c)
                for i in mine[np.unique(ids[mine], axis=0, return_index=True)[1]]:
                    e = ids[i][ids[i] != 0]
                    if self.spec.semantics != "set":
                        inside = row[np.searchsorted(self.vids, e)] == group[i]
                        stats["mult"][tuple(e.tolist())] = int(coef[i] // ((len(e) if inside[0] else 0) - inside.sum()))
                    roots = sorted({find(int(row[v])) for v in np.searchsorted(self.vids, e)})
                    if len(roots) > 1:
                        forest[int(c)].append(tuple(e.tolist()))
                        for r in roots[1:]:
                            parent[r] = roots[0]
                if parent:
                    old = np.unique(row)
                    to = np.array([find(int(x)) for x in old])
                    row[:] = to[np.searchsorted(old, row)]
        alive, *_ = self.sample(self.spec.rounds - 1, comp, copies)
        if len(alive) and strict:
            raise DecodeError(f"{len(alive)} components are not empty after {self.spec.rounds} rounds")
        return forest, comp, stats
