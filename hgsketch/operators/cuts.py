"""Exact cut kernels on small (hyper)graphs, and their grouped form over connected components.

Hyperedges are tuples of vertices. A minimum cut that separates s from t is a maximum flow in which each hyperedge passes
one unit; flows stop at a cap when only a threshold matters.
"""

from __future__ import annotations

import heapq
from collections import defaultdict, deque
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class Flow:
    """Unit-capacity hyperedges with integer weights; every query starts from the empty flow."""

    def __init__(self, edges: list[tuple], weights: list[int] | None = None) -> None:
        self.edges, self.weights = edges, weights or [1] * len(edges)
        self.at = defaultdict(list)
        for i, e in enumerate(edges):
            for v in e:
                self.at[v].append(i)

    def value(self, s, t, cap: int | None = None) -> int:
        return self.cut(s, t, cap)[0]

    def cut(self, s, t, cap: int | None = None) -> tuple[int, set | None]:
        """The least weight of hyperedges that separate s from t, at most cap; and s's side if it is below cap.

        A hyperedge is an arc from an entrance to an exit; members lead into the entrance and out of the exit.
        """
        used = [0] * len(self.edges)  # flow through the hyperedge
        into = defaultdict(int)  # (edge, vertex): flow from the vertex into the hyperedge, less the flow back
        total = 0
        while cap is None or total < cap:
            # nodes: ("v", x), ("a", i) entrance, ("b", i) exit
            before = {("v", s): None}
            queue, end = deque([("v", s)]), None
            while queue and end is None:
                node = queue.popleft()
                kind, x = node
                if kind == "v":
                    steps = [("a", i) for i in self.at[x]] + [("b", i) for i in self.at[x] if into[i, x] < 0]
                elif kind == "a":
                    steps = [("b", x)] if used[x] < self.weights[x] else []
                    steps += [("v", v) for v in self.edges[x] if into[x, v] > 0]
                else:
                    steps = [("v", v) for v in self.edges[x]] + ([("a", x)] if used[x] > 0 else [])
                for n in steps:
                    if n not in before:
                        before[n] = node
                        if n == ("v", t):
                            end = n
                            break
                        queue.append(n)
            if end is None:
                return total, {x for k, x in before if k == "v"}
            node = end
            while before[node] is not None:
                prev = before[node]
                if prev[0] == "v":
                    into[node[1], prev[1]] += 1
                elif node[0] == "v":
                    into[prev[1], node[1]] -= 1
                elif prev[0] == "a":
                    used[prev[1]] += 1
                else:
                    used[prev[1]] -= 1
                node = prev
            total += 1
        return total, None


def components(edges: list[tuple], vertices=()) -> dict:
    """The smallest vertex of each vertex's component."""
    parent = {v: v for v in vertices}

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for e in edges:
        for v in e:
            parent.setdefault(v, v)
        root = min(map(find, e))
        for v in e:
            parent[find(v)] = root
    return {v: find(v) for v in parent}


def edge_lambda(edges: list[tuple], cap: int | None = None) -> list[int]:
    """For each hyperedge the least cut that holds it, at most cap: it separates the first member from another.

    The values between all pairs come from one cut tree, with a flow for each vertex instead of each hyperedge.
    """
    tree = {v: (p, x) for v, p, x in cut_tree(edges, {v for e in edges for v in e}, cap)}

    def up(v) -> list[tuple]:
        out, least = [(v, None)], None
        while v in tree:
            v, x = tree[v]
            least = x if least is None else min(least, x)
            out.append((v, least))
        return out

    paths: dict = {}

    def between(a, b) -> int:
        for v in (a, b):
            if v not in paths:
                paths[v] = up(v)
        on = dict(paths[a])
        for v, least in paths[b]:
            if v in on:
                return min(x for x in (least, on[v]) if x is not None)
        raise KeyError(b)

    return [min(between(e[0], t) for t in e[1:]) for e in edges]


def edge_lambda_bruteforce(edges: list[tuple]) -> list[int]:
    """The same over all cuts, for up to 16 vertices."""
    vertices = sorted({v for e in edges for v in e})
    at = {v: i for i, v in enumerate(vertices)}
    masks = [sum(1 << at[v] for v in e) for e in edges]
    best = [len(edges) + 1] * len(edges)
    for side in range(1, 1 << max(0, len(vertices) - 1)):
        crossing = [i for i, m in enumerate(masks) if m & side and m & ~side]
        for i in crossing:
            best[i] = min(best[i], len(crossing))
    return best


def min_cut(edges: list[tuple], vertices, cap: int | None = None) -> tuple[int, set | None]:
    """The least cut of the whole vertex set, at most cap, and a side of it."""
    vertices = sorted(vertices)
    flow, best, side = Flow(edges), cap, None
    for t in vertices[1:]:
        value, s = flow.cut(vertices[0], t, best)
        if best is None or value < best:
            best, side = value, s
    return (best or 0), side


def cut_tree(edges: list[tuple], vertices, cap: int | None = None) -> list[tuple]:
    """A tree (vertex, parent, value): the least value on a path is the least cut between its ends, at most cap.

    Where the cap is reached the vertex stays a leaf: no smaller cut separates it from its parent.
    """
    vertices, flow = sorted(vertices), Flow(edges)
    parent = {v: vertices[0] for v in vertices[1:]}
    out = {}
    for i, v in enumerate(vertices[1:], 1):
        value, side = flow.cut(v, parent[v], cap)
        out[v] = value
        for w in vertices[i + 1 :] if side is not None else ():
            if w in side and parent[w] == parent[v]:
                parent[w] = v
    return [(v, parent[v], out[v]) for v in vertices[1:]]


def edge_strength(edges: list[tuple]) -> dict[tuple, int]:
    """For plain graphs, the best edge-connectivity of an induced subgraph that holds the edge."""
    out: dict[tuple, int] = {}

    def split(part: list[tuple], least: int) -> None:
        label = components(part)
        groups = defaultdict(list)
        for e in part:
            groups[label[e[0]]].append(e)
        for own in groups.values():
            vertices = {v for e in own for v in e}
            value, side = min_cut(own, vertices)
            best = max(least, value)
            inner = []
            for e in own:
                if 0 < sum(v in side for v in e) < len(e):
                    out[e] = best
                else:
                    inner.append(e)
            if inner:
                split(inner, best)

    if edges:
        split(edges, 0)
    return out


def peel_low_degree(edges: list[tuple], k: int) -> tuple[list[tuple], list[tuple]]:
    """Hyperedges that touch a vertex of degree at most k, and the others: the first ones have a cut of at most k."""
    degree = defaultdict(int)
    for e in edges:
        for v in e:
            degree[v] += 1
    low = [e for e in edges if any(degree[v] <= k for v in e)]
    return low, [e for e in edges if all(degree[v] > k for v in e)]


def light_edges_exact(edges: list[tuple], k: int, pre_peel: bool = False) -> list[tuple[tuple, int]]:
    """The closure of taking away hyperedges with a cut of at most k, with the round in which each one goes.

    pre_peel takes those at vertices of low degree first; the closure is the same, the rounds are not.
    """
    left, out, round_ = list(edges), [], 0
    while left:
        low = peel_low_degree(left, k)[0] if pre_peel else []
        if not low:
            low = [e for e, value in zip(left, edge_lambda(left, k + 1), strict=True) if value <= k]
        if not low:
            break
        round_ += 1
        gone = set(low)
        out += [(e, round_) for e in low]
        left = [e for e in left if e not in gone]
    return out


def spanning_pairs(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Which edges (a, b) of the vertices 0 to n - 1 make a spanning forest: that of the least edge numbers."""
    comp, picked, live, m = np.arange(n), np.zeros(len(a), bool), np.arange(len(a)), len(a)
    while True:
        x, y = comp[a[live]], comp[b[live]]
        apart = x != y
        live, x, y = live[apart], x[apart], y[apart]
        if not len(live):
            return picked
        best = np.full((2, n), m)
        for row, ends in zip(best, (x, y), strict=True):
            row[ends[::-1]] = live[::-1]  # of edges that share an end the first is written last
        first = best.min(0)
        some = np.flatnonzero(first < m)
        picked[first[some]] = True
        to = np.arange(n)
        left, right = comp[a[first[some]]], comp[b[first[some]]]
        to[some] = np.where(left == some, right, left)
        both = (to[to] == np.arange(n)) & (np.arange(n) < to)
        to[both] = np.flatnonzero(both)
        while (to[to] != to).any():
            to = to[to]
        comp = to[comp]


def component_pairs(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """For each of the vertices 0 to n - 1 the least one that the edges (a, b) join it to."""
    to = np.arange(n)
    while True:
        x, y = to[a], to[b]
        apart = x != y
        if not apart.any():
            return to
        a, b, x, y = a[apart], b[apart], x[apart], y[apart]
        np.minimum.at(to, np.maximum(x, y), np.minimum(x, y))
        while (to[to] != to).any():
            to = to[to]


def certificate_pairs(a: np.ndarray, b: np.ndarray, n: int, k: int) -> np.ndarray:
    """The places of k spanning forests, each of what the earlier ones leave: they hold every cut of less than k whole."""
    left, out = np.arange(len(a)), []
    for _ in range(k):
        forest = spanning_pairs(a[left], b[left], n)
        out.append(left[forest])
        left = left[~forest]
    return np.sort(np.concatenate(out))


def small_cut_pairs(a: np.ndarray, b: np.ndarray, n: int, k: int) -> np.ndarray:
    """Whether each edge was found to lie in a cut of at most k; none is found only if there is none.

    Ends that no such cut separates are put together, which a scan by highest attachment tells (the attachment reached
    when an edge is scanned is a lower bound for the cut between its ends), until a vertex has at most k edges or
    every component is one vertex.
    """
    kept = certificate_pairs(a, b, n, k + 1)
    x, y, to = a[kept], b[kept], np.arange(n)
    while True:
        u, v = to[x], to[y]
        apart = u != v
        u, v = u[apart], v[apart]
        if not len(u):
            return np.zeros(len(a), bool)
        degree = np.bincount(u, minlength=n) + np.bincount(v, minlength=n)
        low = (degree > 0) & (degree <= k)
        if low.any():
            return (low[to[a]] | low[to[b]]) & (to[a] != to[b])
        near: dict[int, dict[int, int]] = defaultdict(dict)
        for p, q in zip(u.tolist(), v.tolist(), strict=True):
            near[p][q] = near[p].get(q, 0) + 1
            near[q][p] = near[q].get(p, 0) + 1
        parent, attached, scanned = {}, dict.fromkeys(near, 0), set()

        def find(z, parent=parent):
            while parent.get(z, z) != z:
                parent[z] = parent.get(parent[z], parent[z])
                z = parent[z]
            return z

        for start in near:
            heap = [] if start in scanned else [(0, start)]
            while heap:
                _, p = heapq.heappop(heap)
                if p in scanned:
                    continue
                scanned.add(p)
                for q, w in near[p].items():
                    if q not in scanned:
                        attached[q] += w
                        heapq.heappush(heap, (-attached[q], q))
                        if attached[q] > k:
                            parent[find(q)] = find(p)
        at = np.arange(n)
        for z in list(parent):
            at[z] = find(z)
        to = at[to]


def bridge_pairs(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Which edges (a, b) of a plain graph on 0 to n - 1 are a cut alone, all at once, by one search in depth.

    The edge to a vertex from its parent is one if no other edge leads from below to the parent or above.
    """
    m = len(a)
    order = np.argsort(np.concatenate([a, b]), kind="stable")
    to, begin = np.concatenate([b, a])[order].tolist(), np.searchsorted(np.concatenate([a, b])[order], np.arange(n + 1)).tolist()
    edge, at, out = (order % m).tolist() if m else [], begin[:n], np.zeros(m, bool)
    seen, low, clock = [-1] * n, [0] * n, 0
    for start in range(n):
        if seen[start] >= 0:
            continue
        seen[start] = low[start] = clock
        clock += 1
        path = [(start, -1)]
        while path:
            v, by = path[-1]
            if at[v] < begin[v + 1]:
                e, u = edge[at[v]], to[at[v]]
                at[v] += 1
                if seen[u] < 0:
                    seen[u] = low[u] = clock
                    clock += 1
                    path.append((u, e))
                elif e != by:
                    low[v] = min(low[v], seen[u])
            else:
                path.pop()
                if path:
                    above = path[-1][0]
                    low[above] = min(low[above], low[v])
                    out[by] = low[v] > seen[above]
    return out


def light_pairs(a: np.ndarray, b: np.ndarray, k: int) -> np.ndarray:
    """Which edges of a plain graph are light, as light_edges_exact: the closure of taking away cuts of at most k."""
    n, ends = len(vids := np.unique(np.concatenate([a, b]))), np.concatenate([a, b])
    a, b = np.split(np.searchsorted(vids, ends), 2)
    left = np.arange(len(a))
    while len(left):
        x, y = a[left], b[left]
        degree = np.bincount(x, minlength=n) + np.bincount(y, minlength=n)
        low = (degree[x] <= k) | (degree[y] <= k)
        if not low.any():
            low = small_cut_pairs(x, y, n, k)
            if not low.any():
                break
        left = left[~low]
    out = np.ones(len(a), bool)
    out[left] = False
    return out


def cuts_at_least(edges: list[tuple], vertices, k: int) -> bool:
    """Whether every cut of the whole vertex set holds k hyperedges or more."""
    vertices = sorted(vertices)
    if k <= 0 or len(vertices) < 2:
        return True
    if len(set(components(edges, vertices).values())) > 1:
        return False
    if any(len(e) != 2 for e in edges):
        return min_cut(edges, vertices, k)[0] >= k
    a, b = np.searchsorted(vertices, np.array(edges, np.int64)).T
    return not small_cut_pairs(a, b, len(vertices), k - 1).any()


def degeneracy_pairs(a: np.ndarray, b: np.ndarray) -> int:
    """The degeneracy of a plain graph, by whole layers of vertices of low degree."""
    vids = np.unique(np.concatenate([a, b]))
    a, b = np.split(np.searchsorted(vids, np.concatenate([a, b])), 2)
    d = 0
    while len(a):
        degree = np.bincount(a, minlength=len(vids)) + np.bincount(b, minlength=len(vids))
        least = int(degree[degree > 0].min())
        d = max(d, least)
        stay = (degree[a] > d) & (degree[b] > d)
        a, b = a[stay], b[stay]
    return d


#: Edges whose ends the driver takes as arrays.
DRIVER_EDGES = 4_000_000


def degeneracy_stored(edges: DataFrame) -> int:
    """The degeneracy of a plain graph at rest: beyond the driver's bound its low degrees are peeled by Spark first."""
    from .light import peel_degrees

    left, d = edges.select("members"), 0
    while left.limit(DRIVER_EDGES + 1).count() > DRIVER_EDGES:
        d += 1
        _, left = peel_degrees(left, d)
    ends = left.select(F.get("members", F.lit(0)).alias("a"), F.get("members", F.lit(1)).alias("b")).toArrow()
    if not ends.num_rows:
        return d
    return degeneracy_pairs(*(np.asarray(ends.column(c)) for c in "ab"))


def degeneracy(edges: list[tuple]) -> int:
    """The largest degree met when always a vertex of least degree is taken away with its hyperedges."""
    at = defaultdict(set)
    for i, e in enumerate(edges):
        for v in e:
            at[v].add(i)
    buckets = defaultdict(set)
    for v, es in at.items():
        buckets[len(es)].add(v)
    worst = 0
    while at:
        d = min(k for k, vs in buckets.items() if vs)
        worst = max(worst, d)
        v = buckets[d].pop()
        for i in at.pop(v):
            for w in edges[i]:
                if w in at and i in at[w]:
                    buckets[len(at[w])].discard(w)
                    at[w].discard(i)
                    buckets[len(at[w])].add(w)
    return worst


def cut_degeneracy(edges: list[tuple]) -> int:
    """The least d for which the light closure takes everything."""
    d = 1 if edges else 0
    while len(light_edges_exact(edges, d, True)) < len(edges):
        d += 1
    return d


def disjoint_paths(edges: list[tuple], u, v, cap: int | None = None) -> int:
    """How many paths from u to v share no inner vertex (plain graphs)."""
    inner = sorted({x for e in edges for x in e} | {u, v})
    # a vertex that may be passed once is a hyperedge between its entrance and its exit
    arcs, heads = [], defaultdict(list)
    for a, b in edges:
        for x, y in ((a, b), (b, a)):
            arcs.append((x, y))
    capacity = defaultdict(int)
    for x in inner:
        capacity[(x, 0), (x, 1)] = len(edges) + 1 if x in (u, v) else 1
    for x, y in arcs:
        capacity[(x, 1), (y, 0)] = 1
    for x, y in list(capacity):
        heads[x].append(y)
        heads[y].append(x)
    total = 0
    while cap is None or total < cap:
        before, queue = {(u, 1): None}, deque([(u, 1)])
        while queue and (v, 0) not in before:
            x = queue.popleft()
            for y in heads[x]:
                if y not in before and capacity[x, y] > 0:
                    before[y] = x
                    queue.append(y)
        if (v, 0) not in before:
            return total
        y = (v, 0)
        while before[y] is not None:
            x = before[y]
            capacity[x, y] -= 1
            capacity[y, x] += 1
            y = x
        total += 1
    return total


def vertex_connectivity(edges: list[tuple], vertices, cap: int | None = None) -> int:
    """The least number of vertices whose removal disconnects the graph, or n - 1; at most cap."""
    vertices = sorted(vertices)
    near = defaultdict(set)
    for a, b in edges:
        near[a].add(b)
        near[b].add(a)
    best = min(len(vertices) - 1, *(len(near[v]) for v in vertices)) if len(vertices) > 1 else 0
    best = best if cap is None else min(best, cap)
    pivot = 0
    while pivot <= best and pivot < len(vertices):  # one of the first best + 1 vertices is outside a least separator
        u = vertices[pivot]
        for w in vertices:
            if w > u and w not in near[u]:
                best = min(best, disjoint_paths(edges, u, w, best))
            elif w < u and w not in near[u] and vertices.index(w) > pivot:
                best = min(best, disjoint_paths(edges, u, w, best))
        pivot += 1
    return best


def vertex_connectivity_bruteforce(edges: list[tuple], vertices) -> int:
    vertices = sorted(vertices)
    for size in range(len(vertices) - 1):
        for gone in combinations(vertices, size):
            left = [v for v in vertices if v not in gone]
            kept = [e for e in edges if not set(e) & set(gone)]
            if len(set(components(kept, left).values())) > 1:
                return size
    return max(0, len(vertices) - 1)


def count_small_cuts(edges: list[tuple], most: int) -> dict[int, int]:
    """How many cuts have each size up to most, over all cuts of up to 16 vertices."""
    vertices = sorted({v for e in edges for v in e})
    at = {v: i for i, v in enumerate(vertices)}
    masks = [sum(1 << at[v] for v in e) for e in edges]
    out: dict[int, int] = defaultdict(int)
    for side in range(1, 1 << (len(vertices) - 1)):
        n = sum(1 for m in masks if m & side and m & ~side)
        if n <= most:
            out[n] += 1
    return dict(out)


def audit_skeleton(whole: list[tuple], skeleton: list[tuple], k: int) -> int:
    """Cuts of up to 16 vertices on which the skeleton keeps fewer than the lesser of k and all."""
    vertices = sorted({v for e in whole for v in e})
    at = {v: i for i, v in enumerate(vertices)}
    mask = lambda es: [sum(1 << at[v] for v in e) for e in es]
    a, b, bad = mask(whole), mask(skeleton), 0
    for side in range(1, 1 << max(0, len(vertices) - 1)):
        n, m = (sum(1 for x in xs if x & side and x & ~side) for xs in (a, b))
        bad += m < min(k, n)
    return bad


def by_component(edges: DataFrame, labels: DataFrame, kernel, schema: str, most: int = 2_000_000) -> DataFrame:
    """Runs a kernel on the hyperedges of each connected component, in parallel. kernel: list of tuples to rows.

    labels (vid, comp). A component of more than `most` hyperedges does not fit a worker and is refused.
    """
    rows = edges.select("members", F.get("members", F.lit(0)).alias("vid")).join(labels, "vid").select("comp", "members")

    def run(pdf):
        import pandas as pd

        if len(pdf) > most:
            raise ValueError(f"a component has {len(pdf)} hyperedges; peel it by degree first")
        out = kernel([tuple(int(v) for v in m) for m in pdf["members"]])
        return pd.DataFrame(out, columns=[c.split()[0] for c in schema.split(", ")])

    return rows.groupBy("comp").applyInPandas(run, schema)
