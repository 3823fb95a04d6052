"""Secrets in texts: fixed patterns, and a small convolutional network over every other candidate.

A candidate is a run of SHORTEST or more key characters (no shorter value is a secret by the patterns either), with or
without a digit, that no pattern finding touches. The network reads windows of INSIDE characters over the whole run,
each with the characters around it; the highest score counts. It is trained with numpy on labelled findings: pattern
findings are positive, all windows of candidates negative. Every finding of every text is used; copies of a text count
each. A fifth of the texts, by a hash, is held back for the threshold, the others go through STEPS steps: Spark's
tasks sum the gradient over all findings of the next share of the texts (shares by the hash, so that copies go together),
the driver takes the step. Pattern findings weigh half, long runs with a digit a quarter, other runs a quarter of a step.
All shares together are the whole table; of a small one they overlap. The threshold is the highest that keeps the
wanted recall on all pattern findings held back. Pattern findings always stay; the network only adds spans.

The gradients of a step do not depend on how rows are dealt to tasks, but for the rounding of sums. docs is read once a
step, so it should be a stored table.

Nulls: a null text counts as empty and has no findings; a null doc_id stays null. Repeated rows each get a row.
Texts are scanned whole. Empty table: empty result. Without labelled findings nothing is added. Other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import bounded
from .words import slices

ASSIGN = re.compile(r"""(?ai:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
KINDS = ["assign", "access", "hex", "network"]

RECALL = 0.98
#: One in HELD texts is held back. The others are dealt to SHARES shares; a step takes SHARES / STEPS of them, and
#: twice as many as the step before while that had fewer than LEAST findings.
HELD, STEPS, SHARES, LEAST = 5, 12, 1536, 100_000
RATE = 0.08
#: Parts of a step of pattern findings, long runs with a digit and other runs.
PARTS = (0.5, 0.25, 0.25)
#: Shortest candidate, the patterns' own shortest value; runs with a digit from HARD characters on are a group of their own.
SHORTEST, HARD = 6, 12
#: No access key or hex run stands in a shorter run of key characters.
LONG = 20
#: Characters that the network reads: before a window, of the window, after it. Windows of a longer run overlap by half.
BEFORE, INSIDE, AFTER = 20, 44, 8
LENGTH, STEP = BEFORE + INSIDE + AFTER, INSIDE // 2
SYMBOLS, WIDTH, FILTERS, EMBED = 97, 5, 24, 8
#: Characters whose filters are held in memory at once.
BLOCK = 1 << 12
#: Steps of a logit that the threshold is told by.
GRID = 256
#: Findings whose logit is so far on their side change nothing.
MARGIN = 0.5

#: Code points that may stand in a run: 1, and 2 for digits.
_RUN = np.zeros(129, np.int8)
_RUN[[ord(c) for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz+/_=-"]] = 1
_RUN[48:58] = 2

SUMMED = "kind int, n long, gradient binary"


def patterns(text: str, long: bool = True) -> list[tuple[int, int, int]]:
    """(kind, start, end) of the fixed patterns, by start and kind. long: whether the text has a run of LONG or more key characters."""
    found = []
    if ":" in text or "=" in text:
        found += [(0, m.start(), m.end()) for m in ASSIGN.finditer(text) if len(m[1]) >= 6]
    if long and "AKIA" in text:
        found += [(1, m.start(), m.end()) for m in ACCESS.finditer(text) if len(m[0]) >= 20]
    if long:
        found += [(2, m.start(), m.end()) for m in HEX.finditer(text)]
    return sorted(found, key=lambda f: (f[1], f[0]))


def context(text: str, start: int, end: int) -> str:
    """What the network reads for a window that begins at start, in a row, filled up at the end."""
    lo, hi = max(0, start - BEFORE), min(end, start + INSIDE) + AFTER
    return text[lo:hi].replace("\0", "\1").ljust(LENGTH, "\0")


def code_points(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """The code points of texts with a line end after each, and the place where each text begins (one more than texts)."""
    raw = np.frombuffer("\n".join([*texts, ""]).encode("utf-32-le"), np.uint32)
    return raw, np.concatenate([[0], np.cumsum([len(t) + 1 for t in texts])]).astype(np.int64)


def runs(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and number of digits of each run of SHORTEST or more key characters."""
    kind = _RUN.take(np.minimum(raw, 128).astype(np.uint8))
    inside = np.concatenate([[False], kind > 0, [False]])
    edges = np.flatnonzero(inside[1:] != inside[:-1])
    starts, ends = edges[::2], edges[1::2]
    long = ends - starts >= SHORTEST
    starts, ends = starts[long], ends[long]
    digits = np.concatenate([[0], np.cumsum(kind == 2, dtype=np.int32)])
    return starts, ends, digits[ends] - digits[starts]


def candidates(texts: list[str]) -> tuple[list, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Patterns of each text, code points, text starts, and start, end and digits of the runs that no pattern touches."""
    raw, heads = code_points(texts)
    starts, ends, digits = runs(raw)
    long = np.zeros(len(texts), bool)
    long[np.searchsorted(heads, starts[ends - starts >= LONG], "right") - 1] = True
    base = [patterns(t, x) for t, x in zip(texts, long.tolist(), strict=True)]
    free = np.ones(len(starts), bool)
    for head, found in zip(heads.tolist(), base):
        for _, s, e in found:
            free[np.searchsorted(ends, head + s, "right") : np.searchsorted(starts, head + e, "left")] = False
    return base, raw, heads, starts[free], ends[free], digits[free]


def window_starts(starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The start of each window over each run, the last one at the run's end, and the place of each run's first window."""
    more = -(-np.maximum(ends - starts - INSIDE, 0) // STEP)
    first = np.concatenate([[0], np.cumsum(more + 1)[:-1]]).astype(np.int64) if len(starts) else np.empty(0, np.int64)
    nth = np.arange(int((more + 1).sum())) - np.repeat(first, more + 1)
    at = np.repeat(starts, more + 1) + nth * STEP
    return np.minimum(at, np.repeat(np.maximum(ends - INSIDE, starts), more + 1)), first


def reach(heads: np.ndarray, at: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For windows that begin at `at` in runs up to `ends`: where the network begins to read, and its number of places."""
    doc = np.searchsorted(heads, at, "right") - 1
    lo = np.maximum(at - BEFORE, heads[doc])
    hi = np.minimum(np.minimum(at + INSIDE, ends) + AFTER, heads[doc + 1] - 1)
    return lo, np.maximum(hi - lo - WIDTH + 1, 0)


def labelled(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Code points, and by start what the network reads of each finding to learn from: start, places, group.

    Groups: 0 pattern findings, 1 windows of long runs with a digit, 2 windows of other runs.
    """
    base, raw, heads, starts, ends, digits = candidates(texts)
    known = [(head + (ASSIGN.match(t, s).start(1) if k == 0 else s), head + e) for t, head, found in zip(texts, heads.tolist(), base) for k, s, e in found]
    known = np.array(known, np.int64).reshape(-1, 2)
    at, first = window_starts(starts, ends)
    run = np.repeat(np.arange(len(starts)), np.diff([*first, len(at)]))
    group = np.where((digits > 0) & (ends - starts >= HARD), 1, 2)[run]
    lo, n = reach(heads, np.concatenate([known[:, 0], at]), np.concatenate([known[:, 1], ends[run]]))
    order = np.argsort(lo, kind="stable")
    return raw, lo[order], n[order], np.concatenate([np.zeros(len(known), np.int64), group])[order]


def residual(logits: np.ndarray, labels: np.ndarray) -> np.ndarray:
    """The derivative of the squared hinge loss: exactly zero where a logit lies MARGIN or more on its label's side."""
    side = 2 * labels - 1
    return -side * np.maximum(MARGIN - side * logits, 0)


class Network:
    """Embedding, one convolution, the highest and the mean of each filter, one logistic unit; trained by Adam on a squared hinge loss."""

    def __init__(self, seed: int = 5) -> None:
        r = np.random.default_rng(seed)
        self.p = {"e": r.normal(0, 0.5, (SYMBOLS, EMBED)), "w": r.normal(0, 0.2, (WIDTH * EMBED, FILTERS)), "b": np.zeros(FILTERS), "o": r.normal(0, 0.1, 2 * FILTERS), "c": np.full(1, -2.0)}
        self.threshold = 1.1
        self.first, self.second, self.t = {k: 0.0 for k in self.p}, {k: 0.0 for k in self.p}, 0

    @staticmethod
    def codes(contexts: list[str]) -> np.ndarray:
        raw = np.frombuffer("".join(contexts).encode("utf-32-le"), np.uint32).reshape(-1, LENGTH)
        return np.where(raw == 0, 0, Network.symbols(raw)).astype(np.int64)

    @staticmethod
    def symbols(raw: np.ndarray) -> np.ndarray:
        """1 to 96 for each code point; 0 stands for no character."""
        return np.where((raw >= 32) & (raw < 127), raw - 31, 96).astype(np.uint8)

    @staticmethod
    def placed(contexts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The characters of contexts in a row, and the first place and the number of places of each."""
        x = Network.codes(contexts)
        return x.ravel(), np.arange(len(x)) * LENGTH, (x[:, WIDTH - 1 :] > 0).sum(1)

    def score(self, contexts: list[str]) -> np.ndarray:
        return self.scores(*self.placed(contexts)) if contexts else np.empty(0)

    def scores(self, codes: np.ndarray, lo: np.ndarray, n: np.ndarray) -> np.ndarray:
        """The score of each window, by lo, in codes."""
        return 1 / (1 + np.exp(-self.logits(codes, lo, n)))

    def logits(self, codes: np.ndarray, lo: np.ndarray, n: np.ndarray) -> np.ndarray:
        out = np.empty(len(lo))
        for _, mine, a, m, z in self.blocks(codes, lo, n):
            out[mine] = self.pooled(z, a, m, self.tops(z, a, m))
        return out

    def score_runs(self, raw: np.ndarray, heads: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """The highest score of the windows over each run: as score() of their contexts, without making them."""
        if not len(starts):
            return np.empty(0)
        at, first = window_starts(starts, ends)
        lo, n = reach(heads, at, np.repeat(ends, np.diff([*first, len(at)])))
        return np.maximum.reduceat(self.scores(self.symbols(raw), lo, n), first)

    def blocks(self, codes: np.ndarray, lo: np.ndarray, n: np.ndarray):
        """The filters at each place of BLOCK characters, for the windows that begin there: characters, windows, their first place and places, filters."""
        one = [(self.p["e"] @ self.p["w"][k * EMBED : (k + 1) * EMBED]).astype(np.float32) for k in range(WIDTH)]
        one[0] += self.p["b"].astype(np.float32)
        tables = [(one[k][:, None] + one[k + 1]).reshape(-1, FILTERS) for k in range(0, WIDTH - 1, 2)]  # of two characters
        block = 0
        while block < len(lo):
            begin = int(lo[block])
            upto = int(np.searchsorted(lo, begin + BLOCK, "left"))
            part = codes[begin : begin + BLOCK + LENGTH + WIDTH]
            places = max(len(part) - WIDTH + 1, 0)
            pairs = part[:-1].astype(np.int64) * SYMBOLS + part[1:]
            z = one[-1].take(part[WIDTH - 1 :], axis=0)
            for k, table in enumerate(tables):
                z += table.take(pairs[2 * k : 2 * k + places], axis=0)
            np.maximum(z, 0, out=z)
            yield part, slice(block, upto), lo[block:upto] - begin, n[block:upto], z
            block = upto

    @staticmethod
    def tops(z: np.ndarray, a: np.ndarray, m: np.ndarray) -> np.ndarray:
        """The highest of z (not negative) over the m places from a on, filter by filter; 0 without places."""
        level, out = np.frexp(np.maximum(m, 1))[1] - 1, np.zeros((len(a), FILTERS), z.dtype)
        for k in range(int(level.max()) + 1):  # z[i] is the highest of 2**k places from i on
            mine = np.flatnonzero((level == k) & (m > 0))
            if len(mine):
                both = z.take(a[mine], axis=0)
                np.maximum(both, z.take(a[mine] + m[mine] - (1 << k), axis=0), out=both)
                out[mine] = both
            if len(z) > 1 << k:
                z = np.maximum(z[: -(1 << k)], z[1 << k :])
        return out

    def pooled(self, z: np.ndarray, a: np.ndarray, m: np.ndarray, top: np.ndarray) -> np.ndarray:
        """The logit of each window's score."""
        sums = np.zeros(len(z) + 1)
        np.cumsum(z @ self.p["o"][FILTERS:].astype(np.float32), dtype=float, out=sums[1:])
        return (sums[a + m] - sums[a]) / np.maximum(m, 1) + self.p["c"][0] + top @ self.p["o"][:FILTERS].astype(np.float32)

    def gradient(self, codes: np.ndarray, lo: np.ndarray, n: np.ndarray, labels: np.ndarray, weights: np.ndarray) -> dict[str, np.ndarray]:
        """The gradient of the weighted loss of windows, by lo, in codes."""
        g = {k: np.zeros_like(v) for k, v in self.p.items()}
        w, e = self.p["w"].astype(np.float32), np.ascontiguousarray(self.p["e"].T, np.float32)
        high, mean = self.p["o"][:FILTERS].astype(np.float32), self.p["o"][FILTERS:].astype(np.float32)
        for part, mine, a, m, z in self.blocks(codes, lo, n):
            top = self.tops(z, a, m)
            d = weights[mine] * residual(self.pooled(z, a, m, top), labels[mine])
            live = np.flatnonzero(d)
            if not len(live):
                continue
            whole = 8 * len(live) > len(a)  # else only the places of windows that count are worked on
            if whole:  # the place modulo 128 goes into the last bits of a number, so that the highest one tells where it is
                marked = z.view(np.int32) & ~127 | (np.arange(len(z), dtype=np.int32) & 127)[:, None]
                at = a[:, None] + ((self.tops(marked, a, m) - a[:, None]) & 127) * (m > 0)[:, None]
                at = at[live]
            a, m, d = a[live], m[live], d[live].astype(np.float32)
            if not whole:
                at = a[:, None] + z[np.minimum(a[:, None] + np.minimum(np.arange(LENGTH - WIDTH + 1), np.maximum(m - 1, 0)[:, None]), len(z) - 1)].argmax(1)
            flat = np.minimum(at, len(z) - 1) * FILTERS + np.arange(FILTERS)
            share = d / np.maximum(m, 1)
            cover = np.cumsum(np.bincount(a, share, len(z) + 1) - np.bincount(a + m, share, len(z) + 1))[:-1].astype(np.float32)
            g["c"] += d.sum(dtype=float)
            g["o"] += np.concatenate([d @ top[live], cover @ z])
            if whole:
                at, place = slice(0, len(z)), np.arange(len(z))
            else:
                under = np.cumsum(np.bincount(a, minlength=len(z) + 1) - np.bincount(a + m, minlength=len(z) + 1))[:-1] > 0
                at, place = np.flatnonzero(under), np.cumsum(under) - 1
            dz = cover[at, None] * mean
            np.add.at(dz.reshape(-1), (place[flat // FILTERS] * FILTERS + np.arange(FILTERS)).ravel(), ((d * (m > 0))[:, None] * high).ravel())
            dz *= z[at] > 0
            g["b"] += dz.sum(0)
            x, seen, back = e.take(part, axis=1), np.empty((WIDTH, EMBED, len(dz)), np.float32), np.zeros((EMBED, len(part)), np.float32)
            owns = [slice(k, k + len(z)) if whole else at + k for k in range(WIDTH)]
            for k, own in enumerate(owns):
                seen[k] = x[:, own]
            g["w"] += seen.reshape(WIDTH * EMBED, -1) @ dz
            for own, more in zip(owns, (w @ dz.T).reshape(WIDTH, EMBED, -1), strict=True):
                back[:, own] += more
            g["e"] += np.stack([np.bincount(part, back[j], SYMBOLS) for j in range(EMBED)], 1)
        return g

    def step(self, gradient: dict[str, np.ndarray], rate: float) -> None:
        self.t += 1
        for k, g in gradient.items():
            self.first[k] = 0.9 * self.first[k] + 0.1 * g
            self.second[k] = 0.999 * self.second[k] + 0.001 * g**2
            self.p[k] = self.p[k] - rate * (self.first[k] / (1 - 0.9**self.t)) / (np.sqrt(self.second[k] / (1 - 0.999**self.t)) + 1e-8)

    def train(self, contexts: list[str], labels: np.ndarray, rounds: int = 12, rate: float = 0.01) -> None:
        """Training on contexts in memory."""
        order = np.random.default_rng(11)
        for _ in range(rounds):
            for pick in np.array_split(order.permutation(len(contexts)), max(1, len(contexts) // 64)):
                self.step(self.gradient(*self.placed([contexts[i] for i in pick]), labels[pick], np.full(len(pick), 1 / len(pick))), rate)

    def calibrate(self, contexts: list[str], labels: np.ndarray, recall: float = RECALL) -> None:
        scores = np.sort(self.score(contexts)[labels == 1])
        if len(scores):
            self.threshold = float(scores[int((1 - recall) * len(scores))])


def summed(net: Network):
    """The sum of the gradients of all findings of a task, and their number, by group."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, sums = [0] * 3, [{k: np.zeros_like(v) for k, v in net.p.items()} for _ in range(3)]
        for batch in slices(batches):
            raw, lo, n, group = labelled(batch.column("text").to_pylist())
            codes = net.symbols(raw)
            for k in range(3):
                mine = group == k
                counts[k] += int(mine.sum())
                for name, g in net.gradient(codes, lo[mine], n[mine], np.full(mine.sum(), float(k == 0)), np.ones(mine.sum())).items():
                    sums[k][name] += g
        rows = [(k, counts[k], np.concatenate([g.ravel() for g in sums[k].values()]).astype(np.float32).tobytes()) for k in range(3) if counts[k]]
        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows) if rows else [[]] * 3, (pa.int32(), pa.int64(), pa.binary()), strict=True)], ["kind", "n", "gradient"])

    return work


def places(net: Network):
    """For each pattern finding its logit in units of 1 / GRID, within 2**15 of them."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            raw, lo, n, group = labelled(batch.column("text").to_pylist())
            logits = net.logits(net.symbols(raw), lo[group == 0], n[group == 0])
            yield pa.RecordBatch.from_arrays([pa.array(np.clip(np.floor(logits * GRID), -(1 << 15), 1 << 15).astype(np.int32))], ["place"])

    return work


def fitted(docs: DataFrame, recall: float = RECALL) -> Network:
    """A network trained on all findings; those of a fifth of the texts are held back for the threshold."""
    h = F.crc32(F.col("text").cast("binary"))
    held, share = h % HELD == 0, F.floor(h / HELD) % SHARES
    net, begin, width = Network(), 0, SHARES // STEPS
    with bounded(docs.sparkSession):
        for i in range(STEPS):
            own = docs.filter(~held & (F.pmod(share - begin, F.lit(SHARES)) < width)).select("text")
            rows = own.mapInArrow(summed(net), SUMMED).collect()
            counts, total = np.zeros(3, np.int64), np.zeros((3, sum(v.size for v in net.p.values())))
            for r in rows:
                counts[r["kind"]] += r["n"]
                total[r["kind"]] += np.frombuffer(r["gradient"], np.float32)
            mean = np.array(PARTS) / np.maximum(counts, 1) @ total
            parts = np.split(mean, np.cumsum([v.size for v in net.p.values()])[:-1])
            net.step({k: g.reshape(v.shape) for (k, v), g in zip(net.p.items(), parts, strict=True)}, RATE * (1 - 0.9 * i / STEPS))
            begin = (begin + width) % SHARES
            if counts.sum() < LEAST:
                width = min(2 * width, SHARES)
        found = sorted(docs.filter(held).select("text").mapInArrow(places(net), "place int").groupBy("place").count().collect())
    if found:
        upto = np.cumsum([n for _, n in found])
        net.threshold = float(1 / (1 + np.exp(-found[int(np.searchsorted(upto, int((1 - recall) * upto[-1]), "right"))][0] / GRID)))
    return net


RESULT = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"


def reporter(net: Network):
    """Scores the candidates of each document and writes its row."""

    def report(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 1 << 20):
            texts = [t or "" for t in batch.column("text").to_pylist()]
            base, raw, heads, starts, ends, _ = candidates(texts)
            if net.threshold <= 1:
                for i in np.flatnonzero(net.score_runs(raw, heads, starts, ends) >= net.threshold).tolist():
                    doc = int(np.searchsorted(heads, starts[i], "right")) - 1
                    base[doc].append((3, int(starts[i] - heads[doc]), int(ends[i] - heads[doc])))
            out = []
            for doc, found in zip(batch.column("doc_id").to_pylist(), base, strict=True):
                said = [(k, f"{KINDS[k]}:{start}:{end}") for k, start, end in sorted(found, key=lambda f: (f[1], f[0]))]
                digest = ",".join(x for k, x in said if k < 3)
                out.append((doc, *[sum(k == kind for k, _ in said) for kind in range(3)], hashlib.sha256(digest.encode()).hexdigest(), ",".join(x for _, x in said)))
            types = [pa.int64()] * 4 + [pa.string()] * 2
            names = [x.split()[0] for x in RESULT.split(", ")]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out) if out else [[]] * 6, types, strict=True)], names)

    return report


def secrets(docs: DataFrame, recall: float = RECALL) -> DataFrame:
    """Per document: counts and digest of the patterns' findings, and all spans."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return rows.mapInArrow(reporter(fitted(rows, recall)), RESULT)


def query(spark, sf_dir: str) -> DataFrame:
    return secrets(spark.read.parquet(f"{sf_dir}/documents.parquet"))
