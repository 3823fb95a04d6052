"""Distinct sampled segmentations of texts by a SentencePiece vocabulary, without replacement, and their decoding.

All segmentations of a text form a lattice. A piece weighs 1 / (OFFSET + its rank); a segmentation's probability is in
proportion to the product. Gumbel noise, seeded by the row's key, perturbs the log-probabilities, and a best-first
search over partial segmentations finds the largest: a partial segmentation has the greatest perturbed value of all that
continue it. Going down from it, one continuation keeps that value and the others get smaller ones, drawn as truncated
Gumbel variables; they wait in the frontier. The first SAMPLES segmentations that come out are a sample without
replacement, in order; the next value is the threshold of the inclusion scores.

Pieces never cross the beginning of a word, so the lattices of words are built once in each worker and shared. The
continuations that leave a path after its log-probability has fallen by CUT wait in the frontier as one: the largest of
them is a truncated Gumbel variable of their summed probability. They are drawn one by one when that one is the largest.

Nulls: a null text counts as empty and has one empty segmentation; a null doc_id has a seed of its own. Repeated rows get
the same samples. A text with fewer segmentations than asked for gives them all. Empty table: empty result. Other columns
are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .words import U, Index, Runs, hash_runs, held, mix, slices

SAMPLES = 2
OFFSET = 10.0
#: The fall of the log-probability after which continuations wait as one.
CUT = -40.0
#: Words whose lattices a worker keeps, the nodes that these have at most before it drops them, and bytes of text that
#: are worked on at once.
KNOWN, NODES, STEP = 800_000, 16_000_000, 2_000_000
SPACE = "▁".encode()


class Vocabulary:
    def __init__(self, path: str) -> None:
        import sentencepiece

        self.processor = sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        names = [sp.id_to_piece(i).encode() for i in range(n)]
        usual = [i for i in range(n) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))]
        self.byte_id = np.zeros(256, np.int32)
        self.spelled = [b""] * n
        for i in range(n):
            if sp.is_byte(i):
                self.byte_id[int(names[i][3:5], 16)] = i
                self.spelled[i] = bytes([int(names[i][3:5], 16)])
        for i in usual:
            self.spelled[i] = names[i]
        self.log = -np.log(OFFSET + np.array([n if sp.is_byte(i) else max(0.0, -sp.get_score(i)) for i in range(n)]))
        # every beginning of a piece, with the piece's id, or n where it is no piece itself
        known = {names[i]: i for i in usual}
        begun = sorted({names[i][:k] for i in usual for k in range(1, len(names[i]) + 1)})
        flat = np.frombuffer(b"".join(begun), np.uint8)
        ends = np.cumsum([len(x) for x in begun])
        self.index = Index(1 << 20)
        self.index.add(hash_runs(flat, ends - [len(x) for x in begun], ends, False) | U(1), np.array([known.get(x, n) for x in begun]))
        self.size, self.longest = n, max(map(len, begun))
        self.flat = np.frombuffer(b"".join(self.spelled), np.uint8)
        self.ends = np.cumsum([len(x) for x in self.spelled])

    def decode(self, ids: np.ndarray) -> bytes:
        """The text of a segmentation, in UTF-8."""
        ends = self.ends[ids]
        lengths = ends - np.where(ids > 0, self.ends[ids - 1], 0)
        stops = np.cumsum(lengths)
        at = np.arange(stops[-1] if len(stops) else 0) + np.repeat(ends - stops, lengths)
        return self.flat[at].tobytes().replace(SPACE, b" ")[1:]


class Lattices:
    """Lattices of words. A node is a byte position; an edge is a piece, with its probability given its first node."""

    def __init__(self, vocabulary: Vocabulary) -> None:
        self.vocabulary = vocabulary
        self.reset()

    def reset(self) -> None:
        self.index, self.words = Index(4 * KNOWN), 0
        self.root = np.zeros(KNOWN + 1, np.int64)  # first node of each word
        self.first = np.zeros(1 << 16, np.int32)  # first edge of each node, and one more
        self.ids, self.step, self.log, self.upto = (np.zeros(1 << 16, t) for t in (np.uint16, np.uint16, np.float32, np.float32))
        self.nodes = self.edges = 0

    def _put(self, name: str, at: int, values: np.ndarray) -> None:
        held = getattr(self, name)
        while at + len(values) > len(held):
            held = np.concatenate([held, np.zeros_like(held)])
        held[at : at + len(values)] = values
        setattr(self, name, held)

    def add(self, hashes: np.ndarray, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> None:
        """Builds the lattices of distinct new words, the runs of data from starts to ends."""
        sizes = ends - starts
        tops = np.cumsum(sizes)
        at = np.arange(tops[-1]) + np.repeat(starts - tops + sizes, sizes)
        data = data[at]
        word = np.repeat(np.arange(len(sizes)), sizes)
        left = tops[word] - np.arange(len(data))  # bytes to the word's end
        heads = np.flatnonzero((data & 0xC0) != 0x80)
        width = np.diff(np.append(heads, len(data)))
        width = np.minimum(width, left[heads])
        begin, length, ids = [], [], []
        spelled = np.zeros(len(heads), bool)
        runs, going = Runs(data), np.arange(len(heads))
        for n in range(1, self.vocabulary.longest + 1):  # runs grow while they begin a piece
            going = going[left[heads[going]] >= n]
            if not len(going):
                break
            row = self.vocabulary.index.find(runs.hash(heads[going], n) | U(1))
            going, row = going[row >= 0], row[row >= 0]
            whole = row < self.vocabulary.size
            some = going[whole]
            begin.append(heads[some])
            length.append(np.full(len(some), n))
            ids.append(row[whole])
            spelled[some[width[some] == n]] = True
        for k in range(4):  # bytes of characters that are no piece
            p = heads[~spelled & (width > k)] + k
            begin.append(p)
            length.append(np.ones(len(p), np.int64))
            ids.append(self.vocabulary.byte_id[data[p]].astype(np.int64))
        begin, length, ids = np.concatenate(begin), np.concatenate(length), np.concatenate(ids)
        order = np.argsort((left[begin] << 40) | begin)  # from the words' ends to their beginnings
        begin, length, ids = begin[order], length[order], ids[order]
        log = self.vocabulary.log[ids]
        node = begin + word[begin]
        mass = np.full(len(data) + len(sizes), -np.inf)
        mass[tops + np.arange(len(sizes))] = 0.0
        cuts = np.flatnonzero(np.diff(left[begin])) + 1
        for a, b in zip(np.append(0, cuts), np.append(cuts, len(begin)), strict=True):
            value = log[a:b] + mass[node[a:b] + length[a:b]]
            new = np.append(0, np.flatnonzero(np.diff(node[a:b])) + 1)
            top = np.maximum.reduceat(value, new)
            safe = np.where(np.isfinite(top), top, 0.0)
            total = np.add.reduceat(np.exp(value - np.repeat(safe, np.diff(np.append(new, b - a)))), new)
            mass[node[a:b][new]] = np.where(np.isfinite(top), safe + np.log(np.maximum(total, 1e-300)), -np.inf)
        given = log + mass[node + length] - np.where(np.isfinite(mass[node]), mass[node], 0.0)
        keep = np.isfinite(given) & np.isfinite(mass[node])
        order = np.flatnonzero(keep)[np.argsort((node[keep] << 12) | length[keep])]
        node, length, ids, given = node[order], length[order], ids[order], given[order]
        sums = np.cumsum(np.exp(given))
        fresh = np.append(True, node[1:] != node[:-1]) if len(node) else np.zeros(0, bool)
        before = np.where(fresh, np.concatenate([[0.0], sums[:-1]]), 0.0)[np.maximum.accumulate(np.where(fresh, np.arange(len(node)), 0))]
        upto = sums - before
        upto[np.append(fresh[1:], True)] = 2.0  # the last edge of a node takes what rounding leaves
        counts = np.bincount(node, minlength=len(mass))
        self.root[self.words : self.words + len(sizes)] = self.nodes + tops - sizes + np.arange(len(sizes))
        self._put("first", self.nodes + 1, self.edges + np.cumsum(counts))
        for name, values in (("ids", ids), ("step", length), ("log", given), ("upto", upto)):
            self._put(name, self.edges, values)
        self.nodes += len(mass)
        self.edges += len(ids)
        self.index.add(hashes, np.arange(self.words, self.words + len(sizes)))
        self.words += len(sizes)

    def ensure(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """The first node of each word."""
        hashes = hash_runs(data, starts, ends, False) | U(1)
        for again in (False, True):
            missing = np.flatnonzero(self.index.find(hashes) < 0)
            new, at = np.unique(hashes[missing], return_index=True)
            if not len(new):
                break
            at_most = self.nodes + int((ends - starts)[missing[at]].sum())
            if again or (self.words + len(new) <= KNOWN and at_most <= NODES):
                if self.words + len(new) > len(self.root) - 1:
                    self.root = np.concatenate([self.root, np.zeros(len(new), np.int64)])
                at = np.sort(missing[at])
                self.add(hashes[at], data, starts[at], ends[at])
                break
            self.reset()
            if len(new) > KNOWN:
                self.index = Index(4 * len(new))
        return self.root[self.index.find(hashes)]


def uniform(seed: np.ndarray, salt: int) -> np.ndarray:
    """Numbers between 0 and 1, without 0 and 1, by seed and salt."""
    return ((mix(seed + U(salt * 0x9E3779B97F4A7C15 & (1 << 64) - 1)) >> U(12)).astype(np.float64) + 0.5) * 2.0**-52


def words_of(data: np.ndarray, heads: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words of texts that begin at heads: at spaces after others and at line ends."""
    space = np.zeros(len(data), bool)
    if len(data) > 2:
        space[:-2] = (data[:-2] == SPACE[0]) & (data[1:-1] == SPACE[1]) & (data[2:] == SPACE[2])
    first = space.copy()
    first[3:] &= ~space[:-3]
    line = data == 10
    first |= line
    first[1:] |= line[:-1]
    first[heads] = True
    starts = np.flatnonzero(first)
    return starts, np.append(starts[1:], len(data))


class Sampler:
    def __init__(self, path: str, samples: int = SAMPLES) -> None:
        self.vocabulary = Vocabulary(path)
        self.lattices = Lattices(self.vocabulary)
        self.samples = samples

    def dive(self, node: np.ndarray, seed: np.ndarray, salt: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """From each node to its word's end: the edges taken and their first nodes, word after word, and their number for each."""
        lat, own = self.lattices, mix(seed ^ U(salt * 0xC2B2AE3D27D4EB4F & (1 << 64) - 1))
        counts = np.zeros(len(node), np.int64)
        open_ = np.flatnonzero(lat.first[node] < lat.first[node + 1])
        at, taken, t = node[open_], [], 0
        while len(open_):
            edge = lat.first[at].astype(np.int64)
            u = uniform(own[open_], t).astype(np.float32)
            more = np.flatnonzero(u > lat.upto[edge])
            while len(more):
                edge[more] += 1
                more = more[u[more] > lat.upto[edge[more]]]
            taken.append((open_, edge, at))
            counts[open_] += 1
            at = at + lat.step[edge].astype(np.int64)
            going = lat.first[at] < lat.first[at + 1]
            open_, at, t = open_[going], at[going], t + 1
        offset = np.cumsum(counts) - counts
        out, nodes = np.zeros(int(counts.sum()), np.int64), np.zeros(int(counts.sum()), np.int64)
        for t, (who, edge, at) in enumerate(taken):
            place = offset[who] + t
            out[place], nodes[place] = edge, at
        return out, nodes, counts

    def frontier(self, edges: np.ndarray, nodes: np.ndarray, upto: np.ndarray, start: float, value: float, seed: np.ndarray, salt: int):
        """The siblings of a dive's edges: perturbed values, log-probabilities, steps, edges and their first nodes.

        upto: the log-probability before each edge, and that of the whole path. The siblings behind the cut are one entry
        of edge -1, whose log-probability is that of all that goes through the cut's node but the path itself.
        """
        lat, upto, total = self.lattices, upto[:-1], upto[-1]
        n = int(np.searchsorted(-upto, -(start + CUT), "right")) if len(upto) else 0
        if n < len(upto) and total - upto[n] > -0.1:  # hardly anything is behind the cut: its sum would be inexact
            n = len(upto)
        behind = float(upto[n] + np.log1p(-np.exp(total - upto[n]))) if n < len(upto) else None
        mine = edges[:n]
        node = nodes[:n]
        a, b = lat.first[node].astype(np.int64), lat.first[node + 1].astype(np.int64)
        sizes = b - a
        stops = np.cumsum(sizes)
        all_ = np.arange(stops[-1] if n else 0) + np.repeat(a - stops + sizes, sizes)
        step = np.repeat(np.arange(n), sizes)
        other = all_ != mine[step]
        all_, step = all_[other], step[other]
        log, first = upto[:n][step] + lat.log[all_], node[step]
        if behind is not None:
            log, step, all_, first = np.append(log, behind), np.append(step, n), np.append(all_, -1), np.append(first, -1)
        noise = -np.log(uniform(seed + mix(np.arange(1, len(all_) + 1, dtype=np.uint64)), salt))
        return -np.logaddexp(-value, -log + np.log(noise)), log, step, all_, first

    def behind(self, edges: np.ndarray, nodes: np.ndarray, upto: np.ndarray, n: int, value: float, seed: np.ndarray, salt: int):
        """The siblings from step n on, of which the largest has the given value; as frontier() gives them."""
        lat, node = self.lattices, nodes[n:]
        a, b = lat.first[node].astype(np.int64), lat.first[node + 1].astype(np.int64)
        sizes = b - a
        stops = np.cumsum(sizes)
        all_ = np.arange(stops[-1]) + np.repeat(a - stops + sizes, sizes)
        step = np.repeat(np.arange(len(node)), sizes)
        other = all_ != edges[n:][step]
        all_, step = all_[other], step[other]
        log = upto[n:-1][step] + lat.log[all_]
        noise = np.log(-np.log(uniform(seed + mix(np.arange(1, len(all_) + 1, dtype=np.uint64)), salt)))
        largest = int(np.argmax(log - np.log(-np.log(uniform(seed + mix(np.arange(1, len(all_) + 1, dtype=np.uint64)), salt + 1)))))
        values = -np.logaddexp(-value, -log + noise)
        values[largest] = value
        return values, log, step + n, all_, node[step]

    def sample(self, texts: list[bytes], seeds: np.ndarray) -> Iterator[list[tuple[np.ndarray, float, float]]]:
        """For each text: its segmentations as (ids, log-probability, log of the inclusion score)."""
        lat = self.lattices
        spelled = [SPACE + t.replace(b" ", SPACE) if t else b"" for t in texts]
        sizes = np.array([len(t) for t in spelled])
        data = np.frombuffer(b"".join(spelled), np.uint8)
        heads = np.cumsum(sizes) - sizes
        starts, ends = words_of(data, heads[sizes > 0]) if len(data) else (np.zeros(0, np.int64),) * 2
        roots = lat.ensure(data, starts, ends) if len(starts) else starts
        bounds = np.searchsorted(starts, np.append(heads, len(data)))
        owner = np.repeat(np.arange(len(texts)), np.diff(bounds))
        order = np.arange(len(starts)) - bounds[owner]
        seed = mix(seeds[owner] + order.astype(np.uint64) * U(0xC2B2AE3D27D4EB4F)) if len(owner) else np.zeros(0, np.uint64)
        state = [{"found": [], "open": [], "value": float(-np.log(-np.log(uniform(seeds[i : i + 1], 1)[0]))), "log": 0.0, "prefix": np.zeros(0, np.int64), "word": 0, "node": None} for i in range(len(texts))]
        live = [i for i in range(len(texts)) if sizes[i]]
        for round_ in range(self.samples):
            # the words that each text's dive still has to go through, the first one perhaps from within
            parts = [np.arange(bounds[i] + state[i]["word"], bounds[i + 1]) for i in live]
            which = np.concatenate(parts) if parts else np.zeros(0, np.int64)
            node = roots[which].copy()
            lengths = np.array([len(p) for p in parts], np.int64)
            place = np.cumsum(lengths) - lengths
            for i, p, n in zip(live, place, lengths, strict=True):
                if n and state[i]["node"] is not None:
                    node[p] = state[i]["node"]
            edges, nodes, counts = self.dive(node, seed[which], 2 + round_)
            edge_ends = np.cumsum(counts)
            next_live = []
            for i, p, n in zip(live, place, lengths, strict=True):
                s = state[i]
                a = int(edge_ends[p] - counts[p]) if n else 0
                b = int(edge_ends[p + n - 1]) if n else 0
                mine = edges[a:b]
                sums = s["log"] + np.cumsum(lat.log[mine], dtype=np.float64)
                path = np.concatenate([s["prefix"], mine])
                words = np.repeat(np.arange(s["word"], s["word"] + n), counts[p : p + n])
                total = float(sums[-1]) if len(sums) else s["log"]
                upto = np.append(s["log"], sums)
                s["found"].append((lat.ids[path].astype(np.int32), total))
                s["open"].append([*self.frontier(mine, nodes[a:b], upto, s["log"], s["value"], seeds[i : i + 1], 100 + 3 * round_), path, len(s["prefix"]), words, (mine, nodes[a:b], upto)])
                best = max(((float(f[0].max()), j) for j, f in enumerate(s["open"]) if len(f[0])), default=None)
                s["next"] = best[0] if best else -np.inf
                if best is None or best[0] == -np.inf or round_ + 1 == self.samples:
                    continue
                values, logs, steps, siblings, from_nodes, path, done, words, whole = s["open"][best[1]]
                k = int(values.argmax())
                if siblings[k] < 0:  # all those behind the cut
                    more = self.behind(*whole, int(steps[k]), float(values[k]), seeds[i : i + 1], 101 + 3 * round_)
                    parts_ = [np.concatenate([np.delete(x, k), y]) for x, y in zip((values, logs, steps, siblings, from_nodes), more, strict=True)]
                    s["open"][best[1]][:5] = values, logs, steps, siblings, from_nodes = parts_
                    k = int(values.argmax())
                edge, step = siblings[k], int(steps[k])
                s |= {"value": float(values[k]), "log": float(logs[k]), "prefix": np.append(path[: done + step], edge), "word": int(words[step])}
                s["node"] = int(from_nodes[k]) + int(lat.step[edge])
                values[k] = -np.inf
                next_live.append(i)
            live = next_live
        for i, s in enumerate(state):
            if not sizes[i]:
                yield [(np.zeros(0, np.int32), 0.0, 0.0)]
                continue
            out = []
            for ids, log in s["found"]:
                x = log - s["next"]
                out.append((ids, log, x if x < -30 else float(np.log(-np.expm1(-np.exp(min(x, 50.0)))))))
            yield out


SEGMENTED = "doc_id long, sample int, n_ids long, ids_crc32 long, log_probability double, log_inclusion double, round_trip boolean"


def _steps(sizes: list[int]) -> Iterator[tuple[int, int]]:
    begin, held = 0, 0
    for i, n in enumerate(sizes):
        if held and held + n > STEP:
            yield begin, i
            begin, held = i, 0
        held += n
    if begin < len(sizes):
        yield begin, len(sizes)


def segmented(docs: DataFrame, path: str, samples: int = SAMPLES, with_ids: bool = False) -> DataFrame:
    """A row for each sampled segmentation of each document; with_ids adds the ids themselves."""
    schema = SEGMENTED + (", ids array<int>" if with_ids else "")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = held(("sampler", path, samples), lambda: Sampler(path, samples))
        names = [x.split()[0] for x in schema.split(", ")]
        types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.bool_(), pa.list_(pa.int32())][: len(names)]
        for batch in slices(batches, keep=True):
            docs_ = batch.column("doc_id").to_pylist()
            seeds = mix(batch.column("doc_id").fill_null(-(2**63)).to_numpy().view(np.uint64) + U(17))
            texts = [(t or "").encode() for t in batch.column("text").to_pylist()]
            for a, b in _steps([len(t) for t in texts]):
                rows = []
                for doc, text, found in zip(docs_[a:b], texts[a:b], own.sample(texts[a:b], seeds[a:b]), strict=True):
                    for k, (ids, log, inclusion) in enumerate(found):
                        crc = zlib.crc32(ids.astype("<u4").tobytes())
                        rows.append((doc, k + 1, len(ids), crc, round(log, 3), round(inclusion, 3), own.vocabulary.decode(ids) == text, ids))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types, strict=False)], names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(work, schema)


def vocabulary_path() -> str:
    from hgsketch import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def query(spark, sf_dir: str) -> DataFrame:
    return segmented(spark.read.parquet(f"{sf_dir}/documents.parquet"), vocabulary_path())
