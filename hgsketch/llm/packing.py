"""Packing token sequences by bounded-space online best fit.

Each partition keeps a fixed number of open windows. A document's full windows are cut off at once; its rest goes whole
into the open window with the least room that suffices. When none fits, the fullest window is emitted and a new one
opened. The windows that are open at a partition's end are merged: the leftovers of a bounded number of partitions are
placed anew, longest first, best fit, with as many windows open as were left.

Token ids come from a public tokenizer; its ids for a text are those of the text's chunks one after another, so each
worker keeps the ids of chunks that it has met, known by a 64-bit hash (the store is emptied when it is full).

Nulls: a null text counts as empty and gives the single end id; a null doc_id stays null. Repeated rows are packed each.
Very long texts are cut into full windows. Empty table: empty result. Other columns are ignored.
"""

from __future__ import annotations

import bisect
import os
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import durable
from .words import Index, buffer, hash_runs, held, slices

WINDOW = 2048
END_ID = 1
OPEN = 64
#: Partitions whose leftovers are merged together.
MERGED = 64
#: Chunks whose ids a worker keeps at most.
KNOWN = 1_000_000

PIECE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
FIELDS = [x.split()[0] for x in PIECE.split(", ")]
ARROW = pa.schema([(x, pa.int64()) for x in FIELDS] + [("group", pa.int64())])


class Windows:
    """Open windows of one packer, by room. A window is [room, number, items]; place() and rest() give closed windows."""

    def __init__(self, size: int, most: int) -> None:
        self.size, self.most, self.open, self.made = size, most, [], 0

    def place(self, length: int, item) -> list:
        closed = []
        at = bisect.bisect_left(self.open, length, key=lambda w: w[0])
        if at < len(self.open):
            window = self.open.pop(at)
        else:
            if len(self.open) >= self.most:
                closed.append(self.open.pop(0))
            window = [self.size, self.made, []]
            self.made += 1
        window[2].append((self.size - window[0], item))
        window[0] -= length
        if window[0]:
            bisect.insort(self.open, window, key=lambda w: w[:2])
        else:
            closed.append(window)
        return closed

    def rest(self) -> list:
        left, self.open = self.open, []
        return left


class Encoder:
    """Ids of texts, by chunks: runs of one class of ASCII characters, or with others or apostrophes in them.

    The tokenizer splits a text at white space and between letters, digits and other characters, and its results for
    such pieces do not depend on what stands around them. The string of an added token is a chunk of its own, wherever it
    stands: the tokenizer takes these strings out of a text before all else.
    """

    CLASS = np.full(256, 4, np.uint8)
    CLASS[:128] = 3
    CLASS[[32, *range(9, 14)]] = 0
    CLASS[[*range(65, 91), *range(97, 123)]] = 1
    CLASS[48:58] = 2
    CLASS[39] = 4

    def __init__(self, path: str) -> None:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core; a pool of threads takes memory
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.added = [t.content.encode() for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.reset()

    def reset(self) -> None:
        self.index = Index(2 * KNOWN)
        self.starts, self.flat = np.zeros(KNOWN + 1, np.int64), np.zeros(4 * KNOWN, np.uint32)
        self.known, self.fill = 0, 0

    def learn(self, hashes: np.ndarray, chunks: list[str]) -> None:
        """Adds distinct new chunks."""
        ids = [x.ids for i in range(0, len(chunks), 2_000) for x in self.tokenizer.encode_batch_fast(chunks[i : i + 2_000], add_special_tokens=False)]
        ends = self.fill + np.cumsum([len(x) for x in ids])
        while ends[-1] > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        self.flat[self.fill : ends[-1]] = np.concatenate([np.array(x, np.uint32) for x in ids])
        self.fill = int(ends[-1])
        rows = np.arange(self.known, self.known + len(ids))
        self.starts[rows + 1] = ends
        self.known += len(ids)
        self.index.add(hashes, rows)

    def added_tokens(self, data: np.ndarray, offsets: np.ndarray) -> list[tuple[int, int]]:
        """Start and end of each added token's string, leftmost first, within one text."""
        raw, found = data.tobytes(), []
        for token in self.added:
            at = raw.find(token)
            while at >= 0:
                inside = np.searchsorted(offsets, at, "right") == np.searchsorted(offsets, at + len(token), "left")
                if inside:
                    found.append((at, at + len(token)))
                at = raw.find(token, at + (len(token) if inside else 1))
        return sorted(found)

    def encode(self, texts: pa.Array) -> Iterator[np.ndarray]:
        for begin in range(0, len(texts), 256):
            data, offsets = buffer(texts.slice(begin, 256))
            kind = self.CLASS[data]
            first = kind != 0
            before, after = kind[:-1], kind[1:]
            first[1:] &= (before == 0) | ((before != after) & (before != 4) & (after != 4)) | ((before == 2) & (after == 2))
            heads = offsets[:-1][offsets[:-1] < len(data)]
            first[heads] = kind[heads] != 0
            for a, b in self.added_tokens(data, offsets):
                first[a], first[a + 1 : b] = True, False
                if b < len(data):
                    first[b] = kind[b] != 0
            last = kind != 0
            last[:-1] &= (after == 0) | first[1:]
            starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
            hashes = hash_runs(data, starts, ends) | np.uint64(1)
            done = 0
            while done < len(hashes) or not done:  # a step never asks for more new chunks than the store holds
                upto = min(len(hashes), done + KNOWN // 2)
                self.ensure(data, starts[done:upto], ends[done:upto], hashes[done:upto])
                rows = self.index.find(hashes[done:upto])
                part_lengths = self.starts[rows + 1] - self.starts[rows]
                stops = np.cumsum(part_lengths)
                at = np.arange(stops[-1] if len(stops) else 0) + np.repeat(self.starts[rows] - stops + part_lengths, part_lengths)
                part = self.flat[at]
                ids, lengths = (part, part_lengths) if not done else (np.concatenate([ids, part]), np.concatenate([lengths, part_lengths]))
                done = upto
                if not len(hashes):
                    break
            bounds = np.concatenate([[0], np.cumsum(lengths)])[np.searchsorted(starts, offsets)]
            for a, b in zip(bounds[:-1], bounds[1:], strict=True):
                yield np.append(ids[a:b], np.uint32(END_ID))

    def ensure(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray, hashes: np.ndarray) -> None:
        for again in (False, True):
            missing = np.flatnonzero(self.index.find(hashes) < 0)
            new, at = np.unique(hashes[missing], return_index=True)
            if not len(new):
                return
            if self.known + len(new) <= KNOWN or again:
                at = missing[at]
                self.learn(new, [data[a:b].tobytes().decode() for a, b in zip(starts[at].tolist(), ends[at].tolist(), strict=True)])
                return
            self.reset()


def _table(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (zip(*rows) if rows else [[]] * len(ARROW))], schema=ARROW)


def _rows(windows: list, base: int, group: int | None) -> list[tuple]:
    return [(*item, base + number, offset, group) for _, number, items in windows for offset, item in items]


def packer(path: str, size: int, most: int):
    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        windows = Windows(size, most)
        for batch in slices(batches, keep=True):
            rows = []
            for doc, ids in zip(batch.column("doc_id").to_pylist(), held(("encoder", path), lambda: Encoder(path)).encode(batch.column("text").fill_null("")), strict=True):
                n = len(ids)
                for start in range(0, n, size):
                    piece = ids[start : start + size]
                    item = (doc, start, len(piece), zlib.crc32(piece.astype("<u4").tobytes()), n)
                    rows += _rows(windows.place(len(piece), item), part << 32, None)
            yield _table(rows)
        yield _table(_rows(windows.rest(), part << 32, part // MERGED))

    return pack


def merger(size: int, most: int, offset: int):
    """Places the pieces of each group of leftovers anew. The rows come sorted by group, the longest first."""

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, windows = None, Windows(size, most)
        for batch in batches:
            rows = []
            for *item, _, _, g in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                if g != group:
                    rows += _rows(windows.rest(), (offset + (group or 0)) << 32, None)
                    group, windows = g, Windows(size, most)
                rows += _rows(windows.place(item[2], tuple(item)), (offset + g) << 32, None)
            yield _table(rows)
        yield _table(_rows(windows.rest(), (offset + (group or 0)) << 32, None))

    return merge


def packed(docs: DataFrame, path: str, size: int = WINDOW, most: int = OPEN) -> DataFrame:
    """One row per piece: its document, place there, checksum of its ids, sequence and offset in the sequence."""
    schema = PIECE + ", group long"
    placed = durable(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(packer(path, size, most), schema))
    left = placed.filter("group is not null").repartition("group").sortWithinPartitions("group", F.desc("length"), "doc_id", "start", "sequence_id", "offset")
    merged = left.mapInArrow(merger(size, most * MERGED, 1 << 30), schema)
    return placed.filter("group is null").unionByName(merged).drop("group")


def tokenizer_path() -> str:
    from hgsketch import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def query(spark, sf_dir: str) -> DataFrame:
    return packed(spark.read.parquet(f"{sf_dir}/documents.parquet"), tokenizer_path())
